"""Operator 7: mixing by iterative proportional fitting.

Documents fall into cells of source, language and topic. What the data cannot
hold of a marginal's target goes to that marginal's other values in proportion:
these are the feasible targets. The cells' tokens are raked in turn to them, a
cell never above what it holds, until all margins are met within TOLERANCE or the
rounds are used up; what cells then lose to their bounds goes to cells with room,
so the mixture holds its whole budget. Each result carries the largest distance
of a reached share from its target and from its feasible target. A document is
sampled with its cell's fitted tokens over its actual tokens as probability, by a
keyed hash of its id.

The topic is a column where the table has one. Else it is found in the texts: each
language has TOPICS anchor words, the most widespread words that at most
ANCHOR_SHARE of its documents hold, and a document's topic is the place, t1 to
t12, of the anchor of its language that stands in it most often. Anchors of one
place share a topic in all languages, so no topic is tied to a language, which
would leave the two marginals at odds.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common as C

DIMS = ("source", "lang", "topic")
#: Tempering of each marginal: shares in proportion to tokens to this power.
TEMPER = {"source": 0.5, "lang": 0.5, "topic": 0.7}
FRACTION = 0.8  # of all tokens that the mixture shall hold
ROUNDS = 200
TOLERANCE = 1e-9  # of the budget
HIGHEST = 1e9  # of a cell's tokens: factors of shares that cannot be met stay finite
MAX_DRIVER_CELLS = 200_000  # more cells are raked as a distributed table
DIGITS = 13
TOPICS = 12
ANCHOR = "[a-z]{5,}"  # letters of an anchor word, lower-cased
ANCHOR_SHARE = 0.1
NO_TOPIC = "other"


def n_tokens(text: Column) -> Column:
    """Words and one end."""
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(C.WORD)).cast("long") + 1


def anchor_words(text: Column) -> Column:
    return F.regexp_extract_all(C.ascii_lower(F.coalesce(text, F.lit(""))), F.lit(ANCHOR), F.lit(0))


def anchors(words: DataFrame, topics: int = TOPICS, share: float = ANCHOR_SHARE) -> DataFrame:
    """lang, words: of each language the ``topics`` words that most of its documents hold, among those that at most a ``share`` hold; words(lang, words)."""
    found = words.select("lang", F.explode(F.array_distinct("words")).alias("word")).groupBy("lang", "word").agg(F.count("*").alias("df"))
    sizes = words.groupBy("lang").agg(F.count("*").alias("n"))
    order = Window.partitionBy("lang").orderBy(F.desc("df"), "word")
    best = found.join(sizes, "lang").where(F.col("df") <= share * F.col("n")).withColumn("place", F.row_number().over(order)).where(F.col("place") <= topics)
    return best.groupBy("lang").agg(F.transform(F.array_sort(F.collect_list(F.struct("place", "word"))), lambda x: x["word"]).alias("words"))


def topic_of(met: Column, words: Column) -> Column:
    """The place of the most frequent of the met anchors, the first of equals; NO_TOPIC where there is none. ``met`` is a column of its own, so it is made once."""
    each = F.transform(F.array_distinct(met), lambda a: F.struct(F.size(F.filter(met, lambda w: w == a)).alias("n"), (-F.array_position(words, a)).alias("place")))
    return F.coalesce(F.concat(F.lit("t"), (-F.array_max(each)["place"]).cast("string")), F.lit(NO_TOPIC))


def draw(doc_id: Column, seed: str) -> Column:
    """A keyed uniform draw in (0, 1) from the id."""
    digest = F.md5(F.concat(F.lit(f"{seed}/"), F.coalesce(doc_id.cast("string"), F.lit("null"))).cast("binary"))
    return (F.conv(F.substring(digest, 1, DIGITS), 16, 10).cast("double") + 0.5) / F.lit(2.0 ** (4 * DIGITS))


def celled(docs: DataFrame) -> DataFrame:
    """c0, c1, ... of the documents' columns and the cell k0, k1, k2 (source, language and topic; null is the empty string) and n, the tokens of each."""
    names = docs.columns
    own = docs.toDF(*[f"c{k}" for k in range(len(names))])
    at = {n: F.col(f"c{names.index(n)}") for n in ("source", "lang", "text")}
    plain = [F.coalesce(at[c].cast("string"), F.lit("")).alias(k) for c, k in (("source", "k0"), ("lang", "k1"))]
    if "topic" in names:
        own = own.select("*", *plain, F.coalesce(F.col(f"c{names.index('topic')}").cast("string"), F.lit("")).alias("k2"))
    else:
        scratch = C.Scratch(docs.sparkSession)
        own = own.select("*", *plain)
        table = scratch.keep(anchors(own.select(F.col("k1").alias("lang"), anchor_words(at["text"]).alias("words"))), "anchors")
        own = own.join(F.broadcast(table.toDF("k1", "words")), "k1", "left")  # a row a language
        met = F.filter(anchor_words(at["text"]), lambda w: F.array_contains("words", w))
        own = own.withColumn("met", F.coalesce(met, F.array().cast("array<string>")))
        own = own.withColumn("k2", topic_of(F.col("met"), F.col("words"))).drop("met", "words")
    return own.withColumn("n", n_tokens(at["text"]))


def water_fill(most: np.ndarray, share: np.ndarray, budget: float) -> np.ndarray:
    """What each gets of a budget dealt in proportion to shares, none above its most."""
    ratio = np.divide(most, share, out=np.full(len(share), np.inf), where=share > 0)
    order = np.argsort(ratio, kind="stable")
    filled = np.cumsum(most[order]) - most[order]
    rest = np.cumsum(share[order][::-1])[::-1]
    level = np.divide(budget - filled, rest, out=np.full(len(share), np.inf), where=rest > 0)
    fits = np.flatnonzero((level <= ratio[order]) & (rest > 0))
    return np.where(share > 0, np.minimum(most, level[fits[0]] * share), 0.0) if len(fits) else np.where(share > 0, most, 0.0)


def rake_local(cells, targets: dict[str, dict[str, float]], budget: float, rounds: int):
    """Raking of a pandas table of cells; adds the column fitted. Also the two distances."""
    held = cells["tokens"].to_numpy(float)
    codes, shares, goals = {}, {}, {}
    for d in DIMS:
        own = cells[d].astype("category").cat
        codes[d], shares[d] = own.codes.to_numpy(), np.array([targets[d][k] for k in own.categories], float)
        goals[d] = water_fill(np.bincount(codes[d], held, len(shares[d])), shares[d], budget)
    x = held * (budget / held.sum())
    for _ in range(rounds):
        gap = 0.0
        for d in DIMS:
            sums = np.bincount(codes[d], np.minimum(x, held), len(goals[d]))
            gap = max(gap, np.abs(sums - goals[d]).max() / budget)
            x = np.minimum(x * np.divide(goals[d], sums, out=np.zeros_like(sums), where=sums > 0)[codes[d]], HIGHEST * held)
        if gap <= TOLERANCE:
            break
    x = water_fill(held, np.minimum(x, held), budget)
    reached = {d: np.bincount(codes[d], x, len(goals[d])) / x.sum() for d in DIMS}
    far = lambda due: max(float(np.abs(reached[d] - due(d)).max()) for d in DIMS)
    return cells.assign(fitted=x), (far(lambda d: shares[d] / shares[d].sum()), far(lambda d: goals[d] / goals[d].sum()))


def fill_distributed(rows: DataFrame, most: str, share: str, budget: float, out: str, scratch: C.Scratch, name: str) -> DataFrame:
    """water_fill over a table: each turn finds the level of those with room, until none passes its most."""
    level, turn = 0.0, 0
    while True:
        full = F.col(share) * level >= F.col(most)
        filled, rest = rows.agg(F.sum(F.when(full, F.col(most)).otherwise(0.0)), F.sum(F.when(full, 0.0).otherwise(F.col(share)))).first()
        new = (budget - (filled or 0.0)) / rest if rest else float("inf")
        if new <= level * (1 + 1e-13) or not rest:
            break
        level, turn = new, turn + 1
    given = F.when(F.col(share) > 0, F.least(F.col(share) * level, F.col(most)) if rest else F.col(most)).otherwise(0.0)
    return scratch.keep(rows.withColumn(out, given), name)


def rake_distributed(cells: DataFrame, targets: dict[str, DataFrame], budget: float, rounds: int, scratch: C.Scratch) -> tuple[DataFrame, tuple[float, float]]:
    """The same over a table of cells too large for the driver; targets(dim, share)."""
    held, goals = F.col("tokens").cast("double"), {}
    for d in DIMS:
        margin = cells.groupBy(d).agg(F.sum("tokens").cast("double").alias("most")).join(targets[d], d)
        goals[d] = fill_distributed(scratch.keep(margin, f"margin-{d}"), "most", "share", budget, "goal", scratch, f"goal-{d}").select(d, "share", "goal")
    total = cells.agg(F.sum("tokens")).first()[0] or 1
    now = scratch.keep(cells.withColumn("fitted", held * (budget / total)), "rake0")
    for n in range(rounds):
        gap = 0.0
        for d in DIMS:
            margin = now.groupBy(d).agg(F.sum(F.least("fitted", held)).alias("_sum")).join(goals[d], d)
            margin = scratch.keep(margin.select(d, F.abs(F.col("_sum") - F.col("goal")).alias("_gap"), F.when(F.col("_sum") > 0, F.col("goal") / F.col("_sum")).otherwise(0.0).alias("_by")), f"by-{n}-{d}")
            gap = max(gap, margin.agg(F.max("_gap")).first()[0] / budget)
            now = now.join(margin.drop("_gap"), d).withColumn("fitted", F.least(F.col("fitted") * F.col("_by"), HIGHEST * held)).drop("_by")
        now = scratch.keep(now, f"rake{n + 1}")
        scratch.tidy(f"rake{n}", *[f"by-{n}-{d}" for d in DIMS])
        if gap <= TOLERANCE:
            break
    bounded = now.withColumn("held", held).withColumn("x", F.least("fitted", "held"))
    now = fill_distributed(bounded, "held", "x", budget, "fitted", scratch, "fitted").drop("held", "x")
    spent, far = now.agg(F.sum("fitted")).first()[0], [0.0, 0.0]
    for d in DIMS:
        both = now.groupBy(d).agg((F.sum("fitted") / spent).alias("reached")).join(goals[d], d)
        shares, goal = both.agg(F.sum("share"), F.sum("goal")).first()
        gaps = both.agg(F.max(F.abs(F.col("reached") - F.col("share") / shares)), F.max(F.abs(F.col("reached") - F.col("goal") / goal))).first()
        far = [max(a, b) for a, b in zip(far, gaps, strict=True)]
    return now, (far[0], far[1])


def tempered(cells: DataFrame, temper: dict[str, float]) -> dict[str, DataFrame]:
    """Target shares of each marginal: its tokens to a power, scaled to 1."""
    out = {}
    for d in DIMS:
        sums = cells.groupBy(d).agg(F.pow(F.sum("tokens").cast("double"), F.lit(temper[d])).alias("w"))
        out[d] = sums.select(d, (F.col("w") / F.lit(sums.agg(F.sum("w")).first()[0] or 1.0)).alias("share"))
    return out


def calibrate(cells: DataFrame, targets: dict[str, DataFrame] | None = None, temper: dict[str, float] = TEMPER, fraction: float = FRACTION, rounds: int = ROUNDS, max_driver_cells: int = MAX_DRIVER_CELLS) -> tuple[DataFrame, tuple[float, float]]:
    """source, lang, topic, probability from cells(source, lang, topic, tokens), and two distances.

    The distances are the largest of a reached share from its target and from
    its feasible target. A marginal value without a target is a ValueError; one
    whose target is 0 gets no tokens. ``fraction`` is of the tokens of all cells.
    """
    scratch = C.Scratch(cells.sparkSession)
    cells = scratch.keep(cells, "cells")
    targets = targets or tempered(cells, temper)
    for d in DIMS:
        if not cells.select(d).join(targets[d], d, "left_anti").isEmpty():
            raise ValueError(f"a {d} has no target")
    if cells.count() <= max_driver_cells:
        rows = cells.toPandas()
        shares = {d: dict(targets[d].toPandas()[[d, "share"]].itertuples(index=False, name=None)) for d in DIMS}
        if rows.empty:
            return cells.select(*DIMS, F.lit(1.0).alias("probability")), (0.0, 0.0)
        fitted, gaps = rake_local(rows, shares, fraction * float(rows["tokens"].sum()), rounds)
        fitted["probability"] = (fitted["fitted"] / fitted["tokens"]).clip(upper=1.0)
        return F.broadcast(cells.sparkSession.createDataFrame(fitted[[*DIMS, "probability"]], "source string, lang string, topic string, probability double")), gaps
    budget = fraction * float(cells.agg(F.sum("tokens")).first()[0])
    fitted, gaps = rake_distributed(cells, targets, budget, rounds, scratch)
    return fitted.select(*DIMS, F.least(F.lit(1.0), F.col("fitted") / F.col("tokens")).alias("probability")), gaps


def mix(docs: DataFrame, seed: str = "mix", **settings) -> DataFrame:
    """doc_id, source, lang, topic, n_tokens, probability, kept, target_gap, feasible_gap of every row.

    Nulls in source, lang or topic are the empty string; a null text has one
    token, its end, and no anchor. The draw depends on doc_id and the seed, so
    repeated rows share their fate. Texts are read whole. An empty table gives an
    empty result. The two gaps are calibrate's, equal in all rows. Other columns
    are ignored.
    """
    scratch = C.Scratch(docs.sparkSession)
    at = f"c{docs.columns.index('doc_id')}"
    rows = celled(docs).select(F.col(at).alias("doc_id"), *[F.col(f"k{k}").alias(d) for k, d in enumerate(DIMS)], F.col("n").alias("n_tokens"))
    rows = scratch.keep(rows, "rows")
    cells = rows.groupBy(*DIMS).agg(F.sum("n_tokens").alias("tokens"))
    fitted, (target, feasible) = calibrate(cells, **settings)
    chosen = draw(F.col("doc_id"), seed) < F.col("probability")
    return rows.join(fitted, list(DIMS)).select("doc_id", *DIMS, "n_tokens", "probability", chosen.alias("kept"), F.lit(target).alias("target_gap"), F.lit(feasible).alias("feasible_gap"))


def sample(docs: DataFrame, seed: str = "mix", **settings) -> DataFrame:
    """The sampled documents with all their columns, whatever their names; nulls, repeats and empty tables as in mix."""
    keyed = celled(docs)
    cells = keyed.select(*[F.col(f"k{k}").alias(d) for k, d in enumerate(DIMS)], "n").groupBy(*DIMS).agg(F.sum("n").alias("tokens"))
    fitted = calibrate(cells, **settings)[0].toDF("k0", "k1", "k2", "p")
    at = f"c{docs.columns.index('doc_id')}"
    chosen = keyed.join(fitted, ["k0", "k1", "k2"]).where(draw(F.col(at), seed) < F.col("p"))
    return chosen.select(*[f"c{k}" for k in range(len(docs.columns))]).toDF(*docs.columns)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the documents drawn for the mixture, as sample gives them."""
    return sample(docs)


def op7_ipf_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mix(C.table(spark, sf_dir, "documents"))
    return mixed.withColumns({n: F.round(n, 6) for n in ("probability", "target_gap", "feasible_gap")})


def oracle(seed: str = "mix") -> str:
    def filled(table: str, most: str, share: str, part: str = "") -> str:
        """table.* and what water_fill deals each row."""
        order = f"{part} order by {most} / nullif({share}, 0) nulls last, {share}, {most}"
        return f"""(select * exclude (_lv, _r), case when {share} > 0 then least({most}, {share} * coalesce(max(_lv) filter (_lv <= _r) over ({part}), 1e300)) else 0 end filled from (
  select *, {most} / nullif({share}, 0) _r, (budget - coalesce(sum({most}) over ({order} rows between unbounded preceding and 1 preceding), 0)) / nullif(sum({share}) over ({order} rows between current row and unbounded following), 0) _lv from {table}, b))"""

    goals = ",\n".join(
        f"m_{d} as materialized (select {d}, sum(tokens)::double most, pow(sum(tokens)::double, {TEMPER[d]}) / sum(pow(sum(tokens)::double, {TEMPER[d]})) over () share from c group by 1),\ng_{d} as materialized (select {d}, share, filled goal from {filled(f'm_{d}', 'most', 'share')})"
        for d in DIMS
    )
    step = "it"
    for d in DIMS:
        step = f"(select v.* exclude (x), least(v.x * coalesce(g.goal / nullif(sum(least(v.x, v.tokens)) over (partition by v.{d}), 0), 0), {HIGHEST!r} * v.tokens) x from {step} v join g_{d} g using ({d}))"
    reached = " union all ".join(f"select abs(r / sum(r) over () - share) far, abs(r / sum(r) over () - goal / sum(goal) over ()) off from (select {d}, sum(filled) r from fitted group by 1) join g_{d} using ({d})" for d in DIMS)
    return f"""
with recursive w as materialized (select row_number() over () i, doc_id, coalesce(source, '') source, coalesce(lang, '') lang, regexp_extract_all(translate(coalesce(text, ''), '{C.UPPER}', '{C.LOWER}'), '{ANCHOR}') ws,
  (len(regexp_extract_all(coalesce(text, ''), '{C.WORD}')) + 1)::bigint n_tokens from documents),
found as (select lang, word, count(*) df from (select lang, unnest(list_distinct(ws)) word from w) group by 1, 2),
anchor as materialized (select lang, word, row_number() over (partition by lang order by df desc, word) place from found join (select lang, count(*) n from w group by 1) using (lang) where df <= {ANCHOR_SHARE} * n qualify place <= {TOPICS}),
met as (select i, 't' || arg_max(place, (n, -place)) topic from (select i, lang, word, count(*) n from (select i, lang, unnest(ws) word from w) group by 1, 2, 3) join anchor using (lang, word) group by 1),
r as materialized (select doc_id, source, lang, coalesce(topic, '{NO_TOPIC}') topic, n_tokens from w left join met using (i)),
c as materialized (select source, lang, topic, sum(n_tokens)::bigint tokens from r group by all),
b as materialized (select {FRACTION} * sum(tokens)::double budget, sum(tokens)::double total from c),
{goals},
it(n, source, lang, topic, tokens, x) as (select 0, source, lang, topic, tokens::double, tokens * budget / total from c, b union all select n + 1, source, lang, topic, tokens, x from {step} where n < {ROUNDS}),
last as materialized (select source, lang, topic, tokens, least(x, tokens) x from it where n = {ROUNDS}),
fitted as materialized (select * from {filled('last', 'tokens', 'x')}),
gaps as materialized (select round(max(far), 6) target_gap, round(max(off), 6) feasible_gap from ({reached}))
select doc_id, source, lang, topic, n_tokens, round(least(1.0, filled / tokens), 6) probability,
  (('0x' || substr(md5('{seed}/' || coalesce(doc_id::varchar, 'null')), 1, {DIGITS}))::bigint::double + 0.5) / {2**52}.0 < least(1.0, filled / tokens) kept, target_gap, feasible_gap
from r join fitted using (source, lang, topic), gaps
"""
