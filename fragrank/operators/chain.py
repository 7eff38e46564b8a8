"""Chains and solves with joins alone: the solver for owners too large for a task (M1, M2, sql).

transitions(run, peer_id, src, dst, p) has the outside as page OUTSIDE; the jump
part is never laid out. Tables are dealt by owner and page, so a large owner
spreads over many tasks. In an iteration scores meet transitions bucket by bucket
without a shuffle; what crosses the network are flows, summed by target within
each task first, and a few numbers an owner.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fragrank.sources.store import Store

from .kernel import LEAST
from .meetings import LOG_COST, LOG_WORLD
from .state import COLUMNS, EXT, EXT_LINK, HEADER_BYTES, LINK, LINK_BYTES, PAGE, PAGE_BYTES, WORLD, part

OUTSIDE = -1
KEYS = ["run", "peer_id"]
PARTITIONS = "spark.sql.shuffle.partitions"
ROWS_A_BUCKET = 50_000


def own_rows(state: DataFrame, n_total: int, dangling: str = "uniform") -> DataFrame:
    """Rows of the own pages: a share for each link, those that leave to the outside in one sum."""
    pages = part(state, PAGE, a="page_id", b="out_deg")
    links = part(state, LINK, a="src", b="dst")
    inside = pages.select(*KEYS, F.col("page_id").alias("dst"), F.lit(1).alias("own"))
    out = pages.select(*KEYS, F.col("page_id").alias("src"), "out_deg")
    rows = links.join(out, [*KEYS, "src"]).join(inside, [*KEYS, "dst"], "left")
    target = F.when(F.col("own").isNotNull(), F.col("dst")).otherwise(F.lit(OUTSIDE))
    found = rows.select(*KEYS, "src", target.alias("dst"), (1.0 / F.col("out_deg")).alias("p")).groupBy(*KEYS, "src", "dst").agg(F.sum("p").alias("p"))
    if dangling == "self_loop":
        silent = pages.where("out_deg = 0").select(*KEYS, F.col("page_id").alias("src"), F.col("page_id").alias("dst"), F.lit(1.0).alias("p"))
        found = found.unionByName(silent)
    return found


def known_row(state: DataFrame, q: DataFrame, n_total: int, dangling: str = "uniform") -> tuple[DataFrame, DataFrame]:
    """run, peer_id, dst, p of what the known outside pages give, q(run, peer_id, q) divides (T4, T7); and run, peer_id, sum of it for every owner.

    The share of known outside pages without links goes to every own page.
    """
    ext = part(state, EXT, a="ext", b="out_deg", v="score")
    given = part(state, EXT_LINK, a="ext", b="dst").join(ext, [*KEYS, "ext"]).select(*KEYS, "dst", (F.col("score") / F.col("out_deg")).alias("p"))
    if dangling == "uniform":
        silent = ext.where("out_deg = 0").groupBy(*KEYS).agg((F.sum("score") / F.lit(float(n_total))).alias("p"))
        given = given.unionByName(part(state, PAGE, a="dst").join(silent, KEYS))
    row = given.groupBy(*KEYS, "dst").agg(F.sum("p").alias("p")).join(q, KEYS).select(*KEYS, "dst", (F.col("p") / F.greatest("q", F.lit(LEAST))).alias("p"))
    sums = q.select(*KEYS).join(row.groupBy(*KEYS).agg(F.sum("p").alias("sum")), KEYS, "left").select(*KEYS, F.coalesce("sum", F.lit(0.0)).alias("sum"))
    return row, sums


def outside_row(state: DataFrame, q: DataFrame, n_total: int, dangling: str = "uniform") -> DataFrame:
    """run, peer_id, dst, p of the outside's row, scaled down where it gives more than all, its rest to itself."""
    row, sums = known_row(state, q, n_total, dangling)
    scaled = row.join(sums, KEYS).select(*KEYS, "dst", (F.col("p") / F.greatest("sum", F.lit(1.0))).alias("p"))
    rest = sums.select(*KEYS, F.lit(OUTSIDE).cast("long").alias("dst"), F.greatest(1 - F.col("sum"), F.lit(0.0)).alias("p"))
    return scaled.unionByName(rest)


def build_transitions(state: DataFrame, q: DataFrame, n_total: int, dangling: str = "uniform") -> DataFrame:
    row = outside_row(state, q, n_total, dangling).select(*KEYS, F.lit(OUTSIDE).cast("long").alias("src"), "dst", "p")
    return own_rows(state, n_total, dangling).unionByName(row)


def one_step(trans: DataFrame, now: DataFrame, n_total: int, damping: float, dangling: str) -> DataFrame:
    """run, peer_id, page_id, out_deg, n, old, x after a damped step from now(..., x).

    Rows of the chain sum to 1, so the mass stays 1 without being scaled.
    """
    total, got = float(n_total), F.coalesce("flow", F.lit(0.0))
    stands_for = F.when(F.col("page_id") == OUTSIDE, F.lit(total) - F.col("n")).otherwise(F.lit(1.0)) / total
    given = trans.join(now.select(*KEYS, F.col("page_id").alias("src"), "x"), [*KEYS, "src"])
    flow = given.groupBy(*KEYS, F.col("dst").alias("page_id")).agg(F.sum(F.col("p") * F.col("x")).alias("flow"))
    step = now.join(flow, [*KEYS, "page_id"], "left")
    if dangling == "uniform":
        lost = now.where((F.col("out_deg") == 0) & (F.col("page_id") != OUTSIDE)).groupBy(*KEYS).agg(F.sum("x").alias("lost"))
        step = step.join(F.broadcast(lost), KEYS, "left")  # a row an owner
        got = got + F.coalesce("lost", F.lit(0.0)) * stands_for
    return step.select(*KEYS, "page_id", "out_deg", "n", F.col("x").alias("old"), (damping * got + (1 - damping) * stands_for).alias("x"))


def solve_local(trans: DataFrame, start: DataFrame, n_total: int, damping: float = 0.85, tol: float = 1e-10, max_iter: int = 200, fixed_iters: int | None = None, dangling: str = "uniform", told: dict | None = None) -> DataFrame:
    """run, peer_id, page_id, x of each owner's stationary vector; start(run, peer_id, page_id, out_deg, x) has the outside too.

    ``told`` learns the steps taken (iters) and the time of all owners together (ms).

    Each iteration is a join in buckets, one shuffle of flows summed by target, and one number for the stop test.
    Small owners take fewer buckets than the session's shuffle partitions, as each costs a task and a file a step.
    """
    spark = trans.sparkSession
    was, began = spark.conf.get(PARTITIONS), time.perf_counter()
    try:
        spark.conf.set(PARTITIONS, str(buckets_for(start.count(), int(was), spark.sparkContext.defaultParallelism)))
        solved, steps = _solved(trans, start, n_total, damping, tol, max_iter, fixed_iters, dangling)
    finally:
        spark.conf.set(PARTITIONS, was)
    if told is not None:
        told.update(iters=steps, ms=(time.perf_counter() - began) * 1000)
    return solved


def buckets_for(rows: int, most: int, cores: int) -> int:
    """As many buckets as cores, more where one would hold over ROWS_A_BUCKET pages, ``most`` at most."""
    return max(1, min(most, max(cores, -(-rows // ROWS_A_BUCKET))))


def _solved(trans: DataFrame, start: DataFrame, n_total: int, damping: float, tol: float, max_iter: int, fixed_iters: int | None, dangling: str) -> tuple[DataFrame, int]:
    store = Store(trans.sparkSession)
    trans = store.keep_bucketed(trans, "trans", [*KEYS, "src"])
    whole = start.groupBy(*KEYS).agg(F.sum("x").alias("whole"), F.sum((F.col("page_id") != OUTSIDE).cast("int")).alias("n"))
    now = store.keep_bucketed(start.join(whole, KEYS).select(*KEYS, "page_id", "out_deg", "n", (F.col("x") / F.col("whole")).alias("x")), "x-0", [*KEYS, "page_id"])
    for k in range(1, (fixed_iters or max_iter) + 1):
        step = store.keep_bucketed(one_step(trans, now, n_total, damping, dangling), f"x-{k}", [*KEYS, "page_id"], dealt=True)
        done = fixed_iters is None and (step.groupBy(*KEYS).agg(F.sum(F.abs(F.col("x") - F.col("old"))).alias("c")).agg(F.max("c")).first()[0] or 0.0) < tol
        store.drop(f"x-{k - 1}")
        now = step.drop("old")
        if done:
            break
    store.drop("trans")
    return now.select(*KEYS, "page_id", "x"), k


def message_bytes(state: DataFrame) -> DataFrame:
    """run, peer_id, bytes of the message that each owner sends."""
    pages, links = F.col("kind").isin(PAGE, EXT), F.col("kind").isin(LINK, EXT_LINK)
    return state.groupBy(*KEYS).agg((F.sum(F.when(pages, PAGE_BYTES).when(links, LINK_BYTES).otherwise(0)) + HEADER_BYTES).alias("bytes"))


def log_rows(state: DataFrame, chosen: DataFrame, after: DataFrame, needed: DataFrame | None, merged: DataFrame, q: DataFrame, n_total: int, cfg, told: dict) -> DataFrame:
    """The log's rows of the receivers, as a round of the arrow solver has them (see meetings.log_of).

    after(run, peer_id, after) is the outside's score after the meeting, needed(run, peer_id, needed) the bytes of the
    message that matter, all where it is missing; q divided the outside's row of ``merged``. Owners that are solved
    together share the time of the solve.
    """
    sent = message_bytes(state).withColumnRenamed("peer_id", "partner_id")
    log = F.broadcast(chosen.select(*KEYS, "partner_id")).join(sent, ["run", "partner_id"])
    log = log.join(needed, KEYS) if needed is not None else log.withColumn("needed", F.col("bytes"))
    over = known_row(merged, q, n_total, cfg.dangling)[1].select(*KEYS, (F.col("sum") > 1 + 1e-12).cast("int").alias("over"))
    log = log.join(over, KEYS).join(part(state, WORLD, v="before"), KEYS).join(after, KEYS)
    row = lambda kind, a, b, v, w: log.select(*KEYS, F.lit(kind).cast("byte").alias("kind"), a.cast("long").alias("a"), b.cast("long").alias("b"), v.cast("double").alias("v"), w.cast("double").alias("w"))
    cost = row(LOG_COST, F.col("bytes"), F.col("needed"), F.lit(told["ms"]), F.lit(0.0))
    return cost.unionByName(row(LOG_WORLD, F.col("partner_id"), F.col("over") + 2 * told["iters"], F.col("before"), F.col("after")))


def start_vector(state: DataFrame) -> DataFrame:
    """run, peer_id, page_id, out_deg, x of the own pages and the outside."""
    pages = part(state, PAGE, a="page_id", b="out_deg", v="x")
    return pages.unionByName(part(state, WORLD, v="x").select(*KEYS, F.lit(OUTSIDE).cast("long").alias("page_id"), F.lit(-1).cast("long").alias("out_deg"), "x"))


def with_scores(state: DataFrame, solved: DataFrame, q: DataFrame, more_meetings: int) -> DataFrame:
    """The state with a solve's scores; the outside remembers what divided its row."""
    own = solved.select(*KEYS, F.col("page_id").alias("a"), "x")
    pages = state.where(F.col("kind") == PAGE).join(own, [*KEYS, "a"]).withColumn("v", F.col("x")).select(*COLUMNS)
    world = own.where(F.col("a") == OUTSIDE).drop("a")
    outside = state.where(F.col("kind") == WORLD).join(world, KEYS).join(q, KEYS)
    outside = outside.select("run", "peer_id", "kind", "a", (F.col("b") + more_meetings).alias("b"), F.col("x").alias("v"), F.col("q").alias("w"))
    return pages.unionByName(outside).unionByName(state.where(~F.col("kind").isin(PAGE, WORLD)).select(*COLUMNS))


def outside_scores(state: DataFrame) -> DataFrame:
    return part(state, WORLD, v="q")


def init_peers_sql(state: DataFrame, n_total: int, cfg) -> DataFrame:
    """Everybody's first solve by joins (M3)."""
    q = outside_scores(state)
    trans = build_transitions(state, q, n_total, cfg.dangling)
    solved = solve_local(trans, start_vector(state), n_total, cfg.damping, cfg.tol, cfg.max_iter, cfg.fixed_iters, cfg.dangling)
    return with_scores(state, solved, q, 0)


# Light meetings by joins


def boundary_links(links: DataFrame, own: DataFrame) -> DataFrame:
    """run, peer_id, src, dst of links that lead from elsewhere into an owner's pages own(run, peer_id, page_id)."""
    into = links.join(own.withColumnRenamed("page_id", "dst"), [*KEYS, "dst"], "left_semi")
    return into.join(own.withColumnRenamed("page_id", "src"), [*KEYS, "src"], "left_anti").select(*KEYS, "src", "dst")


def incoming(state: DataFrame, chosen: DataFrame) -> tuple[DataFrame, DataFrame]:
    """What receivers are told that matters to them: links into their pages, and the partner's score list."""
    told = F.broadcast(chosen.select("run", F.col("partner_id").alias("peer_id"), F.col("peer_id").alias("me")))
    sent = state.join(told, KEYS).drop("peer_id").withColumnRenamed("me", "peer_id")
    links = sent.where(F.col("kind").isin(LINK, EXT_LINK)).select(*KEYS, F.col("a").alias("src"), F.col("b").alias("dst"))
    own = part(state, PAGE, a="page_id")
    scores = sent.where(F.col("kind").isin(PAGE, EXT)).select(*KEYS, F.col("a").alias("page_id"), F.col("b").alias("out_deg"), F.col("v").alias("score"))
    return boundary_links(links, own).distinct(), scores


def upsert(mine: DataFrame, theirs: DataFrame, how: str) -> DataFrame:
    """run, peer_id, page_id, out_deg, score of either list, combined where both have a page (M6, M7)."""
    pick = F.max if how == "max_keep" else F.avg
    return mine.unionByName(theirs).groupBy(*KEYS, "page_id").agg(F.max("out_deg").alias("out_deg"), pick("score").alias("score"))


def meet_light_sql(state: DataFrame, chosen: DataFrame, n_total: int, cfg) -> DataFrame:
    """The state and log rows after chosen(run, peer_id, partner_id) met by light merging, by joins alone (M5)."""
    store = Store(state.sparkSession)
    mine = F.broadcast(chosen.select(*KEYS))
    resting, active = state.join(mine, KEYS, "left_anti"), state.join(mine, KEYS)
    new_links, theirs = incoming(state, chosen)
    own = part(active, PAGE, a="page_id", b="out_deg", v="score")
    ext = part(active, EXT, a="page_id", b="out_deg", v="score")
    ext_links = part(active, EXT_LINK, a="src", b="dst").unionByName(new_links).distinct()
    inside = own.select(*KEYS, "page_id")
    silent = theirs.where("out_deg = 0").join(inside, [*KEYS, "page_id"], "left_anti").select(*KEYS, "page_id")
    wanted = ext.select(*KEYS, "page_id").unionByName(ext_links.select(*KEYS, F.col("src").alias("page_id"))).unionByName(silent).unionByName(inside).distinct()
    heard = theirs.join(wanted, [*KEYS, "page_id"], "left_semi")
    combined = upsert(own.unionByName(ext), heard, cfg.combine)
    pages = combined.join(inside, [*KEYS, "page_id"], "left_semi")
    outer = combined.join(inside, [*KEYS, "page_id"], "left_anti")
    world = part(active, WORLD, a="n", b="meetings", v="q")
    if cfg.combine == "mean_rescale":
        held = pages.groupBy(*KEYS).agg(F.sum("score").alias("sum"))
        world = world.join(held, KEYS).select(*KEYS, "n", "meetings", F.greatest(1 - F.col("sum"), F.lit(1e-12)).alias("q"))
    row = lambda df, kind, a, b, v: df.select(*KEYS, F.lit(kind).cast("byte").alias("kind"), F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b"), (F.col(v) if v else F.lit(None)).cast("double").alias("v"), F.lit(None).cast("double").alias("w"))
    merged = row(pages, PAGE, "page_id", "out_deg", "score").unionByName(row(outer, EXT, "page_id", "out_deg", "score"))
    merged = merged.unionByName(row(ext_links, EXT_LINK, "src", "dst", None)).unionByName(row(world, WORLD, "n", "meetings", "q"))
    merged = store.keep(merged.unionByName(active.where(F.col("kind") == LINK).select(*COLUMNS)), "merged", "peer_id", "a")
    q = outside_scores(merged)
    trans = build_transitions(merged, q, n_total, cfg.dangling)
    told: dict = {}
    solved = solve_local(trans, start_vector(merged), n_total, cfg.damping, cfg.tol, cfg.max_iter, cfg.fixed_iters, cfg.dangling, told)
    out = with_scores(merged, solved, q, 1)
    if cfg.combine == "mean_rescale":
        ratio = solved.where(F.col("page_id") == OUTSIDE).join(q, KEYS).select(*KEYS, (F.col("x") / F.col("q")).alias("ratio"))
        out = out.join(ratio, KEYS).withColumn("v", F.when(F.col("kind") == EXT, F.col("v") * F.col("ratio")).otherwise(F.col("v"))).select(*COLUMNS)
    bits = new_links.select(*KEYS, F.lit(LINK_BYTES).alias("bit")).unionByName(heard.select(*KEYS, F.lit(PAGE_BYTES).alias("bit"))).groupBy(*KEYS).agg(F.sum("bit").alias("bits"))
    needed = mine.join(bits, KEYS, "left").select(*KEYS, (F.coalesce("bits", F.lit(0)) + HEADER_BYTES).alias("needed"))
    after = solved.where(F.col("page_id") == OUTSIDE).select(*KEYS, F.col("x").alias("after"))
    log = log_rows(state, chosen, after, needed, merged, q, n_total, cfg, told)
    return out.unionByName(resting.select(*COLUMNS)).unionByName(log)


# Full meetings by joins


def meet_full_sql(state: DataFrame, chosen: DataFrame, n_total: int, cfg) -> DataFrame:
    """The same, log rows too, by the full union: a receiver's union with its partner is solved as one owner's chain and cut back (M4)."""
    store = Store(state.sparkSession)
    mine = F.broadcast(chosen.select(*KEYS))
    resting, active = state.join(mine, KEYS, "left_anti"), state.join(mine, KEYS)
    told = F.broadcast(chosen.select("run", F.col("partner_id").alias("peer_id"), F.col("peer_id").alias("me")))
    sent = state.join(told, KEYS).drop("peer_id").withColumnRenamed("me", "peer_id").select(*COLUMNS)
    both = store.keep(active.select(*COLUMNS).unionByName(sent), "both", "peer_id", "a")
    pages = part(both, PAGE, a="page_id").distinct()
    listed = both.where(F.col("kind").isin(PAGE, EXT)).select(*KEYS, F.col("a").alias("page_id"), F.col("b").alias("out_deg"), F.col("v").alias("score"))
    pick = F.max if cfg.combine == "max_keep" else F.avg
    combined = listed.groupBy(*KEYS, "page_id").agg(F.max("out_deg").alias("out_deg"), pick("score").alias("score"))
    inner = combined.join(pages, [*KEYS, "page_id"], "left_semi")
    outer = combined.join(pages, [*KEYS, "page_id"], "left_anti")
    links = part(both, LINK, a="src", b="dst").distinct()
    ext_links = boundary_links(part(both, EXT_LINK, a="src", b="dst").distinct(), pages)
    held = inner.groupBy(*KEYS).agg(F.count("*").alias("n"), F.greatest(1 - F.sum("score"), F.lit(1e-12)).alias("q"))
    row = lambda df, kind, a, b, v: df.select(*KEYS, F.lit(kind).cast("byte").alias("kind"), F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b"), (F.col(v) if v else F.lit(None)).cast("double").alias("v"), F.lit(None).cast("double").alias("w"))
    union = row(inner, PAGE, "page_id", "out_deg", "score").unionByName(row(outer, EXT, "page_id", "out_deg", "score"))
    union = union.unionByName(row(links, LINK, "src", "dst", None)).unionByName(row(ext_links, EXT_LINK, "src", "dst", None))
    union = store.keep(union.unionByName(row(held, WORLD, "n", "n", "q")), "union", "peer_id", "a")
    q = outside_scores(union)
    trans = build_transitions(union, q, n_total, cfg.dangling)
    told: dict = {}
    solved = solve_local(trans, start_vector(union), n_total, cfg.damping, cfg.tol, cfg.max_iter, cfg.fixed_iters, cfg.dangling, told)
    solved = store.keep(solved, "solved")
    ratio = solved.where(F.col("page_id") == OUTSIDE).join(q, KEYS).select(*KEYS, (F.col("x") / F.col("q")).alias("ratio"))
    factor = F.col("ratio") if cfg.combine == "mean_rescale" else F.lit(1.0)
    after = inner.drop("score").join(solved.withColumnRenamed("x", "score"), [*KEYS, "page_id"]).unionByName(outer.join(ratio, KEYS).select(*KEYS, "page_id", "out_deg", (F.col("score") * factor).alias("score")))
    own = part(active, PAGE, a="page_id")
    kept_links = boundary_links(links.unionByName(ext_links), own)
    wanted = kept_links.select(*KEYS, F.col("src").alias("page_id")).unionByName(after.where("out_deg = 0").select(*KEYS, "page_id")).distinct().join(own, [*KEYS, "page_id"], "left_anti")
    mine_after = after.join(own, [*KEYS, "page_id"], "left_semi")
    sums = store.keep(mine_after.groupBy(*KEYS).agg(F.greatest(1 - F.sum("score"), F.lit(0.0)).alias("v")), "outside")
    world = active.where(F.col("kind") == WORLD).drop("v", "w").join(sums, KEYS).join(q, KEYS).select("run", "peer_id", "kind", "a", (F.col("b") + 1).alias("b"), "v", F.col("q").alias("w"))
    out = row(mine_after, PAGE, "page_id", "out_deg", "score").unionByName(row(after.join(wanted, [*KEYS, "page_id"], "left_semi"), EXT, "page_id", "out_deg", "score"))
    out = out.unionByName(row(kept_links, EXT_LINK, "src", "dst", None)).unionByName(active.where(F.col("kind") == LINK).select(*COLUMNS)).unionByName(world)
    log = log_rows(state, chosen, sums.withColumnRenamed("v", "after"), None, union, q, n_total, cfg, told)
    return out.unionByName(resting.select(*COLUMNS)).unionByName(log)
