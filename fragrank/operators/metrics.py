"""Measures of accuracy and cost."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fragrank.functions import synopsis

from .ranking import positions
from .state import EXT, EXT_LINK, LINK, PAGE, part


def footrule_topk(a: DataFrame, b: DataFrame, k: int, keys: list[str] | None = None) -> DataFrame:
    """keys, footrule of two rankings(page_id, score): 0 equal top lists, 1 disjoint ones.

    ``a`` has the keys, each of whose groups is held against all of ``b``. A page
    that one list lacks stands at place k + 1. The lists are cut first, so k rows
    a group are joined.
    """
    keys = keys or []
    top_a = positions(a, k, keys or None).withColumnRenamed("rank", "pos_a")
    top_b = positions(b, k).withColumnRenamed("rank", "pos_b")
    if keys:
        groups = top_a.select(*keys).distinct()
        top_b = groups.crossJoin(F.broadcast(top_b))  # k rows a group
    both = top_a.join(top_b, [*keys, "page_id"], "full")
    gap = F.abs(F.coalesce("pos_a", F.lit(k + 1)) - F.coalesce("pos_b", F.lit(k + 1)))
    share = F.sum(gap) / F.lit(float(k * (k + 1)))
    out = both.groupBy(*keys).agg(share.alias("footrule")) if keys else both.agg(share.alias("footrule"))
    return out.withColumn("footrule", F.coalesce("footrule", F.lit(0.0)))


def linear_score_error(ranking: DataFrame, truth: DataFrame, k: int, keys: list[str] | None = None) -> DataFrame:
    """keys, linear_error: mean absolute difference over the truth's top k; a page without a score counts as 0."""
    keys = keys or []
    best = truth.orderBy(F.desc("score"), "page_id").limit(k).select("page_id", F.col("score").alias("true"))
    if keys:
        best = ranking.select(*keys).distinct().crossJoin(F.broadcast(best))  # k rows a group
    joined = best.join(ranking.select(*keys, "page_id", "score"), [*keys, "page_id"], "left")
    error = F.avg(F.abs(F.coalesce("score", F.lit(0.0)) - F.col("true"))).alias("linear_error")
    return joined.groupBy(*keys).agg(error) if keys else joined.agg(error)


def bound_report(pages: DataFrame, truth: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """keys, max_over, max_abs: largest overestimate and largest error of any owner's page (C11)."""
    joined = pages.join(truth.select("page_id", F.col("score").alias("true")), "page_id")
    gap = F.col("score") - F.col("true")
    return joined.groupBy(*(keys or [])).agg(F.max(gap).alias("max_over"), F.max(F.abs(gap)).alias("max_abs"))


def meetings_to_target(curve: DataFrame, target: float, measure: str = "footrule", keys: list[str] | None = None) -> DataFrame:
    """keys, meetings: the first count with the measure under the target, null if never (C4)."""
    return curve.groupBy(*(keys or ["run"])).agg(F.min(F.when(F.col(measure) < target, F.col("meetings"))).alias("meetings"))


def bytes_of(log: DataFrame) -> Column:
    return F.col("bytes_body") + F.col("bytes_synopsis")


def cumulative(log: DataFrame) -> DataFrame:
    """run, round, meetings, bytes: running totals by round."""
    rounds = log.groupBy("run", "round").agg(F.count("*").alias("n"), F.sum(bytes_of(log)).alias("sent"))
    so_far = Window.partitionBy("run").orderBy("round").rowsBetween(Window.unboundedPreceding, 0)
    return rounds.select("run", "round", F.sum("n").over(so_far).alias("updates"), F.sum("sent").over(so_far).alias("bytes"))


def bytes_to_target(curve: DataFrame, target: float, measure: str = "footrule") -> DataFrame:
    """run, bytes sent until the measure is first under the target."""
    return curve.groupBy("run").agg(F.min(F.when(F.col(measure) < target, F.col("bytes"))).alias("bytes"))


def message_quartiles(log: DataFrame) -> DataFrame:
    """run, ordinal, q1, med, q3 in KB: message sizes of all owners at their n-th meeting."""
    nth = Window.partitionBy("run", "peer_id").orderBy("round")
    each = log.select("run", (bytes_of(log) / 1024.0).alias("kb"), F.row_number().over(nth).alias("ordinal"))
    return each.groupBy("run", "ordinal").agg(*[F.percentile("kb", F.lit(q)).alias(n) for q, n in ((0.25, "q1"), (0.5, "med"), (0.75, "q3"))])


def synopsis_share(log: DataFrame) -> DataFrame:
    """run, share of all bytes that vectors take."""
    return log.groupBy("run").agg((F.sum("bytes_synopsis") / F.sum(bytes_of(log))).alias("share"))


def merge_time_report(log: DataFrame, sizes: DataFrame, ends: int = 3) -> DataFrame:
    """run, place, peer_id, n_local, ms, iters: mean cost of a merge of the largest and smallest owners."""
    mean = log.groupBy("run", "peer_id").agg(F.avg("merge_ms").alias("ms"), F.avg("iters").alias("iters"))
    ranked = sizes.select("peer_id", "n_local").withColumn("place", F.row_number().over(Window.orderBy(F.desc("n_local"), "peer_id")))  # one row an owner
    last = sizes.count()
    return ranked.where((F.col("place") <= ends) | (F.col("place") > last - ends)).join(mean, "peer_id").select("run", "place", "peer_id", "n_local", "ms", "iters")


def mass_series(log: DataFrame) -> DataFrame:
    """run, rises, largest_rise of the outside score over all meetings (C10): none in light meetings with the larger score."""
    rise = F.col("world_after") - F.col("world_before")
    return log.groupBy("run").agg(F.sum((rise > 1e-10).cast("int")).alias("rises"), F.max(rise).alias("largest_rise"), F.sum("row_clamped").alias("clamped"))


def storage_report(state: DataFrame) -> DataFrame:
    """run, peer_id, pages, links, ext_pages, ext_links, bytes of each owner."""
    count = lambda kind, name: F.sum((F.col("kind") == kind).cast("int")).alias(name)
    rows = state.groupBy("run", "peer_id").agg(count(PAGE, "pages"), count(LINK, "links"), count(EXT, "ext_pages"), count(EXT_LINK, "ext_links"))
    return rows.withColumn("bytes", 32 + 20 * (F.col("pages") + F.col("ext_pages")) + 16 * (F.col("links") + F.col("ext_links")))


def indegree_histogram(degrees: DataFrame, base: int = 2) -> DataFrame:
    """bin, low, pages: pages by in-degree in bins that grow by ``base``; bin -1 has none (C14)."""
    bin_ = F.when(F.col("in_deg") == 0, -1).otherwise(F.floor(F.log(F.col("in_deg").cast("double")) / F.log(F.lit(float(base))) + 1e-9)).cast("int")
    return degrees.groupBy(bin_.alias("bin")).agg(F.min("in_deg").alias("low"), F.count("*").alias("pages"))


def overlap_report(frag_pages: DataFrame) -> DataFrame:
    """holders, pages: how many pages so many owners hold."""
    return frag_pages.groupBy("page_id").agg(F.count("*").alias("holders")).groupBy("holders").agg(F.count("*").alias("pages"))


def synopsis_error(sets: DataFrame, perms: int = 64, seed: int = 42) -> DataFrame:
    """peer_id_a, peer_id_b, exact, estimate of the containment of b's set in a's for pairs that overlap (C16); few sets."""
    vectors = synopsis.build_synopses(sets, perms, seed, keys=("peer_id",))
    a, b = (vectors.select(F.col("peer_id").alias(f"peer_id_{s}"), F.col("n").alias(f"n_{s}"), F.col("mins").alias(f"mins_{s}")) for s in "ab")
    pairs = synopsis.exact_overlap(sets).join(a, "peer_id_a").join(b, "peer_id_b")
    estimate = synopsis.est_containment(F.col("mins_a"), F.col("n_a"), F.col("mins_b"), F.col("n_b"))
    return pairs.select("peer_id_a", "peer_id_b", (F.col("overlap") / F.col("n_b")).alias("exact"), estimate.alias("estimate"))


def precision_at(results: DataFrame, qrels: DataFrame, k: int = 10) -> DataFrame:
    """query_id, precision of results(query_id, doc_id, rank) against qrels(query_id, doc_id): hits among the first k over k."""
    hits = results.where(F.col("rank") <= k).join(qrels.select("query_id", "doc_id", F.lit(1).alias("hit")), ["query_id", "doc_id"], "left")
    return hits.groupBy("query_id").agg((F.sum(F.coalesce("hit", F.lit(0))) / F.lit(float(k))).alias("precision"))


def report(log: DataFrame, dims: list[str], mode: str = "rollup") -> DataFrame:
    """dims, level, updates, bytes, ms by rollup, cube or plain grouping; level tells which dims are summed up."""
    grouped = {"rollup": log.rollup, "cube": log.cube, "group": log.groupBy}[mode](*dims)
    level = F.grouping_id() if mode != "group" else F.lit(0)
    return grouped.agg(level.cast("long").alias("level"), F.count("*").alias("updates"), F.sum(bytes_of(log)).alias("bytes"), F.avg("merge_ms").alias("ms"))


def scores_of(state: DataFrame) -> DataFrame:
    return part(state, PAGE, a="page_id", v="score")


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)
