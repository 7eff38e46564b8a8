"""The centralized baseline, total rankings, positions and top lists."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fragrank.plans.config import Config
from fragrank.sources.store import Store

from . import kernel


def global_rank(nodes: DataFrame, links: DataFrame, damping: float = 0.85, tol: float = 1e-10, max_iter: int = 200, fixed_iters: int | None = None, dangling: str = "uniform", solver: str = "auto", max_local_links: int = 5_000_000) -> DataFrame:
    """page_id, score of the random surfer on the whole graph (B1).

    A graph of at most ``max_local_links`` links is solved in one task (arrow), which holds about 65 bytes a link beside its rows.
    Beyond (sql), a step is one join of scores with links and one sum by target,
    partly summed before the shuffle, and one job for two numbers: the change and
    the mass of pages without out-links.
    """
    store = Store(links.sparkSession)
    n = nodes.count()
    if n == 0:
        return nodes.select("page_id", F.lit(0.0).alias("score"))
    if dangling == "error" and not nodes.where("out_deg = 0").isEmpty():
        raise ValueError("a page has no out-links")
    if solver == "arrow" or (solver == "auto" and links.count() <= max_local_links):
        return _rank_in_a_task(nodes, links, n, Config(merge="light", selector="random", damping=damping, tol=tol, max_iter=max_iter, fixed_iters=fixed_iters, dangling=dangling))
    silent = F.sum(F.when(F.col("out_deg") == 0, F.col("score")).otherwise(0.0)).alias("silent")
    edges = store.keep(links.select("src", "dst"), "edges", "src")
    now = store.keep(nodes.select("page_id", "out_deg", F.lit(1.0 / n).alias("score")), "scores-0", "page_id")
    lost = now.agg(silent).first()[0]
    kept, last = 0, fixed_iters or max_iter
    for k in range(1, last + 1):
        share = now.where("out_deg > 0").select(F.col("page_id").alias("src"), (F.col("score") / F.col("out_deg")).alias("share"))
        flow = edges.join(share, "src").groupBy(F.col("dst").alias("page_id")).agg(F.sum("share").alias("flow"))
        own = F.when(F.col("out_deg") == 0, F.col("score")).otherwise(0.0) if dangling == "self_loop" else F.lit(lost / n)
        new = F.lit((1 - damping) / n) + damping * (F.coalesce("flow", F.lit(0.0)) + own)
        step = now.join(flow, "page_id", "left").select("page_id", "out_deg", new.alias("score"), F.abs(new - F.col("score")).alias("change"))
        step = store.keep(step, f"scores-{k}")
        lost, change = step.agg(silent, F.sum("change")).first()
        store.drop(f"scores-{kept}")
        now, kept = step.drop("change"), k
        if fixed_iters is None and change < tol:
            break
    return now.select("page_id", "score")


def _rank_in_a_task(nodes: DataFrame, links: DataFrame, n: int, cfg: Config) -> DataFrame:
    """The same by the owners' kernel, whose only owner holds everything; rows come to it unsorted, a batch at a time."""
    pages = nodes.select(F.lit(0).alias("kind"), F.col("page_id").alias("a"), F.col("out_deg").cast("long").alias("b"))
    rows = pages.unionByName(links.select(F.lit(1).alias("kind"), F.col("src").alias("a"), F.col("dst").alias("b")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict = {0: [], 1: []}
        for batch in batches:
            kind = batch["kind"].to_numpy()
            for k, parts in found.items():
                parts.append([batch[c].to_numpy()[kind == k] for c in "ab"])
            batch = None
        (a, b), (src, dst) = ([np.concatenate([p[i] for p in found[k]]) for i in (0, 1)] for k in (0, 1))
        found.clear()
        own = np.argsort(a, kind="stable")
        known = kernel.find(a[own], src)[1]  # links of pages that aren't nodes count for nothing, as in the joins
        if not known.all():
            src, dst = src[known], dst[known]
        f = kernel.Fragment(a[own], b[own], np.full(n, 1.0 / n), src, dst)
        done = kernel.solve(f, f.score, 0.0, 1.0, n, cfg)
        yield pa.RecordBatch.from_arrays([pa.array(f.pages), pa.array(done.score)], ["page_id", "score"])

    return rows.repartition(1).mapInArrow(run, "page_id long, score double")


def hits(nodes: DataFrame, links: DataFrame, iters: int = 20) -> DataFrame:
    """page_id, hub, authority by mutual reinforcement, each of length 1."""
    store = Store(links.sparkSession)
    edges = store.keep(links.select("src", "dst"), "edges")
    now = store.keep(nodes.select("page_id", F.lit(1.0).alias("hub"), F.lit(0.0).alias("authority")), "hits-0")

    def pull(values: DataFrame, of: str, give: str, take: str) -> DataFrame:
        sums = edges.join(values.select(F.col("page_id").alias(give), of), give).groupBy(F.col(take).alias("page_id")).agg(F.sum(of).alias("x"))
        length = sums.agg(F.sqrt(F.sum(F.col("x") * F.col("x")))).first()[0] or 1.0
        return sums.select("page_id", (F.col("x") / length).alias("x"))

    for k in range(1, iters + 1):
        authority = store.keep(nodes.select("page_id").join(pull(now, "hub", "src", "dst"), "page_id", "left").select("page_id", F.coalesce("x", F.lit(0.0)).alias("authority")), f"authority-{k}")
        hub = pull(authority, "authority", "dst", "src")
        now = store.keep(authority.join(hub, "page_id", "left").select("page_id", F.coalesce("x", F.lit(0.0)).alias("hub"), "authority"), f"hits-{k}")
        store.drop(f"hits-{k - 1}")
    return now


def total_ranking(pages: DataFrame, holder_agg: str = "avg", keys: tuple[str, ...] = ("run",)) -> DataFrame:
    """keys, page_id, score of pages(keys, peer_id, page_id, score): one score a page from its holders."""
    pick = F.avg if holder_agg == "avg" else F.max
    return pages.groupBy(*keys, "page_id").agg(pick("score").alias("score"))


def top_k(df: DataFrame, k: int, by: str = "score") -> DataFrame:
    """The k rows with the largest value, least page first among equals."""
    return df.orderBy(F.desc(by), "page_id").limit(k)


def top_k_per_group(df: DataFrame, keys: list[str], k: int, by: str = "score", tie: str = "page_id") -> DataFrame:
    """rank 1 to k within each group; only the leading rows of a group cross the shuffle."""
    best = Window.partitionBy(*keys).orderBy(F.desc(by), tie)
    return df.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)


def positions(ranking: DataFrame, k: int, keys: list[str] | None = None, by: str = "score") -> DataFrame:
    """keys, page_id, rank of the top k; never a window over all pages of an ungrouped ranking."""
    if keys:
        return top_k_per_group(ranking, keys, k, by).select(*keys, "page_id", "rank")
    few = top_k(ranking, k, by)
    return few.withColumn("rank", F.row_number().over(Window.orderBy(F.desc(by), "page_id"))).select("page_id", "rank")  # k rows


def as_of_scores(history: DataFrame, at: DataFrame) -> DataFrame:
    """page_id, at, score: of history(page_id, round, score) the newest score no later than at(page_id, at)."""
    joined = at.join(history, "page_id").where(F.col("round") <= F.col("at"))
    return joined.groupBy("page_id", "at").agg(F.max_by("score", "round").alias("score"))
