"""Owners that leave, join or crawl again, and links that change."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .state import COLUMNS, LINK, PAGE, WORLD, create_state, part


def apply_churn(state: DataFrame, leave: list[int] = (), join: DataFrame | None = None, recrawl: DataFrame | None = None, links: DataFrame | None = None, nodes: DataFrame | None = None, n_total: int | None = None) -> DataFrame:
    """The state after owners left, joined or took new fragments(peer_id, page_id) of the present graph.

    What others know of a departed owner's pages stays until it is refreshed.
    Newcomers begin with the uniform start, their first scores come from their
    next meeting. An owner that crawls again keeps its scores of pages it still
    has and forgets what it knew of the outside.
    """
    gone = state.where(~F.col("peer_id").isin(list(leave))) if len(leave) else state
    fresh = [f for f in (join, recrawl) if f is not None]
    if not fresh:
        return gone.select(*COLUMNS)
    runs = [r[0] for r in state.select("run").distinct().collect()]
    new = create_state(fresh[0] if len(fresh) == 1 else fresh[0].unionByName(fresh[1]), links, nodes, n_total, runs)
    changed = new.select("peer_id").distinct()
    before = gone.where(F.col("kind") == PAGE).select("run", "peer_id", "kind", "a", F.col("v").alias("was"))
    new = new.join(before, ["run", "peer_id", "kind", "a"], "left").withColumn("v", F.coalesce("was", "v")).select(*COLUMNS)
    return gone.join(F.broadcast(changed), "peer_id", "left_anti").select(*COLUMNS).unionByName(new)


def relink(state: DataFrame, links: DataFrame, nodes: DataFrame, n_total: int) -> DataFrame:
    """The state after every owner has crawled its pages again on changed links.

    Scores of own pages stay as a start; what was known of the outside is
    forgotten, as its links and out-degrees may be gone. Pages that left the graph
    leave their owners. Scores may lie above the new truth until owners solve
    again (Lab.restart), so meetings come after that.
    """
    none = F.lit(None).cast("double")
    row = lambda df, kind, b, v, w: df.select("run", "peer_id", F.lit(kind).cast("byte").alias("kind"), "a", b.cast("long").alias("b"), v.alias("v"), w.alias("w"))
    pages = part(state, PAGE, a="a", v="score").join(nodes.select(F.col("page_id").alias("a"), "out_deg"), "a")
    linked = pages.join(links.select(F.col("src").alias("a"), "dst"), "a")
    held = pages.groupBy("run", "peer_id").agg(F.count("*").alias("a")).join(part(state, WORLD, b="meetings"), ["run", "peer_id"])
    outside = (F.lit(n_total) - F.col("a")) / F.lit(float(n_total))
    out = row(pages, PAGE, F.col("out_deg"), F.col("score"), none).unionByName(row(linked, LINK, F.col("dst"), none, none))
    return out.unionByName(row(held, WORLD, F.col("meetings"), outside, outside)).select(*COLUMNS)
