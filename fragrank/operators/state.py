"""The state of all owners in one long table.

state(run, peer_id, kind, a, b, v, w), by kind:

    WORLD     a own pages, b meetings held, v outside score, w that of the solve before
    PAGE      a page, b its global out-degree, v its score
    LINK      a source among the own pages, b target anywhere
    EXT       a known outside page, b its out-degree, v its last score
    EXT_LINK  a known outside page, b the own page it links to

``run`` names a configuration, so several are compared in one job. A known
outside page without links has no EXT_LINK row and counts as dangling (T3).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WORLD, PAGE, LINK, EXT, EXT_LINK = range(5)
STATE = "run string, peer_id int, kind byte, a long, b long, v double, w double"
COLUMNS = ["run", "peer_id", "kind", "a", "b", "v", "w"]

#: Bytes of the message model (T14): page keys and scores 8, out-degrees 4, links 16, hashes 8, ids 4, header 32.
PAGE_BYTES, LINK_BYTES, HASH_BYTES, HEADER_BYTES = 20, 16, 8, 32


def create_state(frag_pages: DataFrame, links: DataFrame, nodes: DataFrame, n_total: int, runs: list[str]) -> DataFrame:
    """The uniform start: 1/N a page, the rest outside, nothing known of it (M3 before its solve).

    frag_pages(peer_id, page_id), global links(src, dst), nodes(page_id, out_deg).
    Duplicate pages of an owner count once; a null id is an error.
    """
    own = frag_pages.select(F.col("peer_id").cast("int"), F.col("page_id").cast("long").alias("a")).distinct()
    if not own.where("peer_id is null or a is null").isEmpty():
        raise ValueError("null peer or page id")
    row = lambda df, kind, a, b, v, w: df.select("peer_id", F.lit(kind).cast("byte").alias("kind"), a.cast("long").alias("a"), b.cast("long").alias("b"), v.cast("double").alias("v"), w.cast("double").alias("w"))
    none = F.lit(None)
    one = F.lit(1.0 / n_total)
    pages = own.join(nodes.select(F.col("page_id").alias("a"), "out_deg"), "a")
    held = own.groupBy("peer_id").agg(F.count("*").alias("n"))
    outside = (F.lit(n_total) - F.col("n")) / F.lit(float(n_total))
    out = (
        row(pages, PAGE, F.col("a"), F.col("out_deg"), one, none)
        .unionByName(row(own.join(links, own["a"] == links["src"]), LINK, F.col("src"), F.col("dst"), none, none))
        .unionByName(row(held, WORLD, F.col("n"), F.lit(0), outside, outside))
    )
    return out.crossJoin(F.broadcast(out.sparkSession.createDataFrame([(r,) for r in runs], "run string"))).select(*COLUMNS)  # a few runs


def part(state: DataFrame, kind: int, **names: str) -> DataFrame:
    """Rows of one kind under speaking names, e.g. part(state, PAGE, a='page_id', v='score')."""
    return state.where(F.col("kind") == kind).select("run", "peer_id", *[F.col(k).alias(n) for k, n in names.items()])
