"""Fragments of owners: thematic crawls, 3-of-4 hosting and contrasts.

All draws are seeded linear hashes of ids, so other engines find the same fragments.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fragrank.functions.hashing import coin, linear, seeded, url_key
from fragrank.sources.store import Store

SEED, COIN, LEFT, FOURTH, BLOCK, SIZE = 101, 202, 303, 404, 505, 707
CLASSES = 4  # of owners of unlike size
SPREAD = 1_000_003  # owner ids are spread by it before they are mixed with page ids


def mixed(peer, page):
    return page * SPREAD + peer


def peers_table(spark, peers: int, categories: int = 10, seeds: int = 10, depth: int = 2, unlike: bool = False) -> DataFrame:
    """peer_id, category, seeds, depth, weight of each owner.

    ``unlike`` owners fall into classes c of 1 to CLASSES by hash: seeds in
    proportion to c squared, the smallest class a level less deep, and leftovers
    dealt by c squared.
    """
    own = spark.range(peers).select(F.col("id").cast("int").alias("peer_id"), (F.col("id") % categories).cast("int").alias("category"))
    if not unlike:
        return own.withColumns({"seeds": F.lit(seeds), "depth": F.lit(depth), "weight": F.lit(1).cast("long")})
    c = coin(F.col("peer_id"), SIZE, CLASSES) + 1
    own_seeds = F.greatest(F.lit(1), F.expr(f"cast({seeds} * c * c div {CLASSES} as int)"))
    return own.withColumn("c", c).withColumns({"seeds": own_seeds, "depth": F.when(F.col("c") == 1, F.lit(max(0, depth - 1))).otherwise(F.lit(depth)), "weight": F.col("c") * F.col("c")}).drop("c")


def crawl_seeds(nodes: DataFrame, peers: int, seeds: int = 10, categories: int = 10, unlike: bool = False) -> DataFrame:
    """peer_id, category, page_id: each owner's pages of its category with the least mixed hashes."""
    table = peers_table(nodes.sparkSession, peers, categories, seeds, unlike=unlike).select("peer_id", "category", "seeds")
    own = nodes.select("page_id", "category").join(F.broadcast(table), "category")  # a row an owner
    draw = linear(mixed(F.col("peer_id"), F.col("page_id")), *seeded(SEED))
    rank = Window.partitionBy("peer_id").orderBy(draw, "page_id")
    return own.withColumn("rn", F.row_number().over(rank)).where(F.col("rn") <= F.col("seeds")).select("peer_id", "category", "page_id")


def crawl_fragments(nodes: DataFrame, links: DataFrame, peers: int, seeds: int = 10, depth: int = 2, coverage: str = "assign", categories: int = 10, unlike: bool = False) -> DataFrame:
    """peer_id, page_id after a breadth-first crawl from each owner's seeds.

    A page of another category is expanded if the owner's coin for it falls so.
    Pages that nobody reached are given to one owner of their category
    (assign), or left out (as_is, restrict: see restrict()). ``unlike`` owners
    differ in seeds, depth and their share of what is left over.
    """
    store = Store(nodes.sparkSession)
    table = peers_table(nodes.sparkSession, peers, categories, seeds, depth, unlike)
    theme = F.broadcast(table.select("peer_id", F.col("category").alias("theme"), "depth"))
    start = crawl_seeds(nodes, peers, seeds, categories, unlike).select("peer_id", "page_id")
    seen = frontier = store.keep(start, "level-0")
    for level in range(1, depth + 1):
        known = frontier.join(nodes.select("page_id", "category"), "page_id").join(theme, "peer_id").where(F.col("depth") >= level)
        toss = coin(mixed(F.col("peer_id"), F.col("page_id")), COIN) == 0
        open_ = known.where((F.col("category") == F.col("theme")) | toss)
        step = open_.join(links, open_["page_id"] == links["src"]).select("peer_id", F.col("dst").alias("page_id")).distinct()
        frontier = store.keep(step.join(seen, ["peer_id", "page_id"], "left_anti"), f"level-{level}")
        seen = seen.unionByName(frontier)
    if coverage == "assign":
        seen = seen.unionByName(leftovers(nodes, seen, peers, categories, unlike))
    return store.keep(seen, "fragments")


def leftovers(nodes: DataFrame, seen: DataFrame, peers: int, categories: int = 10, unlike: bool = False) -> DataFrame:
    """peer_id, page_id: pages that nobody holds, each with one owner of its category by hash and weight."""
    left = nodes.select("page_id", "category").join(seen.select("page_id").distinct(), "page_id", "left_anti")
    own = Window.partitionBy("category").orderBy("peer_id")
    table = peers_table(nodes.sparkSession, peers, categories, unlike=unlike).withColumn("end", F.sum("weight").over(own))
    table = table.withColumn("whole", F.sum("weight").over(Window.partitionBy("category"))).select("peer_id", "category", (F.col("end") - F.col("weight")).alias("low"), "end", "whole")
    nth = F.pmod(linear(F.col("page_id"), *seeded(LEFT)), F.coalesce("whole", F.lit(1).cast("long")))
    met = left.join(F.broadcast(table), "category", "left").where(F.col("whole").isNull() | ((nth >= F.col("low")) & (nth < F.col("end"))))  # a row an owner
    return met.select(F.coalesce("peer_id", F.pmod(F.col("page_id"), F.lit(peers))).cast("int").alias("peer_id"), "page_id")


def restrict(nodes: DataFrame, links: DataFrame, frag_pages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """nodes and links of the pages that somebody holds, out-degrees counted anew (coverage restrict)."""
    from .graphs import induced_subgraph, nodes_of

    held = frag_pages.select("page_id").distinct()
    inside = induced_subgraph(links, held)
    return nodes_of(inside, nodes.join(held, "page_id", "left_semi").select("page_id", "category")), inside


def host_three_of_four(nodes: DataFrame) -> DataFrame:
    """peer_id (4 category + j), page_id: a category's pages in four parts, owner j without part j."""
    fourth = F.pmod(linear(F.col("page_id"), *seeded(FOURTH)), F.lit(4)).cast("int")
    hosts = F.filter(F.array(*[F.lit(j) for j in range(4)]), lambda j: j != fourth)
    return nodes.select("page_id", F.col("category"), F.explode(hosts).alias("j")).select((F.col("category") * 4 + F.col("j")).cast("int").alias("peer_id"), "page_id")


def disjoint(nodes: DataFrame, peers: int) -> DataFrame:
    """peer_id, page_id: every page with one owner."""
    return nodes.select(F.pmod(linear(F.col("page_id"), *seeded(BLOCK)), F.lit(peers)).cast("int").alias("peer_id"), "page_id")


def identical(nodes: DataFrame, peers: int) -> DataFrame:
    """Every owner holds every page."""
    return nodes.select(F.explode(F.sequence(F.lit(0), F.lit(peers - 1))).alias("peer_id"), "page_id")


def single(nodes: DataFrame) -> DataFrame:
    return nodes.select(F.lit(0).alias("peer_id"), "page_id")


def estimate_total_pages(frag_pages: DataFrame, how: str = "exact", perms: int = 64, seed: int = 42) -> float:
    """Number of different pages of all owners (M18): exact, sketch or minwise."""
    from fragrank.functions.synopsis import build_synopses, est_cardinality

    if how == "exact":
        return float(frag_pages.select("page_id").distinct().count())
    if how == "sketch":
        return float(frag_pages.agg(F.approx_count_distinct("page_id", 0.02)).first()[0])
    if how == "minwise":
        # Vectors unite by their least values, so duplicates among owners don't matter.
        # Dense ids are scrambled first: linear hashes of neighbours are no independent draws.
        row = build_synopses(frag_pages.select(F.lit(0).alias("all"), url_key(F.col("page_id")).alias("page_id")), perms, seed, keys=("all",)).select(est_cardinality(F.col("mins"))).first()
        return float(row[0]) if row else 0.0
    raise ValueError(how)


