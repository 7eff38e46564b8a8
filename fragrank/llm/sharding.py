"""Operator 1: placement by a weighted hash tree of regions, racks and shards.

A row descends level by level. At each node every child draws a keyed hash of the
row; the child with the earliest exponential clock, minus the logarithm of its
draw over its weight, takes the row. A node's weight is the sum of the shards
below it, so every shard gets its share, and a row costs the children of the
nodes on its way, not all shards.

A changed weight alters the clocks of the nodes on the way to it and no others.
Between regions rows then move only into the changed region (out of it, if the
weight fell); within it only into the changed rack, and so on: subtrees without a
change exchange nothing. What enters a region from outside may land anywhere in
it. grown() therefore adds a shard as a region of its own, which takes rows only
into itself.

Only DataFrame functions are used; slots are numbered with windows over 4,096
hash buckets of a shard, so no task holds a shard.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import common as C

DIGITS = 13  # hex digits of a draw: 52 bits, exact in a double
SLOT_DIGITS = 3  # hex digits of a slot bucket: 4,096 buckets a shard
MAX_BROADCAST = 2_000_000  # offsets of buckets; those of more shards are joined by a shuffle


@dataclass(frozen=True)
class Leaf:
    region: int
    rack: int
    shard: int
    weight: float = 1.0


def balanced_tree(shards: int, shards_per_rack: int = 2, racks_per_region: int = 2) -> list[Leaf]:
    """A tree filled from the left."""
    return [Leaf(n // (shards_per_rack * racks_per_region), n // shards_per_rack, n) for n in range(shards)]


def grown(tree: list[Leaf], weight: float = 1.0) -> list[Leaf]:
    """The tree with one more shard, in a rack and a region of its own."""
    return [*tree, Leaf(*(1 + max(getattr(x, name) for x in tree) for name in ("region", "rack", "shard")), weight)]


def _validate(tree: list[Leaf]) -> None:
    if not tree:
        raise ValueError("a tree has shards")
    if len({x.shard for x in tree}) < len(tree) or any(not x.weight > 0 for x in tree):
        raise ValueError("shards are distinct and weights positive")
    if len({(x.region, x.rack) for x in tree}) > len({x.rack for x in tree}):
        raise ValueError("a rack lies in one region")


def levels(tree: list[Leaf]) -> list[dict[int, dict[int, float]]]:
    """Weights of the children of each node, by level; the root is node 0."""
    out: list[dict[int, dict[int, float]]] = [{0: {}}, {}, {}]
    for leaf in tree:
        for level, (node, child) in enumerate(((0, leaf.region), (leaf.region, leaf.rack), (leaf.rack, leaf.shard))):
            children = out[level].setdefault(node, {})
            children[child] = children.get(child, 0.0) + leaf.weight
    return out


LEVELS = ("region", "rack", "shard")


def draw(key: Column, child: Column, level: str, seed: str) -> Column:
    """Exponential clock of rate 1 of a child for a row."""
    digest = F.md5(F.concat(F.lit(f"{seed}/{level}/"), child.cast("string"), F.lit("/"), key).cast("binary"))
    return -F.log((F.conv(F.substring(digest, 1, DIGITS), 16, 10).cast("double") + F.lit(0.5)) / F.lit(2.0 ** (4 * DIGITS)))


def _race(key: str, level: str, seed: str):
    return lambda x: F.struct((draw(F.col(key), x["child"], level, seed) / x["weight"]).alias("clock"), x["child"].alias("child"))


def descend(rows: DataFrame, key: str, tree: list[Leaf], seed: str, prefix: str = "") -> DataFrame:
    """The rows with region, rack and shard under ``prefix``, one level a projection."""
    _validate(tree)
    node, added = F.lit(0), []
    for level, nodes in zip(LEVELS, levels(tree), strict=True):
        # Children of each node in an array literal; a row looks up the ones of its own node.
        at = F.array_position(F.array(*[F.lit(n) for n in nodes]), node).cast("int")
        children = F.get(F.array(*[F.array(*[F.struct(F.lit(c).alias("child"), F.lit(w).alias("weight")) for c, w in own.items()]) for own in nodes.values()]), at - 1)
        clocks = F.transform(children, _race(key, level, seed))
        rows = rows.withColumn(prefix + level, F.array_min(clocks)["child"])
        node = F.col(prefix + level)
        added.append(prefix + level)
    return rows


def place(docs: DataFrame, tree: list[Leaf], larger: list[Leaf] | None = None, seed: str = "tree") -> DataFrame:
    """doc_id, size, text_crc32, region, rack, shard, slot and, with a second tree, grown_shard.

    size is the UTF-8 length plus 1 (a null text: 1, with the checksum of no
    bytes). A null doc_id is a key of its own, whose rows are numbered in buckets
    of their texts. Repeated rows lie on one shard in slots of their own. A text's
    length matters to its size alone; an empty table gives an empty result. Other
    columns are ignored, whatever their names.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    crc = C.utf8_crc32(text)
    key = F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))
    own = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("null/"), crc.cast("string")))
    bucket = F.substring(F.md5(F.concat(F.lit(f"{seed}/slot/"), own).cast("binary")), 1, SLOT_DIGITS)
    rows = docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), crc.alias("text_crc32"), bucket.alias("bucket"), key.alias("key"))
    placed = descend(rows, "key", tree, seed)
    placed = descend(placed, "key", larger, seed, "grown_") if larger else placed.withColumn("grown_shard", F.lit(None).cast("int"))
    counts = descend(docs.select(bucket.alias("bucket"), key.alias("key")), "key", tree, seed).groupBy("shard", "bucket").count()
    before = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("shard", "bucket", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("offset"))
    within = Window.partitionBy("shard", "bucket").orderBy("doc_id", "size", "text_crc32")
    if len(tree) * 16**SLOT_DIGITS <= MAX_BROADCAST:
        offsets = F.broadcast(offsets)
    slots = placed.join(offsets, ["shard", "bucket"]).withColumn("slot", F.col("offset") + F.row_number().over(within) - 1)
    return slots.select("doc_id", "size", "text_crc32", "region", "rack", "shard", "slot", "grown_shard")


def op1_hash_tree(spark, sf_dir: str) -> DataFrame:
    tree = balanced_tree(8)
    placed = place(C.table(spark, sf_dir, "documents"), tree, grown(tree))
    return placed.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard", "region", "rack")


def oracle(seed: str = "tree") -> str:
    """The same placement in DuckDB; the checksum is folded byte by byte over a table of 256 words."""

    def pick(tree: list[Leaf], name: str) -> str:
        parts, last = [], "(select i, k, 0 node from e)"
        for level, nodes in zip(LEVELS, levels(tree), strict=True):
            children = ", ".join(f"({n}, {c}, {w}::double)" for n, own in nodes.items() for c, w in own.items())
            clock = f"-ln((('0x' || substr(md5('{seed}/{level}/' || c.child || '/' || k), 1, {DIGITS}))::bigint::double + 0.5) / {2**52}.0) / c.weight"
            parts.append(f"{name}_{level} as materialized (select i, any_value(k) k, arg_min(c.child, {clock})::int node from {last} join (values {children}) c(parent, child, weight) on c.parent = node group by i)")
            last = f"{name}_{level}"
        return ",\n".join(parts)

    tree = balanced_tree(8)
    return f"""
with d as (select row_number() over () i, doc_id, coalesce(text, '') body, coalesce(doc_id::varchar, 'null') k from documents),
e as materialized (select i, doc_id, k, body from d),
words as (select list(v order by i) l from (select i, list_reduce(list_prepend(i, range(8)), lambda c, n : case when c % 2 = 1 then xor(c // 2, 3988292384) else c // 2 end) v from (select range i from range(256)))),
crc as (select i, xor(list_reduce(list_prepend(4294967295::bigint, list_transform(range(length(h) // 2), lambda n : ('0x' || substr(h, 2 * n + 1, 2))::bigint)), lambda c, x : xor(c // 256, l[(xor(c, x) % 256) + 1])), 4294967295) c
  from (select i, hex(encode(body)) h from e), words),
{pick(tree, "now")},
{pick(grown(tree), "later")},
p as (select e.doc_id, (strlen(body) + 1)::bigint size, c::bigint text_crc32, r.node region, q.node rack, now_shard.node shard, later_shard.node grown_shard,
  substr(md5('{seed}/slot/' || coalesce(e.doc_id::varchar, 'null/' || c::varchar)), 1, {SLOT_DIGITS}) bucket
  from e join crc using (i) join now_shard using (i) join now_region r using (i) join now_rack q using (i) join later_shard using (i))
select doc_id, size, text_crc32, 'key' law, shard, (row_number() over (partition by shard order by bucket, doc_id, size, text_crc32) - 1)::bigint slot, grown_shard, region, rack from p
"""
