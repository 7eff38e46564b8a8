"""Operator 3: exact copies through an index of cuckoo filters.

Digests of the normalised texts are dealt to shards by their value. A shard keeps
a cuckoo filter of 16-bit fingerprints over buckets of four slots, and beside
each slot the full digest with what is known of its group. A filter hit is
verified against the full digests of the two buckets; a failed insertion doubles
the buckets and refills them from the stored digests. Digests can be deleted.

The batch operator runs the index twice: as a combiner inside each input
partition, so a text that fills a third of all rows leaves few rows, and as the
final index of each shard.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

SLOTS = 4
MAX_KICKS = 200
FLUSH_KEYS = 200_000


class CuckooIndex:
    """A cuckoo filter with the 32-byte digests, the least id and the count behind its slots."""

    def __init__(self, buckets: int = 1 << 10, resizes: int = 0):
        if buckets & (buckets - 1):
            raise ValueError("the number of buckets is a power of two")
        self.resizes, self.verified, self.live = resizes, 0, 0
        self._empty(buckets)

    def _empty(self, buckets: int) -> None:
        self.buckets = buckets
        self.prints = [0] * (buckets * SLOTS)
        self.stored: list[list | None] = [None] * (buckets * SLOTS)

    def _places(self, digest: bytes) -> tuple[int, int, int]:
        fingerprint = (int.from_bytes(digest[8:10], "little") % 65535) + 1
        first = int.from_bytes(digest[:8], "little") & (self.buckets - 1)
        return fingerprint, first, self._other(first, fingerprint)

    def _other(self, bucket: int, fingerprint: int) -> int:
        return (bucket ^ (fingerprint * 0x5BD1E995)) & (self.buckets - 1)

    def find(self, digest: bytes) -> list | None:
        """[digest, least id, count] of a live digest; fingerprints alone decide nothing."""
        fingerprint, first, second = self._places(digest)
        prints = self.prints
        for bucket in (first, second) if second != first else (first,):
            for slot in range(bucket * SLOTS, bucket * SLOTS + SLOTS):
                if prints[slot] == fingerprint:
                    self.verified += 1
                    if self.stored[slot][0] == digest:
                        return self.stored[slot]
        return None

    def add(self, digest: bytes, least, count: int) -> bool:
        """Insert a digest or merge into its group; True where it is new."""
        if (found := self.find(digest)) is not None:
            found[1] = least if found[1] is None or (least is not None and least < found[1]) else found[1]
            found[2] += count
            return False
        self.live += 1
        self._insert([digest, least, count])
        return True

    def _insert(self, entry: list) -> None:
        left = self._put(entry)
        if left is not None:
            entries = [*self, left]
            while True:  # until twice the buckets, and twice again, hold all that is stored
                self.resizes += 1
                self._empty(self.buckets * 2)
                if all(self._put(x) is None for x in entries):
                    return

    def _put(self, entry: list) -> list | None:
        """What found no place after the kicks, or None."""
        fingerprint, first, second = self._places(entry[0])
        bucket = first
        for kick in range(MAX_KICKS):
            for at in (first, second) if not kick else (bucket,):
                for slot in range(at * SLOTS, at * SLOTS + SLOTS):
                    if not self.prints[slot]:
                        self.prints[slot], self.stored[slot] = fingerprint, entry
                        return None
            bucket = second if not kick else bucket
            slot = bucket * SLOTS + (kick + fingerprint) % SLOTS
            self.prints[slot], fingerprint = fingerprint, self.prints[slot]
            self.stored[slot], entry = entry, self.stored[slot]
            bucket = self._other(bucket, fingerprint)
        return entry

    def remove(self, digest: bytes, count: int | None = None) -> bool:
        """Take ``count`` rows (all: None) from a digest; at none left the digest is dead."""
        found = self.find(digest)
        if found is None:
            return False
        found[2] -= found[2] if count is None else count
        if found[2] <= 0:
            slot = self._slot_of(found)
            self.prints[slot], self.stored[slot] = 0, None
            self.live -= 1
        return True

    def _slot_of(self, entry: list) -> int:
        _, first, second = self._places(entry[0])
        return next(s for b in (first, second) for s in range(b * SLOTS, b * SLOTS + SLOTS) if self.stored[s] is entry)

    def __contains__(self, digest: bytes) -> bool:
        return self.find(digest) is not None

    def __iter__(self) -> Iterator[list]:
        return (x for x in self.stored if x is not None)


def normalised(text: Column) -> Column:
    """Each run of ASCII white space as one space; null as the empty text."""
    return F.regexp_replace(F.coalesce(text.cast("string"), F.lit("")), C.WS + "+", " ")


GROUPS = "digest binary, keep_id long, n long"


def _groups(index: CuckooIndex) -> pa.RecordBatch:
    entries = list(index)
    return pa.record_batch([pa.array([x[k] for x in entries], t) for k, t in enumerate((pa.binary(), pa.int64(), pa.int64()))], names=["digest", "keep_id", "n"])


def _combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Groups of one partition; a full index is handed on and a new one begun."""
    index = CuckooIndex()
    for batch in batches:
        counts = batch["n"].to_pylist() if "n" in batch.schema.names else [1] * batch.num_rows
        for digest, least, n in zip(batch["digest"].to_pylist(), batch["keep_id"].to_pylist(), counts, strict=True):
            index.add(digest, least, n)
        if index.live >= FLUSH_KEYS:
            yield _groups(index)
            index = CuckooIndex()
    yield _groups(index)


def _index_shard(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The final index of the shards in this task, one shard of sorted rows at a time."""
    index, shard = None, None
    for batch in batches:
        rows = zip(*(batch[k].to_pylist() for k in ("shard", "digest", "keep_id", "n")), strict=True)
        for own, digest, least, n in rows:
            if own != shard:
                if index is not None:
                    yield _groups(index)
                index, shard = CuckooIndex(), own
            index.add(digest, least, n)
    if index is not None:
        yield _groups(index)


def build_index(rows: DataFrame, shards: int = 4096) -> DataFrame:
    """digest, keep_id, n of each live digest of rows(digest, keep_id[, n]).

    ``shards`` bounds a shard's index: at 10 billion digests each of 4,096 holds
    2.4 million; raise it with the corpus.
    """
    combined = rows.mapInArrow(_combine, GROUPS)
    shard = F.pmod(F.xxhash64("digest"), F.lit(shards)).cast("int")
    dealt = combined.withColumn("shard", shard).repartition("shard").sortWithinPartitions("shard")
    return dealt.mapInArrow(_index_shard, GROUPS)


def apply_changes(index: DataFrame, members: DataFrame, inserts: DataFrame | None = None, deletes: DataFrame | None = None, shards: int = 4096) -> tuple[DataFrame, DataFrame]:
    """The index and the members(digest, keep_id) after rows were inserted and then deleted, both of (digest, keep_id).

    A deletion takes every member of its digest and id (null ids alike); an
    unknown one changes nothing. Digests that lose members leave the filter, and
    what is left of their members is inserted again, so a group's least id is
    always that of a live row and a digest without rows is dead.
    """
    rows = members.select("digest", "keep_id")
    if inserts is not None:
        rows = rows.unionByName(inserts.select("digest", "keep_id"))
    left, touched = rows, None
    if deletes is not None:
        gone = deletes.select(F.col("digest").alias("_digest"), F.col("keep_id").alias("_id")).distinct()
        same = (F.col("digest") == F.col("_digest")) & F.col("keep_id").eqNullSafe(F.col("_id"))
        touched = rows.join(gone, same, "left_semi").select("digest").distinct()
        left = rows.join(gone, same, "left_anti")
    added = [] if inserts is None else [inserts.select("digest", "keep_id", F.lit(1).cast("long").alias("n"))]
    changes = index.select("digest", "keep_id", "n")
    for frame in added:
        changes = changes.unionByName(frame.mapInArrow(_combine, GROUPS))
    if touched is not None:
        # A row of minus everything takes a digest out; the live rest comes after it.
        dead = touched.select("digest", F.lit(None).cast("long").alias("keep_id"), F.lit(0).cast("long").alias("n"))
        alive = left.join(touched, "digest", "left_semi").mapInArrow(_combine, GROUPS)
        changes = changes.select("*", F.lit(0).alias("step")).unionByName(dead.select("*", F.lit(1).alias("step"))).unionByName(alive.select("*", F.lit(2).alias("step")))
    else:
        changes = changes.select("*", F.lit(0).alias("step"))
    shard = F.pmod(F.xxhash64("digest"), F.lit(shards)).cast("int")
    dealt = changes.withColumn("shard", shard).repartition("shard").sortWithinPartitions("shard", "step")

    def change(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index, shard = None, None
        for batch in batches:
            for own, step, digest, least, n in zip(*(batch[k].to_pylist() for k in ("shard", "step", "digest", "keep_id", "n")), strict=True):
                if own != shard:
                    if index is not None:
                        yield _groups(index)
                    index, shard = CuckooIndex(), own
                if step == 1:
                    index.remove(digest)
                else:
                    index.add(digest, least, n)
        if index is not None:
            yield _groups(index)

    return dealt.mapInArrow(change, GROUPS), left


def exact_groups(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 of every row.

    A null text counts as empty. A null doc_id never keeps a group unless all of
    the group's are null (then keep_id is null and the rows are kept). Rows that
    repeat the id that stays are all kept. A text is hashed whole, whatever its
    length, and a filter's hit is verified by the full digest. An empty table
    gives an empty result. Other columns are ignored.
    """
    scratch = C.Scratch(docs.sparkSession)
    hashed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.unhex(F.sha2(normalised(F.col("text")), 256)).alias("digest"))
    hashed = scratch.keep(hashed, "digests")
    groups = build_index(hashed.select("digest", F.col("doc_id").alias("keep_id")))
    # Both sides are narrow; adaptive execution can split the rows of a hot digest here.
    joined = hashed.join(groups, "digest")
    return joined.select(
        "doc_id",
        "keep_id",
        F.col("n").alias("group_size"),
        F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def op3_cuckoo_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(C.table(spark, sf_dir, "documents"))


ORACLE = rf"""
with d as (select doc_id, sha256(regexp_replace(coalesce(text, ''), '{C.WS}+', ' ', 'g')) text_sha256 from documents),
g as (select text_sha256, min(doc_id) keep_id, count(*) group_size from d group by 1)
select doc_id, keep_id, group_size, doc_id is not distinct from keep_id as kept, text_sha256 from d join g using (text_sha256)
"""
