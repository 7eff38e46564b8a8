"""Operator 9: near-duplicates by MinHash, banding, verification and star contraction.

Rows with equal word sequences become one node. A node's signature is the least
value of each of 128 universal hash functions over its shingles; 32 bands of four
values deal nodes to buckets. Links are made in rounds:

1. each member of a bucket is held against the bucket's least node;
2. in buckets that still span several components, every member outside the
   largest one is held against its most similar members of other components (by
   signature), until a round makes no link or BEST_ROUNDS are over;
3. in the buckets that are then left, against all members of other components:
   a pass over signatures names the members with a candidate, and a second one
   brings their shingle sets together and sends on nothing but links.

A candidate passes the estimate of the signatures (with a margin of over four
standard errors) and is then confirmed on the full shingle sets. Pairs inside one
component need no test, so a large group of near copies costs a few stars, not all
its pairs, and no link between components is lost. Components come from
alternating large-star and small-star over the confirmed links.

Only texts of candidate nodes are read again. A blocked Bloom filter of
BLOOM_BITS a key names them; where it would pass BLOOM_BYTES, the keys are joined.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

HASHES, BANDS = 128, 32
ROWS = HASHES // BANDS
MARGIN = 0.16
BEST, BEST_ROUNDS = 2, 2  # partners of a member in a round of the second kind
BLOCK = 1_024  # members of a bucket that are held against others at a time
PIVOT_CHUNK = 256  # members that share one copy of a pivot's shingles
BLOOM_BITS, BLOOM_BLOCK, BLOOM_BYTES = 10, 8_192, 32 << 20  # bits a key, bytes of a block, bytes of a filter at most
SEEN = 100_000  # digests of texts whose signatures a worker has sent lately
_U = np.uint64


def _odd(seed: int, n: int) -> np.ndarray:
    return C.mix64(np.arange(1, n + 1, dtype=_U) + _U(seed) * _U(1_000_003)) | _U(1)


#: h(x) = high half of (a x + b mod 2^64): multiply-shift, pairwise independent in its upper bits.
A, B = _odd(11, HASHES), C.mix64(np.arange(HASHES, dtype=_U) + _U(77_777))


class _Words(dict):
    """64-bit hash of each word met, forgotten when too many."""

    LIMIT = 150_000

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.LIMIT:
            self.clear()
        value = self[word] = int.from_bytes(blake2b(word, digest_size=8).digest(), "little")
        return value


_words = _Words()


def words_of(text: bytes | None) -> list[bytes]:
    """Words of a text: A-Z lower-cased, cut at ASCII white space."""
    return text.translate(C.LOWER_BYTES).split() if text else []


def shingles(words: list[bytes], width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles; a shorter sequence is one shingle."""
    if not words:
        return np.zeros(0, _U)
    h = np.fromiter(map(_words.__getitem__, words), _U, len(words))
    if len(h) < width:
        h, width = np.array([np.bitwise_xor.reduce(C.mix64(h + _odd(5, len(h))))], _U) ^ _U(len(h)), 1
        return h
    rolled = np.zeros(len(h) - width + 1, _U)
    for k, c in enumerate(_odd(3, width)):
        rolled += h[k : len(h) - width + 1 + k] * c
    return np.unique(C.mix64(rolled))


def signature(found: np.ndarray) -> np.ndarray:
    """The least value of each hash function, as 128 32-bit words."""
    least = np.full(HASHES, np.iinfo(_U).max, _U)
    for start in range(0, len(found), 2_048):
        part = found[start : start + 2_048]
        least = np.minimum(least, (part[None, :] * A[:, None] + B[:, None]).min(1))
    return (least >> _U(32)).astype(np.uint32)


SIGNED = "doc_id long, key long, mark binary, digest binary, n_shingles long, sig binary"


def _sign(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[bytes, int] = {}
        for batch in C.slices(batches):
            digests, sizes, signs = [], [], []
            for text in C.binary(batch["text"]):
                words = words_of(text)
                digest = blake2b(b" ".join(words), digest_size=16).digest()
                size, sign = seen.get(digest), None
                if size is None:
                    found = shingles(words, width)
                    size, sign = len(found), signature(found).tobytes() if len(found) else None
                    if len(seen) >= SEEN:
                        seen.clear()
                    seen[digest] = size
                digests.append(digest), sizes.append(size), signs.append(sign)
            names = [x.split()[0] for x in SIGNED.split(", ")]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["key"], batch["mark"], pa.array(digests, pa.binary()), pa.array(sizes, pa.int64()), pa.array(signs, pa.binary())], names)
        _words.clear()  # the worker may go on to other stages
        C.let_go()

    return run


def block_of(key: Column, blocks: int) -> Column:
    return F.pmod(F.xxhash64(F.lit("block"), key), F.lit(blocks)).cast("int")


def _bloom_bits(keys: np.ndarray) -> list[np.ndarray]:
    """Places of a key's four bits in its block."""
    bits, again = [], keys.view(_U)
    for _ in range(4):
        again = C.mix64(again + _U(0x9E3779B97F4A7C15))
        bits.append((again % _U(BLOOM_BLOCK * 8)).astype(np.int64))
    return bits


def bloom(keys: DataFrame, blocks: int) -> np.ndarray:
    """A blocked Bloom filter of a table of longs; each block is filled in one task and sent once."""

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            block, bits = batch["block"].to_numpy(), _bloom_bits(batch["key"].to_numpy())
            for b in np.unique(block):
                own = held.setdefault(int(b), np.zeros(BLOOM_BLOCK, np.uint8))
                for x in bits:
                    at = x[block == b]
                    np.bitwise_or.at(own, at >> 3, np.left_shift(1, at & 7).astype(np.uint8))
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([x.tobytes() for x in held.values()], pa.binary())], ["block", "bits"])

    out = np.zeros((blocks, BLOOM_BLOCK), np.uint8)
    dealt = keys.select("key", block_of(F.col("key"), blocks).alias("block")).repartition("block")
    for block, bits in dealt.mapInArrow(fill, "block int, bits binary").collect():  # BLOOM_BYTES at most
        out[block] = np.frombuffer(bits, np.uint8)
    return out


def _maybe(filled: np.ndarray, block: np.ndarray, keys: np.ndarray) -> np.ndarray:
    hit = np.ones(len(keys), bool)
    for x in _bloom_bits(keys):
        hit &= (filled[block, x >> 3] >> (x & 7).astype(np.uint8)) & 1 == 1
    return hit


def _sets(width: int, filled=None):
    """key, digest, found of the texts; with a filter, of those whose key it may hold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            part = batch
            if filled is not None:
                part = batch.take(pa.array(np.flatnonzero(_maybe(filled.value, batch["block"].to_numpy(), batch["key"].to_numpy()))))
            digests, sets = [], []
            for text in C.binary(part["text"]):
                words = words_of(text)
                digests.append(blake2b(b" ".join(words), digest_size=16).digest())
                sets.append(shingles(words, width).tobytes())
            yield pa.RecordBatch.from_arrays([part["key"], pa.array(digests, pa.binary()), pa.array(sets, pa.large_binary()).cast(pa.binary())], ["key", "digest", "found"])
        _words.clear()
        C.let_go()

    return run


def _estimated(floor: float):
    """Keeps the pairs whose signatures agree in a share of ``floor`` at least."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches, 2_048):
            a, b = (np.frombuffer(b"".join(batch[k].to_pylist()), np.uint32).reshape(-1, HASHES) for k in ("sig_a", "sig_b"))
            rows = pa.array(np.flatnonzero((a == b).mean(1) >= floor))
            yield pa.RecordBatch.from_arrays([batch["a"].take(rows), batch["b"].take(rows)], ["a", "b"])

    return run


def _confirm(percent: int):
    """Rows of one pivot and chunk in order, the pivot's own set first; yields the pairs that are alike enough."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, pivot = np.zeros(0, _U), None
        for batch in C.slices(batches):
            out_a, out_b = [], []
            for a, b, found in zip(batch["a"].to_pylist(), batch["b"].to_pylist(), batch["found"].to_pylist(), strict=True):
                own = np.frombuffer(found, _U)
                if b is None:
                    pivot, held = a, own
                    continue
                if a != pivot:
                    raise RuntimeError("a pivot's shingles are missing")
                if _alike(own, held, percent):
                    out_a.append(a), out_b.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(out_a, pa.int64()), pa.array(out_b, pa.int64())], ["a", "b"])
        C.let_go()

    return run


def components(links: DataFrame, scratch: C.Scratch, name: str) -> DataFrame:
    """node, root of every node with a link(a, b); root is the component's least node.

    Large-star hangs every larger neighbour of a node on the least node it sees,
    small-star every smaller one and the node itself; both alternate until the
    links are stars and no longer change.
    """
    now = scratch.keep(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), f"{name}-0")
    before, turn = None, 0
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u")
        small = small.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(down.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        turn += 1
        now = scratch.keep(small, f"{name}-{turn}")
        if turn > 1:
            scratch.drop(f"{name}-{turn - 2}")
        state = now.agg(F.count("*"), F.coalesce(F.sum("v").cast("decimal(38,0)"), F.lit(0)), F.coalesce(F.bit_xor(F.xxhash64("u", "v")), F.lit(0))).first()
        if state == before:
            break
        before = state
    roots = now.select(F.col("u").alias("node"), F.col("v").alias("root"))
    roots = scratch.keep(roots.unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()), f"{name}-roots")
    scratch.tidy(f"{name}-{turn - 1}", f"{name}-{turn}")
    return roots


class _Run:
    """The tables of one run over a table of documents."""

    def __init__(self, docs: DataFrame, width: int, percent: int, bloom_bytes: int = BLOOM_BYTES):
        self.width, self.percent, self.bloom_bytes = width, percent, bloom_bytes
        self.scratch = C.Scratch(docs.sparkSession)
        text = F.coalesce(F.col("text").cast("string"), F.lit(""))
        doc_id = F.col("doc_id").cast("long")
        self.docs = docs.select(doc_id.alias("doc_id"), F.coalesce(doc_id, F.xxhash64(text)).alias("key"), mark(F.col("text")).alias("mark"), text.alias("text"))
        signed = self.docs.mapInArrow(_sign(width), SIGNED)
        self.rows = self.scratch.keep(signed, "rows")
        nodes = self.rows.groupBy("digest").agg(F.min("doc_id").alias("least_id"), F.min("key").alias("key"), F.max("n_shingles").alias("n_shingles"), F.first("sig", True).alias("sig"))
        self.nodes = self.scratch.keep(nodes.withColumn("node", F.monotonically_increasing_id()), "nodes")
        bands = F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), lambda k: F.xxhash64(k, F.substring(F.col("sig"), k * (4 * ROWS) + 1, F.lit(4 * ROWS))))
        dealt = self.nodes.where("sig is not null").select("node", F.posexplode(bands).alias("at", "band"))
        shared = dealt.groupBy("band").agg(F.min("node").alias("least"), F.count("*").alias("n")).where("n > 1").select("band", "least")
        self.members = self.scratch.keep(dealt.join(shared, "band"), "members")

    def sets(self, nodes: DataFrame, name: str) -> DataFrame:
        """node, found: the shingles of some nodes, from the texts read again."""
        wanted = self.scratch.keep(nodes.distinct().join(self.nodes.select("node", "key", "digest"), "node"), f"{name}-wanted")
        blocks = max(1, -(-wanted.count() * BLOOM_BITS // (8 * BLOOM_BLOCK)))
        rows = self.docs.select("key", block_of(F.col("key"), blocks).alias("block"), "text")
        if blocks * BLOOM_BLOCK <= self.bloom_bytes:
            read = _sets(self.width, self.nodes.sparkSession.sparkContext.broadcast(bloom(wanted, blocks)))
        else:
            rows, read = rows.join(wanted.select("key").distinct(), "key", "left_semi"), _sets(self.width)
        sets = rows.mapInArrow(read, "key long, digest binary, found binary")
        return self.scratch.keep(sets.join(wanted, ["key", "digest"]).dropDuplicates(["node"]).select("node", "found"), f"{name}-sets")

    def confirmed(self, pairs: DataFrame, name: str) -> DataFrame:
        """Links among pairs(a, b): estimate of the signatures, then the full sets."""
        signs = self.nodes.select("node", "sig")
        pairs = pairs.join(signs.toDF("a", "sig_a"), "a").join(signs.toDF("b", "sig_b"), "b")
        pairs = self.scratch.keep(pairs.select("a", "b", "sig_a", "sig_b").mapInArrow(_estimated(self.percent / 100 - MARGIN), "a long, b long"), f"{name}-pairs")
        sets = self.sets(pairs.select(F.explode(F.array("a", "b")).alias("node")), name)
        chunks = pairs.groupBy("a").agg(F.ceil(F.count("*") / PIVOT_CHUNK).cast("int").alias("chunks"))
        pivots = sets.withColumnRenamed("node", "a").join(chunks, "a").select("a", F.lit(None).cast("long").alias("b"), F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("chunk"), "found")
        members = pairs.join(chunks, "a").join(sets.withColumnRenamed("node", "b"), "b").select("a", "b", F.pmod(F.xxhash64("b"), F.col("chunks")).cast("int").alias("chunk"), "found")
        dealt = pivots.unionByName(members).repartition("a", "chunk").sortWithinPartitions("a", "chunk", F.asc_nulls_first("b"))
        links = self.scratch.keep(dealt.mapInArrow(_confirm(self.percent), "a long, b long"), f"{name}-links")
        self.scratch.tidy(f"{name}-pairs", f"{name}-wanted", f"{name}-sets")
        return links

    def stars(self) -> DataFrame:
        """Each member of a bucket with the bucket's least node."""
        return self.members.where("node <> least").select(F.col("least").alias("a"), F.col("node").alias("b")).distinct()

    def blocks(self, roots: DataFrame) -> DataFrame:
        """band, block, own, at, node, root of the buckets with several components.

        A bucket's largest component sends each member once to every block of
        the members outside it, which are the only ones held against others.
        """
        placed = self.members.join(roots, "node", "left").select("band", "at", "node", F.coalesce("root", "node").alias("root"))
        sizes = placed.groupBy("band", "root").agg(F.count("*").alias("n"))
        buckets = sizes.groupBy("band").agg(F.max_by("root", F.struct("n", "root")).alias("major"), (F.sum("n") - F.max("n")).alias("minors")).where("minors > 0")
        buckets = buckets.withColumn("blocks", F.ceil(F.col("minors") / BLOCK).cast("int"))
        open_ = placed.join(buckets, "band").withColumn("own", F.when(F.col("root") != F.col("major"), F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")))
        sent = open_.select("band", "at", "node", "root", "own", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"))
        return sent.select("band", "block", "own", "at", "node", "root")

    def _dealt(self, rows: DataFrame) -> DataFrame:
        """Rows of a block together with their signatures, its own members first."""
        signed = rows.join(self.nodes.select("node", "sig"), "node")
        return signed.repartition("band", "block").sortWithinPartitions("band", "block", F.expr("coalesce(own <> block, true)"))

    def nearest(self, roots: DataFrame) -> DataFrame:
        """Links to the most similar members of other components."""
        rows = self._dealt(self.blocks(roots)).select("band", "block", "own", "at", "node", "root", "sig")
        return rows.mapInArrow(_cross(self.percent / 100 - MARGIN, BEST), "a long, b long").distinct()

    def rest(self, roots: DataFrame) -> DataFrame:
        """All links between components that are left, enough of them to join what they join."""
        floor = self.percent / 100 - MARGIN
        rows = self._dealt(self.blocks(roots)).select("band", "block", "own", "at", "node", "root", "sig")
        rows = self.scratch.keep(rows.mapInArrow(_candidates(floor), ROWS_OF_BLOCKS), "rest-rows")
        whole = self._dealt(rows.join(self.sets(rows.select("node"), "rest"), "node"))
        links = whole.select("band", "block", "own", "at", "node", "root", "sig", "found").mapInArrow(_cross_exact(self.percent, floor), "a long, b long")
        links = self.scratch.keep(links.distinct(), "rest-links")
        self.scratch.tidy("rest-rows", "rest-wanted", "rest-sets")
        return links


ROWS_OF_BLOCKS = "band long, block int, own int, at int, node long, root long"


class _Block:
    """The members of one block of a bucket, against which rows are held as they come."""

    def __init__(self, best: int = 1):
        self.best, self.n = best, 0
        self.nodes, self.roots = np.zeros(64, np.int64), np.zeros(64, np.int64)
        self.signs = np.zeros((64, HASHES), np.uint32)
        self.shares, self.partners = np.zeros((64, best)), np.zeros((64, best), np.int64)

    def add(self, node: int, root: int, sign: np.ndarray) -> None:
        if self.n == len(self.nodes):
            for name in ("nodes", "roots", "signs", "shares", "partners"):
                held = getattr(self, name)
                setattr(self, name, np.concatenate([held, np.zeros_like(held)]))
        self.nodes[self.n], self.roots[self.n], self.signs[self.n], self.shares[self.n] = node, root, sign, 0
        self.n += 1

    def near(self, root: int, sign: np.ndarray, floor: float, at: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Members of other components whose signatures agree well enough, and how well; with ``at``, not those that share an earlier band."""
        others = np.flatnonzero(self.roots[: self.n] != root)
        same = self.signs[others] == sign
        share = same.mean(1)
        good = share >= floor
        if at:
            good[good] = ~same[good].reshape(-1, BANDS, ROWS).all(2)[:, :at].any(1)
        return others[good], share[good]

    def note(self, others: np.ndarray, share: np.ndarray, node: int) -> None:
        """The row is a partner of these members if it is among their best."""
        worst = self.shares[others].argmin(1)
        better = self.shares[others, worst] < share
        self.shares[others[better], worst[better]] = share[better]
        self.partners[others[better], worst[better]] = node

    def best_pairs(self) -> list[tuple[int, int]]:
        rows, columns = np.nonzero(self.shares[: self.n] > 0)
        return list(zip(self.nodes[rows].tolist(), self.partners[rows, columns].tolist(), strict=True))


def _rows(batch: pa.RecordBatch, *more: str):
    return zip(*(batch[k].to_pylist() for k in ("band", "block", "own", "at", "node", "root", "sig", *more)), strict=True)


def _cross(floor: float, best: int):
    """Rows by bucket and block, the block's own members first; yields each member's best partners of other components."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, _Block(best)
        for batch in C.slices(batches, 1_024):
            pairs: list[tuple[int, int]] = []
            for band, block, own, _, node, root, sign in _rows(batch):
                if (band, block) != now:
                    pairs += held.best_pairs()
                    now, held.n = (band, block), 0
                sign = np.frombuffer(sign, np.uint32)
                others, share = held.near(root, sign, floor)
                held.note(others, share, node)
                if own == block:
                    held.add(node, root, sign)
                    top = np.argsort(-share)[:best]
                    held.shares[held.n - 1, : len(top)], held.partners[held.n - 1, : len(top)] = share[top], held.nodes[others[top]]
            yield _pairs(pairs)
        yield _pairs(held.best_pairs())

    return run


def _candidates(floor: float):
    """The same rows; yields those with any candidate that no earlier band brings together."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, _Block()
        out: list[tuple] = []

        def members():
            hit = np.flatnonzero(held.shares[: held.n, 0] > 0)
            return [(*now, now[1], place, n, r) for n, r in zip(held.nodes[hit].tolist(), held.roots[hit].tolist(), strict=True)]

        for batch in C.slices(batches, 1_024):
            for band, block, own, at, node, root, sign in _rows(batch):
                if (band, block) != now:
                    out += members() if now else []
                    now, held.n = (band, block), 0
                place = at
                sign = np.frombuffer(sign, np.uint32)
                others, _ = held.near(root, sign, floor, at)
                held.shares[others, 0] = 1
                if own == block:
                    held.add(node, root, sign)
                    held.shares[held.n - 1, 0] = bool(len(others))
                elif len(others):
                    out.append((band, block, own, at, node, root))
            yield _block_rows(out)
            out = []
        yield _block_rows(members() if now else [])

    return run


def _block_rows(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64())
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)], [x.split()[0] for x in ROWS_OF_BLOCKS.split(", ")])


def _alike(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets reach the similarity."""
    small, large = (a, b) if len(a) < len(b) else (b, a)
    if not len(small) or 100 * len(small) < percent * len(large):
        return False
    both = int((large[np.minimum(np.searchsorted(large, small), len(large) - 1)] == small).sum())
    return 100 * both >= percent * (len(a) + len(b) - both)


def _cross_exact(percent: int, floor: float):
    """The rows with their shingles; yields links between components, which are one from then on in this block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, sets, into = None, _Block(), [], {}

        def top(root: int) -> int:
            while root in into:
                root = into[root]
            return root

        for batch in C.slices(batches):
            links = []
            for band, block, own, at, node, root, sign, found in _rows(batch, "found"):
                if (band, block) != now:
                    now, held.n, sets, into = (band, block), 0, [], {}
                sign, shingles_, root = np.frombuffer(sign, np.uint32), np.frombuffer(found, _U), top(root)
                others, share = held.near(root, sign, floor, at)
                for other in others[np.argsort(-share)].tolist():
                    old = int(held.roots[other])
                    if old != root and _alike(shingles_, sets[other], percent):
                        links.append((node, int(held.nodes[other])))
                        into[old] = root
                        held.roots[: held.n][held.roots[: held.n] == old] = root
                if own == block:
                    held.add(node, root, sign)
                    sets.append(shingles_.copy())
            yield _pairs(links)
        del held, sets
        C.let_go()

    return run


def _pairs(pairs: list[tuple[int, int]]) -> pa.RecordBatch:
    both = np.sort(np.array(pairs, np.int64).reshape(-1, 2), 1)
    return pa.RecordBatch.from_arrays([pa.array(both[:, 0].copy()), pa.array(both[:, 1].copy())], ["a", "b"])


def mark(text: Column) -> Column:
    """Sixteen bytes that tell a row's text from others of the same id (null and empty texts are alike)."""
    return F.unhex(F.md5(F.coalesce(text.cast("string"), F.lit("")).cast("binary")))


def judged(docs: DataFrame, width: int = 4, percent: int = 80, bloom_bytes: int = BLOOM_BYTES) -> DataFrame:
    """doc_id, mark, n_shingles, component_id, kept of every row; rows of equal id and mark share their fate."""
    run = _Run(docs, width, percent, bloom_bytes)
    links = run.confirmed(run.stars(), "stars")
    roots = components(links, run.scratch, "stars")
    for turn in range(BEST_ROUNDS):
        found = run.confirmed(run.nearest(roots), f"best{turn}")
        if found.isEmpty():
            break
        links = links.unionByName(found)
        roots = components(links, run.scratch, f"best{turn}")
    found = run.rest(roots)
    if not found.isEmpty():
        roots = components(links.unionByName(found), run.scratch, "all")
    placed = run.nodes.join(roots, "node", "left").select("digest", "least_id", "n_shingles", F.coalesce("root", "node").alias("root"))
    least = placed.groupBy("root").agg(F.min("least_id").alias("component_id"))
    named = placed.join(least, "root").select("digest", "n_shingles", "component_id")
    named = run.scratch.keep(named, "named")
    out = run.rows.select("doc_id", "mark", "digest").join(named, "digest")
    component = F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "mark", "n_shingles", component.alias("component_id"), F.col("doc_id").eqNullSafe(component).alias("kept"))


def near_duplicates(docs: DataFrame, width: int = 4, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row.

    Texts with fewer words than ``width`` have their whole sequence as the only
    shingle; null, empty and blank texts have none and are linked with nothing,
    not even with each other. component_id is the least id reachable over links
    of ``percent`` or more; null ids are never it, but in a component of null ids
    alone, whose rows are all kept. Rows that repeat the id that stays are all
    kept; a repeated id with unlike texts is judged text by text. Texts are read
    whole, whatever their length. An empty table gives an empty result. Other
    columns are ignored.
    """
    return judged(docs, width, percent).drop("mark")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: one document of each group of near copies (five words, 0.8) with all columns.

    The rows that stay are just those that near_duplicates keeps: of repeated or
    null ids each row goes by its own text.
    """
    gone = judged(docs, width=5).where(~F.col("kept")).select("doc_id", "mark").distinct().toDF("_gone_id", "_gone_mark")
    given = docs.toDF(*[f"c{k}" for k in range(len(docs.columns))])
    at = {n: given[f"c{docs.columns.index(n)}"] for n in ("doc_id", "text")}
    same = at["doc_id"].cast("long").eqNullSafe(gone["_gone_id"]) & (mark(at["text"]) == gone["_gone_mark"])
    return given.join(gone, same, "left_anti").toDF(*docs.columns)


def op9_minhash_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(C.table(spark, sf_dir, "documents"))
