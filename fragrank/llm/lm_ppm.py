"""Operator 8: code length by prediction by partial matching.

Contexts are the last bytes of the lower-cased text. A context predicts a symbol
with its count over the total plus the number of distinct symbols, which is the
escape's weight; an escape goes to the next shorter context, where the symbols
that the longer one has seen are excluded.

Pretrained: n-grams of all training documents are counted exactly, and every
context of the training texts is kept. As counts are static, the symbols excluded
below a context are a property of that context, so its escapes are computed once
and a position is scored by finding the longest context that has seen its symbol.
A model of more contexts than one pass may hold is dealt into groups by the last
two bytes of a context; each pass scores the positions of one group, with equal
results. Adaptive: one text at a time, the trie growing as it is read.

The baseline is the smoothed unigram model of words. Words frequent enough to be
bounded in number are broadcast; the others are joined.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

ORDER = 5
PASS_NODES = 1_000_000  # contexts of all orders that one pass over the texts holds; more take more passes
HEAD_SHARE = 1_000_000  # a word is broadcast if it holds 1/HEAD_SHARE of all tokens: so many words at most
END = 256
SYMBOLS = 257
FLUSH_WORDS = 400_000
START = 0x0A  # before a text stand so many line feeds as the order asks for


def held_out(doc_id) -> bool:
    return zlib.crc32(str("" if doc_id is None else doc_id).encode()) % 5 == 1


# Training: exact counts


def _grams(texts: list[bytes], order: int) -> tuple[np.ndarray, np.ndarray]:
    """Codes (context bytes, then 9 bits of symbol) and counts over all positions, the end included."""
    parts = []
    pad = np.full(order, START, np.uint16)
    for text in texts:
        parts += [pad, np.frombuffer(text, np.uint8).astype(np.uint16), np.array([END], np.uint16)]
    s = np.concatenate(parts).astype(np.uint64)
    n = len(s) - order
    code = np.zeros(n, np.uint64)
    for k in range(order):
        code = (code << np.uint64(8)) | s[k : k + n]
    # Positions whose context would reach over an end belong to the padding.
    sizes = np.array([len(x) + 1 for x in texts], np.int64)
    starts = np.cumsum(sizes + order) - sizes - order
    at = C.ranges(starts, sizes)
    code = (code[at] << np.uint64(9)) | s[at + order]
    code.sort()
    first = np.flatnonzero(np.append(True, code[1:] != code[:-1]))
    return code[first], np.diff(np.append(first, len(code)))


def _merged(tables: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct sorted grams and their counts of several tables; the list is emptied, as two copies of all would not fit beside the sort."""
    codes, counts = (np.concatenate([t[k] for t in tables]) for k in (0, 1))
    tables.clear()
    order = np.argsort(codes)
    codes = codes[order]
    counts = counts[order]
    del order
    first = np.flatnonzero(np.append(True, codes[1:] != codes[:-1])) if len(codes) else np.zeros(0, np.int64)
    return codes[first], np.add.reduceat(counts, first) if len(first) else counts


COUNTS = "word binary, gram long, n long"


def _count(order: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words: Counter = Counter()
        tables: list[tuple[np.ndarray, np.ndarray]] = []
        texts: list[bytes] = []
        size = 0

        def rows(words, grams):
            if words:
                keys = list(words)
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), pa.nulls(len(keys), pa.int64()), pa.array([words[k] for k in keys], pa.int64())], ["word", "gram", "n"])
            if grams is not None and len(grams[0]):
                yield pa.RecordBatch.from_arrays([pa.nulls(len(grams[0]), pa.binary()), pa.array(grams[0].astype(np.int64)), pa.array(grams[1])], ["word", "gram", "n"])

        for batch in batches:
            for doc_id, text in zip(batch["doc_id"].to_pylist(), C.binary(batch["text"]), strict=True):
                if held_out(doc_id):
                    continue
                text = (text or b"").translate(C.LOWER_BYTES)
                own = text.split()
                words.update(own)
                words[b""] += 1  # the end
                texts.append(text)
                size += len(text) + 1
                if size >= 1_000_000:  # a slice's positions take some 100 bytes each
                    tables.append(_grams(texts, order))
                    texts, size = [], 0
                    if len(tables) >= 8:
                        tables.append(_merged(tables))
                        if len(tables[0][0]) >= 4_000_000:
                            yield from rows({}, tables.pop())
                if len(words) >= FLUSH_WORDS:
                    yield from rows(words, None)
                    words = Counter()
        if texts:
            tables.append(_grams(texts, order))
        yield from rows(words, _merged(tables) if tables else None)

    return run


# The model


class Trie:
    """Contexts by reversed bytes, each with the log10 distribution of its next symbol; for small models, as its tables are dense.

    Symbols seen in training have a column each; all others share the last column,
    which holds the probability of one of them. Node 0 is the empty context.
    step[node, column of a byte] is the context longer by that byte in front, or
    -1; logp[node, column] is the log10 probability.
    """

    def __init__(self, tables: list[tuple[np.ndarray, np.ndarray]]):
        """``tables``: for each order from 0 the grams (context bytes, 9 bits of symbol) and counts of its nodes.

        A node's suffix must be a node too, which holds where nodes are the
        contexts that reach a common number of positions.
        """
        self.order = len(tables) - 1
        known = np.unique(np.asarray(tables[0][0], np.int64) & 511)
        width = len(known) + 1
        self.column = np.full(SYMBOLS, width - 1, np.int64)
        self.column[known] = np.arange(len(known))
        self.before = self.column[:256].copy()  # of a byte in front; the padding has a column though no text may hold it
        if START not in known:
            self.before[START] = width
        copies = np.append(np.ones(len(known)), max(0, SYMBOLS - len(known)))  # symbols behind each column
        ids, base, grams = [], [0], []
        for k, (codes, counts) in enumerate(tables):
            codes = np.asarray(codes, np.int64)
            order = np.argsort(codes, kind="stable")
            codes, counts = codes[order], np.asarray(counts, float)[order]
            found, first = np.unique(codes >> 9, return_index=True) if k else (np.zeros(1, np.int64), np.zeros(1, np.int64))
            ids.append(found.astype(np.uint64))
            grams.append((np.append(first, len(codes)), self.column[codes & 511], counts))
            base.append(base[-1] + len(found))

        def dense(k: int, rows: np.ndarray) -> np.ndarray:
            """Counts by column of some nodes of an order."""
            starts, columns, counts = grams[k]
            sizes = starts[rows + 1] - starts[rows]
            at = C.ranges(starts[rows], sizes)
            out = np.zeros((len(rows), width))
            np.add.at(out, (np.repeat(np.arange(len(rows)), sizes), columns[at]), counts[at])
            return out

        self.step = np.full((base[-1], width + 1), -1, np.int32)
        self.logp = np.empty((base[-1], width), np.float32)
        escapes: list[np.ndarray] = []
        for k in range(self.order + 1):
            escapes.append(np.ones(len(ids[k])))
            up = np.searchsorted(ids[k - 1], ids[k] & np.uint64((1 << (8 * (k - 1))) - 1)) if k else None
            for start in range(0, len(ids[k]), 4_096):
                rows = np.arange(start, min(start + 4_096, len(ids[k])))
                table = dense(k, rows)
                seen = table > 0
                total, distinct = table.sum(1), seen.sum(1)
                if not k:
                    left = SYMBOLS - distinct[0]
                    weight = total[0] + (distinct[0] if left else 0)
                    p = np.where(seen, table / max(weight, 1), distinct[0] / weight / left if left and weight else 1 / SYMBOLS)
                    escapes[0] = np.where(weight, distinct / max(weight, 1), 1.0)
                else:
                    shorter = dense(k - 1, up[rows])
                    fresh = (shorter > 0) & ~seen
                    weight = np.where(fresh, shorter, 0).sum(1) + fresh.sum(1)
                    again = np.where(weight > 0, fresh.sum(1) / np.maximum(weight, 1), 1.0) / np.maximum(escapes[k - 1][up[rows]], 1e-300)
                    p_up = 10.0 ** self.logp[base[k - 1] + up[rows]].astype(float)
                    below = np.where(fresh, shorter / np.maximum(weight, 1)[:, None], again[:, None] * p_up)
                    escapes[k][rows] = distinct / (total + distinct)
                    p = np.where(seen, table / (total + distinct)[:, None], escapes[k][rows][:, None] * below)
                # Where all symbols are seen nothing is left below to escape to.
                self.logp[base[k] + rows] = np.log10(np.maximum(p / np.where(copies > 0, p * copies, 0).sum(1, keepdims=True), 1e-300))
            if k:
                byte = (ids[k] >> np.uint64(8 * (k - 1))).astype(np.int64) & 255
                self.step[base[k - 1] + up, self.before[byte]] = base[k] + np.arange(len(ids[k]))

    def score(self, texts: list[bytes]) -> np.ndarray:
        """log10 probability of each lower-cased text with its end."""
        sizes = np.array([len(x) + 1 for x in texts], np.int64)
        pad = bytes([START]) * self.order
        flat = np.frombuffer(b"".join(pad + x + b"\0" for x in texts), np.uint8)
        at = C.ranges(np.cumsum(sizes + self.order) - sizes, sizes)
        before = self.before[flat]
        node = np.zeros(len(at), np.int32)
        open_ = np.arange(len(at))
        for k in range(self.order):
            child = self.step[node[open_], before[at[open_] - 1 - k]]
            more = child >= 0
            open_ = open_[more]
            node[open_] = child[more]
        symbol = self.column[flat[at]]
        symbol[np.cumsum(sizes) - 1] = self.column[END]
        each = self.logp[node, symbol].astype(np.float64)
        return np.add.reduceat(each, np.cumsum(sizes) - sizes)


class Contexts:
    """All contexts of a model, or those of one of several groups, by sorted grams; scores as Trie does, in memory of the grams seen.

    Orders 0 and 1 are whole in every group. Texts are UTF-8, which has bytes
    that never occur, so order 0 always leaves symbols to escape to.
    """

    def __init__(self, tables: list[tuple[np.ndarray, np.ndarray]], group: int = 0, groups: int = 1):
        """``tables``: for each order from 0 the grams (context bytes, 9 bits of symbol) and counts."""
        self.order, self.group, self.groups = len(tables) - 1, group, groups
        self.codes, self.ids, self.counts, self.whole, self.escape, self.chain, self.weight = [], [], [], [], [], [], []
        before = None
        for k, (codes, counts) in enumerate(tables):
            codes = np.asarray(codes, np.int64)
            order = np.argsort(codes, kind="stable")
            codes, counts = codes[order], np.asarray(counts, float)[order]
            ids, first = np.unique(codes >> 9, return_index=True)
            distinct = np.diff(np.append(first, len(codes)))
            total = np.add.reduceat(counts, first) if len(ids) else np.zeros(0)
            if not k:
                self.left = SYMBOLS - len(codes)
            if k and len(ids):
                up = np.searchsorted(self.ids[k - 1], ids & ((1 << (8 * (k - 1))) - 1))
                shorter, n_up, total_up, distinct_up = before
                again = n_up[np.searchsorted(shorter, codes & ((1 << (8 * (k - 1) + 9)) - 1))]
                fresh = distinct_up[up] - distinct
                weight = total_up[up] - np.add.reduceat(again, first) + fresh
                chain = self.chain[k - 1][up] + np.log10(np.where(weight > 0, fresh / np.maximum(weight, 1), 1.0))
            else:
                weight, chain = np.ones(len(ids)), np.zeros(len(ids))
            before = codes, counts, total, distinct
            if k < self.order:
                self.codes.append(codes)
                self.counts.append(counts.astype(np.int64))
            self.ids.append(ids)
            self.whole.append(np.log10(total + distinct))
            self.escape.append(np.log10(distinct / (total + distinct)))
            self.chain.append(chain)  # escapes of all shorter contexts, each without what the longer one has seen
            self.weight.append(np.log10(np.maximum(weight, 1)))  # of the next shorter context, likewise
        self._index(codes, np.log10(counts) - np.repeat(self.whole[-1], distinct))

    def _index(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Open-addressed table of the longest grams, the only place that holds them."""
        self.bits = max(4, (4 * len(keys) // 3).bit_length())
        size = 1 << self.bits
        self.keys, self.values = np.full(size, -1, np.int64), np.zeros(size)
        at = self._home(keys)
        while len(keys):
            first = np.unique(at, return_index=True)[1]
            own = first[self.keys[at[first]] == -1]
            self.keys[at[own]], self.values[at[own]] = keys[own], values[own]
            rest = np.ones(len(keys), bool)
            rest[own] = False
            keys, values, at = keys[rest], values[rest], (at[rest] + 1) & (size - 1)

    def _home(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def each(self, codes: np.ndarray) -> np.ndarray:
        """log10 probability of each gram (context bytes, 9 bits of symbol)."""
        at = self._home(codes)
        held = self.keys[at]
        out = self.values[at]
        hit = held == codes
        again = np.flatnonzero(~hit & (held != -1))
        while len(again):
            at[again] = (at[again] + 1) & ((1 << self.bits) - 1)
            held = self.keys[at[again]]
            found = held == codes[again]
            own = again[found]
            hit[own], out[own] = True, self.values[at[own]]
            again = again[~found & (held != -1)]
        rest = np.flatnonzero(~hit)
        if len(rest):
            other, back = np.unique(codes[rest], return_inverse=True)
            out[rest] = self._escaped(other)[back]
        return out

    def _escaped(self, codes: np.ndarray) -> np.ndarray:
        """The same by descent from the longest known context."""

        def find(table: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            at = np.minimum(np.searchsorted(table, keys), max(0, len(table) - 1))
            return at, table[at] == keys if len(table) else np.zeros(len(keys), bool)

        out = np.zeros(len(codes))
        last = np.full(len(codes), -1, np.int64)  # the context one longer, if known
        open_ = np.arange(len(codes))
        for k in range(self.order, -1, -1):
            own = codes[open_] & ((1 << (8 * k + 9)) - 1)
            node, known = find(self.ids[k], own >> 9)
            gram, hit = find(self.codes[k], own) if k < self.order else (node, np.zeros(len(own), bool))
            below = last[open_] >= 0
            first, later, down = hit & ~below, hit & below, known & ~hit & ~below
            if hit.any():
                out[open_[first]] = np.log10(self.counts[k][gram[first]]) - self.whole[k][node[first]]
                longer = last[open_[later]]
                out[open_[later]] += np.log10(self.counts[k][gram[later]]) - self.chain[k + 1][longer] - self.weight[k + 1][longer]
            out[open_[down]] = self.escape[k][node[down]] + self.chain[k][node[down]]
            last[open_[known]] = node[known]
            open_ = open_[~hit]
        out[open_] -= math.log10(self.left)
        return out

    def score(self, texts: list[bytes]) -> np.ndarray:
        """log10 probability of each lower-cased text with its end, over the positions of the group."""
        sizes = np.array([len(x) + 1 for x in texts], np.int64)
        pad = bytes([START]) * self.order
        flat = np.frombuffer(b"".join(pad + x + b"\0" for x in texts), np.uint8)
        ends = np.cumsum(sizes + self.order) - 1
        n = len(flat) - self.order
        code = np.zeros(n, np.int64)
        for k in range(self.order):
            code <<= 8
            code |= flat[k : k + n]
        code <<= 9
        symbol = flat[self.order :].astype(np.int64)
        symbol[ends - self.order] = END
        code |= symbol
        del symbol
        code = code[C.ranges(ends + 1 - sizes - self.order, sizes)]
        if self.groups == 1:
            each = self.each(code)
        else:
            each = np.zeros(len(code))
            own = np.flatnonzero(group_of(code >> 9, self.groups) == self.group)
            each[own] = self.each(code[own])
        return np.add.reduceat(each, np.cumsum(sizes) - sizes)


def group_of(context: np.ndarray, groups: int) -> np.ndarray:
    """Group of a context by its last two bytes."""
    return (context & 0xFFFF) % groups


class Adaptive:
    """The same prediction with a trie that grows with the text it reads."""

    def __init__(self, order: int = ORDER):
        self.order, self.counts = order, {}

    def probability(self, context: bytes, symbol: int) -> float:
        excluded: set[int] = set()
        p = 1.0
        for k in range(len(context), -1, -1):
            seen = self.counts.get(context[len(context) - k :])
            if not seen:
                continue
            left = {s: n for s, n in seen.items() if s not in excluded}
            if not left:
                continue
            total = sum(left.values()) + len(left)
            if symbol in left:
                return p * left[symbol] / total
            p *= len(left) / total
            excluded |= left.keys()
        return p / (SYMBOLS - len(excluded))

    def update(self, context: bytes, symbol: int) -> None:
        for k in range(len(context) + 1):
            own = self.counts.setdefault(context[len(context) - k :], {})
            own[symbol] = own.get(symbol, 0) + 1

    def code(self, text: bytes, learn: bool = True) -> float:
        """log10 probability of the text with its end."""
        whole, total = bytes([START]) * self.order + text, 0.0
        for k in range(len(text) + 1):
            context, symbol = whole[k : k + self.order], text[k] if k < len(text) else END
            total += math.log10(self.probability(context, symbol))
            if learn:
                self.update(context, symbol)
        return total


def adaptive_scores(docs: DataFrame, order: int = 3) -> DataFrame:
    """doc_id, score: each text alone, by a trie that starts empty (null text: empty). Time grows with a text's length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = [Adaptive(order).code((x or b"").translate(C.LOWER_BYTES)) for x in C.binary(batch["text"])]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(scores, pa.float64())], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, score double")


# Scoring

SCORED = "row long, doc_id long, held_out boolean, n_tokens long, head_known long, head_score double, score double, tail array<binary>"


def _scores(trie: Contexts, texts: list[bytes]) -> np.ndarray:
    scores, group, size = [np.zeros(0)], [], 0
    for text in texts:
        group.append(text)
        size += len(text)
        if size >= 250_000:
            scores.append(trie.score(group))
            group, size = [], 0
    if group:
        scores.append(trie.score(group))
    return np.concatenate(scores)


def _score(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie, head = shared.value
        for part in C.slices(batches):
            ids, texts = part["doc_id"].to_pylist(), [(x or b"").translate(C.LOWER_BYTES) for x in C.binary(part["text"])]
            n, known, sums, tails = [], [], [], []
            for text in texts:
                words = text.split()
                words.append(b"")
                found = list(map(head.get, words))
                tail = [w for w, x in zip(words, found, strict=True) if x is None] if None in found else []
                n.append(len(words)), known.append(len(words) - len(tail)), tails.append(tail)
                sums.append(math.fsum(x for x in found if x is not None))
            yield pa.RecordBatch.from_arrays(
                [part["row"], pa.array(ids, pa.int64()), pa.array([held_out(x) for x in ids]), pa.array(n, pa.int64()), pa.array(known, pa.int64()), pa.array(sums, pa.float64()), pa.array(_scores(trie, texts)), pa.array(tails, pa.list_(pa.binary()))],
                ["row", "doc_id", "held_out", "n_tokens", "head_known", "head_score", "score", "tail"],
            )

    return run


def _score_group(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in C.slices(batches):
            texts = [(x or b"").translate(C.LOWER_BYTES) for x in C.binary(part["text"])]
            yield pa.RecordBatch.from_arrays([part["row"], pa.array(_scores(shared.value, texts))], ["row", "more"])

    return run


def score_documents(docs: DataFrame, order: int = ORDER, max_nodes: int = PASS_NODES, head_share: int = HEAD_SHARE) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row.

    A null text counts as empty: one token, the end. A null doc_id has the
    checksum of no bytes and so trains. Without training rows every symbol is
    equally likely and base_score is the log10 of 1 over one for each token; an
    empty table gives an empty result. Texts are read whole. Repeated rows count as often as they stand and score alike. Other columns
    are ignored. ``max_nodes`` bounds the contexts of one pass, not the result.
    """
    spark = docs.sparkSession
    scratch = C.Scratch(spark)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    counts = scratch.keep(docs.mapInArrow(_count(order), COUNTS).groupBy("word", "gram").agg(F.sum("n").alias("n")), "counts")
    words, grams = counts.where("word is not null").select("word", "n"), counts.where("word is null").select("gram", "n")
    tokens, types = words.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*")).first()
    grams, groups = _trained(grams, order, max_nodes, scratch)
    cut = max(1, -(-tokens // head_share))
    below = 0.5 * (types + 1) + tokens
    frequent = words.where(F.col("n") >= cut).toArrow()
    head = dict(zip(frequent["word"].to_pylist(), np.log10((frequent["n"].to_numpy() + 0.5) / below).tolist(), strict=True))
    del frequent
    numbered = docs.withColumn("row", F.monotonically_increasing_id())
    if groups > 1:
        numbered = scratch.keep(numbered, "numbered")
    shared = spark.sparkContext.broadcast((_model(grams, order, 0, groups), head))
    scored = scratch.keep(numbered.mapInArrow(_score(shared), SCORED), "scored")
    shared.unpersist()  # the workers may go on to other stages
    if groups > 1:
        parts = []
        for group in range(1, groups):
            own = spark.sparkContext.broadcast(_model(grams, order, group, groups))
            parts.append(scratch.keep(numbered.select("row", "text").mapInArrow(_score_group(own), "row long, more double"), f"group{group}"))
            own.unpersist()
        more = reduce(DataFrame.unionByName, parts).groupBy("row").agg(F.sum("more").alias("more"))
        scored = scored.join(more, "row").withColumn("score", F.col("score") + F.col("more")).drop("more")
        scored = scratch.keep(scored, "summed")
    scratch.drop("grams")
    rare = words.where(F.col("n") < cut)
    tail = scored.select("row", F.explode("tail").alias("word")).groupBy("row", "word").agg(F.count("*").alias("k"))
    tail = tail.join(rare, "word", "left").groupBy("row").agg(
        F.sum(F.when(F.col("n").isNotNull(), F.col("k")).otherwise(0)).alias("tail_known"),
        F.sum(F.col("k") * F.log10((F.coalesce("n", F.lit(0)) + 0.5) / F.lit(float(below)))).alias("tail_score"),
    )
    joined = scored.drop("tail").join(tail, "row", "left")
    return joined.select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("head_known") + F.coalesce("tail_known", F.lit(0))).alias("n_known"),
        F.lit(tokens).cast("long").alias("train_tokens"),
        (F.col("head_score") + F.coalesce("tail_score", F.lit(0.0))).alias("base_score"),
        "score",
    )


def _trained(grams: DataFrame, order: int, max_nodes: int, scratch: C.Scratch) -> tuple[DataFrame, int]:
    """k, gram, n of every order, and the groups that leave a pass about ``max_nodes`` contexts.

    Every order's grams come from all of the longest ones, so all orders rest on
    the same counts.
    """
    each = [grams.select(F.lit(k).cast("byte").alias("k"), F.col("gram").bitwiseAND(F.lit((1 << (8 * k + 9)) - 1)).alias("gram"), "n") for k in range(order + 1)]
    counted = reduce(DataFrame.unionByName, each).groupBy("k", "gram").agg(F.sum("n").alias("n"))
    counted = scratch.keep(counted, "grams")
    nodes = counted.select("k", F.shiftright("gram", 9).alias("context")).distinct().count()
    return counted, max(1, -(-nodes // max_nodes)) if order > 1 else 1


def _model(counted: DataFrame, order: int, group: int, groups: int) -> Contexts:
    """The contexts of one group."""
    if groups > 1:
        counted = counted.where((F.col("k") < 2) | (F.shiftright("gram", 9).bitwiseAND(F.lit(0xFFFF)) % groups == group))
    found = counted.toArrow()
    orders = found["k"].to_numpy()
    return Contexts([tuple(found[c].to_numpy()[orders == k] for c in ("gram", "n")) for k in range(order + 1)], group, groups)


def op8_ppm_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(C.table(spark, sf_dir, "documents"))
