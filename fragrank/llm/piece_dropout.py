"""Operator 4: SentencePiece encoding with seeded merge dropout, and decoding.

A text is cut where no piece can reach across: before each run of spaces and
around line feeds. Each chunk's symbols are merged from an agenda, the best piece
first; a candidate that comes up is skipped if a keyed hash of its place and its
piece falls below the dropout rate, and is then gone. The key holds the seed, the
document's id and the chunk's position, so every occurrence of a word has draws of
its own while equal runs give equal pieces. Of a chunk only the cut without
dropout is kept, with the candidates that come up on the way to it: an occurrence
that skips none of them takes that cut, any other is cut anew. Characters without a piece are spelled by byte pieces, a literal U+2581
among them, so every text decodes to itself.

The vocabulary is read on the driver and shipped with the job; nothing is trained.
"""

from __future__ import annotations

import heapq
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
DROPOUT = 0.1
SPACE = "▁"
LITERAL = "▁\x00"  # stands for U+2581 in a text; no piece holds U+0000
CHUNK = re.compile(r"\n| *[^ \n]+| +")
_MASK = (1 << 64) - 1
CACHE_ENTRIES, CACHE_CHARS = 300_000, 5_000_000
PART = 50_000  # chunks of a text at a time
GROUP = 100_000  # chunks that are cut together
WIDTHS, WIDEST = (4, 8, 12, 16, 24, 40), 40  # longer chunks go one by one


@dataclass(frozen=True)
class Vocabulary:
    """Pieces in id order with their kinds: n(ormal), b(yte), c(ontrol or unknown), and merge scores."""

    pieces: tuple[str, ...]
    kinds: str
    scores: tuple[float, ...]

    @classmethod
    def read(cls, path: str = MODEL) -> Vocabulary:
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        kinds = "".join("b" if model.is_byte(k) else "c" if model.is_control(k) or model.is_unknown(k) or model.is_unused(k) else "n" for k in range(n))
        out = cls(tuple(model.id_to_piece(k) for k in range(n)), kinds, tuple(model.get_score(k) for k in range(n)))
        for piece, kind in zip(out.pieces, kinds, strict=True):
            if kind == "n" and (SPACE in piece.lstrip(SPACE) or "\n" in piece or "\x00" in piece):
                raise ValueError("this vocabulary has pieces that reach across chunks")
        return out

    @cached_property
    def merges(self) -> dict[str, tuple[float, int]]:
        """Order of merging (lower is better) and id by piece."""
        return {p: (-s, k) for k, (p, kind, s) in enumerate(zip(self.pieces, self.kinds, self.scores, strict=True)) if kind == "n"}

    @cached_property
    def byte_ids(self) -> list[int]:
        at = {int(p[1:-1], 16): k for k, (p, kind) in enumerate(zip(self.pieces, self.kinds, strict=True)) if kind == "b"}
        return [at[b] for b in range(256)]

    @cached_property
    def texts(self) -> list[bytes]:
        """The bytes that each id decodes to."""
        out = []
        for piece, kind in zip(self.pieces, self.kinds, strict=True):
            out.append(bytes([int(piece[1:-1], 16)]) if kind == "b" else piece.replace(SPACE, " ").encode() if kind == "n" else b"")
        return out


def segment(chunk: str, vocabulary: Vocabulary, key: int = 0, rate: int = 0, tests: list[int] | None = None) -> list[int]:
    """Ids of one chunk; a candidate merge is skipped where its keyed 53-bit hash is below ``rate``.

    ``tests`` takes what each candidate that came up adds to the key.
    """
    merges = vocabulary.merges
    symbols: list[str | None] = [SPACE if c == " " else LITERAL if c == SPACE else c for c in chunk]
    n = len(symbols)
    after, before = list(range(1, n + 1)), list(range(-1, n - 1))
    agenda = []
    for left in range(n - 1):
        if (found := merges.get(symbols[left] + symbols[left + 1])) is not None:
            agenda.append((found[0], left, left + 1, found[1]))
    heapq.heapify(agenda)
    pieces = vocabulary.pieces
    while agenda:
        order, left, right, piece = heapq.heappop(agenda)
        if symbols[left] is None or symbols[right] is None or symbols[left] + symbols[right] != pieces[piece]:
            continue
        if tests is not None:
            tests.append((piece * 0x9E3779B97F4A7C15 + left * 0xBF58476D1CE4E5B9 + right * 0x94D049BB133111EB) & _MASK)
        if rate:
            h = (key + piece * 0x9E3779B97F4A7C15 + left * 0xBF58476D1CE4E5B9 + right * 0x94D049BB133111EB) & _MASK
            h = ((h ^ (h >> 30)) * 0xBF58476D1CE4E5B9) & _MASK
            h = ((h ^ (h >> 27)) * 0x94D049BB133111EB) & _MASK
            if (h ^ (h >> 31)) >> 11 < rate:
                continue
        symbols[left], symbols[right] = pieces[piece], None
        after[left] = end = after[right]
        if end < n:
            before[end] = left
            if (found := merges.get(symbols[left] + symbols[end])) is not None:
                heapq.heappush(agenda, (found[0], left, end, found[1]))
        if (start := before[left]) >= 0 and (found := merges.get(symbols[start] + symbols[left])) is not None:
            heapq.heappush(agenda, (found[0], start, left, found[1]))
    out: list[int] = []
    for symbol in symbols:
        if symbol is None:
            continue
        if (found := merges.get(symbol)) is not None:
            out.append(found[1])
        else:
            out += [vocabulary.byte_ids[b] for b in (SPACE if symbol == LITERAL else symbol).encode()]
    return out


class PairTable:
    """Adjacent pieces and what they merge to, as an open-addressed table for whole arrays."""

    BITS = 20

    def __init__(self, vocabulary: Vocabulary):
        merges = vocabulary.merges
        order = np.argsort([merges[p][0] if p in merges else np.inf for p in vocabulary.pieces], kind="stable")
        rank = np.empty(len(order), np.int32)
        rank[order] = np.arange(len(order))
        self.piece_of, self.none = order.astype(np.int32), np.int32(len(order))
        self.ids = np.full(0x110000, -1, np.int32)
        keys, values = [], []
        for piece, (_, k) in merges.items():
            if len(piece) == 1:
                self.ids[ord(piece)] = k
            elif any(c not in merges for c in piece):
                raise ValueError("a piece holds a character without a piece of its own")
            for cut in range(1, len(piece)):
                if piece[:cut] in merges and piece[cut:] in merges:
                    keys.append(merges[piece[:cut]][1] << 32 | merges[piece[cut:]][1])
                    values.append(rank[k])
        self.ids[ord(" ")], self.ids[ord(SPACE)] = self.ids[ord(SPACE)], -1
        size = 1 << self.BITS
        self.keys, self.values = np.full(size, -1, np.int64), np.full(size, self.none, np.int32)
        left, value, at = np.array(keys, np.int64), np.array(values, np.int32), self._home(np.array(keys, np.int64))
        self.probes = 0
        while len(left):
            self.probes += 1
            first = np.unique(at, return_index=True)[1]
            own = first[self.keys[at[first]] == -1]
            self.keys[at[own]], self.values[at[own]] = left[own], value[own]
            rest = np.delete(np.arange(len(left)), own)
            left, value, at = left[rest], value[rest], (at[rest] + 1) & (size - 1)

    def _home(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.BITS)).astype(np.int64)

    def ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of the merged piece of each pair (lower merges first), or ``none``."""
        keys = left.astype(np.int64) << 32 | right.astype(np.int64)
        at = self._home(keys)
        held = self.keys[at]
        out = np.where(held == keys, self.values[at], self.none)
        again = np.flatnonzero((held != keys) & (held != -1) & (left >= 0) & (right >= 0))
        while len(again):
            at[again] = (at[again] + 1) & ((1 << self.BITS) - 1)
            held = self.keys[at[again]]
            hit = held == keys[again]
            out[again[hit]] = self.values[at[again[hit]]]
            again = again[~hit & (held != -1)]
        return out


def segment_many(chunks: list[str], vocabulary: Vocabulary, table: PairTable, keys: np.ndarray, rate: int, tests: list[tuple[np.ndarray, np.ndarray]] | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """segment() of many chunks at once: ids of all, and each chunk's first place in them and count.

    Each round takes the best candidate of every short chunk. ``tests`` takes
    chunks' numbers and what a candidate of theirs that came up adds to the key.
    """
    sizes = np.fromiter(map(len, chunks), np.int64, len(chunks))
    points = np.frombuffer("".join(chunks).encode("utf-32-le", "surrogatepass"), np.uint32)
    symbols = table.ids[points]
    starts = np.cumsum(sizes) - sizes
    strange = np.zeros(len(chunks), bool)
    strange[np.repeat(np.arange(len(chunks)), sizes)[symbols < 0]] = True
    strange |= sizes > WIDEST
    place, count = np.zeros(len(chunks), np.int64), np.zeros(len(chunks), np.int64)
    parts, end = [], 0
    for row in np.flatnonzero(strange):
        met: list[int] | None = None if tests is None else []
        ids = np.array(segment(chunks[row], vocabulary, int(keys[row]), rate, met), np.int32)
        if met:
            tests.append((np.full(len(met), row), np.array(met, np.uint64)))
        place[row], count[row] = end, len(ids)
        parts.append(ids)
        end += len(ids)
    low = 1
    for high in WIDTHS:
        rows = np.flatnonzero(~strange & (sizes >= low) & (sizes <= high))
        low = high + 1
        for group in np.array_split(rows, max(1, -(-len(rows) // 65_536))):
            if len(group):
                met = None if tests is None else []
                ids, counts = _merge_rows(high, symbols, starts[group], sizes[group], table, keys[group], rate, met)
                if met:
                    tests += [(group[r], added) for r, added in met]
                place[group], count[group] = end + np.cumsum(counts) - counts, counts
                parts.append(ids)
                end += len(ids)
    return np.concatenate(parts) if parts else np.zeros(0, np.int32), place, count


def _merge_rows(width: int, symbols: np.ndarray, starts: np.ndarray, sizes: np.ndarray, table: PairTable, keys: np.ndarray, rate: int, tests: list | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Ids and counts of rows of symbols; a merged symbol keeps its left column, and columns are linked to those before and behind."""
    column, n, none = np.arange(width), len(starts), table.none
    inside = column < sizes[:, None]
    w = width + 1  # the last column stands for no symbol
    s = np.full((n, w), -1, np.int32)
    s[:, :width] = np.where(inside, symbols[np.minimum(starts[:, None] + column, len(symbols) - 1)], -1)
    r = np.full((n, w), none, np.int32)
    r[:, : width - 1] = table.ranks(s[:, : width - 1].ravel(), s[:, 1:width].ravel()).reshape(n, width - 1)
    behind, before = np.full((n, w), width, np.int16), np.full((n, w), width, np.int16)
    behind[:, :width] = np.where(column + 1 < sizes[:, None], column + 1, width)
    before[:, 1:width] = column[:-1]
    flat_s, flat_behind, flat_before, flat_r = s.ravel(), behind.ravel(), before.ravel(), r.ravel()
    open_ = np.arange(n)
    while True:
        held = r[open_]
        j = held.argmin(1)
        best = held[np.arange(len(open_)), j]
        go = best != none
        open_, j, best = open_[go], j[go], best[go]
        if not len(open_):
            break
        row, piece = open_ * w, table.piece_of[best]
        at = row + j
        right = flat_behind[at].astype(np.int64)
        if rate or tests is not None:
            added = piece.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + j.astype(np.uint64) * np.uint64(0xBF58476D1CE4E5B9) + right.astype(np.uint64) * np.uint64(0x94D049BB133111EB)
        if tests is not None:
            tests.append((open_, added))
        if rate:
            h = C.mix64(keys[open_] + added)
            merge = (h >> np.uint64(11)) >= np.uint64(rate)
            flat_r[at[~merge]] = none
            row, piece, at, right, j = row[merge], piece[merge], at[merge], right[merge], j[merge]
        gone = row + right
        after, left = flat_behind[gone], flat_before[at]
        flat_s[at], flat_s[gone] = piece, -1
        flat_r[gone] = none
        flat_behind[at] = after
        flat_before[row + after] = j
        flat_r[at] = table.ranks(piece, flat_s[row + after])
        flat_r[row + left] = table.ranks(flat_s[row + left], piece)
    alive = s[:, :width] >= 0
    return s[:, :width][alive], alive.sum(1)


class Encoder:
    """Encodes texts of one vocabulary, rate and seed, keeping the chunks it has met within bounds."""

    def __init__(self, vocabulary: Vocabulary, dropout: float = DROPOUT, seed: int = 0):
        self.vocabulary, self.seed, self.table = vocabulary, seed, PairTable(vocabulary)
        self.rate = round(dropout * (1 << 53))
        self._forget()

    def _forget(self) -> None:
        self.numbers = _Numbers()
        self.cut = np.full(1 << 16, -1, np.int32)  # entry of a chunk's number
        self.tests, self.test_place, self.test_count = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)  # of an entry's candidates
        self.place, self.count = np.zeros(0, np.int64), np.zeros(0, np.int64)  # of an entry's ids in the pool
        self.pool = np.zeros(0, np.int32)

    def encode(self, text: str, key: object) -> np.ndarray:
        """Ids of a text; ``key`` names the document."""
        return self.encode_many([text], [key])[0]

    def encode_many(self, texts: list[str], keys: list) -> list[np.ndarray]:
        """Ids of each text, all chunks that are new cut together."""
        parts: list[list[np.ndarray]] = [[] for _ in texts]
        waiting: list[tuple[int, np.ndarray, np.ndarray]] = []
        held = 0
        for k, (text, key) in enumerate(zip(texts, keys, strict=True)):
            chunks = CHUNK.findall(" " + text)
            own = np.uint64(int.from_bytes(blake2b(f"{self.seed}/{key}".encode(), digest_size=8).digest(), "little"))
            for start in range(0, len(chunks), PART):
                part = chunks[start : start + PART]
                codes = np.fromiter(map(self.numbers.__getitem__, part), np.int64, len(part))
                waiting.append((k, codes, C.mix64(np.arange(start, start + len(part), dtype=np.uint64) + own)))
                held += len(part)
                if held >= GROUP:
                    self._settle(waiting, parts)
                    waiting, held = [], 0
        self._settle(waiting, parts)
        return [np.concatenate(x) if len(x) != 1 else x[0] for x in parts]

    def _settle(self, waiting: list[tuple[int, np.ndarray, np.ndarray]], parts: list[list[np.ndarray]]) -> None:
        """Cut what is new, cut anew where a draw skips a candidate, and deal out the ids of the chunks that wait."""
        if not waiting:
            return
        codes = np.concatenate([x for _, x, _ in waiting])
        while len(self.cut) <= len(self.numbers.chunks):
            self.cut = np.concatenate([self.cut, np.full_like(self.cut, -1)])
        new = np.unique(codes[self.cut[codes] < 0])
        if len(new):
            self._keep(new)
        entry = self.cut[codes]
        place, counts, pool = self.place[entry], self.count[entry], self.pool
        if self.rate:
            keys = np.concatenate([x for _, _, x in waiting])
            each = self.test_count[entry]
            h = C.mix64(np.repeat(keys, each) + self.tests[C.ranges(self.test_place[entry], each)])
            skips = np.append(0, np.cumsum((h >> np.uint64(11)) < np.uint64(self.rate)))
            ends = np.cumsum(each)
            again = np.flatnonzero(skips[ends] > skips[ends - each])
            if len(again):
                chunks = [self.numbers.chunks[n] for n in codes[again].tolist()]
                ids, own, counts[again] = segment_many(chunks, self.vocabulary, self.table, keys[again], self.rate)
                place[again], pool = own + len(pool), np.concatenate([pool, ids])
        ids = pool[C.ranges(place, counts)]
        ends = np.cumsum(counts)[np.cumsum([len(x) for _, x, _ in waiting]) - 1]
        start = 0
        for (k, _, _), end in zip(waiting, ends.tolist(), strict=True):
            parts[k].append(ids[start:end])
            start = end
        if len(self.place) > CACHE_ENTRIES or self.numbers.chars > CACHE_CHARS:
            self._forget()

    def _keep(self, new: np.ndarray) -> None:
        """Keep the cuts of chunks without dropout and the candidates on the way."""
        chunks = [self.numbers.chunks[n] for n in new.tolist()]
        met: list[tuple[np.ndarray, np.ndarray]] = []
        ids, place, count = segment_many(chunks, self.vocabulary, self.table, np.zeros(len(chunks), np.uint64), 0, met)
        self.cut[new] = len(self.place) + np.arange(len(new))
        self.place, self.count = np.concatenate([self.place, place + len(self.pool)]), np.concatenate([self.count, count])
        self.pool = np.concatenate([self.pool, ids])
        rows = np.concatenate([np.zeros(0, np.int64), *[r for r, _ in met]])
        order = np.argsort(rows, kind="stable")
        each = np.bincount(rows, minlength=len(new))
        self.test_place = np.concatenate([self.test_place, len(self.tests) + np.cumsum(each) - each])
        self.test_count = np.concatenate([self.test_count, each])
        self.tests = np.concatenate([self.tests, np.concatenate([np.zeros(0, np.uint64), *[x for _, x in met]])[order]])

    def decode(self, ids: np.ndarray) -> bytes:
        return decode(ids, self.vocabulary)


class _Numbers(dict):
    """Numbers chunks in the order they are met."""

    def __init__(self):
        super().__init__()
        self.chunks: list[str] = []
        self.chars = 0

    def __missing__(self, chunk: str) -> int:
        number = self[chunk] = len(self.chunks)
        self.chunks.append(chunk)
        self.chars += len(chunk)
        return number


def decode(ids: np.ndarray, vocabulary: Vocabulary) -> bytes:
    """UTF-8 bytes of the text that the ids encode, without the space put before it."""
    return b"".join(map(vocabulary.texts.__getitem__, ids.tolist()))[1:]


ENCODED = "doc_id long, n_pieces long, ids array<int>, lossless boolean"
_encoders: dict = {}


def encode_documents(docs: DataFrame, path: str = MODEL, dropout: float = DROPOUT, seed: int = 0) -> DataFrame:
    """doc_id, n_pieces, ids, lossless of every row.

    A null text has null ids, no pieces and counts as lossless; an empty one is
    its leading space alone; a long one is cut whole, in parts that give the same
    pieces. Rows with equal id and text get equal pieces; an empty table gives an
    empty result. Other columns are ignored. lossless: the ids were decoded again and gave
    the text's bytes.
    """
    shared = docs.sparkSession.sparkContext.broadcast(Vocabulary.read(path))  # one vocabulary

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = (path, dropout, seed)
        encoder = _encoders.get(at) or _encoders.setdefault(at, Encoder(shared.value, dropout, seed))
        for batch in batches:
            for start in range(0, batch.num_rows, 128):
                part = batch.slice(start, 128)
                group: list[tuple] = []
                held = 0
                for doc_id, text in zip(part["doc_id"].to_pylist(), part["text"].to_pylist(), strict=True):
                    group.append((doc_id, text))
                    held += len(text or "")
                    if held > 1_000_000:
                        yield _encoded(encoder, group)
                        group, held = [], 0
                yield _encoded(encoder, group)
        encoder._forget()  # the worker may go on to other stages
        C.let_go()

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, ENCODED)


def _encoded(encoder: Encoder, group: list[tuple]) -> pa.RecordBatch:
    there = [(doc_id, text) for doc_id, text in group if text is not None]
    found = iter(encoder.encode_many([t for _, t in there], [d for d, _ in there]))
    rows = []
    for doc_id, text in group:
        ids = next(found) if text is not None else None
        rows.append((doc_id, ids, ids is None or encoder.decode(ids) == text.encode()))
    sizes = np.array([0 if ids is None else len(ids) for _, ids, _ in rows], np.int64)
    flat = np.concatenate([np.zeros(0, np.int32), *[ids for _, ids, _ in rows if ids is not None]])
    offsets = pa.array(np.append(0, np.cumsum(sizes)).astype(np.int32), mask=np.array([ids is None for _, ids, _ in rows] + [False]))
    lists = pa.ListArray.from_arrays(offsets, pa.array(flat))
    return pa.RecordBatch.from_arrays([pa.array([x for x, _, _ in rows], pa.int64()), pa.array(sizes), lists, pa.array([x for _, _, x in rows], pa.bool_())], ["doc_id", "n_pieces", "ids", "lossless"])


def decode_documents(encoded: DataFrame, path: str = MODEL) -> DataFrame:
    """doc_id, text of rows(doc_id, ids); null ids are a null text."""
    shared = encoded.sparkSession.sparkContext.broadcast(Vocabulary.read(path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [None if x is None else decode(np.array(x, np.int64), shared.value).decode() for x in batch["ids"].to_pylist()]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select(F.col("doc_id").cast("long").alias("doc_id"), "ids").mapInArrow(run, "doc_id long, text string")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the pieces of every document that is left."""
    return encode_documents(docs)


def op4_merge_dropout(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(C.table(spark, sf_dir, "documents"))
