"""Rounds of meetings over the long state table (M3, M4, M5, M12 by the arrow solver).

A round deals each receiver's rows and its partner's to one task: the network of
the method is one shuffle, whose size is that of the messages. Resting owners'
rows pass by.
"""

from __future__ import annotations

import ctypes
import time
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernel import Fragment, initialize, meet
from .state import COLUMNS, EXT, EXT_LINK, HEADER_BYTES, LINK, PAGE, STATE, WORLD

#: Rows of the log travel with the state under kinds of their own and are parted from it after the round.
LOG_COST, LOG_WORLD = 10, 11
LOG = "run string, round int, peer_id int, partner_id int, reason string, bytes_body long, bytes_synopsis long, bytes_needed long, merge_ms double, iters int, world_before double, world_after double, row_clamped int"


def to_fragment(kind: np.ndarray, a: np.ndarray, b: np.ndarray, v: np.ndarray, w: np.ndarray) -> Fragment:
    def rows(k: int, sort: bool = False):
        at = np.flatnonzero(kind == k)
        at = at[np.argsort(a[at], kind="stable")] if sort else at
        return a[at], b[at], v[at]

    pages, ext = rows(PAGE, True), rows(EXT, True)
    links, ext_links = rows(LINK), rows(EXT_LINK)
    f = Fragment(*pages, links[0], links[1], *ext, ext_links[0], ext_links[1])
    at = np.flatnonzero(kind == WORLD)
    if len(at):
        f.world, f.world_prev, f.meetings = float(v[at[0]]), float(w[at[0]]), int(b[at[0]])
    return f


def to_rows(f: Fragment) -> tuple[np.ndarray, ...]:
    none = np.full
    parts = [
        (WORLD, np.array([len(f.pages)]), np.array([f.meetings]), np.array([f.world]), np.array([f.world_prev])),
        (PAGE, f.pages, f.out, f.score, none(len(f.pages), np.nan)),
        (LINK, f.src, f.dst, none(len(f.src), np.nan), none(len(f.src), np.nan)),
        (EXT, f.ext, f.ext_out, f.ext_score, none(len(f.ext), np.nan)),
        (EXT_LINK, f.ext_src, f.ext_dst, none(len(f.ext_src), np.nan), none(len(f.ext_src), np.nan)),
    ]
    kind = np.repeat(np.array([p[0] for p in parts], np.int8), [len(p[1]) for p in parts])
    return kind, *(np.concatenate([p[k] for p in parts]) for k in range(1, 5))


def _table(run: str, peer: int, rows: tuple[np.ndarray, ...]) -> pa.Table:
    kind, a, b, v, w = rows
    n = len(kind)
    nan = lambda x: pa.array(x, pa.float64(), mask=np.isnan(x))
    return pa.table([pa.repeat(pa.scalar(run, pa.string()), n), pa.array(np.full(n, peer, np.int32)), pa.array(kind), pa.array(a.astype(np.int64)), pa.array(b.astype(np.int64)), nan(v.astype(float)), nan(w.astype(float))], names=COLUMNS)


def _columns(table: pa.Table, rows: np.ndarray | slice = slice(None)) -> tuple[np.ndarray, ...]:
    kind, a, b = (table[c].to_numpy()[rows] for c in ("kind", "a", "b"))
    v, w = (table[c].to_numpy(zero_copy_only=False)[rows].astype(float) for c in ("v", "w"))
    return kind, a, b, v, w


def init_peers(state: DataFrame, n_total: int, configs: dict) -> DataFrame:
    """The state after everybody's first solve (M3)."""

    def run(table: pa.Table) -> pa.Table:
        name, peer = table["run"][0].as_py(), table["peer_id"][0].as_py()
        f, _ = initialize(to_fragment(*_columns(table)), n_total, configs[name])
        return _table(name, peer, to_rows(f))

    return state.groupBy("run", "peer_id").applyInArrow(run, STATE)


def meeting_round(state: DataFrame, chosen: DataFrame, n_total: int, configs: dict) -> DataFrame:
    """State and log rows after the receivers of chosen(run, peer_id, partner_id) met their partners.

    ``chosen`` has a row for each receiver at most; it holds ids alone and is
    broadcast, its rows being no more than the owners.
    """
    mine = chosen.select("run", F.col("peer_id").alias("me"), F.lit(0).alias("role"), F.col("peer_id"))
    theirs = chosen.select("run", F.col("peer_id").alias("me"), F.lit(1).alias("role"), F.col("partner_id").alias("peer_id"))
    told = F.broadcast(mine.unionByName(theirs))
    sent = state.join(told, ["run", "peer_id"])

    def run(table: pa.Table) -> pa.Table:
        name, me = table["run"][0].as_py(), table["me"][0].as_py()
        role = table["role"].to_numpy()
        a, b = (to_fragment(*_columns(table, np.flatnonzero(role == k))) for k in (0, 1))
        partner = int(table["peer_id"].to_numpy()[role == 1][0])
        began = time.perf_counter()
        new, done, needed = meet(a, b, n_total, configs[name])
        spent = (time.perf_counter() - began) * 1000
        log = (np.array([LOG_COST, LOG_WORLD], np.int8), np.array([b.message_bytes, partner]), np.array([needed, done.iterations * 2 + done.clamped]), np.array([spent, a.world]), np.array([0.0, new.world]))
        return pa.concat_tables([_table(name, me, to_rows(new)), _table(name, me, log)])

    met = sent.groupBy("run", "me").applyInArrow(run, STATE)
    resting = state.join(F.broadcast(chosen.select("run", "peer_id")), ["run", "peer_id"], "left_anti")
    return met.unionByName(resting.select(*COLUMNS))


def merge_cogrouped(state: DataFrame, chosen: DataFrame, n_total: int, cfg) -> DataFrame:
    """The state of the receivers of chosen(run, peer_id, partner_id) after their meetings, by cogrouping both owners' rows.

    For one configuration; resting owners are left out.
    """
    pairs = F.broadcast(chosen.select("run", F.col("peer_id").alias("me"), F.col("partner_id").alias("other")))
    told = lambda who: state.join(pairs.select("run", F.col(who).alias("peer_id"), *(["me"] if who != "me" else [])), ["run", "peer_id"]).select(*[F.col(c).alias(c) for c in COLUMNS], F.col("me" if who != "me" else "peer_id").alias("me"))
    mine, theirs = told("me"), told("other")

    def run(a: pa.Table, b: pa.Table) -> pa.Table:
        new, _, _ = meet(to_fragment(*_columns(a)), to_fragment(*_columns(b)), n_total, cfg)
        return _table(a["run"][0].as_py(), a["me"][0].as_py(), to_rows(new))

    return mine.groupBy("run", "me").cogroup(theirs.groupBy("run", "me")).applyInArrow(run, STATE)


# The same state packed: an owner's arrays as bytes, whole numbers of 4 where all of an owner's fit. A round moves arrays instead of rows.
# An owner of long arrays has several rows, its pieces, so that no row is large however much an owner knows.

ARRAYS = {"pages": np.int64, "out": np.int64, "score": np.float64, "src": np.int64, "dst": np.int64, "ext": np.int64, "ext_out": np.int64, "ext_score": np.float64, "ext_src": np.int64, "ext_dst": np.int64}
LINKS = ("src", "dst", "ext_src", "ext_dst")  # by far the longest; a task takes them as wide as they are kept
OWNER = {"meetings": "long", "world": "double", "world_prev": "double", "narrow": "boolean"} | dict.fromkeys(ARRAYS, "binary")
COSTS = {"partner_id": "int", "bytes_body": "long", "bytes_needed": "long", "merge_ms": "double", "iters": "int", "world_before": "double", "world_after": "double", "row_clamped": "int"}
PACKED = "run string, peer_id int, piece int, n_local long, bytes long, " + ", ".join(f"{n} {t}" for n, t in (OWNER | COSTS).items())
PIECE = 1 << 15  # numbers of each array in a row
TASK_BYTES = 64 << 20  # of messages that a task of a round sorts
MOST_TASKS = 200  # of a round by size: up to here its shuffle is written without being sorted by task


NARROW = np.iinfo(np.int32)


def _kept_as(kind: type, narrow: bool) -> type:
    return np.int32 if narrow and kind is np.int64 else kind


def _pieces(run: str, peer: int, f: Fragment, costs: dict | None = None) -> Iterator[pa.RecordBatch]:
    """An owner's rows, one at a time: each has the next PIECE numbers of every array, and the first the costs of a meeting."""
    size = {"run": run, "peer_id": peer, "n_local": len(f.pages), "bytes": f.message_bytes - HEADER_BYTES, "meetings": f.meetings, "world": f.world, "world_prev": f.world_prev}
    whole = [x for n, t in ARRAYS.items() if t is np.int64 and len(x := getattr(f, n))]
    size["narrow"] = all(x.max() <= NARROW.max and x.min() >= NARROW.min for x in whole)
    kinds = {"boolean": pa.bool_(), "string": pa.string(), "int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "binary": pa.binary()}
    names = dict(x.split() for x in PACKED.split(", "))
    for k in range(max(1, -(-max(len(getattr(f, n)) for n in ARRAYS) // PIECE))):
        arrays = {n: np.ascontiguousarray(getattr(f, n)[k * PIECE : (k + 1) * PIECE], _kept_as(t, size["narrow"])).tobytes() for n, t in ARRAYS.items()}
        row = size | arrays | {"piece": k} | (costs if costs and k == 0 else dict.fromkeys(COSTS))
        yield pa.RecordBatch.from_arrays([pa.array([row[n]], kinds[t]) for n, t in names.items()], list(names))


def _packed(run: str, peer: int, f: Fragment, costs: dict | None = None) -> pa.Table:
    return pa.Table.from_batches(_pieces(run, peer, f, costs))


def _owners(batches: Iterable[pa.RecordBatch]) -> dict[int, tuple[dict, Fragment]]:
    """By role, 0 where rows have none: the numbers of an owner's row, and the owner put together from its pieces in any order.

    Arrays that the rows lack are empty, and links stay as wide as they are kept.
    """
    heads, held = {}, {}
    for batch in batches:
        arrays = [n for n in ARRAYS if n in batch.schema.names]
        for at, head in enumerate(batch.select([n for n in batch.schema.names if n not in ARRAYS]).to_pylist()):
            role = head.get("role", 0)
            heads.setdefault(role, head)
            own = held.setdefault(role, {n: {} for n in ARRAYS})
            for n in arrays:
                own[n][head["piece"]] = np.frombuffer(batch[n][at].as_buffer(), _kept_as(ARRAYS[n], head["narrow"])).copy()
        batch = None  # its bytes are not held while the next one comes
    return {role: (head, _together(held[role], head)) for role, head in heads.items()}


def _give_back() -> None:
    """Free memory that a worker, which waits for its next task, would go on holding."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc alone
    if trim is not None:
        trim(0)


def _together(pieces: dict[str, dict[int, np.ndarray]], head: dict) -> Fragment:
    arrays = {}
    for n, t in ARRAYS.items():
        own = pieces.pop(n)
        whole = np.concatenate([own[k] for k in sorted(own)]) if own else np.zeros(0, t)
        arrays[n] = whole if n in LINKS else whole.astype(t, copy=False)
    return Fragment(**arrays, **{n: head[n] for n in ("world", "world_prev", "meetings") if n in head})


def _owner(table: pa.Table, role: int = 0) -> Fragment:
    return _owners(table.to_batches())[role][1]


def packed_init(state: DataFrame, n_total: int, configs: dict) -> DataFrame:
    """init_peers, packed."""

    def run(table: pa.Table) -> pa.Table:
        name, peer = table["run"][0].as_py(), table["peer_id"][0].as_py()
        return _packed(name, peer, initialize(to_fragment(*_columns(table)), n_total, configs[name])[0])

    return state.groupBy("run", "peer_id").applyInArrow(run, PACKED)


def packed_of(state: DataFrame) -> DataFrame:
    return state.groupBy("run", "peer_id").applyInArrow(lambda t: _packed(t["run"][0].as_py(), t["peer_id"][0].as_py(), to_fragment(*_columns(t))), PACKED)


def unpacked(packed: DataFrame) -> DataFrame:
    """The long state, an owner at a time."""
    return packed.select("run", "peer_id", "piece", *OWNER).groupBy("run", "peer_id").applyInArrow(lambda t: _table(t["run"][0].as_py(), t["peer_id"][0].as_py(), to_rows(_owner(t))), STATE)


def packed_scores(packed: DataFrame) -> DataFrame:
    """run, peer_id, page_id, score of the own pages, whose arrays alone are read."""

    def run(table: pa.Table) -> pa.Table:
        f = _owner(table)
        n = len(f.pages)
        return pa.table({"run": pa.repeat(table["run"][0], n), "peer_id": pa.repeat(table["peer_id"][0], n), "page_id": f.pages, "score": f.score})

    return packed.select("run", "peer_id", "piece", "narrow", "pages", "score").groupBy("run", "peer_id").applyInArrow(run, "run string, peer_id int, page_id long, score double")


def packed_round(packed: DataFrame, chosen: DataFrame, n_total: int, configs: dict) -> DataFrame:
    """meeting_round over the packed state; the log's numbers stand beside a receiver's arrays."""
    mine = chosen.select("run", F.col("peer_id").alias("me"), F.lit(0).alias("role"), F.col("peer_id"))
    theirs = chosen.select("run", F.col("peer_id").alias("me"), F.lit(1).alias("role"), F.col("partner_id").alias("peer_id"))
    own = packed.select("run", "peer_id", "piece", *OWNER)
    spark = packed.sparkSession
    # Few bytes are much work here, so a round takes tasks by cores, and by size only where a task would get more than TASK_BYTES.
    sent_bytes = 2 * (packed.where("piece = 0").agg(F.sum("bytes")).first()[0] or 0)
    tasks = max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), 3 * spark.sparkContext.defaultParallelism), min(MOST_TASKS, -(-sent_bytes // TASK_BYTES)))
    sent = own.join(F.broadcast(mine.unionByName(theirs)), ["run", "peer_id"]).repartition(tasks, "run", "me")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        owners = _owners(batches)
        (head, a), (other, b) = owners.pop(0), owners.pop(1)
        name, me = head["run"], head["me"]
        began = time.perf_counter()
        new, done, needed = meet(a, b, n_total, configs[name])
        spent = (time.perf_counter() - began) * 1000
        costs = (other["peer_id"], b.message_bytes, needed, spent, done.iterations, a.world, new.world, done.clamped)
        a = b = None
        yield from _pieces(name, me, new, dict(zip(COSTS, costs, strict=True)))
        new = done = None
        _give_back()

    met = sent.groupBy("run", "me").applyInArrow(run, PACKED)
    resting = packed.join(F.broadcast(chosen.select("run", "peer_id")), ["run", "peer_id"], "left_anti")
    rest = resting.withColumns({n: F.lit(None).cast(t) for n, t in COSTS.items()})
    return met.unionByName(rest)


def packed_log(packed: DataFrame, round_: int, chosen: DataFrame) -> DataFrame:
    """log_of for a packed round."""
    told = F.broadcast(chosen.select("run", "peer_id", "reason", "bytes_synopsis"))
    names = [x.split()[0] for x in LOG.split(", ")]
    return packed.where("partner_id is not null").select("run", "peer_id", *COSTS).join(told, ["run", "peer_id"]).withColumn("round", F.lit(round_)).select(*names)


def state_of(rows: DataFrame) -> DataFrame:
    return rows.where(F.col("kind") < LOG_COST)


def log_of(rows: DataFrame, round_: int, chosen: DataFrame, synopsis_bytes: DataFrame | None = None) -> DataFrame:
    """The log of a round from its log rows and who was chosen why."""
    cost = rows.where(F.col("kind") == LOG_COST).select("run", "peer_id", F.col("a").alias("bytes_body"), F.col("b").alias("bytes_needed"), F.col("v").alias("merge_ms"))
    world = rows.where(F.col("kind") == LOG_WORLD).select("run", "peer_id", F.col("a").cast("int").alias("partner_id"), F.expr("cast(b div 2 as int)").alias("iters"), F.expr("cast(b % 2 as int)").alias("row_clamped"), F.col("v").alias("world_before"), F.col("w").alias("world_after"))
    joined = cost.join(world, ["run", "peer_id"]).join(F.broadcast(chosen.select("run", "peer_id", "reason", "bytes_synopsis")), ["run", "peer_id"])
    names = [x.split()[0] for x in LOG.split(", ")]
    return joined.withColumn("round", F.lit(round_)).select(*names)

