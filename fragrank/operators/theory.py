"""Checks of the method's theory (M20): identities, bounds and monotone quantities."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel


def check_invariants(pages: DataFrame, world: DataFrame, truth: DataFrame, log: DataFrame | None = None, tolerance: float = 1e-9) -> DataFrame:
    """check, value, ok: mass 1 an owner, no score above the truth, no outside score below it, no rise of an outside score.

    pages(run, peer_id, page_id, score), world(run, peer_id, world), truth(page_id, score).
    """
    held = pages.join(truth.select("page_id", F.col("score").alias("true")), "page_id").groupBy("run", "peer_id").agg(
        F.sum("score").alias("mass"), F.sum("true").alias("true_mass"), F.max(F.col("score") - F.col("true")).alias("over"), F.min("score").alias("least")
    )
    every = held.join(world, ["run", "peer_id"]).agg(
        F.max(F.abs(F.col("mass") + F.col("world") - 1)).alias("mass_is_one"),
        F.max("over").alias("pages_stay_below"),
        F.max(1 - F.col("true_mass") - F.col("world")).alias("outside_stays_above"),
        F.max(-F.col("least")).alias("scores_are_positive"),
    )
    checks = every.select(F.explode(F.array(*[F.struct(F.lit(c).alias("check"), F.col(c).alias("value")) for c in every.columns])).alias("x")).select("x.*")
    if log is not None:
        checks = checks.unionByName(log.agg(F.max(F.col("world_after") - F.col("world_before")).alias("value")).select(F.lit("outside_never_rises").alias("check"), "value"))
    return checks.withColumn("ok", F.col("value") <= tolerance)


def dense_chain(f: kernel.Fragment, q: float, n_total: int, damping: float) -> np.ndarray:
    """The damped chain of a small fragment as a matrix, the outside last."""
    n = len(f.pages)
    p = np.zeros((n + 1, n + 1))
    for s, t in zip(f.src, f.dst, strict=True):
        i = int(np.searchsorted(f.pages, s))
        at, inside = kernel.find(f.pages, np.array([t]))
        p[i, int(at[0]) if inside[0] else n] += 1 / f.out[i]
    for i in np.flatnonzero(f.out == 0):
        p[i, :n], p[i, n] = 1 / n_total, (n_total - n) / n_total
    for e, t in zip(f.ext_src, f.ext_dst, strict=True):
        k = int(np.searchsorted(f.ext, e))
        p[n, int(np.searchsorted(f.pages, t))] += f.ext_score[k] / f.ext_out[k] / q
    p[n, :n] += f.ext_score[f.ext_out == 0].sum() / (n_total * q)
    p[n, n] = 1 - p[n, :n].sum()
    jump = np.append(np.full(n, 1 / n_total), (n_total - n) / n_total)
    return damping * p + (1 - damping) * jump


def stationary(matrix: np.ndarray) -> np.ndarray:
    n = len(matrix)
    a = np.vstack([matrix.T - np.eye(n), np.ones(n)])
    return np.linalg.lstsq(a, np.append(np.zeros(n), 1), rcond=None)[0]


def first_passage(matrix: np.ndarray) -> np.ndarray:
    """Mean steps from each page to the outside (the last state)."""
    inner = matrix[:-1, :-1]
    return np.linalg.solve(np.eye(len(inner)) - inner, np.ones(len(inner)))


def sensitivity(matrix: np.ndarray, page: int, delta: float, damping: float) -> tuple[float, float]:
    """Both sides of the identity for a link row raised by ``delta`` before damping (T5)."""
    moved = matrix.copy()
    moved[-1, page] += damping * delta
    moved[-1, -1] -= damping * delta
    before, after = stationary(matrix)[-1], stationary(moved)[-1]
    return (before - after) / before, after * damping * delta * first_passage(matrix)[page]


def sparse_sensitivity(f: kernel.Fragment, q: float, n_total: int, page: int, delta: float, damping: float, steps: int = 400) -> tuple[float, float]:
    """Both sides of the same identity from the links alone; ``steps`` damped steps leave nothing of a start.

    The jump is of rank one: the passage h = 1 + (d P + jump) h is a multiple of y = 1 + d P y.
    """
    n, d = len(f.pages), damping
    at, _ = kernel.find(f.pages, f.src)
    to, inside = kernel.find(f.pages, f.dst)
    share, empty = 1.0 / f.out[at], f.out == 0
    ext_at, _ = kernel.find(f.ext, f.ext_src)
    into, _ = kernel.find(f.pages, f.ext_dst)
    row = np.bincount(into, f.ext_score[ext_at] / f.ext_out[ext_at] / q, n) if len(f.ext_src) else np.zeros(n)
    row = row + f.ext_score[f.ext_out == 0].sum() / (n_total * q)
    delta = min(delta, (d * (1 - row.sum()) + (1 - d) * (n_total - n) / n_total) / 2)
    local, leaving = np.flatnonzero(inside), np.flatnonzero(~inside)

    def outside(given: np.ndarray) -> float:
        x, w = np.full(n, 1 / n_total), (n_total - n) / n_total
        for _ in range(steps):
            flow, lost = x[at] * share, x[empty].sum()
            y = np.bincount(to[local], flow[local], n) + w * given + lost / n_total
            y_w = flow[leaving].sum() + w * (1 - given.sum()) + lost * (n_total - n) / n_total
            x, w = d * y + (1 - d) / n_total, d * y_w + (1 - d) * (n_total - n) / n_total
            x, w = x / (whole := x.sum() + w), w / whole
        return w

    moved = row.copy()
    moved[page] += delta
    before, after = outside(row), outside(moved)
    y = np.ones(n)
    for _ in range(steps):
        y = 1 + d * (np.bincount(at[local], share[local] * y[to[local]], n) + empty * y.sum() / n_total)
    passage = y[page] / (1 - (1 - d) / n_total * y.sum())
    return (before - after) / before, after * d * delta * passage


def first_passages(state: DataFrame, n_total: int, damping: float = 0.85, delta: float = 1e-3, most: int = 400) -> DataFrame:
    """run, peer_id, gap: how far both sides of the identity differ on each owner's chain, relative to their size.

    A chain of at most ``most`` pages is laid out whole; a larger one is walked along its links.
    An owner of all pages never leaves them and has no gap.
    """
    from .meetings import _columns, to_fragment

    def run(table: pa.Table) -> pa.Table:
        f = to_fragment(*_columns(table))
        gap = 0.0
        if 0 < len(f.pages) < n_total:
            if len(f.pages) > most:
                left, right = sparse_sensitivity(f, f.world_prev, n_total, 0, delta, damping)
            else:
                matrix = dense_chain(f, f.world_prev, n_total, damping)
                left, right = sensitivity(matrix, 0, min(delta, matrix[-1, -1] / 2), damping)
            gap = abs(left - right) / max(abs(left), 1e-300)
        return pa.table({"run": table["run"][:1], "peer_id": table["peer_id"][:1], "gap": [gap]})

    return state.groupBy("run", "peer_id").applyInArrow(run, "run string, peer_id int, gap double")
