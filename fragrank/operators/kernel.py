"""One owner's chain and its meetings in NumPy: what a task of the arrow solver does.

The chain has the own pages and one outside state. An own page gives 1/out-degree
to each own page it links to and the rest to the outside; the outside gives each
own page what the known outside pages would, relative to the outside's score of
the solve before, and keeps the rest. Random jumps reach the outside in
proportion to the pages it stands for.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np

I, D = np.int64, np.float64
LEAST = 1e-290
BLOCK = 1 << 18  # links looked at in one go, so that what a step needs beside them stays small
_none = lambda t: np.zeros(0, t)


@dataclass
class Fragment:
    """What an owner holds and knows; page arrays are sorted."""

    pages: np.ndarray
    out: np.ndarray
    score: np.ndarray
    src: np.ndarray
    dst: np.ndarray
    ext: np.ndarray = field(default_factory=lambda: _none(I))
    ext_out: np.ndarray = field(default_factory=lambda: _none(I))
    ext_score: np.ndarray = field(default_factory=lambda: _none(D))
    ext_src: np.ndarray = field(default_factory=lambda: _none(I))
    ext_dst: np.ndarray = field(default_factory=lambda: _none(I))
    world: float = 1.0
    world_prev: float = 1.0
    meetings: int = 0

    @property
    def message_bytes(self) -> int:
        return 32 + 20 * (len(self.pages) + len(self.ext)) + 16 * (len(self.src) + len(self.ext_src))


@dataclass
class Solved:
    score: np.ndarray
    world: float
    iterations: int
    clamped: int


def find(keys: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Place of each value in sorted keys, and whether it is there; the place of one that isn't means nothing.

    Keys that lie close together are looked up in a table, others by search; values of any width are taken a block at a time.
    """
    if not len(keys) or not len(values):
        return np.zeros(len(values), I), np.zeros(len(values), bool)
    low, high = int(keys[0]), int(keys[-1])
    place = np.int32 if len(keys) < 2**31 else I
    at, there = np.empty(len(values), place), np.empty(len(values), bool)
    near = high - low < 2 * (len(keys) + len(values))
    if near:
        table = np.full(high - low + 3, -1, place)
        table[keys - low] = np.arange(len(keys), dtype=place)
    for s in range(0, len(values), BLOCK):
        own, some = slice(s, s + BLOCK), values[s : s + BLOCK].astype(I, copy=False)
        if near:
            at[own] = table[np.clip(some, low - 1, high + 1) - low]  # -1 is the last place, which is free as the one before
            there[own] = at[own] >= 0
        else:
            at[own] = np.minimum(np.searchsorted(keys, some), len(keys) - 1)
            there[own] = keys[at[own]] == some
    return np.maximum(at, 0, out=at), there


def solve(f: Fragment, start: np.ndarray, world: float, q: float, n_total: int, cfg) -> Solved:
    """Stationary scores of the damped chain (M1, M2); ``q`` divides what the outside gives (T4).

    The outside of an owner of all pages has the score 0 and gives nothing, so ``q`` is LEAST at least.
    """
    n, d, q = len(f.pages), cfg.damping, max(q, LEAST)
    if n == 0:
        return Solved(_none(D), 1.0, 0, 0)
    at, _ = find(f.pages, f.src)
    to, inside = find(f.pages, f.dst)
    share = 1.0 / f.out[at]
    empty = f.out == 0
    if cfg.dangling == "error" and (empty.any() or (f.ext_out == 0).any()):
        raise ValueError("a page has no out-links")
    row, give = np.zeros(n), np.divide(f.ext_score, f.ext_out, out=np.zeros(len(f.ext)), where=f.ext_out > 0) / q
    for s in range(0, len(f.ext_src), 4 * BLOCK):
        own = slice(s, s + 4 * BLOCK)
        row += np.bincount(find(f.pages, f.ext_dst[own])[0], give[find(f.ext, f.ext_src[own])[0]], n)
    if cfg.dangling == "uniform":
        row = row + f.ext_score[f.ext_out == 0].sum() / (n_total * q)
    clamped = int(row.sum() > 1 + 1e-12)
    if clamped:
        row = row / row.sum()
    stay = max(0.0, 1 - row.sum())
    whole = start.sum() + world
    x, w = start / whole, world / whole
    jump, jump_w = (1 - d) / n_total, (1 - d) * (n_total - n) / n_total
    local, leaving = slice(None) if inside.all() else np.flatnonzero(inside), np.flatnonzero(~inside)
    to = to[local]
    steps = cfg.fixed_iters or cfg.max_iter
    k = 0
    for k in range(1, steps + 1):
        flow = x[at] * share
        y = np.bincount(to, flow[local], n) + w * row
        y_w = flow[leaving].sum() + w * stay
        lost = x[empty].sum()
        if cfg.dangling == "self_loop":
            y[empty] += x[empty]
        elif lost:
            y += lost / n_total
            y_w += lost * (n_total - n) / n_total
        y, y_w = d * y + jump, d * y_w + jump_w
        total = y.sum() + y_w
        y, y_w = y / total, y_w / total
        change = np.abs(y - x).sum() + abs(y_w - w)
        x, w = y, y_w
        if cfg.fixed_iters is None and change < cfg.tol:
            break
    return Solved(x, float(w), k, clamped)


def initialize(f: Fragment, n_total: int, cfg) -> tuple[Fragment, Solved]:
    """The first solve, from the uniform start with an outside that keeps to itself (M3)."""
    n = len(f.pages)
    first = (n_total - n) / n_total
    done = solve(f, np.full(n, 1.0 / n_total), first, first, n_total, cfg)
    return replace(f, score=done.score, world=done.world, world_prev=first), done


def known(f: Fragment) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All pages of the score list, sorted, with out-degrees and scores."""
    pages = np.concatenate([f.pages, f.ext])
    order = np.argsort(pages, kind="stable")
    return pages[order], np.concatenate([f.out, f.ext_out])[order], np.concatenate([f.score, f.ext_score])[order]


def combine(pages: np.ndarray, mine: tuple, theirs: tuple, how: str) -> tuple[np.ndarray, np.ndarray]:
    """Out-degree and combined score of pages that at least one list has (M6, M7)."""
    a, has_a = find(mine[0], pages)
    b, has_b = find(theirs[0], pages)
    score_a = mine[2][a] if len(mine[0]) else np.zeros(len(pages))
    score_b = theirs[2][b] if len(theirs[0]) else np.zeros(len(pages))
    out = np.where(has_a, mine[1][a] if len(mine[0]) else 0, theirs[1][b] if len(theirs[0]) else 0)
    both = np.maximum(score_a, score_b) if how == "max_keep" else (score_a + score_b) / 2
    return out.astype(I), np.where(has_a & has_b, both, np.where(has_a, score_a, score_b))


def pairs(*parts: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct links of several lists, as wide as theirs."""
    parts = [p for p in parts if len(p[0])]
    if not parts:
        return _none(I), _none(I)
    kind = np.result_type(*(x for p in parts for x in p))
    low, least = (min(int(p[k].min()) for p in parts) for k in (0, 1))
    high, most = (max(int(p[k].max()) for p in parts) for k in (0, 1))
    span = most - least + 1
    if (high - low + 1) * span < 2**62:  # as one number each, whose sorted runs are merged
        key, done = np.empty(sum(len(p[0]) for p in parts), I), 0
        for src, dst in parts:
            own = key[done : done + len(src)]
            np.subtract(src, low, out=own, dtype=I)
            own *= span
            own += dst
            own -= least
            done += len(src)
        key.sort(kind="stable")
        key = distinct(key)
        return tuple(_blocks(key, kind, f) for f in (lambda k: k // span + low, lambda k: k % span + least))
    src, dst = (np.concatenate([p[k] for p in parts]) for k in (0, 1))
    order = np.lexsort((dst, src))
    src, dst = src[order], dst[order]
    first = np.append(True, (src[1:] != src[:-1]) | (dst[1:] != dst[:-1]))
    return src[first], dst[first]


def _blocks(values: np.ndarray, kind: np.dtype, f) -> np.ndarray:
    """A function of values, a block at a time."""
    out = np.empty(len(values), kind)
    for s in range(0, len(values), BLOCK):
        out[s : s + BLOCK] = f(values[s : s + BLOCK])
    return out


def distinct(values: np.ndarray) -> np.ndarray:
    """Different values of sorted ones."""
    return values[np.append(True, values[1:] != values[:-1])] if len(values) else values


def into(f: Fragment, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The links that lead from outside a fragment into it (T15: own pages win)."""
    keep = find(f.pages, dst)[1] & ~find(f.pages, src)[1]
    return src[keep], dst[keep]


def meet_light(a: Fragment, b: Fragment, n_total: int, cfg) -> tuple[Fragment, Solved, int]:
    """a learns from b: outside links into a, their sources' scores, then one solve of a's own chain (M5)."""
    new = pairs(into(a, b.src, b.dst), into(a, b.ext_src, b.ext_dst))
    ext_src, ext_dst = pairs((a.ext_src, a.ext_dst), new)
    theirs = known(b)
    silent = theirs[0][(theirs[1] == 0) & ~find(a.pages, theirs[0])[1]]
    ext = np.unique(np.concatenate([a.ext, distinct(ext_src), silent]))
    mine = known(a)
    ext_out, ext_score = combine(ext, mine, theirs, cfg.combine)
    _, start = combine(a.pages, mine, theirs, cfg.combine)
    mean = cfg.combine == "mean_rescale"
    world = max(1 - start.sum(), 1e-12) if mean else a.world
    merged = replace(a, ext=ext, ext_out=ext_out, ext_score=ext_score, ext_src=ext_src, ext_dst=ext_dst)
    done = solve(merged, start, world, world, n_total, cfg)
    if mean:
        ext_score = ext_score * done.world / world
    needed = 32 + 16 * len(new[0]) + 20 * int(find(theirs[0], np.union1d(ext, a.pages))[1].sum())
    return replace(merged, score=done.score, ext_score=ext_score, world=done.world, world_prev=world, meetings=a.meetings + 1), done, needed


def union(a: Fragment, b: Fragment, cfg) -> Fragment:
    """Both fragments and outside lists as one, links of inner pages counted once."""
    pages = np.union1d(a.pages, b.pages)
    mine, theirs = known(a), known(b)
    out, score = combine(pages, mine, theirs, cfg.combine)
    src, dst = pairs((a.src, a.dst), (b.src, b.dst))
    ext_src, ext_dst = pairs((a.ext_src, a.ext_dst), (b.ext_src, b.ext_dst))
    outer = ~find(pages, ext_src)[1]
    ext_src, ext_dst = ext_src[outer], ext_dst[outer]
    ext = np.setdiff1d(np.union1d(a.ext, b.ext), pages)
    ext_out, ext_score = combine(ext, mine, theirs, cfg.combine)
    world = max(1 - score.sum(), 1e-12)
    return Fragment(pages, out, score, src, dst, ext, ext_out, ext_score, ext_src, ext_dst, world, world)


def cut_back(a: Fragment, b: Fragment, m: Fragment) -> Fragment:
    """What a keeps of a solved union: its pages and the outside pages that point at them."""
    at, _ = find(m.pages, a.pages)
    score = m.score[at]
    ext_src, ext_dst = pairs(into(a, m.ext_src, m.ext_dst), into(a, m.src, m.dst))
    listed = known(m)
    silent = listed[0][(listed[1] == 0) & ~find(a.pages, listed[0])[1]]
    ext = np.union1d(distinct(ext_src), silent)
    place, _ = find(listed[0], ext)
    world = max(1 - score.sum(), 0.0)
    return replace(a, score=score, ext=ext, ext_out=listed[1][place] if len(ext) else _none(I), ext_score=listed[2][place] if len(ext) else _none(D), ext_src=ext_src, ext_dst=ext_dst, world=world, world_prev=m.world_prev, meetings=a.meetings + 1)


def meet_full(a: Fragment, b: Fragment, n_total: int, cfg) -> tuple[Fragment, Solved, int]:
    """a solves the union with b and cuts the result back to itself (M4)."""
    m = union(a, b, cfg)
    old = m.world
    done = solve(m, m.score, old, old, n_total, cfg)
    m = replace(m, score=done.score, world=done.world, ext_score=m.ext_score * done.world / old if cfg.combine == "mean_rescale" else m.ext_score)
    return cut_back(a, b, m), done, b.message_bytes


def meet(a: Fragment, b: Fragment, n_total: int, cfg) -> tuple[Fragment, Solved, int]:
    return (meet_light if cfg.merge == "light" else meet_full)(a, b, n_total, cfg)
