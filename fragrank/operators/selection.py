"""Who meets whom: random and guided partners.

Owners' ids, their vectors and their caches are small (P rows, P times 128
numbers, a few ids each), so choices are made on the driver up to MAX_PEERS
owners; the vectors themselves come from one distributed aggregation. Draws are
keyed digests, so another engine finds the same partners; a round takes time in
proportion to the owners, but for sorting them.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from hashlib import md5

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fragrank.functions.hashing import PRIME
from fragrank.functions.synopsis import build_synopses

from .state import HASH_BYTES, LINK, PAGE, WORLD

MAX_PEERS = 100_000


@dataclass
class Vectors:
    """Min-wise vectors of each owner's pages and of their successors."""

    local: dict[int, np.ndarray]
    successors: dict[int, np.ndarray]
    n_local: dict[int, int]
    n_successors: dict[int, int]

    @classmethod
    def of(cls, state: DataFrame, run: str, cfg) -> Vectors:
        own = state.where(F.col("run") == run)
        if own.where(F.col("kind") == WORLD).count() > MAX_PEERS:
            raise ValueError(f"more than {MAX_PEERS} owners")
        sets = own.where(F.col("kind") == PAGE).select("peer_id", F.lit("local").alias("kind"), F.col("a").alias("page_id"))
        sets = sets.unionByName(own.where(F.col("kind") == LINK).select("peer_id", F.lit("successors").alias("kind"), F.col("b").alias("page_id")).distinct())
        found = build_synopses(sets, cfg.perms, cfg.seed)
        out = cls({}, {}, {}, {})
        for row in found.toLocalIterator():
            vectors, sizes = (out.local, out.n_local) if row.kind == "local" else (out.successors, out.n_successors)
            vectors[row.peer_id], sizes[row.peer_id] = np.array(row.mins, np.int64), row.n
        return out


def estimate_size(mins: np.ndarray, prime: int = PRIME) -> float:
    return len(mins) * prime / max(float(mins.sum()), 1.0) - 1


def estimate_overlap(a, n_a: float, b, n_b: float) -> float:
    if a is None or b is None or not n_a or not n_b:
        return 0.0
    m = float((a == b).mean())
    return m * (n_a + n_b) / (1 + m)


def containment(v: Vectors, giver: int, taker: int) -> float:
    """Share of the taker's pages that the giver's pages link to."""
    n = v.n_local.get(taker, 0)
    got = estimate_overlap(v.successors.get(giver), v.n_successors.get(giver, 0), v.local.get(taker), n)
    return min(1.0, got / n) if n else 0.0


def overlap_share(v: Vectors, a: int, b: int) -> float:
    """Overlap of two owners' pages relative to the smaller of the two."""
    least = min(v.n_local.get(a, 0), v.n_local.get(b, 0))
    return min(1.0, estimate_overlap(v.local.get(a), v.n_local.get(a, 0), v.local.get(b), v.n_local.get(b, 0)) / least) if least else 0.0


def draw(*key) -> float:
    """A number in [0, 1) that the key decides."""
    return int(md5("/".join(map(str, key)).encode()).hexdigest()[:13], 16) / 2.0**52


@dataclass
class Selector:
    """Choices of one run; remembers cached ids (M11a) and candidates (M11b) between rounds."""

    peers: list[int]
    cfg: object
    vectors: Vectors | None = None
    turn: int = 0
    cache: dict[int, dict[int, float]] = field(default_factory=dict)
    candidates: dict[int, dict[int, float]] = field(default_factory=dict)
    bytes_synopsis: dict[int, int] = field(default_factory=dict)

    def _draw(self, what: str, peer: int) -> float:
        return draw(self.cfg.seed, self.turn, what, peer)

    def order(self) -> list[int]:
        """The owners in the turn's order, a new random one each turn."""
        return sorted(self.peers, key=lambda p: (self._draw("order", p), p))

    def wish(self, peer: int, free, any_other) -> tuple[int, str]:
        """The partner an owner asks for and why; ``free`` tells whether another can be met, ``any_other`` names one at random."""
        if self.cfg.selector == "random" or (self.turn + peer) % self.cfg.random_every == 0:
            return any_other(), "random"
        if self._draw("revisit", peer) < self.cfg.revisit_prob:
            cached = sorted(p for p in self.cache.get(peer, ()) if free(p))
            if cached:
                return cached[int(self._draw("which", peer) * len(cached))], "revisit"
        best = min(((-c, p) for p, c in self.candidates.get(peer, {}).items() if c > 0 and free(p)), default=None)
        return (best[1], "candidate") if best else (any_other(), "random")

    def pairs(self) -> list[tuple[int, int, str]]:
        """(caller, partner, reason) of a round."""
        order = self.order()
        if len(order) < 2:
            return []
        if self.cfg.schedule == "snapshot":
            at, there = {p: k for k, p in enumerate(self.peers)}, set(self.peers)
            some = lambda p: self.peers[(at[p] + 1 + int(self._draw("any", p) * (len(at) - 1))) % len(at)]
            return [(p, *self.wish(p, lambda q, p=p: q != p and q in there, lambda p=p: some(p))) for p in order]
        met, free, at = [], set(order), 0
        while len(free) > 1:
            while order[at] not in free:
                at += 1
            p = order[at]
            free.discard(p)

            def next_free(k: int = at + 1) -> int:  # the order is random, so the next one is anyone
                while order[k] not in free:
                    k += 1
                return order[k]

            q, why = self.wish(p, free.__contains__, next_free)
            free.discard(q)
            met.append((p, q, why))
            if self.cfg.schedule == "sequential":
                break
        return met

    def choose(self) -> list[tuple[int, int, str, int]]:
        """(receiver, partner, reason, bytes of vectors) of a round; then the turn is over."""
        met = self.pairs()
        both = self.cfg.schedule != "snapshot" and not self.cfg.initiator_only
        out = met + [(q, p, why) for p, q, why in met] if both else met
        rows = [(p, q, why, self.bytes_synopsis.get(p, 0)) for p, q, why in out]
        self.bytes_synopsis = {}
        self.after([(p, q) for p, q, _ in met])
        return rows

    def after(self, met: list[tuple[int, int]]) -> None:
        """What owners learn from these meetings; the turn is over."""
        if self.cfg.selector == "guided":
            for p, q in met:
                self._learn(p, q)
                self._learn(q, p)
            for p, q in met:
                self._swap(p, q)
        self.turn += 1

    def _learn(self, me: int, other: int) -> None:
        """After a meeting: cache a partner that links to enough of the own pages, forget the candidate."""
        value = containment(self.vectors, other, me)
        if value > self.cfg.cache_threshold:
            self.cache.setdefault(me, {})[other] = value
        self.candidates.get(me, {}).pop(other, None)
        self.bytes_synopsis[me] = self.bytes_synopsis.get(me, 0) + 2 * self.cfg.perms * HASH_BYTES

    def _swap(self, a: int, b: int) -> None:
        """Owners with enough pages in common exchange cached ids and rank them by a pre-meeting."""
        if overlap_share(self.vectors, a, b) <= self.cfg.overlap_threshold:
            return
        for me, other in ((a, b), (b, a)):
            for p in self.cache.get(other, {}):
                if p != me and p not in self.cache.get(me, {}):
                    self.candidates.setdefault(me, {})[p] = containment(self.vectors, p, me)
                    self.bytes_synopsis[me] = self.bytes_synopsis.get(me, 0) + self.cfg.perms * HASH_BYTES + 4

    def forget(self, gone: set[int]) -> None:
        """Owners that left are no partners any more."""
        self.peers = [p for p in self.peers if p not in gone]
        for table in (self.cache, self.candidates):
            for p in gone:
                table.pop(p, None)
            for own in table.values():
                for p in gone:
                    own.pop(p, None)
