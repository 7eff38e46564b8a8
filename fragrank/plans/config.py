"""Settings of a run of meetings, with the presets B2 to B5."""

from __future__ import annotations

from dataclasses import dataclass, replace

CHOICES = {
    "merge": ("light", "full"),
    "combine": ("max_keep", "mean_rescale"),
    "selector": ("guided", "random"),
    "schedule": ("matching", "snapshot", "sequential"),
    "dangling": ("uniform", "self_loop", "error"),
    "solver": ("auto", "sql", "arrow"),
    "holder_agg": ("avg", "max"),
}


@dataclass(frozen=True)
class Config:
    merge: str = "light"
    combine: str = "max_keep"
    selector: str = "guided"
    schedule: str = "matching"
    damping: float = 0.85
    tol: float = 1e-10
    max_iter: int = 200
    fixed_iters: int | None = None
    dangling: str = "uniform"
    perms: int = 64
    seed: int = 42
    cache_threshold: float = 0.05
    overlap_threshold: float = 0.2
    revisit_prob: float = 0.1
    random_every: int = 10
    initiator_only: bool = False
    solver: str = "auto"
    arrow_max_bytes: int = 256 << 20
    holder_agg: str = "avg"
    k: int = 1_000

    def __post_init__(self):
        for name, allowed in CHOICES.items():
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} is one of {allowed}")
        if not 0 < self.damping < 1 or self.random_every < 1 or self.perms < 1:
            raise ValueError("damping lies between 0 and 1, random_every and perms are 1 or more")

    def but(self, **changes) -> Config:
        return replace(self, **changes)


def base(**changes) -> Config:
    """B2: full union, averaged scores, random partners."""
    return Config(merge="full", combine="mean_rescale", selector="random").but(**changes)


def light_mean(**changes) -> Config:
    """Only the outside row is enriched, averaged scores, random partners."""
    return Config(merge="light", combine="mean_rescale", selector="random").but(**changes)


def light_max(**changes) -> Config:
    """As B3 with the larger of two scores."""
    return Config(merge="light", combine="max_keep", selector="random").but(**changes)


def optimized(**changes) -> Config:
    """As B4 with guided partners."""
    return Config().but(**changes)


PRESETS = {"base": base, "light_mean": light_mean, "light_max": light_max, "optimized": optimized}
