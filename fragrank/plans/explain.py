"""What Spark plans for the engine's steps, for tests and users."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def operators(df: DataFrame) -> dict[str, int]:
    """How often each operator stands in the physical plan."""
    found: dict[str, int] = {}
    for name in re.findall(r"(?m)^[\s:+\-*()0-9]*([A-Z][A-Za-z]+)", physical(df)):
        found[name] = found.get(name, 0) + 1
    return found


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"Exchange (?:hash|range|round|Single)", physical(df)))


def explain_meeting(lab) -> str:
    """Solver, schedule and exchanges of a round of a lab."""
    from fragrank.operators.meetings import meeting_round

    first = next(iter(lab.configs))
    pair = lab.state.sparkSession.createDataFrame([(first, 0, 1, "random", 0)], "run string, peer_id int, partner_id int, reason string, bytes_synopsis long")
    plan = meeting_round(lab.state, pair, lab.n_total, lab.configs)
    solvers = lab.solvers()
    lines = [f"{n}: {c.merge}, {c.combine}, {c.selector}, {c.schedule}, solver {solvers[n]}" for n, c in lab.configs.items()]
    return "\n".join([*lines, f"{exchanges(plan)} exchanges a round", physical(plan)])
