"""Views and functions for SQL users."""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from fragrank.functions.hashing import PRIME, coefficients
from fragrank.operators.metrics import scores_of
from fragrank.operators.ranking import total_ranking
from fragrank.sources.store import load_state


@udtf(returnType="host: string, path: string")
class ExtractLinks:
    """extract_links(html, own_host): hosts and paths of a page's links."""

    def eval(self, html: str, host: str):
        seen = set()
        for href in re.findall(r'href="([^"]*)"', html or ""):
            at = re.match(r"[a-z]+://([^/?#]*)", href)
            path = re.sub(r"[?#].*$", "", href[at.end() :] if at else href)
            pair = (at[1].lower() if at else host, path)
            if pair not in seen:
                seen.add(pair)
                yield pair


def register(spark: SparkSession, state_path: str | None = None) -> None:
    """SQL names: fragrank_minwise (an aggregate), fragrank_containment, fragrank_resemblance, fragrank_extract_links and, of a saved state, fragrank_state and fragrank_ranking."""
    spark.udf.register("fragrank_minwise", minwise_udaf())
    spark.udtf.register("fragrank_extract_links", ExtractLinks)
    spark.sql(f"create or replace temporary function fragrank_linear(x bigint, a bigint, b bigint) returns bigint return pmod(a * pmod(x, {PRIME}) + b, {PRIME})")
    spark.sql("create or replace temporary function fragrank_resemblance(a array<bigint>, b array<bigint>) returns double return coalesce(aggregate(zip_with(a, b, (x, y) -> if(x = y, 1, 0)), 0, (s, x) -> s + coalesce(x, 0)) / size(a), 0.0)")
    spark.sql("create or replace temporary function fragrank_containment(a array<bigint>, na double, b array<bigint>, nb double) returns double return if(nb > 0, least(1.0, fragrank_resemblance(a, b) * (na + nb) / (1 + fragrank_resemblance(a, b)) / nb), 0.0)")
    if state_path:
        state = load_state(spark, state_path)
        state.createOrReplaceTempView("fragrank_state")
        total_ranking(scores_of(state)).createOrReplaceTempView("fragrank_ranking")


def minwise_udaf(perms: int = 64, seed: int = 42):
    """A grouped aggregate of a page column to its min-wise vector, beside the native expression."""
    a, b = (np.array(x, np.int64) for x in zip(*coefficients(perms, seed), strict=True))

    @F.pandas_udf(T.ArrayType(T.LongType()))
    def minwise(pages: pd.Series) -> list:
        x = pages.to_numpy(np.int64) % PRIME
        return [int(((k * x + c) % PRIME).min()) for k, c in zip(a, b, strict=True)] if len(x) else []

    return minwise
