"""Which engine a problem gets, and what a plan must not contain."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from obscura.operators import search

#: Combinations up to which every one is tried, and thresholds up to which products are.
BRUTE_COMBINATIONS = 5_000
PRODUCT_TARGET = 1_000_000


def engine(objective: str) -> Column:
    """Engine by the size of a problem: identity, all combinations, or the pruned exact search."""
    combos = F.aggregate("vols", F.lit(1.0), lambda a, v: a * F.size(v))
    exact = "min_domain_dp" if objective == "domain" else "min_cost_dominance"
    big = F.when(F.col("t") <= PRODUCT_TARGET, exact).otherwise("min_domain_dfs") if objective == "domain" else F.lit(exact)
    name = "min_domain_brute" if objective == "domain" else "min_cost_brute"
    return F.when((F.size("vols") == 0) | (F.col("t") <= 1), "identity").when(combos <= BRUTE_COMBINATIONS, name).otherwise(big)


def solve(problems: DataFrame, objective: str, keys: tuple[str, ...] = ("doc_id", "seg_no")) -> DataFrame:
    """Solve each problem by the engine chosen for it, in one pass; ``exact`` is of the engine that ran."""
    return search.solve(problems, engine(objective), keys)


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"\bExchange ", physical(df)))


def has_cross_join(df: DataFrame) -> bool:
    return "CartesianProduct" in physical(df)
