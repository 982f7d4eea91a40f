"""Maximal frequent itemsets by several plans; ``maximal`` picks one."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import projected

PAIR_BUDGET = 5_000_000


def planned(items: DataFrame, k: int, budget: int = PAIR_BUDGET) -> str:
    """The plan for a table of items: pairwise for floor 2 while the sum of df^2 is within the budget, else projected."""
    if k != 2:
        return "projected"
    squares = items.groupBy("item").agg(F.count(F.lit(1)).alias("df")).agg(F.sum(F.col("df") * F.col("df"))).first()[0]
    return "pairwise" if (squares or 0) <= budget else "projected"


def maximal(items: DataFrame, k: int, plan: str = "auto", **options) -> DataFrame:
    """``anchor`` of the maximal sets with support k or more, under whatever plan; the projected plan counts their ``support`` too."""
    from . import levelwise, library, pairwise

    plan = planned(items, k) if plan == "auto" else plan
    if plan == "pairwise":
        return pairwise.maximal(items)
    if plan == "levelwise":
        return levelwise.maximal(items, k, **options)
    if plan == "library":
        return library.maximal(items, k)
    return projected.supports(projected.weighted(items), k, **options).select("anchor", "support")
