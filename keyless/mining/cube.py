"""Whole-value itemsets over few attributes: every itemset is a cell of the cube, so one grouping finds them all."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MOST_ATTRIBUTES = 8


def frequent(df: DataFrame, attributes: list[str], k: int) -> DataFrame:
    """``key`` (texts ``attribute=value``, sorted), the attributes, and ``support`` of all cells with support k or more."""
    if len(attributes) > MOST_ATTRIBUTES:
        raise ValueError(f"the cube has 2^n cells; at most {MOST_ATTRIBUTES} attributes")
    rows = df.select(*[F.col(f"`{a}`").cast("string").alias(a) for a in attributes])
    cells = rows.cube(*attributes).agg(F.count(F.lit(1)).alias("support"), F.grouping_id().alias("gid")).filter(F.col("support") >= k)
    used = [F.col("gid").bitwiseAND(1 << (len(attributes) - 1 - i)) == 0 for i in range(len(attributes))]
    blank = F.lit(False)
    any_used = F.lit(False)
    for a, u in zip(attributes, used, strict=True):
        blank = blank | (u & F.col(a).isNull())  # a missing value is no item
        any_used = any_used | u
    key = F.array_sort(F.array_compact(F.array(*[F.when(u, F.concat_ws("=", F.lit(a), F.col(a))) for a, u in zip(attributes, used, strict=True)])))
    return cells.filter(~blank & any_used).select(key.alias("key"), "support")


def maximal(df: DataFrame, attributes: list[str], k: int) -> DataFrame:
    """Cells that no larger frequent cell contains: each frequent cell strikes out its parts with one item less."""
    cells = frequent(df, attributes, k)
    parts = cells.select(F.explode(F.filter(F.transform("key", lambda x: F.array_except("key", F.array(x))), lambda p: F.size(p) > 0)).alias("key")).distinct()
    return cells.join(parts, "key", "left_anti")
