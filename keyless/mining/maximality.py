"""Sets that no other set of the table contains."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def set_id(anchor) -> F.Column:
    return F.xxhash64(anchor)


def keep_maximal(sets: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Rows of ``anchor`` (sorted arrays, distinct within ``by``) that have no proper superset.

    A superset holds the set's rarest item, so candidates meet in an equi-join on it: rows explode their items on the
    one side and stand under their rarest item on the other.
    """
    keys = list(by)
    long = sets.select(*keys, "anchor", F.explode("anchor").alias("item"))
    counts = long.groupBy(*keys, "item").agg(F.count(F.lit(1)).alias("uses"))
    rarest = long.join(counts, [*keys, "item"]).groupBy(*keys, "anchor").agg(F.min(F.struct("uses", "item"))["item"].alias("item"))
    small, large = rarest.alias("s"), long.select(*keys, "item", F.col("anchor").alias("larger")).alias("l")
    same = [F.col(f"s.{k}") == F.col(f"l.{k}") for k in [*keys, "item"]]
    inside = (F.size("larger") > F.size("s.anchor")) & (F.size(F.array_except("s.anchor", "larger")) == 0)
    condition = inside
    for s in same:
        condition = s & condition
    covered = small.join(large, condition, "left_semi").select(*keys, "anchor")
    return sets.join(covered, [*keys, "anchor"], "left_anti")
