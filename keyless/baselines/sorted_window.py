"""Records in the order of their keys; those less than a window apart are compared."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keyless.workspace import written

from . import keyed


def ranked(rows: DataFrame, order: list[str]) -> DataFrame:
    """Add ``rank`` from 0 over all rows: ranges are sorted apart and their sizes put end to end, so no task sees everything."""
    placed = written(rows.repartitionByRange(*order).withColumn("part", F.spark_partition_id()), "ranges")
    sizes = placed.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.withColumn("first", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("n")
    inside = F.row_number().over(Window.partitionBy("part").orderBy(*order)) - 1
    return placed.withColumn("inside", inside).join(F.broadcast(before), "part").withColumn("rank", F.col("inside") + F.col("first")).drop("part", "inside", "first")


def sorted_window(records: DataFrame, key: Column, window: int = 5, on: str = "records") -> DataFrame:
    """``on='distinct_keys'``: the window slides over keys, and records of one key stay together."""
    rows = keyed(records, key)
    if on == "records":
        rows = ranked(rows, ["key", "rid"])
    else:
        places = ranked(rows.select("key").distinct(), ["key"])
        rows = rows.join(places, "key")
    rows = written(rows.select("rid", "rank"), "ranks")
    least = 1 if on == "records" else 0
    near = rows.select(F.col("rid").alias("y"), F.explode(F.sequence(F.col("rank") + least, F.col("rank") + window - 1)).alias("rank"))  # a range join as an equi-join
    pairs = near.join(rows.withColumnRenamed("rid", "x"), "rank").filter("x <> y")
    return pairs.select(F.least("x", "y").alias("rid_a"), F.greatest("x", "y").alias("rid_b")).distinct()
