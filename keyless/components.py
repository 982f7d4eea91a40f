"""Connected components of pairs by alternating star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .workspace import written


def components(pairs: DataFrame, most_rounds: int = 60) -> DataFrame:
    """``rid_a, rid_b`` to ``rid, entity_id``, the least record of each component."""
    edges = written(pairs.select(F.greatest("rid_a", "rid_b").alias("u"), F.least("rid_a", "rid_b").alias("v")).filter("u <> v").distinct(), "edges")
    before = None
    for _ in range(most_rounds):
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        lowest = both.groupBy("u").agg(F.least("u", F.min("v")).alias("m"))
        large = both.join(lowest, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        floor = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(floor, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(floor.select("u", F.col("m").alias("v")))
        edges = written(small.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u <> v").distinct(), "edges")
        state = tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if state == before:
            return edges.select(F.col("u").alias("rid"), F.col("v").alias("entity_id")).unionByName(edges.select(F.col("v").alias("rid"), F.col("v").alias("entity_id")).distinct())
        before = state
    raise RuntimeError("components did not settle")
