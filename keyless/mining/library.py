"""All frequent sets by Spark's own miner, then maximality: a reference for tiny inputs, as their number explodes."""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .maximality import keep_maximal


def frequent(items: DataFrame, k: int) -> DataFrame:
    """``anchor, support``."""
    baskets = items.groupBy("rid").agg(F.collect_set("item").alias("items"))
    n = baskets.count()
    if not n:
        return items.select(F.array("item").alias("anchor"), F.lit(0).cast("long").alias("support")).limit(0)
    model = FPGrowth(minSupport=min(1.0, (k - 0.5) / n)).fit(baskets)
    return model.freqItemsets.select(F.sort_array("items").alias("anchor"), F.col("freq").alias("support")).filter(F.col("support") >= k)


def maximal(items: DataFrame, k: int) -> DataFrame:
    return keep_maximal(frequent(items, k).select("anchor"))
