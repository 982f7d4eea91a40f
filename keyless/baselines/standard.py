"""Equal keys make a block."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyless.workspace import written

from . import keyed, sharing
from .sorted_window import ranked


def blocks(records: DataFrame, key: Column, form: str = "plain", prefix: int = 4) -> DataFrame:
    """``key, rid``; the key as it is, its first characters, or its sound."""
    shape = {"plain": lambda k: k, "prefix": lambda k: F.substring(k, 1, prefix), "phonetic": F.soundex}[form]
    return keyed(records, shape(key)).select("key", "rid")


def standard(records: DataFrame, key: Column, form: str = "plain", prefix: int = 4) -> DataFrame:
    return sharing(blocks(records, key, form, prefix))


def partners(records: DataFrame, key: Column, form: str = "plain", prefix: int = 4) -> DataFrame:
    """``rid_a, partners``: how many records of a greater id share the key; each id has one key, and no pairs are made.

    In the order of key and id they are those between a record and the last one of its key.
    """
    rows = written(ranked(blocks(records, key, form, prefix).filter("rid IS NOT NULL").distinct(), ["key", "rid"]), "ranks")
    last = rows.groupBy("key").agg(F.max("rank").alias("last"))
    return rows.join(last, "key").select(F.col("rid").alias("rid_a"), (F.col("last") - F.col("rank")).alias("partners")).filter("partners > 0")
