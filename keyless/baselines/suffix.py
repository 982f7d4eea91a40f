"""Suffixes of the key as index keys; suffixes that too many records share are dropped."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import keyed, sharing


def index(records: DataFrame, key: Column, min_len: int = 4, max_block: int = 12, every_substring: bool = False) -> DataFrame:
    """``key, rid``; ``every_substring`` indexes all substrings of the least length or more."""
    rows = keyed(records, key)
    starts = F.sequence(F.lit(1), F.greatest(F.length("key") - min_len + 1, F.lit(1)))
    if every_substring:
        ends = lambda i: F.transform(F.sequence(F.least(F.lit(min_len), F.length("key")), F.greatest(F.length("key") - i + 1, F.least(F.lit(min_len), F.length("key")))), lambda n: F.substr("key", i, n))
        parts = F.flatten(F.transform(starts, ends))
    else:
        parts = F.transform(starts, lambda i: F.substr("key", i, F.length("key")))
    parts = rows.select("rid", F.explode(F.array_distinct(parts)).alias("key"))
    fits = parts.groupBy("key").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n").between(2, max_block)).select("key")
    return parts.join(fits, "key", "left_semi")


def suffix(records: DataFrame, key: Column, min_len: int = 4, max_block: int = 12, every_substring: bool = False) -> DataFrame:
    return sharing(index(records, key, min_len, max_block, every_substring))
