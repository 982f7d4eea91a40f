"""Blockers with a hand-made key, for comparison.  Each returns distinct ``rid_a, rid_b`` with rid_a < rid_b."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def key(*parts: Column) -> Column:
    """Parts put together; a missing part is empty, and a key without any part is null."""
    return F.nullif(F.concat_ws("", *parts), F.lit(""))


def keyed(records: DataFrame, key_: Column) -> DataFrame:
    return records.select("rid", key_.alias("key")).filter(F.col("key").isNotNull())


def sharing(rows: DataFrame, keys: Sequence[str] = ("key",)) -> DataFrame:
    """Pairs of records that share a key.  A popular key is one skewed join key, which adaptive execution splits."""
    one, two = rows.withColumnRenamed("rid", "rid_a"), rows.withColumnRenamed("rid", "rid_b")
    return one.join(two, list(keys)).filter("rid_a < rid_b").select("rid_a", "rid_b").distinct()


def keys_for(name: str) -> list[Column]:
    """Three keys an expert might choose for each kind of data."""
    c = F.col
    return {
        "people": [key(c("surname"), F.substring("given_name", 1, 3)), key(F.soundex("surname"), c("postcode")), key(F.substring("suburb", 1, 4), F.substring("birth_date", 1, 4))],
        "guide": [key(c("name")), key(F.substring("name", 1, 4), F.substring("city", 1, 3)), key(F.soundex("name"))],
        "bibliography": [key(F.substring("title", 1, 10)), key(F.substring("author", 1, 6), c("year")), key(F.soundex("title"))],
        "census": [key(c("surname"), F.substring("given_name", 1, 1)), key(F.soundex("surname"), c("postcode")), key(c("postcode"))],
        "products": [key(F.substring("title", 1, 8)), key(F.soundex("title")), key(F.substring_index("title", " ", 2))],
    }[name]
