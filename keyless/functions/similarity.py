"""Similarity of strings and sets as columns."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

PREFIX_WEIGHT, PREFIX_LONGEST = 0.1, 4


def jaro_winkler_short(a: Column, b: Column) -> Column:
    """Exact for strings of at most three characters: the match window is 0, so only equal places match."""
    shorter = F.least(F.length(a), F.length(b))
    same = [(F.substring(a, i, 1) == F.substring(b, i, 1)) & (shorter >= i) for i in (1, 2, 3)]
    m = sum((s.cast("int") for s in same[1:]), same[0].cast("int"))
    run = F.when(~same[0], 0).when(~same[1], 1).when(~same[2], 2).otherwise(3)
    jaro = F.when(m == 0, 0.0).otherwise((m / F.length(a) + m / F.length(b) + 1.0) / 3.0)
    return jaro + run * PREFIX_WEIGHT * (1.0 - jaro)


def jaro_winkler_of(a: str, b: str) -> float:
    if not a or not b:
        return 0.0
    window = max(max(len(a), len(b)) // 2 - 1, 0)
    taken, hits = [False] * len(b), []
    for i, x in enumerate(a):
        for j in range(max(0, i - window), min(len(b), i + window + 1)):
            if not taken[j] and b[j] == x:
                taken[j] = True
                hits.append(x)
                break
    if not hits:
        return 0.0
    m = len(hits)
    crossed = sum(x != y for x, y in zip(hits, (y for y, t in zip(b, taken, strict=True) if t), strict=True)) // 2
    jaro = (m / len(a) + m / len(b) + (m - crossed) / m) / 3
    run = 0
    for x, y in zip(a[:PREFIX_LONGEST], b[:PREFIX_LONGEST], strict=False):
        if x != y:
            break
        run += 1
    return jaro + run * PREFIX_WEIGHT * (1 - jaro)


@F.pandas_udf(DoubleType())
def jaro_winkler(a: pd.Series, b: pd.Series) -> pd.Series:
    """Strings of any length, in Arrow batches; equal pairs of a batch are computed once."""
    held: dict[tuple, float] = {}
    out = []
    for pair in zip(a, b, strict=True):
        if pair not in held:
            held[pair] = None if pair[0] is None or pair[1] is None else jaro_winkler_of(*pair)
        out.append(held[pair])
    return pd.Series(out, dtype="float64")


def edit_similarity(a: Column, b: Column) -> Column:
    return 1.0 - F.levenshtein(a, b) / F.greatest(F.length(a), F.length(b), F.lit(1))


def character_jaccard(a: Column, b: Column) -> Column:
    return set_jaccard(F.array_distinct(F.split(a, "")), F.array_distinct(F.split(b, "")))


def set_jaccard(a: Column, b: Column) -> Column:
    return F.coalesce(F.try_divide(F.size(F.array_intersect(a, b)), F.size(F.array_union(a, b))), F.lit(0.0))


def dice(a: Column, b: Column) -> Column:
    return F.coalesce(F.try_divide(2 * F.size(F.array_intersect(a, b)), F.size(a) + F.size(b)), F.lit(0.0))


def overlap(a: Column, b: Column) -> Column:
    return F.coalesce(F.try_divide(F.size(F.array_intersect(a, b)), F.least(F.size(a), F.size(b))), F.lit(0.0))


def cosine(a: Column, b: Column) -> Column:
    """Of numeric vectors."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return F.coalesce(F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))), F.lit(0.0))


def item_similarity(name: str, a: Column, b: Column, short: bool) -> Column:
    """Similarity of two grams by name; ``short`` promises at most three characters."""
    if name == "jaro_winkler":
        return jaro_winkler_short(a, b) if short else jaro_winkler(a, b)
    if name == "edit":
        return edit_similarity(a, b)
    if name == "jaccard":
        return character_jaccard(a, b)
    raise ValueError(f"unknown similarity {name!r}")
