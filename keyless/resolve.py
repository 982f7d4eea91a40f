"""From candidate pairs to entities: compare, classify, partition."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import blocker
from .components import components
from .functions.similarity import edit_similarity, jaro_winkler
from .records import RecordSpec, normalise

COMPARATORS = {
    "equal": lambda a, b: (a == b).cast("double"),
    "edit": edit_similarity,
    "jaro_winkler": jaro_winkler,
    "prefix": lambda a, b: (F.substring(a, 1, 4) == F.substring(b, 1, 4)).cast("double"),
    "words": lambda a, b: F.coalesce(F.try_divide(F.size(F.array_intersect(F.split(a, " "), F.split(b, " "))), F.size(F.array_union(F.split(a, " "), F.split(b, " ")))), F.lit(0.0)),
}


def compare(pairs: DataFrame, records: DataFrame, comparators: Mapping[str, str]) -> DataFrame:
    """``rid_a, rid_b, v``: one similarity an attribute, null where a side is missing."""
    names = list(comparators)
    side = lambda s: records.select(F.col("rid").alias(f"rid_{s}"), *[F.col(n).alias(f"{n}_{s}") for n in names])
    both = pairs.select("rid_a", "rid_b").join(side("a"), "rid_a").join(side("b"), "rid_b")
    return both.select("rid_a", "rid_b", F.struct(*[COMPARATORS[comparators[n]](F.col(f"{n}_a"), F.col(f"{n}_b")).alias(n) for n in names]).alias("v"))


def total(weights: Mapping[str, float]) -> Column:
    """Weighted mean of the similarities that are there; 0 if none is."""
    there = lambda n: F.when(F.col(f"v.{n}").isNotNull(), F.lit(float(weights[n]))).otherwise(0.0)
    up = sum((F.coalesce(F.col(f"v.{n}"), F.lit(0.0)) * float(w) for n, w in weights.items()), F.lit(0.0))
    return F.coalesce(F.try_divide(up, sum((there(n) for n in weights), F.lit(0.0))), F.lit(0.0))


def classify(vectors: DataFrame, weights: Mapping[str, float], threshold: float) -> DataFrame:
    """``rid_a, rid_b, score`` of the pairs that match."""
    return vectors.withColumn("score", total(weights)).filter(F.col("score") >= threshold).select("rid_a", "rid_b", "score")


def cluster(matches: DataFrame, records: DataFrame | None = None) -> DataFrame:
    """``rid, entity_id``: disjoint groups; with records, those without a match stand alone."""
    found = components(matches)
    if records is None:
        return found
    return records.select("rid").distinct().join(found, "rid", "left").select("rid", F.coalesce("entity_id", "rid").alias("entity_id"))


def resolve(df: DataFrame, spec: RecordSpec, comparators: Mapping[str, str], weights: Mapping[str, float], threshold: float, **blocking) -> DataFrame:
    """``rid, entity_id`` from raw records: standardise, block, compare, classify, partition."""
    result = blocker.block(df, spec, **blocking)
    whole = normalise(df, spec.with_(prefix=None))
    return cluster(classify(compare(result.pairs(), whole, comparators), weights, threshold), whole)
