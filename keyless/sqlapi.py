"""Functions for users of SQL: grams, gram sub-lists, suffixes as tables, and Jaro-Winkler as a function."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .baselines.qgram_index import sublists
from .functions.similarity import jaro_winkler


class Qgrams:
    def eval(self, value: str, q: int):
        if value is not None:
            for i in range(max(1, len(value) - q + 1)):
                yield i, value[i : i + q]


class GramSublists:
    def eval(self, value: str, q: int, t: float):
        if value is not None:
            for part in sublists([value[i : i + q] for i in range(max(1, len(value) - q + 1))], t):
                yield (part,)


class Suffixes:
    def eval(self, value: str, least: int):
        if value is not None:
            for i in range(max(1, len(value) - least + 1)):
                yield (value[i:],)


def register(spark: SparkSession) -> None:
    """``qgrams(value, q)``, ``gram_sublists(value, q, t)``, ``suffixes(value, least)`` and ``jaro_winkler(a, b)``."""
    spark.udtf.register("qgrams", udtf(Qgrams, returnType="place int, gram string"))
    spark.udtf.register("gram_sublists", udtf(GramSublists, returnType="part string"))
    spark.udtf.register("suffixes", udtf(Suffixes, returnType="suffix string"))
    spark.udf.register("jaro_winkler", jaro_winkler)
