"""Sub-lists of a key's grams as index keys, so that a few wrong characters leave some in common.

Two keys share a sub-list exactly if their longest common subsequence of grams is as long as the shortest sub-list that
either of them gives.  So the lists, whose number explodes with the length, need not be made: keys meet on the rarer of
their grams and are compared.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyless.workspace import written

from . import keyed


def sublists(grams: list[str] | None, t: float) -> list[str]:
    """All lists that keep at least floor(len * t) grams (one at least), in order: what the index stands for."""
    if not grams:
        return []
    least = max(1, int(len(grams) * t))
    found, level = {tuple(grams)}, {tuple(grams)}
    while level and len(next(iter(level))) > least:
        level = {g[:i] + g[i + 1 :] for g in level for i in range(len(g))}
        found |= level
    return sorted("".join(g) for g in found)


def common(a: list[str], b: list[str]) -> int:
    """Length of the longest common subsequence."""
    row = [0] * (len(b) + 1)
    for x in a:
        before = 0
        for j, y in enumerate(b, 1):
            before, row[j] = row[j], before + 1 if x == y else max(row[j], row[j - 1])
    return row[-1]


def qgram_index(records: DataFrame, key: Column, q: int = 2, t: float = 0.8) -> DataFrame:
    rows = keyed(records, key)
    grams = F.transform(F.sequence(F.lit(1), F.greatest(F.length("key") - q + 1, F.lit(1))), lambda i: F.substr("key", i, F.lit(q)))
    least = F.greatest(F.lit(1), F.floor(F.size("grams") * F.lit(t))).cast("int")
    keys = written(rows.select("key").distinct().withColumn("grams", grams).withColumn("least", least), "keys")
    df = keys.select(F.explode(F.array_distinct("grams")).alias("gram")).groupBy("gram").agg(F.count(F.lit(1)).alias("df"))
    # a key may miss all but ``least`` of its grams, so two that meet share one of the rarest of each
    ranked = keys.select("key", "least", F.size("grams").alias("n"), F.explode("grams").alias("gram")).join(df, "gram").groupBy("key", "least", "n").agg(F.array_sort(F.collect_list(F.struct("df", "gram"))).alias("by"))
    heads = written(ranked.select("key", F.explode(F.array_distinct(F.transform(F.slice("by", F.lit(1), F.col("n") - F.col("least") + 1), lambda g: g["gram"]))).alias("gram")), "heads")
    met = heads.withColumnRenamed("key", "key_a").join(heads.withColumnRenamed("key", "key_b"), "gram").filter("key_a < key_b").select("key_a", "key_b").distinct()
    side = lambda s: keys.select(*[F.col(c).alias(f"{c}_{s}") for c in keys.columns])
    both = met.join(side("a"), "key_a").join(side("b"), "key_b").select("key_a", "key_b", "grams_a", "grams_b", F.greatest("least_a", "least_b").alias("least"))

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fits = [common(a, b) >= n for a, b, n in zip(*(batch.column(c).to_pylist() for c in ("grams_a", "grams_b", "least")), strict=True)]
            yield batch.select(["key_a", "key_b"]).filter(pa.array(fits, pa.bool_()))

    same = keys.select(F.col("key").alias("key_a"), F.col("key").alias("key_b"))
    # no more grams can be common, repeats counted, than distinct ones plus the repeats of one key
    most = F.size(F.array_intersect("grams_a", "grams_b")) + F.size("grams_a") - F.size(F.array_distinct("grams_a"))
    linked = both.filter(most >= F.col("least")).mapInArrow(check, "key_a string, key_b string").unionByName(same)
    one, two = rows.select(F.col("key").alias("key_a"), F.col("rid").alias("x")), rows.select(F.col("key").alias("key_b"), F.col("rid").alias("y"))
    pairs = linked.join(one, "key_a").join(two, "key_b").filter("x <> y")
    return pairs.select(F.least("x", "y").alias("rid_a"), F.greatest("x", "y").alias("rid_b")).distinct()
