"""How good and how dear a blocking is."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .sources.io import run_only
from .sparsity import crowding


def _rates(found: Column, compared: Column, true: Column, possible: Column) -> list[Column]:
    zero = lambda a, b: F.coalesce(F.try_divide(a, b), F.lit(0.0))
    pc, pq = zero(found, true), zero(found, compared)
    return [pc.alias("pc"), pq.alias("pq"), zero(2.0 * found, compared + true).alias("f"), (1.0 - zero(compared, possible)).alias("rr")]


def possible_pairs(n: int, other: int | None = None) -> float:
    return float(n * other if other is not None else n * (n - 1) // 2)


def pair_quality(pairs: DataFrame, truth: DataFrame, n: int, other: int | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """``by, compared, found, true_pairs, pc, pq, f, rr``: completeness, quality, their harmonic mean, reduction.

    ``other``: size of the second source where only pairs across two sources can match.  Nothing found or compared gives 0.
    """
    true = truth.select("rid_a", "rid_b").distinct()
    total = true.agg(F.count(F.lit(1)).alias("true_pairs"))
    tagged = pairs.select(*by, "rid_a", "rid_b").distinct().join(true.withColumn("hit", F.lit(1)), ["rid_a", "rid_b"], "left")
    sums = (tagged.groupBy(*by) if by else tagged).agg(F.count(F.lit(1)).alias("compared"), F.count("hit").alias("found"))
    return sums.crossJoin(F.broadcast(total)).select(*by, "compared", "found", "true_pairs", *_rates(F.col("found"), F.col("compared"), F.col("true_pairs"), F.lit(possible_pairs(n, other))))


def summarise(runs: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Mean, sample deviation and maximum of f, and means of the rest, over the runs of each group."""
    aggs = [F.avg("f").alias("avg_f"), F.stddev_samp("f").alias("sd_f"), F.max("f").alias("max_f"), F.avg("pc").alias("avg_pc"), F.avg("pq").alias("avg_pq"), F.avg("rr").alias("avg_rr"), F.count(F.lit(1)).alias("runs")]
    return runs.groupBy(*by).agg(*aggs) if by else runs.agg(*aggs)


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds to build and run a plan whose rows are not kept."""
    began = time.perf_counter()
    run_only(make())
    return time.perf_counter() - began


def crowding_profile(members: DataFrame, count_self: bool = True) -> DataFrame:
    c = F.col("crowding")
    return crowding(members, count_self).agg(F.max(c).alias("max"), F.avg(c).alias("avg"), F.percentile_approx(c, 0.5, 10_000).alias("p50"), F.percentile_approx(c, 0.95, 10_000).alias("p95"), F.count(F.lit(1)).alias("records"))


def effort(trace: DataFrame) -> DataFrame:
    """Rounds, anchors, and the bound rounds times anchors at the smallest support."""
    return trace.groupBy("setting").agg(F.count(F.lit(1)).alias("rounds"), F.sum("anchors").alias("anchors"), (F.count(F.lit(1)) * F.max_by("anchors", -F.col("k"))).alias("bound"), F.sum("seconds").alias("seconds"))


def coverage(members: DataFrame, records: DataFrame) -> DataFrame:
    """``records, settled, singletons, share``."""
    inside = members.select("rid").distinct().withColumn("inside", F.lit(1))
    sums = records.select("rid").distinct().join(inside, "rid", "left").agg(F.count(F.lit(1)).alias("records"), F.count("inside").alias("settled"))
    return sums.select("records", "settled", (F.col("records") - F.col("settled")).alias("singletons"), F.coalesce(F.try_divide("settled", "records"), F.lit(0.0)).alias("share"))


def redundancy(members: DataFrame, keys: tuple[str, ...] = ("view", "block_id")) -> DataFrame:
    """``comparisons, pairs, redundancy``: comparisons block by block over distinct pairs."""
    rows = members.select(*keys, "rid").distinct()
    sizes = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum(F.col("n") * (F.col("n") - 1) / 2), F.lit(0.0)).cast("long").alias("comparisons"))
    one, two = rows.withColumnRenamed("rid", "a"), rows.withColumnRenamed("rid", "b")
    pairs = one.join(two, list(keys)).filter("a < b").select("a", "b").distinct().agg(F.count(F.lit(1)).alias("pairs"))
    return sizes.crossJoin(pairs).select("comparisons", "pairs", F.coalesce(F.try_divide("comparisons", "pairs"), F.lit(0.0)).alias("redundancy"))


def pairs_of(entities: DataFrame) -> DataFrame:
    """``rid, entity_id`` to all pairs of one entity."""
    one, two = entities.select("entity_id", F.col("rid").alias("rid_a")), entities.select("entity_id", F.col("rid").alias("rid_b"))
    return one.join(two, "entity_id").filter("rid_a < rid_b").select("rid_a", "rid_b")


def cluster_quality(entities: DataFrame, truth: DataFrame) -> DataFrame:
    """Pairwise precision, recall and f of a partition; counted from group sizes, so large entities cost nothing extra."""
    pairs = lambda n: (n * (n - 1) / 2).cast("long")
    sizes = lambda df, keys: df.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum(pairs(F.col("n"))), F.lit(0)).alias("p"))
    both = entities.select("rid", "entity_id").join(truth.select("rid", F.col("entity_id").alias("true_id")), "rid")
    made, true, hit = sizes(both, ["entity_id"]), sizes(both, ["true_id"]), sizes(both, ["entity_id", "true_id"])
    row = made.withColumnRenamed("p", "made").crossJoin(true.withColumnRenamed("p", "true_pairs")).crossJoin(hit.withColumnRenamed("p", "hit"))
    zero = lambda a, b: F.coalesce(F.try_divide(a, b), F.lit(0.0))
    return row.select("made", "true_pairs", "hit", zero(F.col("hit"), F.col("made")).alias("precision"), zero(F.col("hit"), F.col("true_pairs")).alias("recall"), zero(2.0 * F.col("hit"), F.col("made") + F.col("true_pairs")).alias("f"))


def profile(entities: DataFrame) -> DataFrame:
    """``size, clusters, records, pairs``: histogram of duplicate sets."""
    return entities.groupBy("entity_id").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("clusters")).select("size", "clusters", (F.col("size") * F.col("clusters")).alias("records"), (F.col("clusters") * F.col("size") * (F.col("size") - 1) / 2).cast("long").alias("pairs"))


def density(items: DataFrame) -> DataFrame:
    """``records, items, mean_items, largest_df, pair_bound``: what drives the cost of mining."""
    per_item = items.groupBy("item").agg(F.count(F.lit(1)).alias("df"))
    a = per_item.agg(F.count(F.lit(1)).alias("items"), F.max("df").alias("largest_df"), F.sum(F.col("df") * F.col("df")).alias("pair_bound"), F.sum("df").alias("rows"))
    b = items.agg(F.count_distinct("rid").alias("records"))
    return a.crossJoin(b).select("records", "items", (F.col("rows") / F.col("records")).alias("mean_items"), "largest_df", "pair_bound")
