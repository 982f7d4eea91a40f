"""Neighbourhoods, and the lowest score cut that keeps them sparse.

Two records are neighbours at a cut if a block of at least that score holds both.  For every record let its others be
sorted by the best score of a common block.  With room for r - 1 others the cut must exceed the r-th best, so the lowest
feasible cut is the least score above the largest r-th best of any record: one job instead of a bisection.  A block
with more than r records gives each member r others at its score, so its score is infeasible: such blocks go before any
pairs are made, and no block expands to more than r^2 pairs.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .blocks import BLOCK, support, viewed

NEVER = float("inf")


def cap(k: int, p: float, strict: bool = False) -> int:
    """Largest crowding allowed."""
    return math.ceil(p * k) - 1 if strict else math.floor(p * k + 1e-9)


def room(k: int, p: float | None, strict: bool = False, count_self: bool = True) -> int | None:
    """Rank r of the other record that breaks the cap; None without a cap."""
    if p is None or p > 100:
        return None
    return cap(k, p, strict) + (0 if count_self else 1)


def crowding(members: DataFrame, count_self: bool = True) -> DataFrame:
    """``rid, crowding``: distinct records that share a block with it."""
    rows = viewed(members).select(*BLOCK, "rid").distinct()
    pairs = rows.join(rows.select(*BLOCK, F.col("rid").alias("other")), BLOCK).groupBy("rid").agg(F.count_distinct("other").alias("crowding"))
    return pairs if count_self else pairs.withColumn("crowding", F.col("crowding") - 1)


def crowd_measure(members: DataFrame, agg: str = "max", count_self: bool = True) -> DataFrame:
    c = F.col("crowding")
    measure = {"max": F.max(c).cast("double"), "avg": F.avg(c), "p95": F.percentile_approx(c, 0.95, 10_000).cast("double")}[agg]
    return crowding(members, count_self).agg(F.coalesce(measure, F.lit(0.0)).alias("crowding"))


def is_sparse(members: DataFrame, k: int, p: float, agg: str = "max", strict: bool = False, count_self: bool = True) -> bool:
    value = crowd_measure(members, agg, count_self).first()[0]
    return value < p * k if strict else value <= p * k


def pair_best(blocks: DataFrame, members: DataFrame, largest: int | None = None) -> DataFrame:
    """``view, a, b, best`` (a < b): best score of a block that holds both; larger blocks are left out."""
    kept = viewed(blocks).select(*BLOCK, "cohesion", "size")
    if largest is not None:
        kept = kept.filter(F.col("size") <= largest)
    rows = viewed(members).join(kept, BLOCK).select(*BLOCK, "cohesion", "rid")
    one, two = rows.withColumnRenamed("rid", "a"), rows.select(*BLOCK, F.col("rid").alias("b"))
    return one.join(two, BLOCK).filter("a < b").groupBy("view", "a", "b").agg(F.max("cohesion").alias("best"))


def cuts(blocks: DataFrame, members: DataFrame, settings: DataFrame) -> DataFrame:
    """``setting, cut`` for rows ``setting, view, min_score, rank`` (rank null: no cap); infinity where nothing is feasible."""
    largest = settings.agg(F.max("rank"), F.count_if(F.col("rank").isNull())).first()
    scores = viewed(blocks).join(settings, "view").filter(F.col("cohesion") >= F.col("min_score"))
    floors = scores.filter(F.col("size") > F.col("rank")).groupBy("setting").agg(F.max("cohesion").alias("floor"))
    if largest[0] is None:
        worst = settings.select("setting", F.lit(None).cast("double").alias("worst"))
    else:
        best = pair_best(blocks, members, largest[0])
        both = best.select("view", "a", "best").unionByName(best.select("view", F.col("b").alias("a"), "best"))
        ranked = both.withColumn("n", F.row_number().over(Window.partitionBy("view", "a").orderBy(F.desc("best")))).filter(F.col("n") <= largest[0])
        worst = ranked.join(settings, "view").filter(F.col("rank").isNotNull() & (F.col("n") == F.greatest("rank", F.lit(1))) & (F.col("best") >= F.col("min_score"))).groupBy("setting").agg(F.max("best").alias("worst"))
    limits = settings.join(floors, "setting", "left").join(worst, "setting", "left").withColumn("limit", F.greatest("floor", "worst"))
    above = scores.select("setting", "cohesion").join(limits.select("setting", "limit"), "setting").filter(F.col("limit").isNull() | (F.col("cohesion") > F.col("limit"))).groupBy("setting").agg(F.min("cohesion").alias("least"))
    cut = F.when(F.col("rank") <= 0, NEVER).when(F.col("limit").isNull(), F.col("min_score")).otherwise(F.coalesce("least", F.lit(NEVER)))
    return limits.join(above, "setting", "left").select("setting", cut.cast("double").alias("cut"), "floor", "worst")


def cut_score(blocks: DataFrame, members: DataFrame, k: int, p: float | None, min_score: float = 0.0, method: str = "rank", agg: str = "max", strict: bool = False, count_self: bool = True) -> float:
    """The lowest score at or above ``min_score`` whose surviving blocks keep the neighbourhoods sparse; infinity if none does."""
    spark = blocks.sparkSession
    rank = room(k, p, strict, count_self)
    if rank is None:
        return float(min_score)
    if method == "rank":
        if agg != "max":
            raise ValueError("the rank formula is for the maximum; use method='curve' or 'bisect'")
        one = spark.createDataFrame([(0, 0, float(min_score), rank)], "setting int, view int, min_score double, rank int")
        return cuts(blocks, members, one).first()["cut"]
    if method == "curve":
        return _mean_cut(blocks, members, k, p, min_score, strict, count_self)
    return _bisected(blocks, members, k, p, min_score, agg, strict, count_self)


def _mean_cut(blocks: DataFrame, members: DataFrame, k: int, p: float, min_score: float, strict: bool, count_self: bool) -> float:
    """Mean crowding over the records that any block holds at ``min_score``, from running counts of pairs by score."""
    kept = viewed(blocks).filter(F.col("cohesion") >= min_score)
    n = viewed(members).join(kept.select(*BLOCK), BLOCK, "left_semi").select("rid").distinct().count()
    if not n:
        return float(min_score)
    per_score = pair_best(kept, members).groupBy("best").agg(F.count(F.lit(1)).alias("pairs"))
    upto = Window.orderBy(F.desc("best")).rowsBetween(Window.unboundedPreceding, 0)
    mean = per_score.withColumn("mean", F.sum("pairs").over(upto) * 2.0 / n + (1.0 if count_self else 0.0))
    bad = mean.filter(F.col("mean") >= p * k if strict else F.col("mean") > p * k).agg(F.max("best")).first()[0]
    if bad is None:
        return float(min_score)
    above = kept.filter(F.col("cohesion") > bad).agg(F.min("cohesion")).first()[0]
    return NEVER if above is None else above


def _bisected(blocks: DataFrame, members: DataFrame, k: int, p: float, min_score: float, agg: str, strict: bool, count_self: bool) -> float:
    """Crowding falls as the cut rises, so the distinct scores are bisected; one job a step."""
    kept = viewed(blocks).filter(F.col("cohesion") >= min_score)
    scores = kept.select("cohesion").distinct().withColumn("n", F.row_number().over(Window.orderBy("cohesion")) - 1).cache()
    low, high = 0, scores.count()
    holders = viewed(members).join(kept.select(*BLOCK), BLOCK, "left_semi").select("rid").distinct()
    if high == 0:
        return float(min_score)
    people = holders.count()

    def fits(at: int) -> bool:
        cut = scores.filter(F.col("n") == at).first()["cohesion"]
        own = viewed(members).join(kept.filter(F.col("cohesion") >= cut).select(*BLOCK), BLOCK, "left_semi")
        if agg == "avg":
            total = crowding(own, count_self).agg(F.sum("crowding"), F.count(F.lit(1))).first()
            value = ((total[0] or 0) + (people - total[1]) * (1 if count_self else 0)) / people
            return value < p * k if strict else value <= p * k
        return is_sparse(own, k, p, agg, strict, count_self)

    try:
        if fits(0):
            return float(min_score)
        while low < high:
            mid = (low + high) // 2
            if fits(mid):
                high = mid
            else:
                low = mid + 1
        return NEVER if low >= scores.count() else scores.filter(F.col("n") == low).first()["cohesion"]
    finally:
        scores.unpersist()


def outsiders(blocks: DataFrame, members: DataFrame, items: DataFrame) -> DataFrame:
    """``view, block_id, rid`` of records that hold a block's whole anchor without being in the block: none, if blocks are compact."""
    return support(blocks.select("view", "anchor") if "view" in blocks.columns else blocks.select("anchor"), items).join(viewed(members), [*BLOCK, "rid"], "left_anti")


def is_compact(blocks: DataFrame, members: DataFrame, items: DataFrame) -> bool:
    return outsiders(blocks, members, items).isEmpty()
