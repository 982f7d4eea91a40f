"""Near items: items that not all members of a block hold, but that resemble what the others hold."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocks import BLOCK
from .functions.similarity import item_similarity

THRESHOLD = 0.80
MODES = ("representative", "exhaustive", "off")


def representative(members: DataFrame, seed: int = 7) -> DataFrame:
    """One member a block, picked by a seeded hash so that reruns agree."""
    return members.groupBy(*BLOCK).agg(F.min_by("rid", F.struct(F.xxhash64(F.lit(seed), "rid"), "rid")).alias("rid"))


def leftovers(informed: DataFrame, members: DataFrame, items: DataFrame, mode: str = "representative", seed: int = 7) -> DataFrame:
    """``view, block_id, item, group, gram, size`` of the unshared items that are looked at."""
    unshared = informed.filter(~F.col("shared")).select(*BLOCK, "item", "group", "gram", "size")
    if mode == "exhaustive":
        return unshared
    held = representative(members, seed).join(items.select("rid", "item"), "rid").select(*BLOCK, "item")
    return unshared.join(held, [*BLOCK, "item"], "left_semi")


def find(left: DataFrame, members: DataFrame, items: DataFrame, similarity: str = "jaro_winkler", threshold: float = THRESHOLD, scope: str = "group", short: bool = True) -> DataFrame:
    """``view, block_id, item, nearness``: the mean over all members of the best similarity to one of their items.

    A member that holds the item itself counts 1; a member without items in the group counts 0.
    """
    keys = [*BLOCK, "group"] if scope == "group" else BLOCK
    others = members.join(items.select("rid", F.col("group"), F.col("gram").alias("other")), "rid")
    if scope != "group":
        others = others.drop("group")
    pairs = left.join(others, keys)
    if short or similarity != "jaro_winkler":
        best = pairs.groupBy(*BLOCK, "item", "size", "rid").agg(F.max(item_similarity(similarity, F.col("gram"), F.col("other"), short)).alias("best"))
    else:  # Python works on distinct pairs of grams only
        grams = pairs.select("gram", "other").distinct().withColumn("sim", item_similarity(similarity, F.col("gram"), F.col("other"), False))
        best = pairs.join(grams, ["gram", "other"]).groupBy(*BLOCK, "item", "size", "rid").agg(F.max("sim").alias("best"))
    return best.groupBy(*BLOCK, "item").agg((F.sum("best") / F.first("size")).alias("nearness")).filter(F.col("nearness") >= threshold)
