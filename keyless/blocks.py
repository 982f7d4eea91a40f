"""Blocks: supporters of anchors, their item census, and how well a block holds together.

All tables may carry ``view``, a number that keeps searches over different record sets apart; without it there is one.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .workspace import written

BLOCK = ["view", "block_id"]


def viewed(df: DataFrame) -> DataFrame:
    return df if "view" in df.columns else df.withColumn("view", F.lit(0))


def support(anchors: DataFrame, items: DataFrame) -> DataFrame:
    """``view, block_id, rid`` of all records that hold the whole anchor."""
    sets = viewed(anchors).select("view", "anchor", F.xxhash64("anchor").alias("block_id"))
    return holders(sets, items).select(*BLOCK, "rid")


def holders(sets: DataFrame, items: DataFrame, depth: int = 3) -> DataFrame:
    """The columns of ``sets`` but ``anchor``, and ``rid`` of all records that hold the whole anchor: relational division.

    Anchors are sorted by rarity and divide together: records meet the first item of an anchor, then the items that any
    anchor has next, each step once for all anchors that begin alike.  After ``depth`` items what is left of an anchor
    is looked up in the record.  Records of equal bags divide as one.
    """
    kept = [c for c in sets.columns if c != "anchor"]
    items = items.select("rid", "item").distinct()
    df = items.groupBy("item").agg(F.count(F.lit(1)).alias("df"))
    long = sets.select("anchor").distinct().select("anchor", F.explode("anchor").alias("item"))
    ordered = long.join(df, "item").groupBy("anchor").agg(F.array_sort(F.collect_list(F.struct("df", "item"))).alias("by"))
    ordered = ordered.filter(F.size("by") == F.size("anchor")).select("anchor", F.transform("by", lambda b: b["item"]).alias("by"))
    ordered = written(ordered.join(sets, "anchor"), "anchors")
    bags = written(items.groupBy("rid").agg(F.sort_array(F.collect_list("item")).alias("bag")), "bags")
    at = bags.select("bag").distinct().select("bag", F.array().cast("array<bigint>").alias("path"))
    out = []
    for n in range(1, depth + 1):
        path = F.slice("by", 1, n - 1)
        ahead = ordered.filter(F.size("by") >= n).select(path.alias("path"), F.element_at("by", n).alias("next")).distinct()
        if n == 1:
            nodes = at.select("bag", F.explode("bag").alias("next")).join(ahead.select("next"), "next").select("bag", F.array("next").alias("path"))
        else:
            steps = ahead.groupBy("path").agg(F.collect_list("next").alias("nexts"))
            nodes = at.join(steps, "path").select("bag", "path", F.explode(F.array_intersect("nexts", "bag")).alias("next")).select("bag", F.concat("path", F.array("next")).alias("path"))
        at = written(nodes, "nodes")
        ends = ordered.filter(F.size("by") >= n if n == depth else F.size("by") == n).withColumn("path", F.slice("by", 1, n))
        rest = F.slice("by", n + 1, F.greatest(F.size("by") - n, F.lit(0)))
        out.append(ends.join(at, "path").filter(F.size(F.array_except(rest, "bag")) == 0).select(*kept, "bag"))
    found = out[0]
    for o in out[1:]:
        found = found.unionByName(o)
    return found.join(bags, "bag").select(*kept, "rid")


def form(mined: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``view, anchor, rids`` to blocks and members; a block needs two records."""
    rows = viewed(mined).filter(F.size("rids") >= 2).withColumn("block_id", F.xxhash64("anchor"))
    return rows.select(*BLOCK, "anchor", F.size("anchor").alias("anchor_len"), F.size("rids").alias("size")), rows.select(*BLOCK, F.explode("rids").alias("rid"))


def blocks_of(members: DataFrame) -> DataFrame:
    """``rid`` and the blocks that it is in."""
    return members.groupBy("rid").agg(F.sort_array(F.collect_set("block_id")).alias("blocks"))


def candidate_pairs(members: DataFrame, records: DataFrame | None = None, source_col: str = "src", keys: tuple[str, ...] = ()) -> DataFrame:
    """Distinct ``rid_a, rid_b`` that share a block; with records of two sources, pairs across them only."""
    keys_ = [*keys, *[c for c in BLOCK if c in members.columns]]
    rows = members.select(*keys_, "rid")
    if records is not None:
        rows = rows.join(records.select("rid", F.col(source_col).alias("src")), "rid")
    src = ["src"] if records is not None else []
    one, two = rows.select(*keys_, F.col("rid").alias("rid_a"), *[F.col(c).alias("src_a") for c in src]), rows.select(*keys_, F.col("rid").alias("rid_b"), *[F.col(c).alias("src_b") for c in src])
    pairs = one.join(two, keys_).filter("rid_a < rid_b")
    if src:
        pairs = pairs.filter("src_a <> src_b")
    return pairs.select(*keys, "rid_a", "rid_b").distinct()


def disjoint(blocks: DataFrame, members: DataFrame) -> DataFrame:
    """Members with each record in its most cohesive block only."""
    best = Window.partitionBy("view", "rid").orderBy(F.desc("cohesion"), "block_id")
    return viewed(members).join(viewed(blocks).select(*BLOCK, "cohesion"), BLOCK).withColumn("n", F.row_number().over(best)).filter("n = 1").select(*BLOCK, "rid")


def census(members: DataFrame, items: DataFrame) -> DataFrame:
    """``view, block_id, item``: how many members hold the item, how often, and the block's size."""
    sizes = members.groupBy(*BLOCK).agg(F.count(F.lit(1)).alias("size"))
    held = members.join(items.select("rid", "item", "occ"), "rid").groupBy(*BLOCK, "item").agg(F.count(F.lit(1)).alias("holders"), F.sum("occ").alias("tf"))
    return held.join(sizes, BLOCK)


def information(census_: DataFrame, lexicon: DataFrame, n: int) -> DataFrame:
    """Add ``info`` = weight * ln(1 + occurrences) * ln(N / df) and whether the item is shared by all members."""
    info = F.col("weight") * F.log1p(F.col("tf").cast("double")) * F.log(F.lit(float(n)) / F.col("df"))
    return census_.join(lexicon.select("item", "group", "gram", "weight", "df"), "item").withColumn("info", info).withColumn("shared", F.col("holders") == F.col("size"))


def cohesion(informed: DataFrame, near: DataFrame | None = None) -> DataFrame:
    """``view, block_id, cohesion``: weighted share of shared items, near items counting by their nearness.

    Where all weights are 0 (items that every record holds) the plain share of items counts.
    """
    rows = informed if near is None else informed.join(near, [*BLOCK, "item"], "left")
    nearness = F.lit(0.0) if near is None else F.coalesce("nearness", F.lit(0.0))
    credit = F.when(F.col("shared"), 1.0).otherwise(nearness)
    sums = rows.groupBy(*BLOCK).agg(F.sum(F.col("info") * credit).alias("a"), F.sum("info").alias("b"), F.sum(credit).alias("c"), F.count(F.lit(1)).alias("d"))
    return sums.select(*BLOCK, F.when(F.col("b") > 0, F.col("a") / F.col("b")).otherwise(F.col("c") / F.col("d")).alias("cohesion"))


def jaccard(census_: DataFrame) -> DataFrame:
    """``view, block_id, cohesion``: shared items over all items."""
    return census_.groupBy(*BLOCK).agg((F.sum((F.col("holders") == F.col("size")).cast("int")) / F.count(F.lit(1))).alias("cohesion"))


def user_score(informed: DataFrame, score: Callable[[pd.DataFrame], float]) -> DataFrame:
    """``view, block_id, cohesion`` by a function of the block's items (holders, tf, size, info, group, gram, shared)."""

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"view": [frame["view"].iloc[0]], "block_id": [frame["block_id"].iloc[0]], "cohesion": [float(score(frame))]})

    return informed.groupBy(*BLOCK).applyInPandas(one, "view int, block_id bigint, cohesion double")


def upper_bound(informed: DataFrame, leftovers: DataFrame) -> DataFrame:
    """``view, block_id, bound``: cohesion if every leftover that may be near were fully near."""
    rows = informed.join(leftovers.select(*BLOCK, "item").distinct().withColumn("may", F.lit(True)), [*BLOCK, "item"], "left")
    credit = (F.col("shared") | F.coalesce("may", F.lit(False))).cast("double")
    sums = rows.groupBy(*BLOCK).agg(F.sum(F.col("info") * credit).alias("a"), F.sum("info").alias("b"), F.sum(credit).alias("c"), F.count(F.lit(1)).alias("d"))
    return sums.select(*BLOCK, F.when(F.col("b") > 0, F.col("a") / F.col("b")).otherwise(F.col("c") / F.col("d")).alias("bound"))


def filter_min(blocks: DataFrame, min_score: float) -> DataFrame:
    return blocks.filter(F.col("cohesion") >= min_score)
