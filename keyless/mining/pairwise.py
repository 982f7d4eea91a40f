"""Support floor 2: maximal sets are maximal intersections of two records."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyless.workspace import written

from .maximality import keep_maximal

LIGHT = 256


def maximal(items: DataFrame, light: int = LIGHT) -> DataFrame:
    """``anchor`` from ``rid, item``.

    Equal bags are one set of support 2 or more, and what a third record shares with them lies in it, so only bags that
    occur once are paired.  They meet on an item that at most ``light`` of them hold.  A more frequent item is a set
    itself, and its records meet on it with a second frequent item, and so on: a pair's intersection then either holds
    a key on which the two meet or is a frequent key.  So each row of a key has at most ``light`` partners.
    """
    bags = items.select("rid", "item").distinct().groupBy("rid").agg(F.sort_array(F.collect_list("item")).alias("bag"))
    bags = written(bags.groupBy("bag").agg(F.count(F.lit(1)).alias("n")), "bags")
    found = [bags.filter("n > 1").select(F.col("bag").alias("anchor"))]
    rows = bags.filter("n = 1").select("bag", F.explode(F.transform("bag", lambda i: F.array(i))).alias("key"))
    frequent = None
    while True:
        rows = written(rows, "keys")
        uses = rows.groupBy("key").agg(F.count(F.lit(1)).alias("uses")).filter(F.col("uses") > 1)
        few, many = uses.filter(F.col("uses") <= light).select("key"), written(uses.filter(F.col("uses") > light).select("key"), "many")
        met = rows.join(few, "key")
        pairs = met.alias("x").join(met.alias("y"), (F.col("x.key") == F.col("y.key")) & (F.col("x.bag") < F.col("y.bag")))
        found.append(pairs.select(F.array_intersect("x.bag", "y.bag").alias("anchor")).distinct())
        found.append(many.select(F.col("key").alias("anchor")))
        if many.isEmpty():
            break
        if frequent is None:  # the frequent items of each bag: the others are keys of their own
            frequent = many.select(F.element_at("key", 1).alias("item"))
            held = bags.filter("n = 1").select("bag", F.explode("bag").alias("item")).join(frequent, "item").groupBy("bag").agg(F.collect_list("item").alias("ahead"))
            held = written(held, "ahead")
        rows = rows.join(many, "key").join(held, "bag").select("bag", "key", F.explode(F.filter("ahead", lambda i: i > F.element_at("key", -1))).alias("next"))
        rows = rows.select("bag", F.concat("key", F.array("next")).alias("key"))
    sets = found[0]
    for f in found[1:]:
        sets = sets.unionByName(f)
    return keep_maximal(written(sets.distinct(), "sets"))
