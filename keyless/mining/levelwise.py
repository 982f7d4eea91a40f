"""Closed sets grown item by item, all in DataFrames: a second opinion on the projected plan, and a fallback without Python."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyless.workspace import written


def maximal(items: DataFrame, k: int, max_rounds: int = 64) -> DataFrame:
    """``anchor`` and its supporters ``rids``.

    The records of a set stay rows under the set's number, so no row grows with a set's support; only what is maximal in
    the end gets its supporters as an array.  A closed set that no further item extends to support k is maximal.
    """
    items = items.select("rid", "item").distinct()
    frequent = items.groupBy("item").agg(F.count(F.lit(1)).alias("df")).filter(F.col("df") >= k).select("item")
    items = written(items.join(frequent, "item"), "items")
    grown = items.select(F.col("item").alias("set"), "rid")
    before = tops = None
    for _ in range(max_rounds):
        grown = written(grown, "grown")
        sizes = grown.groupBy("set").agg(F.count(F.lit(1)).alias("size"))
        held = grown.join(items, "rid").groupBy("set", "item").agg(F.count(F.lit(1)).alias("n"))
        counts = written(held.filter(F.col("n") >= k).join(sizes, "set"), "counts")
        closed = counts.filter("n = size").groupBy("set").agg(F.sort_array(F.collect_list("item")).alias("anchor"))
        closed = closed.groupBy("anchor").agg(F.min("set").alias("set"))  # one record set has one closure
        if before is not None:
            closed = closed.join(before, "anchor", "left_anti")
        closed = written(closed, "closed")
        before = closed.select("anchor") if before is None else before.unionByName(closed.select("anchor"))
        more = written(counts.filter("n < size").join(closed.select("set"), "set", "left_semi").select("set", "item"), "more")
        top = closed.join(more, "set", "left_anti").join(grown, "set").select("anchor", "rid")
        tops = top if tops is None else tops.unionByName(top)
        if more.isEmpty():
            break
        grown = grown.join(more, "set").join(items, ["rid", "item"]).select(F.xxhash64("set", "item").alias("set"), "rid")
    else:
        raise RuntimeError("the longest chain of closed sets exceeds max_rounds")
    return tops.groupBy("anchor").agg(F.sort_array(F.collect_list("rid")).alias("rids"))
