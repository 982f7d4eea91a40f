"""Pairs whose token sets have Jaccard similarity t or more, by prefix, length and position filters; exact."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyless.workspace import written

BUCKETS = 1 << 20
WORDS = 16


def prefix_join(items: DataFrame, t: float) -> DataFrame:
    """``rid_a, rid_b, similarity`` from ``rid, item``."""
    return sets_join(items.groupBy("rid").agg(F.collect_set("item").alias("tokens")), t)


def ordered(sets: DataFrame) -> DataFrame:
    """``tokens`` from rare to frequent, and ``sketch``: a set's parity on each of 64 * WORDS groups of tokens.

    Any order that all sets share is good for the join, so rarity is that of a token's bucket and needs no join.
    """
    bucket = F.col("item").bitwiseAND(F.lit(BUCKETS - 1))
    uses = sets.select(F.explode("tokens").alias("item")).groupBy(bucket.cast("int").alias("bucket")).agg(F.count(F.lit(1)).alias("n"))
    uses = uses.select("bucket", F.least(F.floor(F.log2("n") * 8), F.lit(255)).cast("int").alias("level")).toPandas()
    levels = np.zeros(BUCKETS, np.uint8)
    levels[uses["bucket"].to_numpy()] = uses["level"].to_numpy()

    def order(all_tokens: pd.Series) -> pd.DataFrame:
        tokens, sketches = [], []
        for x in all_tokens:
            tokens.append(x[np.lexsort((x, levels[x & (BUCKETS - 1)]))])
            odd = np.bincount((x >> 24) & (64 * WORDS - 1), minlength=64 * WORDS) & 1
            sketches.append(np.packbits(odd.astype(np.uint8)).view(np.int64))
        return pd.DataFrame({"tokens": tokens, "sketch": sketches})

    made = F.pandas_udf(order, "tokens array<bigint>, sketch array<bigint>")
    return sets.withColumn("made", made("tokens")).select("id", "made.*", "rids")


def sets_join(sets: DataFrame, t: float) -> DataFrame:
    """``rid_a, rid_b, similarity`` (rid_a < rid_b) from ``rid, tokens``, one row a rid, tokens distinct.

    Equal sets are joined once.  Two sets with so many common tokens as similarity t asks for have a first one, in the
    order from rare to frequent, with enough tokens from there on in both.  Pairs that meet on such a token are compared
    by sketch (no more groups differ in parity than tokens differ), and those that may still be similar by whole sets.
    """
    sets = sets.filter((F.size("tokens") > 0) & F.col("rid").isNotNull()).select("rid", F.sort_array("tokens").alias("tokens"))
    sets = sets.groupBy("tokens").agg(F.collect_list("rid").alias("rids"))
    sets = written(sets.select(F.monotonically_increasing_id().alias("id"), "tokens", "rids"), "different")
    sets = written(ordered(sets), "sets")
    n = F.size("tokens")
    first = F.slice("tokens", F.lit(1), (n - F.ceil(n * t - 1e-9) + 1).cast("int"))
    starts = sets.select("id", n.alias("n"), F.posexplode(first).alias("at", "item"))
    one, two = starts.toDF("a", "n_a", "at_a", "item"), starts.toDF("b", "n_b", "at_b", "item")
    need = F.ceil((F.col("n_a") + F.col("n_b")) * (t / (1 + t)) - 1e-9)
    shorter = (F.col("n_a") < F.col("n_b")) | ((F.col("n_a") == F.col("n_b")) & (F.col("a") < F.col("b")))
    enough = (F.col("n_a") - F.col("at_a") >= need) & (F.col("n_b") - F.col("at_b") >= need)
    # of a set that is the shorter one, fewer tokens can be a pair's first common one
    one = one.filter(F.col("n_a") - F.col("at_a") >= F.ceil(F.col("n_a") * (2 * t / (1 + t)) - 1e-9))
    # dealt by a once, for the distinct rows and for the first sketch
    pairs = one.join(two, "item").filter(shorter & enough).select("a", "b", "n_a", "n_b").repartition("a").distinct()
    sketches = sets.select(F.col("id").alias("a"), F.col("sketch").alias("x")), sets.select(F.col("id").alias("b"), F.col("sketch").alias("y"))
    differ = sum((F.bit_count(F.get("x", F.lit(i)).bitwiseXOR(F.get("y", F.lit(i)))) for i in range(WORDS)), F.lit(0))
    near = pairs.join(sketches[0], "a").join(sketches[1], "b").filter(differ <= F.col("n_a") + F.col("n_b") - 2 * need).select("a", "b")
    near = written(near, "near")
    both = near.join(sets.select(F.col("id").alias("a"), F.col("tokens").alias("x")), "a").join(sets.select(F.col("id").alias("b"), F.col("tokens").alias("y")), "b")
    both = both.withColumn("common", F.size(F.array_intersect("x", "y"))).withColumn("similarity", F.col("common") / (F.size("x") + F.size("y") - F.col("common")))
    found = both.filter(F.col("similarity") >= t - 1e-12).select("a", "b", "similarity")
    long = sets.select("id", F.explode("rids").alias("rid"))
    apart = found.join(long.toDF("a", "rid_x"), "a").join(long.toDF("b", "rid_y"), "b")
    apart = apart.select(F.least("rid_x", "rid_y").alias("rid_a"), F.greatest("rid_x", "rid_y").alias("rid_b"), "similarity")
    equal = long.toDF("id", "rid_a").join(long.toDF("id", "rid_b"), "id").filter("rid_a < rid_b").select("rid_a", "rid_b", F.lit(1.0).alias("similarity"))
    return apart.unionByName(equal)
