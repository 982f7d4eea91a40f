"""Threshold canopies: a seed gathers what is loosely similar and takes what is tightly similar out of the pool.

Seeds are taken many at a time: every record that is the least, by a seeded hash, among its tightly similar pool
members.  That gives the same kind of cover as one seed after the other in the order of the hash.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyless.workspace import written

from . import keyed
from .prefix_join import prefix_join


def classes(records: DataFrame, key: Column, q: int = 2, seed: int = 3) -> DataFrame:
    """``class, rid, grams``: records of one gram set, under the id that comes first by the canopies' hash."""
    grams = F.array_sort(F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.length("key") - q + 1, F.lit(1))), lambda i: F.substr("key", i, F.lit(q)))))
    rows = keyed(records, key).filter("rid IS NOT NULL").select("rid", grams.alias("grams")).distinct()
    first = rows.groupBy("grams").agg(F.min(F.struct(F.xxhash64(F.lit(seed), "rid").alias("h"), "rid"))["rid"].alias("class"))
    return written(rows.join(first, "grams").select("class", "rid", "grams"), "classes")


def similar(made: DataFrame, loose: float) -> DataFrame:
    """``a, b, sim`` (both directions) of classes: Jaccard of their gram sets, met on the rare grams of either."""
    grams = made.filter("class = rid").select(F.col("class").alias("rid"), F.explode("grams").alias("gram")).select("rid", F.xxhash64("gram").alias("item"))
    found = written(prefix_join(written(grams, "grams"), loose).filter(F.col("similarity") >= loose), "similar")
    one = found.select(F.col("rid_a").alias("a"), F.col("rid_b").alias("b"), F.col("similarity").alias("sim"))
    return one.unionByName(one.select(F.col("b").alias("a"), F.col("a").alias("b"), "sim"))


def canopies(ids: DataFrame, near: DataFrame, tight: float, seed: int = 3, most_rounds: int = 200) -> DataFrame:
    """``canopy, rid`` from ``rid`` and similar pairs ``a, b, sim``."""
    near = written(near, "near")
    pool = written(ids.select("rid").distinct().withColumn("h", F.xxhash64(F.lit(seed), "rid")), "pool")
    close = near.filter(F.col("sim") >= tight).select("a", "b")
    out = []
    for _ in range(most_rounds):
        if pool.isEmpty():
            break
        rivals = close.join(pool.select(F.col("rid").alias("a"), F.col("h").alias("h_a")), "a").join(pool.select(F.col("rid").alias("b"), F.col("h").alias("h_b")), "b")
        beaten = rivals.filter((F.col("h_b") < F.col("h_a")) | ((F.col("h_b") == F.col("h_a")) & (F.col("b") < F.col("a")))).select(F.col("a").alias("rid")).distinct()
        seeds = written(pool.join(beaten, "rid", "left_anti").select("rid"), "seeds")
        gathered = near.join(seeds.withColumnRenamed("rid", "a"), "a").select(F.col("a").alias("canopy"), F.col("b").alias("rid"))
        out.append(gathered.unionByName(seeds.select(F.col("rid").alias("canopy"), "rid")))
        gone = seeds.unionByName(close.join(seeds.withColumnRenamed("rid", "a"), "a").select(F.col("b").alias("rid"))).distinct()
        pool = written(pool.join(gone, "rid", "left_anti"), "pool")
    else:
        raise RuntimeError("canopies did not use up the pool")
    found = out[0] if out else ids.select(F.col("rid").alias("canopy"), "rid").limit(0)
    for o in out[1:]:
        found = found.unionByName(o)
    return found


def pairs_of(canopies_: DataFrame) -> DataFrame:
    one, two = canopies_.select("canopy", F.col("rid").alias("rid_a")), canopies_.select("canopy", F.col("rid").alias("rid_b"))
    return one.join(two, "canopy").filter("rid_a < rid_b").select("rid_a", "rid_b").distinct()


def canopy(records: DataFrame, key: Column, loose: float = 0.5, tight: float = 0.8, q: int = 2) -> DataFrame:
    """Records of one gram set are in the same canopies, and only the first of them can be a seed: classes stand for them."""
    made = classes(records, key, q)
    reps = made.filter("class = rid").select("rid")
    near = pairs_of(canopies(reps, similar(made, loose), tight))
    members = made.select("class", "rid")
    one, two = members.select(F.col("class").alias("rid_a"), F.col("rid").alias("x")), members.select(F.col("class").alias("rid_b"), F.col("rid").alias("y"))
    across = near.join(one, "rid_a").join(two, "rid_b").select(F.least("x", "y").alias("rid_a"), F.greatest("x", "y").alias("rid_b"))
    inside = members.withColumnRenamed("rid", "rid_a").join(members.withColumnRenamed("rid", "rid_b"), "class").filter("rid_a < rid_b").select("rid_a", "rid_b")
    return across.unionByName(inside)


def canopy_nearest(records: DataFrame, key: Column, gather: int = 5, remove: int = 2, least: float = 0.1, q: int = 2) -> DataFrame:
    """Nearest neighbours in the place of thresholds: a seed gathers its ``gather`` most similar and takes ``remove`` out.

    The nearest of a record are among the ``gather`` + 1 nearest of its class (it may be one of these itself), and those
    among the first records of the classes around.
    """
    from pyspark.sql import Window

    made = classes(records, key, q)
    first = made.withColumn("n", F.row_number().over(Window.partitionBy("class").orderBy("rid"))).filter(F.col("n") <= gather + 1).select(F.col("class").alias("b"), F.col("rid").alias("other"))
    own = made.filter("class = rid").select(F.col("class").alias("a"), F.col("class").alias("b"), F.lit(1.0).alias("sim")).filter(F.col("sim") >= least)
    best = similar(made, least).unionByName(own).join(first, "b").withColumn("n", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("sim"), "other"))).filter(F.col("n") <= gather + 1)
    each = made.select(F.col("class").alias("a"), "rid").join(best.select("a", "other", "sim"), "a").filter("rid <> other")
    ranked = each.withColumn("n", F.row_number().over(Window.partitionBy("rid").orderBy(F.desc("sim"), "other"))).filter(F.col("n") <= gather)
    near = ranked.select(F.col("rid").alias("a"), F.col("other").alias("b"), F.when(F.col("n") <= remove, 1.0).otherwise(0.5).alias("sim"))
    return pairs_of(canopies(keyed(records, key), near, 1.0))


def canopy_vectors(embeddings: DataFrame, loose: float = 0.5, tight: float = 0.8, id_col: str = "vec_id", vec_col: str = "embedding", block: int = 256, seed: int = 5) -> DataFrame:
    """``canopy, rid`` over dense vectors, one seed after the other in the order of a hash, and exact.

    The next ``block`` vectors of the pool are compared with all vectors at once; which of them are seeds depends on
    the block alone and is settled on the driver.  A pass over the vectors costs ``block`` products a vector, and there
    are about as many passes as seeds over ``block``: as exact canopies over vectors go, that is quadratic.
    """
    kind = "rid long, v array<double>, h long"
    rows = embeddings.select(F.col(id_col).cast("long").alias("rid"), F.col(vec_col).cast("array<double>").alias("v")).filter("rid is not null and v is not null")
    rows = written(rows.withColumn("h", F.xxhash64(F.lit(seed), "rid")), "vectors")
    spark, out, pool = embeddings.sparkSession, [], rows
    while True:
        next_ = pool.orderBy("h", "rid").limit(block).collect()  # block rows, whatever the input
        if not next_:
            break
        ids = [r["rid"] for r in next_]
        held = _unit(np.array([r["v"] for r in next_]))
        alike, gone, seeds = held @ held.T, set(), []
        for i in range(len(ids)):
            if i not in gone:
                seeds.append(i)
                gone.update(np.flatnonzero(alike[i] >= tight).tolist())
        names, own = [ids[i] for i in seeds], held[seeds]

        def gather(batches, names=names, own=own):
            for batch in batches:
                if not batch.num_rows:
                    continue
                rid = batch.column("rid").to_numpy()
                sims = _unit(batch.column("v").flatten().to_numpy().reshape(len(rid), -1)) @ own.T
                at, of = np.nonzero((sims >= loose) | (rid[:, None] == np.array(names)))
                yield pa.RecordBatch.from_arrays([pa.array(np.array(names)[of]), pa.array(rid[at]), pa.array((sims[at, of] >= tight) | (rid[at] == np.array(names)[of]))], ["canopy", "rid", "taken"])

        found = written(rows.mapInArrow(gather, "canopy long, rid long, taken boolean"), "gathered")
        out.append(found.select("canopy", "rid"))
        left = pool.join(found.filter("taken").select("rid").distinct(), "rid", "left_anti")
        pool = written(left.select("rid", "v", "h"), "pool")
    result = out[0] if out else spark.createDataFrame([], kind).select(F.col("rid").alias("canopy"), "rid")
    for o in out[1:]:
        result = result.unionByName(o)
    return result


def _unit(v: np.ndarray) -> np.ndarray:
    return v / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-300)
