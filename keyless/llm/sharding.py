"""Two-pass external shuffle into shards, in DataFrame operations only.

Pass one scatters the rows by seeded hashes: a rendezvous hash of the id picks the shard (so one more shard
takes rows only into itself), a second hash picks one of the shard's memory-sized buckets.  Pass two holds
one bucket at a time and applies Fisher-Yates (Spark's ``shuffle(array, seed)``), then numbers the slots.

Defined cases: a null id hashes like any other value; a null text has size 1; rows of an id that repeats very
often are spread over all buckets of its shard; an empty table gives an empty result; columns of the input
come back inside the struct ``doc``, so their names cannot clash with ``size``, ``shard`` and ``slot``.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keyless.workspace import reserved

BUCKET_BYTES = 32 << 20


def text_size(text: Column) -> Column:
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + 1


def scatter(docs: DataFrame, id_col: str, size: Column, shards: int, seed: int, bucket_bytes: int) -> tuple[DataFrame, int]:
    """Pass one: every row with its shard, the shard it would have among one more, and its bucket."""
    spark = docs.sparkSession
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), F.col(f"`{id_col}`").alias("id"), size.alias("size"))
    total = rows.agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes")).first()
    per_shard = max(1, math.ceil((total["bytes"] or 0) / (shards * bucket_bytes)))
    marks = [F.xxhash64(F.lit(seed), F.lit(j), F.col("id")) for j in range(shards + 1)]
    rows = rows.withColumn("mark", F.array_max(F.array(*marks[:shards])))
    rows = rows.withColumn("shard", F.array_position(F.array(*marks[:shards]), F.col("mark")).cast("int") - 1)
    rows = rows.withColumn("grown_shard", F.when(marks[shards] > F.col("mark"), F.lit(shards)).otherwise(F.col("shard")).cast("int")).drop("mark")
    spread = F.lit(None).cast("long")
    if per_shard > 1:
        # at most 10,000 ids can each hold more than a ten-thousandth of the rows, so this side is always small
        often = rows.groupBy("id").count().filter(F.col("count") > max(1000, total["n"] // 10_000)).select(F.col("id").alias("often_id"), F.lit(True).alias("often"))
        rows = rows.join(F.broadcast(often), F.col("id").eqNullSafe(F.col("often_id")), "left").drop("often_id")
        spread = F.when(F.col("often"), F.monotonically_increasing_id())
    rows = rows.withColumn("bucket", F.pmod(F.xxhash64(F.lit(seed + 1), F.col("id"), spread), F.lit(per_shard)).cast("int")).drop("often")
    return rows, shards * per_shard


def shuffle_shards(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shards: int = 8, seed: int = 20_117, bucket_bytes: int = BUCKET_BYTES, size: Column | None = None, tie: Column | None = None) -> DataFrame:
    """Rows ``doc, size, shard, grown_shard, slot``: slots of a shard run from 0 without gaps, in shuffled order."""
    size = text_size(F.col(f"`{text_col}`")) if size is None else size
    rows, buckets = scatter(docs, id_col, size, shards, seed, bucket_bytes)
    tie = F.lit(0) if tie is None else tie
    width = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), min(buckets, 100_000))
    counts = rows.groupBy("shard", "bucket").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("shard", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first_slot"))
    held = (
        rows.withColumn("order", F.xxhash64(F.lit(seed + 2), F.col("id")))
        .withColumn("tie", tie)
        .repartition(width, "shard", "bucket")
        .sortWithinPartitions("shard", "bucket", "order", "id", "size", "tie")
        .groupBy("shard", "bucket")
        .agg(F.collect_list(F.struct("doc", "size", "grown_shard")).alias("held"))
        .sortWithinPartitions("shard", "bucket")
        .select("shard", "bucket", F.shuffle("held", F.lit(seed)).alias("held"))
    )
    return (
        held.join(offsets, ["shard", "bucket"])
        .select("shard", "first_slot", F.posexplode("held").alias("place", "row"))
        .select("row.doc", "row.size", "shard", "row.grown_shard", (F.col("first_slot") + F.col("place")).cast("long").alias("slot"))
    )


def write_shards(shuffled: DataFrame, path: str, shards: int = 8) -> None:
    """Write one folder per shard; within each file rows follow the slots.  Buckets are not moved again."""
    shuffled.sortWithinPartitions("shard", "slot").select("shard", "slot", "grown_shard", "size", "doc").write.partitionBy("shard").mode("overwrite").parquet(path)


def op4_two_pass_shuffle(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    text = F.col("doc.text")
    crc = F.crc32(F.coalesce(text, F.lit("")).cast("binary"))
    placed = shuffle_shards(docs, tie=crc)
    path = reserved(spark, "shards")
    write_shards(placed, path)
    shards = spark.read.schema(placed.schema).parquet(path)
    return shards.select("doc.doc_id", text_size(text).alias("size"), crc.alias("text_crc32"), F.lit("key").alias("law"), "shard", "slot", "grown_shard")
