"""Exact duplicates by minimal perfect hashing over historical distinct digests.

The index holds the distinct SHA-256 digests of the history in buckets of some ten thousand.  Each bucket has a
minimal perfect hash (cascaded bit levels: a key that is alone at its position on a level owns that bit, the rest
go to the next level; the slot is the rank of the bit) and, slot by slot, the full digest, the winner's id and
the number of rows.  A row looks its slot up and compares all bytes of the digest there: equal bytes are a
repeat of the winner, anything else is no member.  Nonmembers are grouped among themselves.

Without a history the table is its own history: the winners are then the largest ids of the table.

Defined cases: ids keep their type (whole numbers of any size, strings: the largest in their own order wins); a null
text is the empty text; a null id never wins against another id; rows that repeat both id
and text share the verdict (``deduplicate`` returns one of them); an empty table or history works; a bucket in
which one digest has a third of all rows is split over many tasks, as look-ups are independent of each other;
other columns keep out of the way in ``deduplicate``.
"""

from __future__ import annotations

import math
import string

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyless.workspace import written

BUCKET_ROWS = 20_000
GAMMA = 2.0


def normalised(text: Column) -> Column:
    return F.translate(F.coalesce(text.cast("string"), F.lit("")), string.ascii_uppercase, string.ascii_lowercase)


def digest(text: Column) -> Column:
    return F.unhex(F.sha2(normalised(text), 256))


def hashes(keys: np.ndarray, level: int) -> np.ndarray:
    """64-bit mix of the two halves of uniformly distributed digests, another one each level."""
    with np.errstate(over="ignore"):
        h = (keys[:, 1] ^ np.uint64(level * 0x9E3779B97F4A7C15 & (2**64 - 1))) * np.uint64(0xFF51AFD7ED558CCD)
        h ^= (h >> np.uint64(33)) + keys[:, 2]
        h *= np.uint64(0xC4CEB9FE1A85EC53)
        return h ^ (h >> np.uint64(29))


def build(digests: np.ndarray) -> tuple[list[int], list[np.ndarray], np.ndarray]:
    """Level sizes, level bit arrays and the slot of every key; keys are distinct rows of 32 bytes."""
    keys = digests.view("<u8").reshape(-1, 4)
    left, sizes, levels = np.arange(len(keys)), [], []
    slot, taken = np.full(len(keys), -1, np.int64), 0
    while len(left):
        size = max(64, int(GAMMA * len(left)))
        at = (hashes(keys[left], len(levels)) % np.uint64(size)).astype(np.int64)
        alone = np.bincount(at, minlength=size) == 1
        settled = alone[at]
        slot[left[settled]] = taken + np.cumsum(alone)[at[settled]] - 1
        taken += int(alone.sum())
        sizes.append(size)
        levels.append(np.packbits(alone))
        left = left[~settled]
    return sizes, levels, slot


def look_up(digests: np.ndarray, sizes: list[int], levels: list[bytes]) -> np.ndarray:
    """Slot of every key, -1 where no level claims it; a nonmember may get any slot."""
    keys = digests.view("<u8").reshape(-1, 4)
    slot, left, before = np.full(len(keys), -1, np.int64), np.arange(len(keys)), 0
    for level, (size, bits) in enumerate(zip(sizes, levels, strict=True)):
        bits = np.unpackbits(np.frombuffer(bits, np.uint8), count=int(size)).astype(bool)
        at = (hashes(keys[left], level) % np.uint64(size)).astype(np.int64)
        hit = bits[at]
        slot[left[hit]] = before + np.cumsum(bits)[at[hit]] - 1
        before += int(bits.sum())
        left = left[~hit]
    return slot


def _bytes(column: pa.ChunkedArray) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(-1, 32)


def _bucket(n: int) -> Column:
    return F.pmod(F.xxhash64("digest"), F.lit(n)).cast("int")


def index(history: DataFrame, buckets: int) -> DataFrame:
    """``doc_id, digest`` rows to one index row a bucket; ids keep their type and never pass through floats."""
    distinct = history.groupBy("digest").agg(F.max("doc_id").alias("winner"), F.count(F.lit(1)).alias("n")).withColumn("bucket", _bucket(buckets))
    kind = history.schema["doc_id"].dataType.simpleString()
    schema = f"bucket int, slots long, level_sizes array<long>, level_bits array<binary>, digests binary, winners array<{kind}>, counts array<long>"

    def make(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        keys = _bytes(table.column("digest"))
        sizes, levels, slot = build(keys)
        order = pa.array(np.argsort(slot))
        one = lambda values, kind_: pa.array([values], kind_)
        winners, counts = (table.column(c).take(order).to_pylist() for c in ("winner", "n"))
        columns = {
            "bucket": pa.array([table.column("bucket")[0].as_py()], pa.int32()), "slots": pa.array([len(keys)], pa.int64()),
            "level_sizes": one(sizes, pa.list_(pa.int64())), "level_bits": one([b.tobytes() for b in levels], pa.list_(pa.binary())),
            "digests": one(keys[order.to_numpy()].tobytes(), pa.binary()), "winners": one(winners, pa.list_(table.schema.field("winner").type)), "counts": one(counts, pa.list_(pa.int64())),
        }
        return pa.table(columns)

    return distinct.groupBy("bucket").applyInArrow(make, schema)


def match(rows: DataFrame, made: DataFrame, buckets: int) -> DataFrame:
    """``row, doc_id, digest`` rows with ``member``, and for members the slot's ``keep_id`` and ``group_size``."""
    rows = rows.withColumn("bucket", _bucket(buckets))
    loads = rows.groupBy("bucket").count().withColumn("splits", F.ceil(F.col("count") / (2 * BUCKET_ROWS)).cast("int")).drop("count")
    # the row's own number splits a bucket, so rows that share a digest or lack an id are spread as well
    keyed = rows.join(loads, "bucket").withColumn("split", F.pmod(F.xxhash64(F.lit(3), "row"), F.col("splits")).cast("int")).drop("splits", "row")
    copies = loads.join(made, "bucket", "left").withColumn("split", F.explode(F.sequence(F.lit(0), F.col("splits") - 1))).drop("splits")
    copies = copies.toDF(*copies.columns)  # columns of their own, for the cogroup
    kind, id_kind = rows.schema["doc_id"].dataType.simpleString(), made.schema["winners"].dataType.elementType.simpleString()
    schema = f"doc_id {kind}, digest binary, member boolean, keep_id {id_kind}, group_size long"

    def search(frame: pa.Table, part: pa.Table) -> pa.Table:
        frame = frame.combine_chunks()
        member = np.zeros(frame.num_rows, bool)
        slot = np.zeros(frame.num_rows, np.int64)
        found = part.num_rows and part.column("slots")[0].is_valid
        if found and frame.num_rows:
            keys = _bytes(frame.column("digest"))
            slot = look_up(keys, part.column("level_sizes")[0].as_py(), part.column("level_bits")[0].as_py())
            stored = np.frombuffer(part.column("digests")[0].as_py(), np.uint8).reshape(-1, 32)
            member = (slot >= 0) & (stored[np.maximum(slot, 0)] == keys).all(axis=1)
        at = pa.array(np.where(member, slot, 0), mask=~member)
        of = lambda name: part.column(name)[0].values.take(at) if found else pa.nulls(frame.num_rows, part.schema.field(name).type.value_type)
        return pa.table({"doc_id": frame.column("doc_id"), "digest": frame.column("digest"), "member": pa.array(member), "keep_id": of("winners"), "group_size": of("counts")})

    return keyed.groupBy("bucket", "split").cogroup(copies.groupBy("bucket", "split")).applyInArrow(search, schema)


def signatures(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``row, doc_id, digest``; the row numbers are fixed because the table is written."""
    return written(docs.select(F.monotonically_increasing_id().alias("row"), F.col(f"`{id_col}`").alias("doc_id"), digest(F.col(f"`{text_col}`")).alias("digest")), "digests")


def find_repeats(docs: DataFrame, history: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows ``doc_id, digest, keep_id, group_size, kept``; with a history, its members' winners are the history's."""
    rows = signatures(docs, id_col, text_col)
    past = rows if history is None else signatures(history, id_col, text_col)
    buckets = max(1, math.ceil(past.count() / BUCKET_ROWS))
    found = written(match(rows, index(past, buckets), buckets), "matches")
    members = found.filter("member").select("doc_id", "digest", "keep_id", "group_size")
    if history is None:
        return members.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("keep_id")))
    rest = found.filter(~F.col("member")).select("doc_id", "digest")
    groups = rest.groupBy("digest").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    fresh = rest.join(groups, "digest").select("doc_id", "digest", "keep_id", "group_size").withColumn("kept", F.col("doc_id").eqNullSafe(F.col("keep_id")))
    return members.withColumn("kept", F.lit(False)).unionByName(fresh)


def deduplicate(docs: DataFrame, history: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that stay, with all their columns."""
    verdicts = find_repeats(docs, history, id_col, text_col)
    gone = written(verdicts.filter(~F.col("kept")).select("doc_id", "digest").distinct(), "gone")
    again = written(verdicts.filter("kept").groupBy("doc_id", "digest").count().filter("count > 1").select("doc_id", "digest"), "again")
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    keyed = docs.select(row.alias("row"), F.col(f"`{id_col}`").alias("k"), digest(F.col(f"`{text_col}`")).alias("d"))
    same = lambda other: F.col("k").eqNullSafe(other["doc_id"]) & (F.col("d") == other["digest"])
    # the same exchange at every size: a broadcast that fits small inputs only would hide what large ones move
    kept = keyed.join(gone.hint("merge"), same(gone), "left_anti")
    if again.isEmpty():
        return kept.select("row.*")
    once = kept.join(again, same(again), "left_semi").dropDuplicates(["k", "d"])
    return kept.join(again, same(again), "left_anti").unionByName(once).select("row.*")


def op5_perfect_hash_dedup(spark, sf_dir: str) -> DataFrame:
    found = find_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


OP5_SQL = """
WITH t AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS norm FROM documents)
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept, sha256(norm) AS text_sha256
FROM t WINDOW w AS (PARTITION BY norm)
"""
