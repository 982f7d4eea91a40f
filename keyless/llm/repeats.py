"""Repeated passages by bucket-pointer refinement of suffixes.

Every byte covered by a string of ``length`` bytes that also starts somewhere else is found, across all texts.

1. Initial buckets.  In each window of ``length`` bytes the least hash of its ``GRAM``-byte grams names the window's
   anchor; equal windows have equal anchors at equal offsets, so a window belongs to the bucket of its anchor's gram.
   Windows of one anchor are a run of starts, so a text gives about two rows per ``length - GRAM`` bytes.  Grams that
   occur once are done.
2. Contexts.  Each anchor also has a hash of all bytes its run of windows covers.  Equal contexts are one member of a
   bucket that counts for all; a bucket with one context is done without its bytes being looked at.
3. Refinement.  The suffixes below the members of a bucket start in buckets of eight bytes.  A suffix's bucket for
   twice as many bytes is named by its own bucket and by the bucket of the suffix that many bytes further on, and each
   round builds on the buckets of the round before, until the names stand for ``length`` bytes.  Suffixes alone in
   their bucket leave, and so do all windows that hold them.
4. A bucket of more than ``most_listed`` contexts is not held in one task: it is split by the buckets of the bytes that
   follow or precede what its members share, over and over, until its parts are small or windows are told apart.

Texts that occur twice or more are whole repeats; one copy of them takes part in the search.

Defined cases: a null text is empty; texts shorter than ``length`` have no repeats; overlapping occurrences within
one text count; repeated rows are copies of each other; an empty table gives an empty result; very long texts are
worked through in slices; other columns are not read.  Buckets and contexts are named by 64-bit hashes.
"""

from __future__ import annotations

import hashlib
from functools import cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keyless.workspace import small_batches, written

LENGTH = 200
GRAM = 64
CHUNK_BITS = 20
FIRST = 8
BLOCK_ROWS = 8_000
MOST_LISTED = 20_000
TEXTS_SEEN = 200_000
SALT_ROWS = 100_000


@cache
def tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Random values of bytes, powers of an odd base modulo 2^64 and of its inverse."""
    size, base = (1 << CHUNK_BITS) + 1, 0x9E3779B97F4A7C15 | 1
    values = np.random.default_rng(9001).integers(0, 2**64, 256, dtype=np.uint64)
    with np.errstate(over="ignore"):
        powers = np.cumprod(np.r_[np.uint64(1), np.full(size, base, np.uint64)], dtype=np.uint64)
        inverse = np.cumprod(np.r_[np.uint64(1), np.full(size, pow(base, -1, 2**64), np.uint64)], dtype=np.uint64)
    return values, powers, inverse


def span_hashes(data: np.ndarray):
    """A function of starts and ends that gives the hashes of those spans of the bytes."""
    values, powers, inverse = tables()
    with np.errstate(over="ignore"):
        sums = np.cumsum(np.r_[np.uint64(0), values[data] * powers[: len(data)]], dtype=np.uint64)

    def of(starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            h = (sums[ends] - sums[starts]) * inverse[starts]
            h = (h ^ (h >> np.uint64(31))) * np.uint64(0xD6E8FEB86659FD93)
            return h ^ (h >> np.uint64(32))

    return of


def sliding_least(keys: np.ndarray, width: int) -> np.ndarray:
    step, least = 1, keys
    while step * 2 <= width:
        least = np.minimum(least[:-step], least[step:])
        step *= 2
    rest = width - step
    return np.minimum(least[: len(least) - rest], least[rest:]) if rest else least


def anchors(parts: list[tuple[int, int, bytes]], length: int) -> list[np.ndarray]:
    """``(text, offset of the part, bytes)`` to columns ``hash, text, position, low, high, context``: low and high bound the windows' offsets from the anchor."""
    data = np.frombuffer(b"".join(p[2] for p in parts), np.uint8)
    sizes = np.array([len(p[2]) for p in parts])
    ends = np.cumsum(sizes)
    hashes = span_hashes(data)
    grams = np.arange(len(data) - GRAM + 1)
    h = hashes(grams, grams + GRAM)
    keys = (h >> np.uint64(CHUNK_BITS) << np.uint64(CHUNK_BITS)) | np.arange(len(h), dtype=np.uint64)
    least = sliding_least(keys, length - GRAM + 1)
    part = np.repeat(np.arange(len(parts)), sizes)[: len(least)]
    starts = np.flatnonzero(np.arange(len(least)) + length <= ends[part])
    at = (least[starts] & np.uint64((1 << CHUNK_BITS) - 1)).astype(np.int64)
    first = np.flatnonzero(np.diff(at, prepend=-1))
    last = np.r_[first[1:], len(at)] - 1
    at, low, high = at[first], starts[first], starts[last]
    own = part[low]
    texts, offsets = np.array([p[0] for p in parts], np.int64), np.array([p[1] for p in parts], np.int64)
    with np.errstate(over="ignore"):
        context = hashes(low, high + length) * np.uint64(0x9FB21C651E98DF25) + ((at - low) * 4096 + (high - low)).astype(np.uint64)
    return [h[at].view(np.int64), texts[own], at - (ends - sizes)[own] + offsets[own], low - at, high - at, context.view(np.int64)]


def chunks(texts: list[tuple[int, bytes]], length: int):
    """Lists of parts of at most 2^CHUNK_BITS bytes together; long texts are sliced so that no window is lost."""
    most, held, size = 1 << CHUNK_BITS, [], 0
    for mark, data in texts:
        for at in range(0, max(1, len(data) - length + 1), most - length + 1):
            piece = data[at : at + most]
            if size + len(piece) > most:
                yield held
                held, size = [], 0
            held.append((mark, at, piece))
            size += len(piece)
    if held:
        yield held


def listed(docs: DataFrame, length: int) -> DataFrame:
    """``hash, mark, position, low, high, context, listed`` of anchors whose gram occurs at two places or more."""

    def scan(batches):
        seen: set[int] = set()
        for batch in batches:
            texts = []
            for mark, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if mark in seen:
                    continue
                if len(seen) < TEXTS_SEEN:
                    seen.add(mark)
                texts.append((mark, data))
            for parts in chunks(texts, length):
                h, mark, position, low, high, context = anchors(parts, length)
                yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(mark), pa.array(position), pa.array(low.astype(np.int32)), pa.array(high.astype(np.int32)), pa.array(context)], ["hash", "mark", "position", "low", "high", "context"])

    rows = docs.filter(F.octet_length("data") >= length).select("mark", "data").mapInArrow(scan, "hash long, mark long, position long, low int, high int, context long")
    whole = Window.partitionBy("hash")
    place = F.struct("mark", "position")
    rows = rows.repartition("hash").withColumn("one", F.min(place).over(whole)).withColumn("other", F.max(place).over(whole)).withColumn("listed", F.count(F.lit(1)).over(whole))
    return rows.filter("one <> other").drop("one", "other").dropDuplicates(["hash", "mark", "position", "low", "high"])


def named(names: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bucket numbers of the names, and whether the bucket has other members."""
    codes, _ = pd.factorize(names)
    return codes, np.bincount(codes)[codes] > 1


def repeated_windows(rows: np.ndarray, first: np.ndarray, last: np.ndarray, length: int) -> np.ndarray:
    """Flags (row, start): is the window of ``length`` bytes equal to another one?

    ``rows`` are bytes, in which windows start from column ``first`` to column ``last`` of each row.
    """
    width = rows.shape[1]
    columns = np.arange(width)
    inside = (columns >= first[:, None]) & (columns < (last + length)[:, None])
    ends = np.cumsum(inside, axis=1)[:, -1] + first  # one after the last byte that counts
    pointer = np.full(rows.shape, -1, np.int64)
    alive = inside & (columns + FIRST <= ends[:, None])
    grams = np.lib.stride_tricks.sliding_window_view(np.pad(rows, ((0, 0), (0, FIRST - 1))), FIRST, axis=1)
    pointer[alive], several = named(np.ascontiguousarray(grams[alive]).view(np.uint64).ravel())
    alive[alive] = several
    size = FIRST

    def join(alive: np.ndarray, ahead: int) -> tuple[np.ndarray, np.ndarray]:
        """Buckets named by a suffix's own bucket and by that of the suffix some bytes further on."""
        both = np.zeros_like(alive)
        both[:, : width - ahead] = alive[:, : width - ahead] & alive[:, ahead:]
        row, column = np.nonzero(both)
        out = np.full(rows.shape, -1, np.int64)
        codes, several = named(pointer[row, column] * (pointer.max() + 1) + pointer[row, column + ahead])
        out[row, column] = codes
        both[row, column] = several
        return out, both

    while size * 2 <= length:
        pointer, alive = join(alive, size)
        size *= 2
    if size < length:
        pointer, alive = join(alive, length - size)
    return alive & (columns <= last[:, None])


def _runs(table: pa.Table, length: int) -> pa.RecordBatch:
    """Runs of repeated windows of some buckets, as offsets from the anchor."""
    reach = length - GRAM
    low, first, last = (table.column(c).to_numpy().astype(np.int64) for c in ("low", "first", "last"))
    rows = np.zeros((table.num_rows, reach + length), np.uint8)
    for at, data in enumerate(table.column("data").to_pylist()):
        rows[at, reach + low[at] : reach + low[at] + len(data)] = np.frombuffer(data, np.uint8)
    flags = repeated_windows(rows, reach + first, reach + last, length)
    own = np.arange(reach + length)
    flags |= ((table.column("n").to_numpy() > 1)[:, None]) & (own >= (reach + first)[:, None]) & (own <= (reach + last)[:, None])
    edges = np.diff(np.pad(flags.astype(np.int8), ((0, 0), (1, 1))), axis=1)
    row, start = np.nonzero(edges == 1)
    _, end = np.nonzero(edges == -1)
    take = pa.array(row)
    return pa.RecordBatch.from_arrays([*(table.column(c).combine_chunks().take(take) for c in ("hash", "context", "listed")), pa.array(start - reach, pa.int32()), pa.array(end - 1 - reach, pa.int32())], ["hash", "context", "listed", "first", "last"])


RUN = "hash long, context long, listed long, first int, last int"


def searched(members: DataFrame, length: int) -> DataFrame:
    """``RUN`` rows of buckets (``bucket``) that a task can hold, some thousand members at a time."""

    def search(batches):
        held: list[pa.RecordBatch] = []
        rows = 0
        for batch in batches:
            if batch.num_rows:
                held.append(batch)
                rows += batch.num_rows
            if rows >= BLOCK_ROWS:
                table = pa.Table.from_batches(held).combine_chunks()
                b = table.column("bucket").to_numpy()
                cut = int(np.flatnonzero(b != b[-1])[-1]) + 1 if (b != b[-1]).any() else 0
                if cut:
                    yield _runs(table.slice(0, cut), length)
                held = table.slice(cut).to_batches()
                rows -= cut
        if rows:
            yield _runs(pa.Table.from_batches(held).combine_chunks(), length)

    thin = members.select("bucket", "hash", "context", "listed", "n", "low", "first", "last", "data")
    return thin.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(search, RUN)


def split(members: DataFrame, length: int) -> DataFrame:
    """Members of large buckets in the buckets of the bytes next to what they share.

    Members share ``before`` bytes ahead of the anchor and ``after`` bytes from it on.  Of the ``rest`` of a window,
    half or more lies ahead of these, or more than the other half behind them: a window goes to one of the two sides.
    """
    rest, half = F.lit(length) - F.col("before") - F.col("after"), F.ceil((F.lit(length) - F.col("before") - F.col("after")) / 2).cast("int")
    rows = members.withColumns({"half": half, "more": (rest - half + 1).cast("int")})
    anchor = -F.col("low")  # place of the anchor in the bytes of the context
    ahead, behind = -F.col("before") - F.col("half"), F.col("after") + F.col("more")
    left = rows.filter(F.col("first") <= ahead).select(
        F.xxhash64("bucket", F.lit("ahead"), F.substring("data", anchor + ahead + 1, F.col("half"))).alias("bucket"),
        "hash", "context", "listed", "n", "low", "first", F.least("last", ahead).alias("last"), "data", (F.col("before") + F.col("half")).alias("before"), "after",
    )
    right = rows.filter(F.col("last") > ahead).select(
        F.xxhash64("bucket", F.lit("behind"), F.substring("data", anchor + F.col("after") + 1, F.col("more"))).alias("bucket"),
        "hash", "context", "listed", "n", "low", F.greatest("first", ahead + 1).alias("first"), "last", "data", "before", behind.alias("after"),
    )
    return left.unionByName(right)


def repeated_runs(occurrences: DataFrame, texts: DataFrame, length: int, most_listed: int) -> DataFrame:
    """``mark, start, end``: byte runs covered by repeated windows."""
    place = F.min(F.struct("mark", "position"))
    contexts = occurrences.groupBy("hash", "context").agg(F.count(F.lit(1)).alias("n"), place.alias("place"), *[F.first(c).alias(c) for c in ("low", "high", "listed")])
    contexts = written(contexts.withColumn("kinds", F.count(F.lit(1)).over(Window.partitionBy("hash"))), "contexts")
    parts = [contexts.filter("kinds = 1").select("hash", "context", "listed", F.col("low").alias("first"), F.col("high").alias("last"))]
    several = contexts.filter("kinds > 1").select("hash", "context", "listed", "n", "low", "high", "kinds", F.col("place.mark").alias("of"), F.col("place.position").alias("position"))
    data = F.expr(f"substring(data, int(position + low) + 1, high - low + {length})")
    members = several.join(texts.hint("merge"), F.col("of") == F.col("mark")).select(
        F.col("hash").alias("bucket"), "hash", "context", "listed", "n", "low", F.col("low").alias("first"), F.col("high").alias("last"), data.alias("data"), F.lit(0).alias("before"), F.lit(GRAM).alias("after"), "kinds"
    )
    members = written(members, "members")
    while True:
        parts.append(searched(members.filter(F.col("kinds") <= most_listed), length))
        large = members.filter(F.col("kinds") > most_listed)
        if large.isEmpty():
            break
        members = split(large, length)
        sizes = written(members.groupBy("bucket").agg(F.count(F.lit(1)).alias("kinds"), F.sum("n").alias("all")).select(F.col("bucket").alias("of"), "kinds", "all"), "sizes")
        members = written(members.join(sizes.filter("all > 1"), F.col("bucket") == F.col("of")).drop("of", "all"), "members")
        told = F.col("before") + F.col("after") >= length  # all bytes of the one window left are shared: its bucket decides
        parts.append(members.filter(told).select("hash", "context", "listed", "first", "last"))
        members = members.filter(~told)
    runs = parts[0]
    for p in parts[1:]:
        runs = runs.unionByName(p)
    salts = F.ceil(F.col("listed") / SALT_ROWS).cast("int")
    runs = written(runs, "runs").withColumn("salt", F.explode(F.sequence(F.lit(0), salts - 1))).drop("listed")
    placed = occurrences.select("hash", "context", "mark", "position", F.pmod(F.xxhash64("mark", "position"), salts).cast("int").alias("salt"))
    return placed.join(runs, ["hash", "context", "salt"]).select("mark", (F.col("position") + F.col("first")).alias("start"), (F.col("position") + F.col("last") + length).alias("end"))


def merge(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Overlapping and touching runs joined."""
    order = np.argsort(starts, kind="stable")
    starts, reach = starts[order], np.maximum.accumulate(ends[order])
    heads = np.flatnonzero(np.r_[True, starts[1:] > reach[:-1]])
    return starts[heads], reach[np.r_[heads[1:], len(starts)] - 1]


def find_repeated(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, most_listed: int = MOST_LISTED) -> DataFrame:
    """Rows ``doc_id, n_bytes, n_removed, n_spans, kept_sha256, spans`` (``spans``: starts and ends, null where nothing or all is removed)."""
    if length <= GRAM:
        raise ValueError(f"length must exceed {GRAM}")
    small_batches(docs.sparkSession)
    data = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit("")).cast("binary")
    keyed = docs.select(F.col(f"`{id_col}`").alias("doc_id"), data.alias("data")).withColumn("mark", F.xxhash64("data"))
    thin = written(keyed.select("doc_id", "mark", F.octet_length("data").cast("long").alias("n_bytes"), F.sha2("data", 256).alias("sha")), "digests")
    occurrences = written(listed(keyed, length), "occurrences")
    wanted = thin.join(occurrences.select("mark").distinct(), "mark", "left_semi").groupBy("mark").agg(F.min("doc_id").alias("wanted_id"))
    wanted = written(wanted.select(F.col("mark").alias("wanted"), "wanted_id"), "wanted")
    # the same exchange at every size: a broadcast that fits small inputs only would hide what large ones move
    texts = keyed.join(wanted.hint("merge"), (F.col("mark") == F.col("wanted")) & F.col("doc_id").eqNullSafe(F.col("wanted_id")), "left_semi").select("mark", "data")
    texts = written(texts.dropDuplicates(["mark"]), "texts")
    runs = repeated_runs(occurrences, texts, length, most_listed).groupBy("mark").agg(F.collect_list("start").alias("starts"), F.collect_list("end").alias("ends"))

    def keep(batches):
        for batch in batches:
            out: list[list] = [[] for _ in range(5)]
            for mark, data, starts, ends in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                first, last = merge(np.array(starts), np.array(ends))
                digest, at = hashlib.sha256(), 0
                for a, b in zip(first.tolist(), last.tolist(), strict=True):
                    digest.update(data[at:a])
                    at = b
                digest.update(data[at:])
                for column, value in zip(out, (mark, int((last - first).sum()), len(first), digest.hexdigest(), [{"start": a, "end": b} for a, b in zip(first.tolist(), last.tolist(), strict=True)]), strict=True):
                    column.append(value)
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], ["mark", "n_removed", "n_spans", "kept_sha256", "spans"])

    found = texts.join(runs, "mark").select("mark", "data", "starts", "ends").mapInArrow(keep, "mark long, n_removed long, n_spans long, kept_sha256 string, spans array<struct<start:long,end:long>>")
    found = written(found, "kept")
    copies = written(thin.filter(F.col("n_bytes") >= length).groupBy("sha").count().filter("count > 1").select(F.col("sha").alias("twice")), "copies")
    rows = thin.join(copies, F.col("sha") == F.col("twice"), "left").join(found, "mark", "left")
    gone = F.col("twice").isNotNull()
    return rows.select(
        "doc_id",
        "n_bytes",
        F.when(gone, F.col("n_bytes")).otherwise(F.coalesce("n_removed", F.lit(0))).cast("long").alias("n_removed"),
        F.when(gone, F.lit(1)).otherwise(F.coalesce("n_spans", F.lit(0))).cast("long").alias("n_spans"),
        F.when(gone, F.sha2(F.lit(""), 256)).otherwise(F.coalesce("kept_sha256", "sha")).alias("kept_sha256"),
        F.when(~gone, F.col("spans")).alias("spans"),
    )


def op9_bucket_pointer_repeats(spark, sf_dir: str) -> DataFrame:
    return find_repeated(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("spans")
