"""N-gram Jaccard join by filters under several global token orders.

Two documents whose shingle sets have Jaccard similarity t or more share l tokens among the first
n - ceil(t n) + l tokens of each set, under every global order of the tokens.  Candidates come from the first
order's prefixes, with an l of about a twentieth of the set, so that a shared passage alone makes no candidate, and
sets with fewer than l listed tokens leave at once; an exact bound from parity bits of the sets (each differing
token flips at most one bit) and the set sizes cut further; candidates must also share l prefix tokens under each of the
other orders, and only pairs that pass all filters get whole sets moved for verification.

Each order puts tokens that are heavy in the corpus last and breaks ties by its own seeded hash.  How heavy is
counted over all documents in 2^21 hashed counters, a table whose size does not depend on the input.  Any such
order gives exact results; the counts only make the lists short.

Copies are one set: all work is done on distinct sets.  Links inside a group need not be listed one by one:
first sets are compared with the most central member of each of their lists and with a hashed one; components of
these links are formed; then every pair of a list that still spans two components is a candidate.  So no link
between different components is lost, and a group of near copies costs about as much as it has rows.

Defined cases: null and empty texts have an empty set, link with nothing and are their own component; a text
shorter than the shingle is one shingle of all its words; repeated rows are copies; a row without an id links
like any other, its class is named by the least id there is in it (null if there is none), and ``keep_one`` drops it
for a copy that has an id; an empty table gives an empty result; columns of the input other than id and text are not read (``keep_one`` returns them all).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keyless.workspace import small_batches, written

from .components import components
from .shingles import WordHashes, mix, shingle_sets

ORDERS = 3
COUNTER_BITS = 21
PARITY_LONGS = 16
SETS_SEEN = 50_000
PART = 20


def needed(n, num: int, den: int):
    return -(-num * n // den)


def shared_least(n):
    """How many tokens of the (longer) prefixes a similar pair has in common at least."""
    return 1 + n // PART


def prefix_length(n: int, num: int, den: int) -> int:
    return n - needed(n, num, den) + shared_least(n) if n else 0


def set_mark(tokens: np.ndarray) -> int:
    """64-bit mark of a set (as a signed long): sums of two mixes of its tokens, mixed with its size."""
    with np.errstate(over="ignore"):
        a, b = mix(tokens, 71).sum(dtype=np.uint64), mix(tokens, 72).sum(dtype=np.uint64)
        return int(mix(np.array([a ^ mix(np.array([b + np.uint64(len(tokens))]), 73)[0]]), 74).view(np.int64)[0])


def parity(tokens: np.ndarray) -> list[int]:
    bits = np.bincount((mix(tokens, 75) >> np.uint64(54)).astype(np.int64), minlength=64 * PARITY_LONGS) & 1
    return np.packbits(bits.astype(np.uint8)).view("<i8").tolist()


def prefix(tokens: np.ndarray, weights: np.ndarray, order: int, num: int, den: int) -> np.ndarray:
    """The first tokens of a set under one of the orders."""
    p = prefix_length(len(tokens), num, den)
    if p >= len(tokens):
        return tokens
    heavy = weights[(tokens >> np.uint64(64 - COUNTER_BITS)).astype(np.int64)].astype(np.uint64) << np.uint64(58)
    return tokens[np.argpartition(heavy | (mix(tokens, 81 + order) >> np.uint64(6)), p - 1)[:p]]


def _texts(batch: pa.RecordBatch) -> list[bytes | None]:
    return batch.column(1).cast(pa.binary()).to_pylist()


def sets_of(docs: DataFrame, id_col: str, text_col: str, width: int) -> tuple[DataFrame, DataFrame]:
    """``doc_id, th, n, mark`` of every row (``th``: hash of the text), and ``slot, count`` of the counters that are heavy in a task."""
    kind = docs.schema[id_col].dataType.simpleString()

    def scan(batches):
        held, counters = WordHashes(), np.zeros(1 << COUNTER_BITS, np.int64)
        empty = None
        for batch in batches:
            sets = shingle_sets(_texts(batch), width, held)
            tokens = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
            if len(tokens) > 1 << 16:
                counters += np.bincount((tokens >> np.uint64(64 - COUNTER_BITS)).astype(np.int64), minlength=1 << COUNTER_BITS)
            else:
                np.add.at(counters, (tokens >> np.uint64(64 - COUNTER_BITS)).astype(np.int64), 1)
            none = pa.nulls(len(sets), pa.int64())
            empty = batch.column(0).slice(0, 0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array([len(s) for s in sets], pa.int64()), pa.array([set_mark(s) if len(s) else None for s in sets], pa.int64()), none, none], ["doc_id", "th", "n", "mark", "slot", "count"])
        if empty is not None:
            mean = counters.mean()
            heavy = np.flatnonzero(counters >= max(8, mean + 6 * np.sqrt(mean) + 4))
            none = pa.nulls(len(heavy), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.nulls(len(heavy), empty.type), none, none, none, pa.array(heavy, pa.int64()), pa.array(counters[heavy], pa.int64())], ["doc_id", "th", "n", "mark", "slot", "count"])

    text = F.col(f"`{text_col}`").cast("string")
    rows = written(docs.select(F.col(f"`{id_col}`"), text, F.xxhash64(text)).mapInArrow(scan, f"doc_id {kind}, th long, n long, mark long, slot long, count long"), "sets")
    return rows.filter("slot is null").select("doc_id", "th", "n", "mark"), rows.filter("slot is not null").select("slot", "count")


def counter_weights(heavy: DataFrame) -> np.ndarray:
    """Six-bit weights of the hashed counters: 0, or the logarithm of a heavy one's count.  At most 2^21 rows reach the driver."""
    summed = heavy.groupBy("slot").agg(F.sum("count").alias("count")).toPandas()
    weights = np.zeros(1 << COUNTER_BITS, np.uint8)
    if len(summed):
        weights[summed["slot"].to_numpy()] = np.minimum(63, np.ceil(np.log2(summed["count"].to_numpy().astype(float)))).astype(np.uint8)
    return weights


def described(docs: DataFrame, text_col: str, width: int, weights, num: int, den: int) -> DataFrame:
    """``mark, n, parity, first`` of the sets (``first``: prefix under the first order); copies met by one task are left out."""

    def scan(batches):
        held, seen = WordHashes(), set()
        for batch in batches:
            out: list[list] = [[] for _ in range(4)]
            for tokens in shingle_sets(batch.column(0).cast(pa.binary()).to_pylist(), width, held):
                if not len(tokens) or (m := set_mark(tokens)) in seen:
                    continue
                if len(seen) < SETS_SEEN:
                    seen.add(m)
                for column, value in zip(out, (m, len(tokens), parity(tokens), prefix(tokens, weights.value, 0, num, den).view(np.int64)), strict=True):
                    column.append(value)
            kinds = [pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64())]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], ["mark", "n", "parity", "first"])

    return docs.select(F.col(f"`{text_col}`").cast("string")).mapInArrow(scan, "mark long, n long, parity array<long>, first array<long>")


def sizes_fit(a: Column, b: Column, num: int, den: int) -> Column:
    return F.least(a, b) * den >= F.greatest(a, b) * num


def shared_least_of(n: Column) -> Column:
    return 1 + F.floor(n / PART)


def parity_fits(num: int, den: int) -> Column:
    """Over ``parity_a, parity_b, n_a, n_b``: false only if the sets are not similar."""
    differ = sum((F.bit_count(F.col("parity_a")[k].bitwiseXOR(F.col("parity_b")[k])) for k in range(1, PARITY_LONGS)), F.bit_count(F.col("parity_a")[0].bitwiseXOR(F.col("parity_b")[0])))
    return differ * (num + den) <= (F.col("n_a") + F.col("n_b")) * (den - num)


def ends_of(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("a").alias("end")).unionByName(pairs.select(F.col("b").alias("end"))).distinct()


def may_be_similar(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs ``a, b`` whose parity bits differ little enough."""
    pairs = written(pairs, "pairs")
    wanted = written(ends_of(pairs), "ends")
    one = sets.select("mark", "n", "parity").join(wanted, F.col("mark") == F.col("end"), "left_semi").dropDuplicates(["mark"])
    side = lambda s: one.select(*[F.col(c).alias(f"{c}_{s}") for c in one.columns])
    both = pairs.join(side("a"), F.col("a") == F.col("mark_a")).join(side("b"), F.col("b") == F.col("mark_b"))
    return both.filter(parity_fits(num, den)).select("a", "b")


def verified(pairs: DataFrame, docs: DataFrame, marks: DataFrame, weights, id_col: str, text_col: str, width: int, num: int, den: int) -> DataFrame:
    """Pairs that share enough prefix tokens under every other order, and whose whole sets, moved for these pairs only, reach the threshold."""
    pairs = written(pairs, "candidates")
    ends = written(ends_of(pairs), "ends")
    wanted = written(marks.join(ends, F.col("mark") == F.col("end")).groupBy("mark").agg(F.min(F.struct("doc_id", "th")).alias("w")).select(F.col("w.doc_id").alias("wanted_id"), F.col("w.th").alias("wanted_th")).distinct(), "wanted")
    texts = docs.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{text_col}`").cast("string").alias("text")).withColumn("th", F.xxhash64("text"))
    texts = texts.join(wanted.hint("merge"), (F.col("th") == F.col("wanted_th")) & F.col("id").eqNullSafe(F.col("wanted_id")), "left_semi").select("text")

    def scan(batches):
        held = WordHashes()
        kinds = [pa.int64(), pa.list_(pa.int64()), *[pa.list_(pa.int64())] * (ORDERS - 1)]
        for batch in batches:
            sets = [s for s in shingle_sets(batch.column(0).cast(pa.binary()).to_pylist(), width, held) if len(s)]
            columns = [[set_mark(s) for s in sets], [s.view(np.int64) for s in sets], *([prefix(s, weights.value, k, num, den).view(np.int64) for s in sets] for k in range(1, ORDERS))]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["mark", "tokens", *(f"p{k}" for k in range(1, ORDERS))])

    schema = "mark long, tokens array<long>" + "".join(f", p{k} array<long>" for k in range(1, ORDERS))
    # an id that stands on several rows brings several sets; only the wanted ones are kept
    sets = written(texts.mapInArrow(scan, schema).join(ends, F.col("mark") == F.col("end"), "left_semi").dropDuplicates(["mark"]), "whole_sets")
    sets = sets.withColumn("n", F.size("tokens"))
    side = lambda s, *names: sets.select(*[F.col(c).alias(f"{c}_{s}") for c in ("mark", *names)])
    joined = lambda rows, *names: rows.join(side("a", *names), F.col("a") == F.col("mark_a")).join(side("b", *names), F.col("b") == F.col("mark_b"))
    orders = [f"p{k}" for k in range(1, ORDERS)]
    both = joined(pairs, "n", *orders)
    for p in orders:
        both = both.filter(F.size(F.array_intersect(f"{p}_a", f"{p}_b")) >= shared_least_of(F.least("n_a", "n_b")))
    both = joined(written(both.select("a", "b"), "passed"), "tokens")
    shared = F.size(F.array_intersect("tokens_a", "tokens_b"))
    return both.filter(shared * (num + den) >= (F.size("tokens_a") + F.size("tokens_b")) * num).select("a", "b")


def lists(sets: DataFrame) -> DataFrame:
    """``token, mark, n, size`` for tokens that stand in the first prefix of two sets or more; ``size``: how many."""
    rows = sets.select("mark", "n", F.explode("first").alias("token"))
    whole = Window.partitionBy("token")
    rows = rows.withColumns({"low": F.min("mark").over(whole), "high": F.max("mark").over(whole), "size": F.count(F.lit(1)).over(whole)})
    return rows.filter("low < high").drop("low", "high")


def crowded(shared: DataFrame) -> DataFrame:
    """Rows of the sets with as many listed tokens as a similar pair shares at least, and ``central``: how long their lists are."""
    sums = shared.groupBy(F.col("mark").alias("of")).agg(F.count(F.lit(1)).alias("listed"), F.max("n").alias("of_n"), F.sum("size").alias("sizes"))
    sums = sums.filter(F.col("listed") >= shared_least_of(F.col("of_n"))).select("of", (F.col("sizes") / F.col("of_n")).alias("central"))
    return shared.join(sums.hint("merge"), F.col("mark") == F.col("of")).select("token", "mark", "n", "central")


def starred(shared: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs of a set and two leaders of each of its lists.  Which ones are tried is free, as ``across`` misses none.

    One leader is the most central member, whose tokens stand in the longest lists: what near copies were made from shares
    its tokens with all of them, while they share fewer with each other.  The other one comes first under a seeded hash.
    """
    whole = Window.partitionBy("token")
    who = [F.col("mark").alias("leader"), F.col("n").alias("leader_n")]
    leaders = F.array(F.max(F.struct("central", F.xxhash64("mark").alias("h"), *who)).over(whole), F.max(F.struct(F.lit(0.0).alias("central"), F.xxhash64(F.lit(1), "mark").alias("h"), *who)).over(whole))
    rows = shared.select("mark", "n", leaders.alias("leaders")).select("mark", "n", F.explode("leaders").alias("l")).select("mark", "n", "l.leader", "l.leader_n")
    rows = rows.filter((F.col("mark") != F.col("leader")) & sizes_fit(F.col("n"), F.col("leader_n"), num, den))
    pairs = rows.groupBy(F.least("mark", "leader").alias("a"), F.greatest("mark", "leader").alias("b")).agg(F.count(F.lit(1)).alias("shared"), F.least(F.min("n"), F.min("leader_n")).alias("n"))
    return pairs.filter(2 * F.col("shared") >= shared_least_of(F.col("n"))).select("a", "b")


def across(shared: DataFrame, sets: DataFrame, roots: DataFrame, num: int, den: int) -> DataFrame:
    """All pairs of different components that pass the parity bound and share as many prefix tokens as a similar pair does."""
    whole = Window.partitionBy("token")
    rows = shared.join(roots, F.col("mark") == F.col("node"), "left").select("token", "mark", "n", F.coalesce("root", "mark").alias("root"))
    held = {"low": F.min("root").over(whole), "high": F.max("root").over(whole), "set_bits": F.bit_xor(F.xxhash64("mark")).over(whole), "size": F.count(F.lit(1)).over(whole)}
    rows = rows.withColumns(held).filter("low < high").withColumn("list", F.xxhash64("set_bits", "size"))
    # tokens of one shared passage stand in the same sets: lists with equal members become one that counts for all of them
    rows = written(rows.groupBy("list", "mark").agg(F.count(F.lit(1)).alias("tokens"), F.first("n").alias("n"), F.first("root").alias("root")), "open")
    sums = rows.groupBy(F.col("mark").alias("of")).agg(F.sum("tokens").alias("listed"), F.max("n").alias("of_n"))
    still = written(sums.filter(F.col("listed") >= shared_least_of(F.col("of_n"))).select("of"), "still")
    bits = sets.select("mark", "parity").join(still, F.col("mark") == F.col("of"), "left_semi").dropDuplicates(["mark"])
    rows = rows.join(bits.withColumnRenamed("mark", "of"), F.col("mark") == F.col("of")).drop("of")
    one, two = (rows.select("list", *[F.col(c).alias(f"{c}_{s}") for c in ("mark", "n", "root", "tokens", "parity")]) for s in "ab")
    fits = (F.col("mark_a") < F.col("mark_b")) & (F.col("root_a") != F.col("root_b")) & sizes_fit(F.col("n_a"), F.col("n_b"), num, den) & parity_fits(num, den)
    pairs = one.alias("x").join(two.alias("y"), (F.col("x.list") == F.col("y.list")) & fits)
    # sets that several tasks met, and lists that share a mark by chance, only raise the count
    counted = pairs.groupBy(F.col("mark_a").alias("a"), F.col("mark_b").alias("b")).agg(F.sum(F.least("tokens_a", "tokens_b")).alias("shared"), F.least(F.min("n_a"), F.min("n_b")).alias("n"))
    return counted.filter(F.col("shared") >= shared_least_of(F.col("n"))).select("a", "b")


def classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, num: int = 8, den: int = 10) -> DataFrame:
    """Rows ``doc_id, th, n_shingles, mark, component_id``, one a row of the input; similarity num/den or more links."""
    small_batches(docs.sparkSession)
    marks, heavy = sets_of(docs, id_col, text_col, width)
    weights = docs.sparkSession.sparkContext.broadcast(counter_weights(heavy))  # 2^21 bytes
    sets = written(described(docs, text_col, width, weights, num, den), "described")
    shared = written(crowded(written(lists(sets), "lists")), "crowded")
    check = lambda pairs: written(verified(pairs, docs, marks, weights, id_col, text_col, width, num, den), "links")
    links = check(may_be_similar(starred(shared, num, den), sets, num, den))
    more = check(across(shared, sets, components(links), num, den))
    roots = components(links.unionByName(more))

    by_mark = marks.filter("mark is not null").groupBy("mark").agg(F.min("doc_id").alias("least_id"))
    by_mark = by_mark.join(roots, F.col("mark") == F.col("node"), "left").withColumn("root", F.coalesce("root", "mark")).drop("node")
    named = written(by_mark.join(by_mark.groupBy("root").agg(F.min("least_id").alias("component_id")), "root").select(F.col("mark").alias("known"), "component_id"), "named")
    return marks.join(named, F.col("mark") == F.col("known"), "left").select("doc_id", "th", F.col("n").alias("n_shingles"), "mark", F.when(F.col("mark").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, num: int = 8, den: int = 10) -> DataFrame:
    """The document of the least id of each class, all documents without words and classes without any id, with all their columns."""
    gone = written(classes(docs, id_col, text_col, width, num, den).filter("component_id IS NOT NULL AND NOT doc_id <=> component_id").select(F.col("doc_id").alias("gone_id"), F.col("th").alias("gone_th")).distinct(), "gone")
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    keyed = docs.select(row.alias("row"), F.col(f"`{id_col}`").alias("id"), F.xxhash64(F.col(f"`{text_col}`").cast("string")).alias("th"))
    return keyed.join(gone.hint("merge"), (F.col("th") == F.col("gone_th")) & F.col("id").eqNullSafe(F.col("gone_id")), "left_anti").select("row.*")


def op3_multi_order_join(spark, sf_dir: str) -> DataFrame:
    found = classes(spark.read.parquet(f"{sf_dir}/documents.parquet"), width=3, num=90, den=100)
    return found.select("doc_id", "n_shingles", "component_id")
