"""Mixing sources to target weights by entropy balancing, in DataFrame operations only.

A document of size x in source s gets the rate min(3, exp(lambda_s * x)): of all rates in [0, 3] that give every source
its target of words, these are nearest to 1 in relative entropy.  The multipliers solve a convex dual.  Its gradient
and (diagonal) Hessian are sums over all documents of a source; as documents of one source and size share a rate, Spark
counts these once and each Newton step is one aggregation of the counts.  A step that leaves the interval known to
hold the solution is replaced by a bisection.  A source whose target is all it can give has rate 3 throughout.

Rates then become whole copies by systematic rounding: documents of a source stand in order of size, and each
gets as many copies as whole numbers lie in its part of the running sum of rates, from a phase on; each source takes
the phase, out of 64, whose words are nearest its target.  Copies thus differ from the rate by less than one; two
repairs then each give or take one copy of the document that closes most of what a source still misses.

Defined cases: a null source is a source of its own and comes last; a null or empty text has size 0 and rate 1; a
source of size 0 has target 0; ties of size are broken by a hash of the id and by the id; repeated rows count each;
an empty table gives an empty result; more than ``MOST_SOURCES`` sources are refused; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keyless.workspace import written

WORD = r"[^\x20\x09-\x0D]+"
MOST_COPIES = 3
PHASES = 64
NEWTON_STEPS, NEAR = 60, 1e-6
PART_ROWS = 2_000_000
REPAIRS = 2
MOST_SOURCES, BROADCAST_ROWS = 1_000_000, 100_000


def words(text: Column) -> Column:
    """Number of words of a text; a null text has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def small(df: DataFrame, name: str, n: int | None = None) -> DataFrame:
    """A written table of one row a source (``n``, if known), marked for broadcast if it is small; else joins split skewed partitions."""
    df = written(df.coalesce(1), name)
    n = df.count() if n is None else n
    if n > MOST_SOURCES:
        raise ValueError(f"{n} sources, more than {MOST_SOURCES}")
    return F.broadcast(df) if n <= BROADCAST_ROWS else df


def targets(sizes: DataFrame, most: int = MOST_COPIES) -> DataFrame:
    """``source, source_size`` to ``source, source_size, target``: shares by weights 1, 2, 3, no source above most times itself.

    The level theta with sum(min(most * size, theta * weight)) = total is found from running sums over the sources
    in the order of most * size / weight, which is what resharing the excess again and again ends in.
    """
    by_name = Window.orderBy(F.col("source").isNull(), "source")
    rows = sizes.withColumn("weight", (F.pmod(F.row_number().over(by_name) - 1, F.lit(3)) + 1).cast("double")).withColumn("cap", F.col("source_size").cast("double") * most)
    filling = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), "source")
    whole = Window.partitionBy()
    rows = (
        rows.withColumn("total", F.sum(F.col("source_size").cast("double")).over(whole))
        .withColumn("capped_before", F.coalesce(F.sum("cap").over(filling.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("open_weight", F.sum("weight").over(filling.rowsBetween(0, Window.unboundedFollowing)))
        .withColumn("theta", (F.col("total") - F.col("capped_before")) / F.col("open_weight"))
        .withColumn("level", F.max(F.when(F.col("theta") * F.col("weight") <= F.col("cap"), F.col("theta"))).over(whole))
    )
    return rows.select("source", "source_size", F.least(F.col("cap"), F.coalesce(F.col("level"), F.lit(float("inf"))) * F.col("weight")).alias("target"))


def rate(size: Column, multiplier: Column) -> Column:
    """exp(multiplier * size), 3 at most; without a multiplier (a target of nothing) 0, except for empty texts."""
    tilted = F.least(F.lit(float(MOST_COPIES)), F.exp(F.least(F.lit(50.0), multiplier * size)))
    return F.when(size == 0, 1.0).otherwise(F.coalesce(tilted, F.lit(0.0)))


def multipliers(counts: DataFrame, sources: DataFrame, steps: int = NEWTON_STEPS) -> DataFrame:
    """``source, source_size, target, multiplier`` from ``source, size, n`` and the targets; null where nothing is wanted.

    Sizes are taken in units of the source's mean size, so that one scale of steps suits all sources.
    """
    unit = counts.groupBy("source").agg((F.sum(F.col("size") * F.col("n")) / F.greatest(F.sum(F.when(F.col("size") > 0, F.col("n"))), F.lit(1))).alias("unit"))
    all_, none = F.col("target") >= MOST_COPIES * F.col("source_size") * (1 - 1e-12), F.col("target") <= 0
    state = sources.alias("s").join(unit.alias("u"), _same("s", "u", "source")).select(
        "s.*", "unit", F.when(none, F.lit(None)).when(all_, F.lit(float("inf"))).otherwise(F.lit(0.0)).cast("double").alias("at"), F.lit(None).cast("double").alias("low"), F.lit(None).cast("double").alias("high"), (none | all_).alias("done")
    )
    state = small(state, "duals")
    n = state.count()
    x = F.col("size") / F.col("unit")
    tilted = F.exp(F.least(F.lit(50.0), F.col("at") * x))
    for _ in range(steps):
        rows = counts.filter("size > 0").alias("c").join(state.filter("NOT done").alias("d"), _same("c", "d", "source")).select("d.*", "size", "n")
        sums = rows.groupBy("source").agg(
            F.sum(F.col("n") * x * F.least(F.lit(float(MOST_COPIES)), tilted)).alias("given"),
            F.sum(F.when(tilted < MOST_COPIES, F.col("n") * x * x * tilted).otherwise(0.0)).alias("slope"),
        )
        wanted = F.col("target") / F.col("unit")
        moved = state.alias("d").join(sums.alias("g"), _same("d", "g", "source"), "left").select("d.*", (F.col("given") - wanted).alias("over"), "slope")
        moved = moved.withColumn("still", ~F.col("done") & (F.abs("over") > NEAR * wanted))
        moved = moved.withColumns({"low": F.when(F.col("over") < 0, F.col("at")).otherwise(F.col("low")), "high": F.when(F.col("over") > 0, F.col("at")).otherwise(F.col("high"))})
        newton = F.when(F.col("slope") > 0, F.col("at") - F.col("over") / F.col("slope"))
        outwards = F.when(F.col("low").isNull(), F.col("at") * 2 - 1).when(F.col("high").isNull(), F.col("at") * 2 + 1).otherwise((F.col("low") + F.col("high")) / 2)
        inside = newton.isNotNull() & (F.col("low").isNull() | (newton > F.col("low"))) & (F.col("high").isNull() | (newton < F.col("high")))
        # outside a known interval a step is at most what the bisection would widen it by
        far = (F.col("low").isNull() & (newton < outwards)) | (F.col("high").isNull() & (newton > outwards))
        after = F.when(inside & ~far, newton).otherwise(outwards)
        state = small(moved.select("source", "source_size", "target", "unit", F.when(F.col("still"), after).otherwise(F.col("at")).alias("at"), "low", "high", (F.col("done") | ~F.col("still")).alias("done")), "duals", n)
        if state.filter("NOT done").isEmpty():
            break
    return small(state.select("source", "source_size", "target", F.when(F.isnan(F.col("at") / F.col("unit")), F.lit(None)).otherwise(F.col("at") / F.col("unit")).alias("multiplier")), "multipliers", n)


def copies(start: Column, inside: Column, rate_: Column, phase: Column) -> Column:
    """Whole numbers in the part of the running sum that belongs to row ``inside`` of its size, 3 at most."""
    upto = lambda k: F.floor(start + k * rate_ + phase)
    return F.least(F.lit(MOST_COPIES), upto(inside + 1) - upto(inside)).cast("long")


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """Rows ``doc_id, source, size, source_size, target, rate, copies``, one a row of the input."""
    thin = written(docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{source_col}`").alias("source"), words(F.col(f"`{text_col}`")).alias("size")), "mixing")
    # the rows of one source and size are ranked in parts of at most PART_ROWS, whatever their number
    salts = max(1, -(-thin.count() // PART_ROWS))
    thin = thin.withColumn("salt", F.pmod(F.xxhash64(F.lit(11), F.col("doc_id"), F.spark_partition_id() if salts > 1 else F.lit(0)), F.lit(salts)).cast("int"))
    parts = written(thin.groupBy("source", "size", "salt").agg(F.count(F.lit(1)).alias("n")), "parts")
    counts = written(parts.groupBy("source", "size").agg(F.sum("n").alias("n")), "counts")
    solved = multipliers(counts, targets(counts.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size"))))
    rated = counts.alias("c").join(solved.alias("s"), _same("c", "s", "source")).select("c.*", "source_size", "target", rate(F.col("size"), F.col("multiplier")).alias("rate"))
    # a source has one row for each distinct size here, so the running sum stays small at every input size
    before = Window.partitionBy("source").orderBy("size").rowsBetween(Window.unboundedPreceding, -1)
    rated = rated.withColumn("start", F.coalesce(F.sum(F.col("n") * F.col("rate")).over(before), F.lit(0.0))).drop("n")
    salted = Window.partitionBy("source", "size").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    firsts = parts.select("source", "size", "salt", F.coalesce(F.sum("n").over(salted), F.lit(0)).alias("first"))
    places = firsts.alias("f").join(rated.alias("t"), _same("f", "t", "source", "size")).select("f.*", "source_size", "target", "rate", "start")
    inside = Window.partitionBy("source", "size", "salt").orderBy(F.xxhash64(F.lit(12), F.col("doc_id")), "doc_id")
    ranked = thin.withColumn("inside", F.row_number().over(inside) - 1).alias("r").join(places.alias("o"), _same("r", "o", "source", "size", "salt"))
    ranked = written(ranked.select("r.doc_id", "r.source", "r.size", (F.col("inside") + F.col("first")).alias("inside"), "source_size", "target", "rate", "start"), "ranks")
    phase = lambda k: F.lit((k + 0.5) / PHASES)
    taken = lambda u: copies(F.col("start"), F.col("inside"), F.col("rate"), u)
    tried = ranked.groupBy("source").agg(F.first("target").alias("target"), F.array(*[F.sum(taken(phase(k)) * F.col("size")) for k in range(PHASES)]).alias("words"))
    misses = F.transform(F.col("words"), lambda w, k: F.struct(F.abs(w - F.col("target")).alias("miss"), k.alias("k")))
    best = small(tried.select("source", ((F.array_min(misses)["k"] + 0.5) / PHASES).alias("phase")), "phases")
    rounded = ranked.alias("r").join(best.alias("b"), _same("r", "b", "source")).select("r.*", taken(F.col("phase")).alias("copies"))
    for _ in range(REPAIRS):
        rounded = repair(rounded)
    return rounded.drop("inside", "start")


def mixture(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mixed documents with all their columns, each as often as it has copies."""
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    ids = docs.agg(F.count(F.lit(1)).alias("n"), F.count_distinct(F.col(f"`{id_col}`")).alias("distinct")).first()
    if ids["n"] == ids["distinct"]:
        keyed = docs.select(row.alias("row"), F.col(f"`{id_col}`").alias("key"), F.col(f"`{text_col}`").alias("text"), F.col(f"`{source_col}`").alias("source"))
    else:  # ids do not tell the rows apart: number them in a table of their own
        keyed = written(docs.select(row.alias("row"), F.monotonically_increasing_id().alias("key"), F.col(f"`{text_col}`").alias("text"), F.col(f"`{source_col}`").alias("source")), "keyed")
    taken = written(mix(keyed, "key", "text", "source").filter("copies > 0").select(F.col("doc_id").alias("of"), "copies"), "taken")
    times = keyed.select("row", "key").join(taken.hint("merge"), F.col("key") == F.col("of"))
    return times.select("row", F.explode(F.sequence(F.lit(1), F.col("copies")))).select("row.*")


def repair(rounded: DataFrame) -> DataFrame:
    """Give or take one copy of the one document a source whose size is nearest to what the source misses."""
    rounded = written(rounded, "copies")
    short = small(rounded.groupBy("source").agg((F.first("target") - F.sum(F.col("copies") * F.col("size"))).alias("short")), "short")
    rows = rounded.alias("r").join(short.alias("t"), _same("r", "t", "source")).select("r.*", "short")
    rows = rows.withColumn("more", F.signum("short").cast("long")).withColumn("after", F.abs(F.col("short") - F.col("more") * F.col("size")))
    able = (F.col("copies") + F.col("more")).between(0, MOST_COPIES) & (F.col("after") < F.abs("short"))
    chosen = small(rows.filter(able).groupBy("source").agg(F.min(F.struct("after", "size", "inside")).alias("pick")).select("source", F.col("pick.size").alias("p_size"), F.col("pick.inside").alias("p_inside")), "chosen")
    out = rows.alias("r").join(chosen.alias("c"), _same("r", "c", "source"), "left")
    picked = (F.col("p_size") == F.col("size")) & (F.col("p_inside") == F.col("inside"))
    return out.select(*[f"r.{c}" for c in rounded.columns if c != "copies"], (F.col("copies") + F.when(picked, F.col("more")).otherwise(0)).alias("copies"))


def _same(a: str, b: str, *names: str) -> Column:
    """Equality of columns under which nulls are equal, in a form that hash and sort-merge joins can use."""
    out = F.lit(True)
    for n in names:
        out = out & F.col(f"{a}.{n}").eqNullSafe(F.col(f"{b}.{n}"))
    return out


def op8_entropy_balancing(spark, sf_dir: str) -> DataFrame:
    mixed = mix(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "source", "rate", "copies")
