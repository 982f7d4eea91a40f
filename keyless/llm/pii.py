"""Personal data by bootstrapped contextual extraction, in DataFrame operations only.

Seeds are what the rules find: e-mail addresses, IP addresses, card and phone numbers.  The words around seeds induce
lexical patterns: two words before, one before and one after, or a cue that ends in a colon.  Patterns and instances
form a weighted bipartite graph.  Each round scores a pattern for a kind by the reliability of the instances in its
slots and an instance by the best pattern around each of its occurrences, over all of them; seeds keep reliability 1,
and a pattern counts only with ``min_support`` different instances that are reliable in that round, so that instances
found in one round induce patterns in the next.  Slots are filled by any string of ``SHORTEST`` characters with a digit,
whatever its form (account names, number plates, digit strings that no rule accepts, spelled-out addresses): the pattern
and not the string's shape decides.  A string becomes a span of a kind when its reliability for it passes ``accept``.

Matches carry their places: a text is split at the matches, and running sums of the lengths give code-point offsets.
Only matches and some characters beside them are shuffled, never texts.

Defined cases: null and empty texts have no spans; rows are told apart by their place in one written table, so null
and repeated ids keep their own spans; ties of start follow the order of kinds; an empty table gives an empty result;
other columns are not read.  The patterns are possessive and anchored so that very long runs cost linear time.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keyless.workspace import written

from .native import let

KINDS = ("email", "ip", "card", "phone")
#: The rules of the contract, in possessive forms that find the same leftmost matches without backtracking.
PATTERNS = (
    r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++){3}",
    r"[0-9](?:[\x20-]?[0-9])++",
    r"\+[0-9][\x20().0-9-]+[0-9]",
)
PRESENT = (lambda t: F.contains(t, F.lit("@")), lambda t: t.rlike(r"[0-9]\.[0-9]"), lambda t: t.rlike(r"[0-9](?:[\x20-]?[0-9]){11}"), lambda t: F.contains(t, F.lit("+")))
CANDIDATE = r"(?<![0-9+])\+?\(?[0-9](?:[\x20().\-/]{0,2}[0-9]){6,}+|(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++\x20?[\[(]at[\])]\x20?[A-Za-z0-9-]++(?:\x20?(?:\.|[\[(]dot[\])])\x20?[A-Za-z0-9-]++)++|(?<![\p{L}\p{N}])(?=[\p{L}/_-]{0,30}[0-9])[\p{L}\p{N}](?:[._/-]?[\p{L}\p{N}]){3,}+"
SHORTEST = 4
CONTEXT = 40
MIN_SUPPORT, ACCEPT, ROUNDS = 4, 0.7, 3
ROW = "array<struct<kind:int,i:int,gap:long,found:string,left:string,right:string>>"


def matches(text: Column, kind: int, pattern: str, present: Column) -> Column:
    """Matches of a pattern in order, with the characters between them counted and those beside them kept."""

    def told(found: Column) -> Column:
        pieces = F.split(text, pattern, -1)
        row = lambda p: F.transform(
            found,
            lambda m, i: F.struct(
                F.lit(kind).alias("kind"), i.alias("i"), F.length(F.get(p, i)).cast("long").alias("gap"), m.alias("found"),
                F.right(F.get(p, i), F.lit(CONTEXT)).alias("left"), F.left(F.get(p, i + 1), F.lit(CONTEXT)).alias("right"),
            ),
        )
        return let(pieces, row)

    return F.when(present, let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), told)).otherwise(F.array().cast(ROW)).cast(ROW)


def scanned(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``row, doc_id, found``: one pass over the texts; ``row`` is fixed because the table is written."""
    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    all_ = [matches(F.col("text"), k, p, here(F.col("text"))) for k, (p, here) in enumerate(zip(PATTERNS, PRESENT, strict=True))]
    loose = matches(F.col("text"), len(KINDS), CANDIDATE, F.col("text").rlike(r"[0-9]|[\[(]at[\])]"))
    rows = docs.select(F.monotonically_increasing_id().alias("row"), F.col(f"`{id_col}`").alias("doc_id"), text.alias("text"))
    return written(rows.select("row", "doc_id", F.concat(*all_, loose).alias("found")), "scanned")


def placed(scan: DataFrame) -> DataFrame:
    """``row, kind, found, left, right, start, end`` of all matches."""
    rows = scan.filter(F.size("found") > 0).select("row", F.explode("found").alias("m")).select("row", "m.*")
    upto = Window.partitionBy("row", "kind").orderBy("i").rowsBetween(Window.unboundedPreceding, 0)
    end = F.sum(F.col("gap") + F.length("found")).over(upto)
    return rows.withColumn("end", end).select("row", "kind", "found", "left", "right", (F.col("end") - F.length("found")).alias("start"), "end")


def digits(found: Column) -> Column:
    return F.regexp_replace(found, "[^0-9]", "")


def luhn(number: Column) -> Column:
    n = F.length(number)

    def add(total: Column, i: Column) -> Column:
        d = F.substr(number, n - i, F.lit(1)).cast("int")
        return total + F.when(i % 2 == 0, d).otherwise(d * 2 - F.when(d > 4, 9).otherwise(0))

    return F.aggregate(F.sequence(F.lit(0), n - 1), F.lit(0), add) % 10 == 0


def valid(kind: Column, found: Column) -> Column:
    """What the rules ask of a match beyond its pattern."""
    parts = F.forall(F.split(found, r"\."), lambda p: F.length(F.regexp_replace(p, "^0+", "")).between(0, 3) & (F.coalesce(F.right(p, F.lit(3)).cast("int"), F.lit(0)) <= 255))
    number = digits(found)
    card = F.when(F.length(number).between(12, 19), luhn(number)).otherwise(F.lit(False))
    return F.when(kind == 0, True).when(kind == 1, parts).when(kind == 2, card).when(kind == 3, F.length(number).between(9, 15)).otherwise(F.lit(False))


def plausible(kind: int, found: Column) -> Column:
    """Whether a string may be of a kind: forms that belong to one kind are kept for it, named strings may be of any."""
    n, spelled, named = F.length(digits(found)), found.rlike(r"[\[(]at[\])]"), found.rlike(r"^[^@\[(]*\p{L}[^@\[(]*$")
    return named | (spelled, ~spelled & found.rlike(r"^[0-9]{1,3}(?:[./\x20-][0-9]{1,3}){3}$"), ~spelled & n.between(12, 19), ~spelled & n.between(4, 15))[kind]


def patterns(left: Column, right: Column) -> Column:
    """Lexical patterns around a slot; words that the kept characters may have cut are left out."""
    before, after = F.split(F.lower(left), r"[\x20\x09-\x0D]+"), F.split(F.lower(right), r"[\x20\x09-\x0D]+")
    one = F.get(before, F.size(before) - F.when(left.rlike(r"[\x20\x09-\x0D]$"), 2).otherwise(1))
    two = F.get(before, F.size(before) - F.when(left.rlike(r"[\x20\x09-\x0D]$"), 3).otherwise(2))
    next_ = F.get(after, F.when(right.rlike(r"^[\x20\x09-\x0D]"), 1).otherwise(0))
    full = F.size(before) > 3
    return F.array_compact(
        F.array(
            F.when(full & (one != "") & (two != ""), F.concat_ws(" ", F.lit("before:"), two, one)),
            F.when((one != "") & (next_ != "") & (F.size(after) > 2), F.concat_ws(" ", F.lit("around:"), one, F.lit("_"), next_)),
            F.when(one.rlike(":$"), F.concat_ws(" ", F.lit("cue:"), one)),
        )
    )


def scored(occurrences: DataFrame, min_support: int, rounds: int) -> DataFrame:
    """``instance`` and its reliability for each kind (``r0`` ...), after rounds over the pattern-instance graph."""
    r = [f"r{k}" for k in range(len(KINDS))]
    context = patterns(F.col("left"), F.col("right"))
    contexts = occurrences.select("instance", "kind", context.alias("context")).filter(F.size("context") > 0).groupBy("instance", "context")
    contexts = written(contexts.agg(F.count(F.lit(1)).alias("n"), *[F.max((F.col("kind") == k).cast("double")).alias(x) for k, x in enumerate(r)]), "contexts")
    nodes = contexts.groupBy("instance").agg(*[F.max(x).alias(x) for x in r]).withColumn("seed", F.greatest(*r) > 0)
    contexts = contexts.select("instance", F.xxhash64("context").alias("place"), "n", F.explode("context").alias("pattern"))
    edges = written(contexts.groupBy("pattern", "instance").agg(F.sum("n").alias("n")), "edges")
    for _ in range(rounds):
        nodes = written(nodes, "instances")
        weights = edges.join(nodes, "instance").groupBy("pattern").agg(*[F.when(F.sum((F.col(x) >= 0.9).cast("int")) >= min_support, F.sum(F.col("n") * F.col(x)) / F.sum("n")).otherwise(0.0).alias(f"c_{x}") for x in r])
        weights = weights.filter(F.greatest(*[f"c_{x}" for x in r]) > 0)
        # an occurrence has the confidence of its best pattern; occurrences in unsupported contexts count with 0
        best = contexts.join(weights, "pattern", "left").groupBy("instance", "place").agg(F.first("n").alias("n"), *[F.coalesce(F.max(f"c_{x}"), F.lit(0.0)).alias(f"c_{x}") for x in r])
        moved = best.groupBy(F.col("instance").alias("of")).agg(*[(F.sum(F.col("n") * F.col(f"c_{x}")) / F.sum("n")).alias(f"m_{x}") for x in r])
        nodes = nodes.join(moved, F.col("instance") == F.col("of")).select("instance", "seed", *[F.when(F.col("seed"), F.col(x)).otherwise(F.col(f"m_{x}")).alias(x) for x in r])
    return nodes.filter(~F.col("seed")).drop("seed")


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_support: int = MIN_SUPPORT, accept: float = ACCEPT, rounds: int = ROUNDS) -> DataFrame:
    """Rows ``doc_id, spans``: an array of ``start, kind, end, base`` in order (kind: place in ``KINDS``), one a row of the input."""
    scan = scanned(docs, id_col, text_col)
    found = written(placed(scan).filter((F.col("kind") == len(KINDS)) | valid(F.col("kind"), F.col("found"))).withColumn("instance", F.lower(F.regexp_replace("found", r"[\x20()\[\]-]", ""))), "placed")
    base, loose = found.filter(F.col("kind") < len(KINDS)), found.filter(F.col("kind") == len(KINDS))
    taken = base.select(F.col("row").alias("b_row"), F.col("start").alias("b_start"), F.col("end").alias("b_end"))
    loose = loose.join(taken, (F.col("row") == F.col("b_row")) & (F.col("start") < F.col("b_end")) & (F.col("b_start") < F.col("end")), "left_anti")
    loose = written(loose, "candidates")
    nodes = written(scored(base.unionByName(loose), min_support, rounds), "reliability")
    best = F.greatest(*[f"r{k}" for k in range(len(KINDS))])
    kind = F.coalesce(*[F.when((F.col(f"r{k}") == best) & plausible(k, F.col("found")), F.lit(k)) for k in range(len(KINDS))])
    more = loose.drop("kind").join(nodes, "instance").filter(best >= accept).withColumn("kind", kind).filter("kind is not null")
    spans = base.select("row", "start", "kind", "end", F.lit(True).alias("base")).unionByName(more.select("row", "start", "kind", "end", F.lit(False).alias("base")))
    spans = spans.groupBy("row").agg(F.sort_array(F.collect_list(F.struct("start", "kind", "end", "base"))).alias("spans")).withColumnRenamed("row", "of")
    empty = F.array().cast("array<struct<start:long,kind:int,end:long,base:boolean>>")
    return scan.select("row", "doc_id").join(spans, F.col("row") == F.col("of"), "left").select("doc_id", F.coalesce("spans", empty).alias("spans"))


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows ``doc_id, text`` with every span replaced by its kind in angle brackets; ids must be unique and not null."""
    spans = find(docs, id_col, text_col).withColumnRenamed("doc_id", "of")
    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit("")).alias("text")).join(spans, F.col("doc_id") == F.col("of"))
    start = F.struct(F.lit(0).cast("long").alias("at"), F.lit("").alias("out"))
    names = F.array(*[F.lit(f"<{k}>") for k in KINDS])
    step = lambda acc, s: F.when(s["start"] < acc["at"], acc).otherwise(F.struct(s["end"].alias("at"), F.concat(acc["out"], F.substr("text", acc["at"] + 1, s["start"] - acc["at"]), F.get(names, s["kind"])).alias("out")))
    done = F.aggregate("spans", start, step)
    return rows.withColumn("done", done).select("doc_id", F.concat("done.out", F.substr("text", F.col("done.at") + 1, F.length("text") + 1)).alias("text"))


def told(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def op2_bootstrapped_patterns(spark, sf_dir: str) -> DataFrame:
    found = find(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    base = F.filter("spans", lambda s: s["base"])
    of_kind = lambda k: F.size(F.filter("spans", lambda s: s["base"] & (s["kind"] == k))).cast("long")
    counts = [of_kind(k).alias(f"n_{name}") for k, name in enumerate(KINDS)]
    return found.select("doc_id", *counts, F.sha2(told(base), 256).alias("base_sha256"), told(F.col("spans")).alias("spans"))
