"""Dirty people: originals from orders, customers, nations and regions, and copies with errors, all by hashed choices.

A choice is the first eight hex digits of md5(key:salt), so any engine can repeat it and no random state is kept.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from keyless.metrics import pairs_of
from keyless.records import RecordSpec
from keyless.sources.io import load
from keyless.workspace import written

ATTRIBUTES = ["given_name", "surname", "street_number", "address_1", "address_2", "suburb", "postcode", "state", "birth_date", "age", "phone", "social_id"]
PLACES = ["street_number", "address_1", "address_2", "suburb", "postcode", "state"]


@dataclass(frozen=True)
class Profile:
    """Share of originals, copies of one at most, changes of an attribute and of a record at most, and how often a copy is made."""

    originals: float
    max_copies: int
    per_attribute: int
    per_record: int
    two_sources: bool = False


#: Fixed values of the two experiment profiles; the others are assumptions with the right record and pair counts.
PROFILES = {
    "clean": Profile(0.8, 3, 1, 3),
    "dirty": Profile(0.6, 9, 3, 10),
    "guide": Profile(752 / 864, 1, 1, 3),
    "census": Profile(498 / 842, 1, 2, 4, True),
    "bibliography": Profile(0.03, 60, 3, 6),
    "products": Profile(3289 / 4589, 1, 3, 6, True),
}
SIZES = {"guide": 864, "census": 842, "bibliography": 1295, "products": 4589}


def pick(key: Column, salt: str) -> Column:
    """A number below 2^32."""
    return F.conv(F.substring(F.md5(F.concat(key.cast("string"), F.lit(f":{salt}")).cast("binary")), 1, 8), 16, 10).cast("long")


def words(spark: SparkSession, sf_dir: str, lang: str, n: int) -> DataFrame:
    """``word, at``: the n most frequent words of four to ten letters of a language, from 0."""
    found = load(spark, sf_dir, "documents").filter(F.col("lang") == lang).select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]{4,10}"), F.lit(0))).alias("word"))
    top = found.groupBy("word").count().orderBy(F.desc("count"), "word").limit(n)  # n words, whatever the input
    return top.withColumn("at", F.row_number().over(Window.orderBy(F.desc("count"), "word")) - 1).select("word", "at")


def skewed(key: Column, salt: str, n: int) -> Column:
    """An index below n, low ones more often, as names are."""
    share = pick(key, salt) / F.lit(2.0**32)
    return F.floor(share * share * n).cast("int")


def originals(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """``entity_id`` and twelve attributes of the n orders whose hashes come first."""
    base = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("k"), "o_custkey", "o_orderdate").orderBy(pick(F.col("o_orderkey"), "order"), "o_orderkey").limit(n)
    who = load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    where = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    base = base.join(who, F.col("o_custkey") == F.col("c_custkey"), "left").join(F.broadcast(where), F.col("c_nationkey") == F.col("n_nationkey"), "left")
    k = F.col("k")
    pools = {"given": ("en", 400, skewed(k, "given", 400)), "last": ("de", 1500, skewed(k, "last", 1500)), "street": ("en", 900, skewed(k, "street", 900)), "street2": ("fr", 900, skewed(k, "street2", 900)), "town": ("es", 300, skewed(k, "town", 300))}
    for name, (lang, n_words, at) in pools.items():
        pool = words(spark, sf_dir, lang, n_words)
        most = pool.agg((F.max("at") + 1).alias("most"))
        base = base.crossJoin(F.broadcast(most)).withColumn("at_", F.pmod(at, F.greatest("most", F.lit(1)))).join(F.broadcast(pool.select(F.col("word").alias(name), F.col("at").alias("at_"))), "at_", "left").drop("at_", "most")
    kinds = F.array(*[F.lit(x) for x in ("street", "place", "circuit", "square")])
    of = lambda salt, n_: F.pmod(pick(k, salt), F.lit(n_))
    born = F.date_sub(F.to_date("o_orderdate"), (7305 + of("born", 18263)).cast("int"))
    some = lambda salt, percent, value: F.when(of(salt, 100) >= percent, value)
    return base.select(
        k.alias("entity_id"),
        F.col("given").alias("given_name"),
        F.col("last").alias("surname"),
        (1 + of("number", 400)).cast("string").alias("street_number"),
        F.concat_ws(" ", "street", F.get(kinds, of("kind", 4).cast("int"))).alias("address_1"),
        some("second", 40, F.concat_ws(" ", "street2", F.get(kinds, of("kind2", 4).cast("int")))).alias("address_2"),
        F.col("town").alias("suburb"),
        F.lpad((1000 + F.pmod(pick(F.col("town"), "post"), F.lit(9000))).cast("string"), 4, "0").alias("postcode"),
        F.lower(F.substring("r_name", 1, 4)).alias("state"),
        some("no_birth", 10, F.date_format(born, "yyyyMMdd")).alias("birth_date"),
        some("no_age", 20, (2024 - F.year(born)).cast("string")).alias("age"),
        F.concat(F.lpad(of("area", 100).cast("string"), 2, "0"), F.lpad(of("line", 100_000_000).cast("string"), 8, "0")).alias("phone"),
        F.lpad(of("social", 10_000_000).cast("string"), 7, "0").alias("social_id"),
    )


def changed(value: Column, kind: Column, at: Column, letter: Column) -> Column:
    """One error: a letter put in, left out, replaced or exchanged with the next; words swapped, dropped, split or merged; the value blanked."""
    n = F.length(value)
    i = F.pmod(at, F.greatest(n, F.lit(1))).cast("int") + 1
    head, tail = F.substr(value, F.lit(1), i - 1), lambda skip: F.substr(value, i + skip, n)
    parts = F.split(value, " ")
    many = F.size(parts) > 1
    exchanged = F.when(i < n, F.concat(head, F.substr(value, i + 1, F.lit(1)), F.substr(value, i, F.lit(1)), tail(2))).otherwise(value)
    replaced = F.concat(head, letter, tail(1))
    return (
        F.when(value.isNull(), value)
        .when(kind < 25, replaced)
        .when(kind < 45, F.concat(head, letter, tail(0)))
        .when(kind < 65, F.concat(head, tail(1)))
        .when(kind < 80, exchanged)
        .when(kind < 84, F.when(many, F.array_join(F.reverse(parts), " ")).otherwise(replaced))
        .when(kind < 88, F.when(many, F.array_join(F.slice(parts, 1, F.size(parts) - 1), " ")).otherwise(exchanged))
        .when(kind < 91, F.when(many, F.replace(value, F.lit(" "), F.lit(""))).otherwise(F.concat(head, F.lit(" "), tail(0))))
        .when(kind < 94, F.concat_ws(" ", value, F.lit("the")))
        .otherwise(F.lit(None).cast("string"))
    )


def _one_change(live: Column) -> Column:
    return F.transform("values", lambda v, i: F.when(live & (i == F.col("which")), changed(v, F.col("kind"), F.col("place"), F.col("letter"))).otherwise(v))


def dirty_people(spark: SparkSession, sf_dir: str, size: int = 1000, profile: str = "clean") -> DataFrame:
    """``rec_id, entity_id, source`` and twelve attributes; ``size`` records, or as many as the orders allow."""
    p = PROFILES[profile]
    n = round(size * p.originals)
    first = written(originals(spark, sf_dir, n), "originals")
    quota = size - n
    order = Window.orderBy(pick(F.col("entity_id"), "copied"), "entity_id").rowsBetween(Window.unboundedPreceding, -1)
    plans = first.select("entity_id", (1 + F.pmod(pick(F.col("entity_id"), "copies"), F.lit(p.max_copies))).alias("wish")).withColumn("before", F.coalesce(F.sum("wish").over(order), F.lit(0)))
    plans = plans.filter(F.col("before") < quota).select("entity_id", F.least(F.col("wish"), quota - F.col("before")).cast("int").alias("copies"))
    copies = first.join(plans, "entity_id").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).drop("copies")
    key = F.concat_ws("/", "entity_id", "copy")
    copies = copies.select("entity_id", "copy", key.alias("seed"), (1 + F.pmod(pick(key, "changes"), F.lit(p.per_record))).alias("changes"), F.array(*ATTRIBUTES).alias("values"), F.array().cast("array<bigint>").alias("hit"))
    alphabet = F.lit("abcdefghijklmnopqrstuvwxyz")
    for step in range(p.per_record):
        same = step % max(1, p.per_record // p.per_attribute) if p.per_attribute > 1 else step  # an attribute drawn again is hit again
        copies = copies.withColumns(
            {
                "which": F.pmod(pick(F.col("seed"), f"which{same}"), F.lit(len(ATTRIBUTES))),
                "kind": F.pmod(pick(F.col("seed"), f"kind{step}"), F.lit(100)),
                "place": pick(F.col("seed"), f"at{step}"),
                "letter": F.substr(alphabet, F.pmod(pick(F.col("seed"), f"letter{step}"), F.lit(26)).cast("int") + 1, F.lit(1)),
            }
        )
        live = F.col("changes") > step
        if p.per_attribute == 1:
            live = live & ~F.array_contains("hit", F.col("which"))
        copies = copies.select("entity_id", "copy", "seed", "changes", _one_change(live).alias("values"), F.concat("hit", F.array("which")).alias("hit"))
    copies = copies.select("entity_id", "copy", *[F.get("values", F.lit(i)).alias(a) for i, a in enumerate(ATTRIBUTES)])
    both = first.withColumn("copy", F.lit(0)).select("entity_id", "copy", *ATTRIBUTES).unionByName(copies.select("entity_id", "copy", *ATTRIBUTES))
    source = F.when(F.col("copy") == 0, "a").otherwise("b") if p.two_sources else F.lit("a")
    numbered = both.withColumn("rec_id", F.row_number().over(Window.orderBy("entity_id", "copy")).cast("long"))
    return written(numbered.select("rec_id", "entity_id", source.alias("source"), *[F.nullif(F.trim(F.col(a)), F.lit("")).alias(a) for a in ATTRIBUTES]), "people")


def truth_pairs(people: DataFrame) -> DataFrame:
    return pairs_of(people.select(F.col("rec_id").alias("rid"), "entity_id"))


def spec(prefix: int = 5, q: int = 3, source_col: str | None = None, groups: dict[str, str] | None = None, weights: dict[str, float] | None = None, names: list[str] | None = None) -> RecordSpec:
    return RecordSpec.of(names or ATTRIBUTES, rid="rec_id", source_col=source_col, prefix=prefix, q=q, groups=groups, weights=weights)


#: Which attributes share item ids in the eight correspondence scenarios.
NAMES, LINES = ["given_name", "surname"], ["address_1", "address_2"]
REST = ["birth_date", "age", "phone", "social_id"]
SCENARIOS = {
    1: [],
    2: [NAMES],
    3: [LINES],
    4: [NAMES, LINES],
    5: [PLACES],
    6: [PLACES, NAMES],
    7: [PLACES, NAMES, REST],
    8: [ATTRIBUTES],
}


def correspondence(scenario: int, prefix: int = 5, q: int = 3) -> RecordSpec:
    groups = {a: f"group{i}" for i, merged in enumerate(SCENARIOS[scenario]) for a in merged}
    return spec(prefix, q).grouped(groups)
