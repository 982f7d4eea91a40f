"""Records as bags of items.  An item is a gram of an attribute group; its id is a hash, so no counter is shared."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .records import AttributeSpec, RecordSpec, normalise

GRAMS = "array<struct<item:bigint,group:string,gram:string>>"


def grams(value: Column, a: AttributeSpec) -> Column:
    """The grams of one value, repeats included; null for a null value."""
    if a.encoding == "value":
        found = F.array(value)
    elif a.encoding in ("token", "soundex"):
        found = F.filter(F.split(value, r"[^\p{L}\p{N}]+"), lambda w: w != "")
        if a.encoding == "soundex":
            found = F.transform(found, F.soundex)
    else:
        starts = F.sequence(F.lit(1), F.greatest(F.length(value) - a.q + 1, F.lit(1)))
        found = F.transform(starts, lambda i: F.substr(value, i, F.lit(a.q)))
    return F.transform(found, lambda g: named(g, a))


def named(gram: Column, a: AttributeSpec) -> Column:
    group = F.lit(a.item_group)
    return F.struct(F.xxhash64(group, gram).alias("item"), group.alias("group"), gram.alias("gram"))


def bag(spec: RecordSpec) -> Column:
    return F.flatten(F.array(*[F.coalesce(F.when(F.col(f"`{a.name}`").isNotNull(), grams(F.col(f"`{a.name}`"), a)), F.array().cast(GRAMS)) for a in spec.attributes]))


def explode_items(df: DataFrame, spec: RecordSpec, standardised: bool = False) -> DataFrame:
    """``rid, item, group, gram, occ``: distinct items of each record with their counts.  No exchange: counts are made in the row."""
    rows = df if standardised else normalise(df, spec)
    if all(a.encoding == "value" for a in spec.attributes) and len({a.item_group for a in spec.attributes}) == len(spec.attributes):
        # one gram an attribute, none of them twice
        one = F.explode(F.array(*[F.when(F.col(f"`{a.name}`").isNotNull(), named(F.col(f"`{a.name}`"), a)) for a in spec.attributes]))
        return rows.select("rid", one.alias("x")).filter("x IS NOT NULL").select("rid", "x.*", F.lit(1).alias("occ"))
    rows = rows.select("rid", F.array_sort(bag(spec)).alias("bag"))
    # explode(array(...)) binds a value once, so that lambdas below do not compute it again for each item
    rows = rows.select("rid", F.explode(F.array("bag")).alias("bag")).filter(F.size("bag") > 0)
    first = F.filter(F.sequence(F.lit(0), F.size("bag") - 1), lambda i: (i == 0) | (F.get("bag", i)["item"] != F.get("bag", i - 1)["item"]))
    rows = rows.select("rid", "bag", F.explode(F.array(first)).alias("first"))
    after = F.concat(F.slice("first", F.lit(2), F.size("first")), F.array(F.size("bag")))
    item = lambda a, b: F.struct(F.get("bag", a)["item"].alias("item"), F.get("bag", a)["group"].alias("group"), F.get("bag", a)["gram"].alias("gram"), (b - a).alias("occ"))
    return rows.select("rid", F.explode(F.zip_with("first", after, item)).alias("x")).select("rid", "x.*")


def from_transactions(df: DataFrame, tid: str, item: str) -> DataFrame:
    """Baskets as they are: one row a transaction and item, repeats counted."""
    text = F.col(f"`{item}`").cast("string")
    return (
        df.filter(F.col(f"`{item}`").isNotNull())
        .groupBy(F.col(f"`{tid}`").cast("long").alias("rid"), F.xxhash64(F.lit(item), text).alias("item"), F.lit(item).alias("group"), text.alias("gram"))
        .agg(F.count(F.lit(1)).cast("int").alias("occ"))
    )


def lexicon(items: DataFrame, spec: RecordSpec | None = None) -> DataFrame:
    """``item, group, gram, weight, df`` over all records."""
    out = items.groupBy("item").agg(F.first("group").alias("group"), F.first("gram").alias("gram"), F.count(F.lit(1)).alias("df"))
    if spec is None:
        return out.withColumn("weight", F.lit(1.0))
    pairs = [x for g, w in spec.weights().items() for x in (F.lit(g), F.lit(float(w)))]
    return out.withColumn("weight", F.coalesce(F.create_map(*pairs)[F.col("group")], F.lit(1.0)))


def pack(items: DataFrame) -> DataFrame:
    """``rid, items``: sorted item ids of each record."""
    return items.groupBy("rid").agg(F.sort_array(F.collect_list("item")).alias("items"))


def constant_items(lexicon_: DataFrame, n: int) -> DataFrame:
    """Items that every record holds."""
    return lexicon_.filter(F.col("df") >= n)
