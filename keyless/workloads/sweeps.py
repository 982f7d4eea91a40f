"""The experiments: sweeps over score floors, caps, prefixes, sizes and attribute correspondences, and the rivals."""

from __future__ import annotations

import time
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyless import baselines, blocker, metrics
from keyless.baselines import canopy, log_odds, prefix_join, qgram_index, sorted_window, standard, suffix
from keyless.itembag import explode_items
from keyless.records import RecordSpec, normalise
from keyless.workspace import written

from . import people as P

SCORES = tuple(round(0.10 + 0.05 * i, 2) for i in range(10))
CAPS = (2.0, None)
K_START = {"clean": 4, "dirty": 10, "guide": 2, "census": 2, "bibliography": 60, "products": 2}
RUNS = "dataset string, setting map<string,string>, pc double, pq double, f double, rr double, seconds double"


def runs(people: DataFrame, truth: DataFrame, spec: RecordSpec, scores: Sequence[float] = SCORES, caps: Sequence[float | None] = CAPS, tag: dict | None = None, dataset: str = "people", sources: tuple[int, int] | None = None, **options) -> DataFrame:
    """One row a setting: all settings are one blocking run, in which equal rounds are mined once."""
    spark = people.sparkSession
    settings = [blocker.Setting(s, p) for s in scores for p in caps]
    began = time.perf_counter()
    result = blocker.sweep(people, spec, settings, **options)
    pairs = written(result.pairs(None), "pairs")
    seconds = (time.perf_counter() - began) / len(settings)
    n, other = (people.count(), None) if sources is None else sources
    found = {r["setting"]: r for r in metrics.pair_quality(pairs, truth, n, other, by=("setting",)).collect()}
    rows = []
    for i, s in enumerate(settings):
        r = found.get(i)
        name = {"min_score": f"{s.min_score:.2f}", "p": "none" if s.p is None else f"{s.p:g}", **{k: str(v) for k, v in (tag or {}).items()}}
        rows.append((dataset, name, *((r["pc"], r["pq"], r["f"], r["rr"]) if r else (0.0, 0.0, 0.0, 1.0)), seconds))
    return spark.createDataFrame(rows, RUNS)


def prefix_sweep(spark: SparkSession, sf_dir: str, size: int = 5000, prefixes: Sequence[int] = (3, 5, 7, 10, 15, 20, 30), profiles: Sequence[str] = ("clean", "dirty"), scores: Sequence[float] = (0.3, 0.55), q: int = 3) -> DataFrame:
    parts = []
    for profile in profiles:
        people = P.dirty_people(spark, sf_dir, size, profile)
        truth = written(P.truth_pairs(people), "truth")
        parts += [runs(people, truth, P.spec(prefix, q), scores, (2.0,), {"prefix": prefix}, profile, k_start=K_START[profile]) for prefix in prefixes]
    return _all(parts)


def correspondence_sweep(spark: SparkSession, sf_dir: str, size: int = 1000, scenarios: Sequence[int] = tuple(P.SCENARIOS), scores: Sequence[float] = SCORES[:9], q: int = 3, **options) -> DataFrame:
    """Eight ways of giving attributes one id; ``ids``: how many are left."""
    people = P.dirty_people(spark, sf_dir, size, "dirty")
    truth = written(P.truth_pairs(people), "truth")
    options = {"k_start": K_START["dirty"], **options}
    return _all([runs(people, truth, (spec := P.correspondence(s, q=q)), scores, (2.0,), {"scenario": s, "ids": len(spec.weights())}, "dirty", **options) for s in scenarios])


def size_curve(spark: SparkSession, sf_dir: str, profile: str = "clean", sizes: Sequence[int] = (1000, 5000, 10_000, 50_000), min_score: float = 0.3, q: int = 3) -> DataFrame:
    """``size, records, seconds, anchors`` of whole blocking runs."""
    rows = []
    for size in sizes:
        people = P.dirty_people(spark, sf_dir, size, profile)
        n = people.count()
        began = time.perf_counter()
        result = blocker.block(people, P.spec(q=q), 2.0, min_score, k_start=K_START[profile])
        rows.append((size, n, time.perf_counter() - began, result.trace.agg(F.sum("anchors")).first()[0]))
    return spark.createDataFrame(rows, "size int, records bigint, seconds double, anchors bigint")


def line(curve: DataFrame) -> DataFrame:
    """Slope and r squared of seconds over records."""
    return curve.agg(F.regr_slope("seconds", "records").alias("slope"), F.regr_r2("seconds", "records").alias("r2"))


def rivals(people: DataFrame, truth: DataFrame, keys: Sequence, dataset: str, sources: tuple[int, int] | None = None) -> DataFrame:
    """Every baseline with every key and a small grid of parameters, with the seconds of each.

    ``sources``: sizes of two sources; as for ours, only pairs across them are compared and possible then.
    """
    spark = people.sparkSession
    attributes = [c for c in people.columns if c not in ("rec_id", "entity_id", "source")]
    records = written(normalise(people, RecordSpec.of(attributes, rid="rec_id", source_col="source" if sources else None)), "records")
    n, other = (records.count(), None) if sources is None else sources
    tagged, seconds = [], []
    for i, key in enumerate(keys):
        for name, make in {
            "standard": lambda: standard.standard(records, key),
            "standard phonetic": lambda: standard.standard(records, key, "phonetic"),
            "sorted window 3": lambda: sorted_window.sorted_window(records, key, 3),
            "sorted window 7": lambda: sorted_window.sorted_window(records, key, 7),
            "q-gram 0.9": lambda: qgram_index.qgram_index(records, key, 2, 0.9),
            "q-gram 0.8": lambda: qgram_index.qgram_index(records, key, 2, 0.8),
            "suffix 4": lambda: suffix.suffix(records, key, 4, 10),
            "suffix 6": lambda: suffix.suffix(records, key, 6, 20),
            "canopy 0.7": lambda: canopy.canopy(records, key, 0.7, 0.9),
        }.items():
            began = time.perf_counter()
            pairs = make()
            if sources:
                one, two = (records.select(F.col("rid").alias(f"rid_{s}"), F.col("src").alias(f"src_{s}")) for s in "ab")
                pairs = pairs.join(one, "rid_a").join(two, "rid_b").filter("src_a <> src_b").select("rid_a", "rid_b")
            tagged.append(written(pairs, "pairs").withColumn("method", F.lit(name)).withColumn("key", F.lit(str(i))))
            seconds.append((name, str(i), time.perf_counter() - began))
    took = F.broadcast(spark.createDataFrame(seconds, "method string, key string, seconds double"))
    rows = metrics.pair_quality(_all(tagged), truth, n, other, by=("method", "key")).join(took, ["method", "key"])
    return rows.select(F.lit(dataset).alias("dataset"), F.create_map(F.lit("method"), F.substring_index("method", " ", 1), F.lit("variant"), F.col("method"), F.lit("key"), F.col("key")).alias("setting"), "pc", "pq", "f", "rr", "seconds")


def guide(spark: SparkSession, sf_dir: str, size: int = P.SIZES["guide"]) -> tuple[DataFrame, DataFrame, RecordSpec]:
    """Entries of a restaurant guide: records, truth, specification."""
    people = P.dirty_people(spark, sf_dir, size, "guide")
    named = people.select("rec_id", "entity_id", F.concat_ws(" ", "given_name", "surname").alias("name"), F.col("address_1").alias("address"), F.col("suburb").alias("city"), F.col("state").alias("kind"))
    return written(named, "guide"), written(P.truth_pairs(people), "truth"), RecordSpec.of(["name", "address", "city", "kind"], rid="rec_id", prefix=15, q=4)


def bibliography(spark: SparkSession, sf_dir: str, size: int = P.SIZES["bibliography"]) -> tuple[DataFrame, DataFrame, RecordSpec]:
    """Entries of a bibliography, few works with many copies: records, truth, specification."""
    people = P.dirty_people(spark, sf_dir, size, "bibliography")
    works = people.select("rec_id", "entity_id", F.concat_ws(" ", "given_name", "surname").alias("author"), F.concat_ws(" ", "address_1", "address_2", "suburb").alias("title"), F.concat_ws(" ", "suburb", "state").alias("venue"), F.substring("birth_date", 1, 4).alias("year"))
    return written(works, "works"), written(P.truth_pairs(people), "truth"), RecordSpec.of(["author", "title", "venue", "year"], rid="rec_id", prefix=30, q=4)


def compare_blockers(spark: SparkSession, sf_dir: str, size: int = 1000, profile: str = "clean", scores: Sequence[float] = SCORES, q: int = 3) -> DataFrame:
    """Runs of ours (capped) and of every rival."""
    people = P.dirty_people(spark, sf_dir, size, profile)
    truth = written(P.truth_pairs(people), "truth")
    ours = runs(people, truth, P.spec(q=q), scores, (2.0,), {"method": "key-free"}, profile, k_start=K_START[profile])
    return ours.unionByName(rivals(people, truth, baselines.keys_for("people"), profile))


def two_stores(spark: SparkSession, sf_dir: str, size: int = 4589) -> tuple[DataFrame, DataFrame, RecordSpec, tuple[int, int]]:
    """Products of two stores under one title each: records, truth, specification, sizes."""
    people = P.dirty_people(spark, sf_dir, size, "products")
    titled = people.select("rec_id", "entity_id", "source", F.concat_ws(" ", "address_1", "suburb", "surname", "street_number").alias("title"))
    titled = written(titled, "titled")
    n = {r["source"]: r["n"] for r in titled.groupBy("source").agg(F.count(F.lit(1)).alias("n")).collect()}
    return titled, P.truth_pairs(people), RecordSpec.of(["title"], rid="rec_id", source_col="source", prefix=30), (n.get("a", 0), n.get("b", 0))


def product_rivals(titled: DataFrame, truth: DataFrame, sizes: tuple[int, int]) -> DataFrame:
    """A set-similarity join and linkage by log odds on the same titles."""
    spec = RecordSpec.of(["title"], rid="rec_id", source_col="source")
    records = written(normalise(titled, spec), "records")
    src = records.select("rid", "src")
    grams = written(explode_items(titled, spec).select("rid", "item"), "grams")
    tagged = []
    for t in (0.4, 0.5, 0.6, 0.7):
        tagged.append(prefix_join.prefix_join(grams, t).select("rid_a", "rid_b").withColumn("method", F.lit(f"similarity join {t}")))
    words = records.select("rid", *[F.get(F.split("title", " "), F.lit(i)).alias(f"w{i}") for i in range(4)])
    fields = [f"w{i}" for i in range(4)]
    pairs = baselines.sharing(words.select("rid", F.explode(F.array(*[F.concat_ws(":", F.lit(f), F.col(f)) for f in fields])).alias("key")))
    patterns = written(log_odds.agreement(pairs, words, fields), "patterns")
    m, u = log_odds.fit_mu(patterns, fields)
    for threshold in (2.0, 6.0):
        tagged.append(log_odds.log_odds(pairs, words, fields, m, u, threshold).select("rid_a", "rid_b").withColumn("method", F.lit(f"log odds {threshold}")))
    cross = _all(tagged).join(src.select(F.col("rid").alias("rid_a"), F.col("src").alias("x")), "rid_a").join(src.select(F.col("rid").alias("rid_b"), F.col("src").alias("y")), "rid_b").filter("x <> y")
    return metrics.pair_quality(cross, truth, *sizes, by=("method",))


def _all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out
