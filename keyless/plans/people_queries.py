"""The experiment workloads at a size that a query can run: generated people, sweeps, rivals, products."""

from __future__ import annotations

from pyspark.sql import functions as F

from keyless import baselines, blocker, metrics
from keyless.workloads import examples, sweeps
from keyless.workloads import people as P
from keyless.workspace import written

SIZE = 500
SCORES = (0.1, 0.3, 0.55)


def dirty_people_clean(spark, sf):
    return P.dirty_people(spark, sf, 1000, "clean")


def dirty_people_dirty(spark, sf):
    return P.dirty_people(spark, sf, 1000, "dirty")


def truth_pairs(spark, sf):
    return P.truth_pairs(P.dirty_people(spark, sf, 1000, "dirty"))


def duplicate_profile(spark, sf):
    return metrics.profile(P.dirty_people(spark, sf, 1000, "dirty").select(F.col("rec_id").alias("rid"), "entity_id"))


def _summary(runs, *keys):
    return metrics.summarise(runs.select("*", *[F.col("setting")[k].alias(k) for k in keys]), keys)


def cap_ablation(spark, sf):
    """Clean people over score floors, with and without the crowding cap."""
    people = P.dirty_people(spark, sf, SIZE, "clean")
    return _summary(sweeps.runs(people, written(P.truth_pairs(people), "truth"), P.spec(q=4), SCORES, k_start=4), "p", "min_score")


def prefix_sweep(spark, sf):
    return _summary(sweeps.prefix_sweep(spark, sf, SIZE, (3, 5, 10), ("clean",), (0.3, 0.55), q=3), "prefix")


def correspondence_scenarios(spark, sf):
    return _summary(sweeps.correspondence_sweep(spark, sf, SIZE, (1, 4, 8), (0.3,), q=4, supports=[10, 6, 4, 2]), "scenario", "ids")


def size_curve(spark, sf):
    return sweeps.size_curve(spark, sf, "clean", (250, 500, 1000), q=4)


def compare_blockers(spark, sf):
    return _summary(sweeps.compare_blockers(spark, sf, SIZE, "clean", SCORES, q=4), "method")


def two_store_products(spark, sf):
    titled, truth, spec, sizes = sweeps.two_stores(spark, sf, 600)
    ours = sweeps.runs(titled, truth, spec, (0.2, 0.4), (4.0,), {}, "products", sizes, supports=[2])
    return ours.select(F.concat_ws(" ", F.lit("key-free"), F.col("setting")["min_score"]).alias("method"), "pc", "pq", "f", "rr").unionByName(sweeps.product_rivals(titled, truth, sizes).select("method", "pc", "pq", "f", "rr"))


def census_people(spark, sf):
    """Two sources, names weighted above initial and postcode, against standard blocking and canopies."""
    people = P.dirty_people(spark, sf, 842, "census").withColumn("initial", F.substring("given_name", 1, 1))
    truth = written(P.truth_pairs(people), "truth")
    names = ["given_name", "surname", "initial", "postcode"]
    spec = P.spec(q=3, source_col="source", weights={"given_name": 2.0, "surname": 2.0}, names=names)
    sizes = (people.filter("source = 'a'").count(), people.filter("source = 'b'").count())
    ours = sweeps.runs(people, truth, spec, (0.3, 0.55), (2.0, 4.0), {"method": "key-free"}, "census", sizes, supports=[2])
    return _summary(ours.unionByName(sweeps.rivals(people, truth, baselines.keys_for("census"), "census", sizes)), "method")


def restaurant_guide(spark, sf):
    """Names, streets, towns and kinds of 864 entries, sets of two at most, against the rivals."""
    guide, truth, spec = sweeps.guide(spark, sf)
    ours = sweeps.runs(guide, truth, spec, (0.2, 0.4), (2.0, 4.0, None), {"method": "key-free"}, "guide", supports=[2])
    return _summary(ours.unionByName(sweeps.rivals(guide, truth, baselines.keys_for("guide"), "guide")), "method")


def bibliography(spark, sf):
    """Authors, titles, venues and years of 1,295 entries, few works with up to sixty copies, against the rivals."""
    works, truth, spec = sweeps.bibliography(spark, sf)
    ours = sweeps.runs(works, truth, spec, (0.1, 0.3), (2.0,), {"method": "key-free"}, "bibliography", supports=[50, 30, 15, 8, 4, 2])
    return _summary(ours.unionByName(sweeps.rivals(works, truth, baselines.keys_for("bibliography"), "bibliography")), "method")


def worked_example_levels(spark, sf):
    """The harbour register at supports 5, 4, 2: which level settles whom.  The tests work it out by brute force."""
    records, spec, _ = examples.people(spark)
    return blocker.block(records, spec, p=1.0, min_score=0.0, supports=[5, 4, 2], near_mode="off").settled()


def worked_example_trace(spark, sf):
    records, spec, _ = examples.people(spark)
    return blocker.block(records, spec, p=1.0, min_score=0.0, supports=[5, 4, 2], near_mode="off").trace.drop("seconds")


QUERIES = {f.__name__: f for f in (dirty_people_clean, dirty_people_dirty, truth_pairs, duplicate_profile, cap_ablation, prefix_sweep, correspondence_scenarios, size_curve, compare_blockers, two_store_products, census_people, worked_example_levels, worked_example_trace)}
ORACLE_SQL: dict[str, str] = {}
