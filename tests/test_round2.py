"""Inputs that grew with a square: supporters, pairs and masks."""

import random
import tracemalloc
from itertools import combinations

from pyspark.sql import functions as F

from keyless import blocks as B
from keyless.baselines import all_pairs, canopy, standard
from keyless.mining import levelwise, pairwise, projected


def pairs(df):
    return sorted((r["rid_a"], r["rid_b"]) for r in df.collect())


def bags_in(spark, bags):
    return spark.createDataFrame([(r, i) for r, b in bags.items() for i in b], "rid bigint, item bigint")


def test_a_shard_takes_memory_in_proportion_to_its_records():
    draw = random.Random(2)
    records = [frozenset(draw.randrange(100_000) for _ in range(5)) for _ in range(30_000)]
    tracemalloc.start()
    projected.Shard(records, 3)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 60e6


def test_equal_records_are_searched_once():
    shard = projected.Shard([[0, 1, 2]] * 500 + [[0, 1]] * 2, 3)
    assert len(shard.records) == 2
    assert [(head, len(at)) for head, at in shard.maximal_of(0)] == [([0, 1, 2], 500)]


def test_levelwise_keeps_supporters_as_rows(spark, monkeypatch):
    kept, write = [], levelwise.written
    monkeypatch.setattr(levelwise, "written", lambda df, name: kept.append(df.columns) or write(df, name))
    bags = {r: {0, 1 + r % 2, 10 + r} for r in range(12)}
    got = {(tuple(r["anchor"]), tuple(r["rids"])) for r in levelwise.maximal(bags_in(spark, bags), 3).collect()}
    assert got == {((0, 1), tuple(range(0, 12, 2))), ((0, 2), tuple(range(1, 12, 2)))}
    assert not [c for c in kept if "rids" in c]


def test_sessions_do_not_pass_the_driver(spark, sf, monkeypatch):
    from keyless.plans import table_queries

    monkeypatch.setattr(table_queries.streams, "run_to_end", None)
    found = table_queries.stream_sessions(spark, sf).agg(F.sum("events"), F.count("user_id")).first()
    assert tuple(found) == tuple(spark.read.parquet(f"{sf}/events.parquet").agg(F.count(F.lit(1)), F.count_distinct("user_id")).first())


def test_partners_are_counted_without_pairs(spark):
    rows = spark.range(40_000).select(F.col("id").alias("rid"), F.lit("peter").alias("name"))
    got = standard.partners(rows, F.col("name"), "phonetic").agg(F.count("rid_a"), F.sum("partners"), F.max("partners")).first()
    assert tuple(got) == (39_999, 40_000 * 39_999 // 2, 39_999)
    few = spark.createDataFrame([(1, "peter"), (2, "pedro"), (3, "smith"), (4, None), (5, "smyth"), (6, "peter")], "rid bigint, name string")
    assert sorted(map(tuple, standard.partners(few, F.col("name"), "phonetic").collect())) == [(1, 2), (2, 1), (3, 1)]


def test_division_meets_records_once_for_anchors_that_begin_alike(spark, monkeypatch):
    draw = random.Random(7)
    bags = {r: {1, 2, *draw.sample(range(3, 60), 5)} for r in range(200)}
    anchors = [sorted({1, 2, *draw.sample(range(3, 60), n % 4)}) for n in range(3, 120)] + [[1, 777]]
    anchors = [list(a) for a in {tuple(a) for a in anchors}]
    rows, write = [], B.written
    monkeypatch.setattr(B, "written", lambda df, name: (out := write(df, name), rows.append((name, out.count())))[0])
    sets = spark.createDataFrame([(n, a) for n, a in enumerate(anchors)], "block_id int, anchor array<bigint>")
    got = {(r["block_id"], r["rid"]) for r in B.holders(sets, bags_in(spark, bags)).collect()}
    assert got == {(n, r) for n, a in enumerate(anchors) for r, b in bags.items() if set(a) <= b}
    assert max(n for name, n in rows if name == "nodes") <= 200 * 21


def test_pairwise_splits_frequent_items_exactly(spark):
    draw = random.Random(6)
    bags = {r: {99, *draw.sample(range(9), draw.randint(1, 6))} for r in range(24)}
    shared = {frozenset(bags[a] & bags[b]) for a, b in combinations(bags, 2)}
    want = {s for s in shared if s and not any(s < o for o in shared)}
    for light in (1, 3, 256):
        assert {frozenset(r["anchor"]) for r in pairwise.maximal(bags_in(spark, bags), light=light).collect()} == want


def test_all_pairs_without_a_bound(spark):
    assert all_pairs.all_pairs(spark.range(20_001).withColumnRenamed("id", "rid"), most=None).count() == 20_001 * 20_000 // 2
    assert pairs(all_pairs.all_pairs(spark.range(9).withColumnRenamed("id", "rid"), tile=2)) == list(combinations(range(9), 2))


def test_copies_of_a_key_are_one_class_of_canopies(spark):
    names = [(r, "peter") for r in range(300)] + [(300, "smith"), (301, "smith"), (302, "peters"), (303, None)]
    people = spark.createDataFrame(names, "rid bigint, name string")
    assert canopy.similar(canopy.classes(people, F.col("name")), 0.5).count() == 2
    together = set(combinations([*range(300), 302], 2)) | {(300, 301)}
    assert set(pairs(canopy.canopy(people, F.col("name"), 0.5, 0.9))) == together
    near = pairs(canopy.canopy_nearest(people, F.col("name"), gather=2, remove=1, least=0.5))
    assert (300, 301) in near and len(near) < 1500


def test_owners_without_a_frequent_pair_are_not_searched(spark, monkeypatch):
    import numpy as np

    made = []
    monkeypatch.setattr(projected, "Shard", lambda *a, f=projected.Shard: made.append(len(a[0])) or f(*a))
    # 0 is alone but for chance, 1 stands with 2 three times, 3 with rarer ones only
    records = [[0, 3], [0, 4], [0, 5], [1, 2, 6], [1, 2], [1, 2, 7], [2, 8]]
    got = sorted((list(head), sorted(at.tolist())) for head, at in projected._local([np.array(r) for r in records], np.array([0, 1, 2]), 3, np.ones(7, np.int64)))
    assert got == [([0], [0, 1, 2]), ([1, 2], [3, 4, 5])]
    assert made == [3]


def test_counted_supports_equal_the_listed_ones(spark):
    draw = random.Random(4)
    bags = {r: {draw.randrange(12) for _ in range(draw.randrange(1, 6))} for r in range(300)}
    items = bags_in(spark, bags)
    for k, slots in ((2, 10**6), (4, 10**6), (4, 60)):
        listed = {tuple(r["anchor"]): len(r["rids"]) for r in projected.maximal(items, k, slots=slots).collect()}
        counted = [(tuple(r["anchor"]), r["support"]) for r in projected.supports(projected.weighted(items), k, slots=slots).collect()]
        assert len(counted) == len(listed) and dict(counted) == listed
        assert all(n == sum(set(a) <= b for b in bags.values()) for a, n in counted)


def test_miner_seconds_lists_no_supporters(spark, sf, monkeypatch):
    from keyless import itembag
    from keyless.plans import level_queries

    items = itembag.from_transactions(level_queries.load(spark, sf, "lineitem"), "l_orderkey", "l_partkey")
    expected = projected.maximal(items, 4).count()
    monkeypatch.setattr(projected, "maximal", None)
    assert {r["k"]: r["anchors"] for r in level_queries.miner_seconds(spark, sf).collect()}[4] == expected


def test_prefix_join_compares_few_different_sets(spark, monkeypatch):
    from keyless.baselines import prefix_join

    kept, write = {}, prefix_join.written

    def counted(df, name):
        kept[name] = write(df, name)
        return kept[name]

    monkeypatch.setattr(prefix_join, "written", counted)
    draw = random.Random(9)
    base = [[draw.getrandbits(63) - 2**62 for _ in range(n)] for n in (1, 2, 5, 9, 10, 40, 41, 200)]
    # all but the smallest share a rare token, which made a pair of each two of them before
    sets = [{*b, 7} if len(b) > 5 else set(b) for b in base]
    for b in list(sets):
        sets += [b, {x for x in b if draw.random() > 0.08}, {x for x in b if draw.random() > 0.2} | {draw.getrandbits(60)}]
    sets += [set(sets[4])] * 40
    bags = dict(enumerate(sets))
    for t in (0.8, 0.5):
        got = {(r["rid_a"], r["rid_b"]): r["similarity"] for r in prefix_join.prefix_join(bags_in(spark, bags), t).collect()}
        brute = {(a, b): len(x & y) / len(x | y) for (a, x), (b, y) in combinations(bags.items(), 2) if x and y and len(x & y) / len(x | y) >= t - 1e-12}
        assert got == brute
        different = len({frozenset(s) for s in sets if s})
        assert kept["different"].count() == different
        assert kept["near"].count() < different * (different - 1) / 4
