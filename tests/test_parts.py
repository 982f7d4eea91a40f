"""Items, near items, scores, cuts, measures, baselines and streams on small inputs."""

import math
import random
import time
from collections import Counter
from itertools import combinations

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from keyless import baselines, blocker, itembag, metrics, near, records, resolve, sparsity
from keyless import blocks as B
from keyless.baselines import all_pairs, canopy, log_odds, prefix_join, qgram_index, sorted_window, standard, suffix
from keyless.functions import similarity as S
from keyless.mining import projected
from keyless.records import AttributeSpec, RecordSpec
from keyless.workloads import examples
from keyless.workloads import people as P


def test_items(spark):
    df = spark.createDataFrame([(1, "Abcd", "ab"), (2, None, ""), (3, " x  y ", "aaaa")], "rid bigint, a string, b string")
    rows = {(r["rid"], r["group"], r["gram"]): r["occ"] for r in itembag.explode_items(df, RecordSpec.of(["a", "b"])).collect()}
    assert rows == {(1, "a", "abc"): 1, (1, "a", "bcd"): 1, (1, "b", "ab"): 1, (3, "a", "x y"): 1, (3, "b", "aaa"): 2}
    merged = itembag.explode_items(spark.createDataFrame([(1, "ann", "ann")], "rid bigint, a string, b string"), RecordSpec.of(["a", "b"], groups={"a": "n", "b": "n"}))
    assert [(r["group"], r["occ"]) for r in merged.collect()] == [("n", 2)]
    sound = itembag.explode_items(df, RecordSpec([AttributeSpec("a", encoding="soundex")]))
    assert {r["gram"] for r in sound.collect()} == {"A123", "X000", "Y000"}


def test_normalise_and_integrate(spark):
    df = spark.createDataFrame([(1, " ÉLAN  Vital ")], "rid bigint, a string")
    assert records.normalise(df, RecordSpec.of(["a"], prefix=4)).first()["a"] == "élan"
    assert records.normalise(df, RecordSpec(RecordSpec.of(["a"]).attributes, accents=False)).first()["a"] == "elan vital"
    both = records.integrate(df, df.withColumnRenamed("a", "z"), {"rid": ("rid", "rid"), "t": ("a", "z"), "u": (None, "z")})
    assert sorted((r["src"], r["u"]) for r in both.collect()) == [("a", None), ("b", " ÉLAN  Vital ")]


@pytest.mark.parametrize("a,b,want", [("mud", "mur", 0.822222), ("martha", "marhta", 0.961111), ("abc", "xbc", 0.777778), ("abc", "abc", 1.0), ("abc", "xyz", 0.0), ("ab", "abc", 0.911111)])
def test_jaro_winkler(spark, a, b, want):
    assert S.jaro_winkler_of(a, b) == pytest.approx(want, abs=1e-6)
    if len(a) <= 3:
        assert spark.range(1).select(S.jaro_winkler_short(F.lit(a), F.lit(b))).first()[0] == pytest.approx(want, abs=1e-6)


def test_scores_of_the_register(spark):
    people, spec, _ = examples.people(spark)
    items = itembag.explode_items(people, spec)
    lexicon = itembag.lexicon(items, spec)
    blocks, members = B.form(projected.maximal(items, 2))
    scored = blocks.join(B.cohesion(B.information(B.census(members, items), lexicon, 14)), B.BLOCK).join(members.groupBy(*B.BLOCK).agg(F.sort_array(F.collect_list("rid")).alias("rids")), B.BLOCK)
    bags = {r[0]: {(c, v) for c, v in zip(examples.COLUMNS, r[1:], strict=True) if v} for r in examples.rows()}
    df = Counter(i for b in bags.values() for i in b)
    rows = scored.collect()
    assert rows
    for r in rows:
        tf = Counter(i for rid in r["rids"] for i in bags[rid])
        info = {i: math.log(1 + n) * math.log(14 / df[i]) for i, n in tf.items()}
        assert r["cohesion"] == pytest.approx(sum(v for i, v in info.items() if tf[i] == len(r["rids"])) / sum(info.values()))
    assert sparsity.is_compact(blocks, members, items)


def test_near_items_raise_the_score(spark):
    df = spark.createDataFrame([(1, "mud", "same", "x1"), (2, "mur", "same", "x2"), (3, "zzz", "other", "x3")], "rid bigint, a string, b string, c string")
    spec = RecordSpec.of(["a", "b", "c"])
    items = itembag.explode_items(df, spec)
    informed = B.information(B.census(members := B.form(projected.maximal(items, 2))[1], items), itembag.lexicon(items, spec), 3)
    left = near.leftovers(informed, members, items)
    found = near.find(left, members, items, threshold=0.8)
    assert sorted(r["nearness"] for r in found.collect()) == pytest.approx([(1 + 0.7) / 2, (1 + 0.822222) / 2], abs=1e-5)
    plain, lifted = (B.cohesion(informed, n).first()["cohesion"] for n in (None, found))
    bound = B.upper_bound(informed, left).first()["bound"]
    assert plain < lifted <= bound


def random_blocks(draw):
    return [(b, draw.choice([0.1, 0.2, 0.3, 0.4, 0.5, 0.6]), draw.sample(range(12), draw.randint(2, 5))) for b in range(draw.randint(1, 9))]


def brute_cut(rows, cap, least):
    kept = [r for r in rows if r[1] >= least]
    for th in [least, *sorted({r[1] for r in kept})]:
        near_of = {}
        for _, s, rids in kept:
            if s >= th:
                for x in rids:
                    near_of.setdefault(x, set()).update(rids)
        if all(len(n) <= cap for n in near_of.values()):
            return th
    return float("inf")


def test_cuts_agree_with_search(spark):
    draw = random.Random(8)
    for _ in range(8):
        rows = random_blocks(draw)
        blocks = spark.createDataFrame([(0, b, s, len(r)) for b, s, r in rows], "view int, block_id bigint, cohesion double, size int")
        members = spark.createDataFrame([(0, b, x) for b, _, r in rows for x in r], "view int, block_id bigint, rid bigint")
        for k, p in ((2, 1.0), (2, 2.0), (3, 2.0)):
            want = brute_cut(rows, int(k * p), 0.15)
            keep = lambda cut: {b for b, s, _ in rows if s >= max(cut, 0.15)}
            got = sparsity.cut_score(blocks, members, k, p, 0.15)
            assert keep(got) == keep(want)
        assert keep(sparsity.cut_score(blocks, members, 2, 2.0, 0.15, method="bisect")) == keep(brute_cut(rows, 4, 0.15))
    assert sparsity.cut_score(blocks, members, 2, None, 0.15) == 0.15


def test_miners_agree_on_random_bags(spark):
    draw = random.Random(3)
    for k in (2, 3):
        bags = {r: draw.sample(range(9), draw.randint(2, 6)) for r in range(14)}
        df = spark.createDataFrame([(r, i) for r, b in bags.items() for i in b], "rid bigint, item bigint")
        frequent = {frozenset(c) for b in bags.values() for n in range(1, 7) for c in combinations(sorted(b), n) if sum(set(c) <= set(x) for x in bags.values()) >= k}
        want = {s: tuple(sorted(r for r, b in bags.items() if s <= set(b))) for s in frequent if not any(s < o for o in frequent)}
        got = {frozenset(r["anchor"]): tuple(r["rids"]) for r in projected.maximal(df, k, shards=3).collect()}
        assert got == want


@pytest.mark.parametrize("slots", [200, 30])
def test_frequent_owners_are_split_exactly(spark, slots):
    """One item is in every record, and groups may hold a few item slots only, so owners are split again and again."""
    draw = random.Random(4)
    bags = {r: {99, *draw.sample(range(12), draw.randint(1, 6))} for r in range(40)}
    df = spark.createDataFrame([(r, i) for r, b in bags.items() for i in b], "rid bigint, item bigint")
    for k in (2, 8):
        frequent = {frozenset(c) for b in bags.values() for n in range(1, 8) for c in combinations(sorted(b), n) if sum(set(c) <= x for x in bags.values()) >= k}
        want = {s: tuple(sorted(r for r, b in bags.items() if s <= b)) for s in frequent if not any(s < o for o in frequent)}
        got = {frozenset(r["anchor"]): tuple(r["rids"]) for r in projected.maximal(df, k, shards=3, slots=slots).collect()}
        assert got == want
        blocks, members = projected.blocks(df, k, shards=3, slots=slots)
        held = {frozenset(r["anchor"]): tuple(sorted(r["rids"])) for r in blocks.join(members, B.BLOCK).groupBy("anchor").agg(F.collect_list("rid").alias("rids")).collect()}
        assert held == want


def test_measures(spark):
    pairs = spark.createDataFrame([(1, 2), (1, 3), (4, 5)], "rid_a bigint, rid_b bigint")
    truth = spark.createDataFrame([(1, 2), (4, 5), (6, 7)], "rid_a bigint, rid_b bigint")
    r = metrics.pair_quality(pairs, truth, 7).first()
    assert [r[c] for c in ("pc", "pq", "f", "rr")] == pytest.approx([2 / 3, 2 / 3, 2 / 3, 1 - 3 / 21])
    r = metrics.pair_quality(pairs.limit(0), truth.limit(0), 7).first()
    assert [r[c] for c in ("pc", "pq", "f", "rr")] == [0, 0, 0, 1]
    made = spark.createDataFrame([(1, 1), (2, 1), (3, 3)], "rid bigint, entity_id bigint")
    true = spark.createDataFrame([(1, 9), (2, 9), (3, 9)], "rid bigint, entity_id bigint")
    r = metrics.cluster_quality(made, true).first()
    assert (r["precision"], r["recall"]) == (1, pytest.approx(1 / 3))


def pairs(df):
    return {(r["rid_a"], r["rid_b"]) for r in df.collect()}


def test_baselines(spark):
    people = spark.createDataFrame([(1, "peter"), (2, "peter"), (3, "pedro"), (4, "smith"), (5, "smyth"), (6, None)], "rid bigint, name string")
    key = F.col("name")
    assert pairs(standard.standard(people, key)) == {(1, 2)}
    assert pairs(standard.standard(people, key, "phonetic")) == {(1, 2), (1, 3), (2, 3), (4, 5)}
    assert pairs(sorted_window.sorted_window(people, key, 2)) == {(1, 3), (1, 2), (2, 4), (4, 5)}
    assert pairs(sorted_window.sorted_window(people, key, 2, on="distinct_keys")) == {(1, 2), (1, 3), (2, 3), (1, 4), (2, 4), (4, 5)}
    assert (1, 2) in pairs(qgram_index.qgram_index(people, key, 2, 0.5)) and (4, 5) in pairs(qgram_index.qgram_index(people, key, 2, 0.5))
    assert pairs(suffix.suffix(people, key, 2, 3)) == {(1, 2), (4, 5)}
    assert pairs(canopy.canopy(people, key, 0.6, 0.9)) == {(1, 2)}
    assert len(pairs(all_pairs.all_pairs(people))) == 15
    assert pairs(canopy.canopy_vectors(spark.createDataFrame([(1, [1.0, 0.0]), (2, [1.0, 0.01]), (3, [0.0, 1.0])], "vec_id bigint, embedding array<float>"), 0.9, 0.99).groupBy("canopy").agg(F.min("rid").alias("rid_a"), F.max("rid").alias("rid_b"))) >= {(1, 2)}


def test_prefix_join_is_exact(spark):
    draw = random.Random(1)
    bags = {r: frozenset(draw.sample(range(14), draw.randint(1, 8))) for r in range(40)}
    df = spark.createDataFrame([(r, i) for r, b in bags.items() for i in b], "rid bigint, item bigint")
    for t in (0.5, 0.8):
        assert pairs(prefix_join.prefix_join(df, t)) == {(a, b) for a, b in combinations(bags, 2) if len(bags[a] & bags[b]) / len(bags[a] | bags[b]) >= t}


def test_log_odds_and_em(spark):
    rows = [(i, f"g{i // 2}", f"t{i // 2 % 7}", f"z{i // 2 % 5}") for i in range(40)]
    people = spark.createDataFrame(rows, "rid bigint, name string, town string, zip string")
    every = all_pairs.all_pairs(people)
    fields = ["name", "town", "zip"]
    m, u = log_odds.fit_mu(log_odds.agreement(every, people, fields), fields)
    assert all(m[f] > u[f] for f in fields)
    found = pairs(log_odds.log_odds(every, people, ["name", "town"], {"name": 0.9, "town": 0.6}, {"name": 0.02, "town": 0.5}, 2.0))
    assert found == {(2 * i, 2 * i + 1) for i in range(20)}


def test_resolution_end_to_end(spark):
    people, spec, _ = examples.people(spark)
    out = resolve.resolve(people, spec, {"berth": "equal", "rig": "equal"}, {"berth": 1.0, "rig": 1.0}, 0.5, p=1.0, min_score=0.0, supports=[5, 4, 2], near_mode="off")
    ids = {r["rid"]: r["entity_id"] for r in out.collect()}
    assert ids == examples.ENTITIES


def test_linkage_and_invariants(spark):
    people, _, _ = examples.people(spark)
    two = people.withColumn("store", F.when(F.col("rid") % 2 == 0, "a").otherwise("b"))
    result = blocker.block(two, RecordSpec.of(examples.COLUMNS, encoding="value", source_col="store"), p=2.0, min_score=0.0, supports=[4, 3, 2])
    assert all(a % 2 != b % 2 for a, b in pairs(result.pairs()))
    rounds = result.members.groupBy("rid").agg(F.count_distinct("round").alias("n")).agg(F.max("n")).first()[0]
    assert rounds == 1  # members of different rounds are disjoint
    assert result.blocks.filter("size < k").isEmpty()
    for k in (4, 3, 2):
        own = result.members.filter(F.col("k") == k).withColumn("view", F.lit(0)).drop("setting", "round", "k")
        assert sparsity.is_sparse(own, k, 2.0)
    assert blocker.block(people, RecordSpec.of(examples.COLUMNS, encoding="value"), supports=[3, 2], min_score=0.0, cut_scope="accumulated", near_mode="off").blocks.count() > 0


def test_people_generator(spark, sf):
    clean = P.dirty_people(spark, sf, 200, "clean")
    assert clean.count() == 200 and clean.select("entity_id").distinct().count() == 160
    sizes = {r["size"] for r in metrics.profile(clean.select(F.col("rec_id").alias("rid"), "entity_id")).collect()}
    assert max(sizes) <= 4
    assert [len(P.correspondence(i).weights()) for i in range(1, 9)] == [12, 11, 11, 10, 7, 6, 3, 1]
    first, *others = (sorted(map(tuple, P.dirty_people(spark, sf, 200, "clean").collect()), key=str) for _ in range(2))
    assert others == [first]


def test_cap_lifts_quality(spark, sf):
    from keyless.workloads import sweeps

    people = P.dirty_people(spark, sf, 300, "clean")
    rows = sweeps.runs(people, P.truth_pairs(people), P.spec(q=4), (0.1,), (2.0, None), k_start=4).collect()
    capped, free = rows
    assert capped["pq"] > free["pq"] and capped["pc"] > 0.9


def test_empty_inputs(spark):
    df = spark.createDataFrame([], "rid bigint, a string")
    result = blocker.block(df, RecordSpec.of(["a"]), supports=[2])
    assert result.blocks.count() == 0 and result.pairs().count() == 0
    assert baselines.sharing(baselines.keyed(df, F.col("a"))).count() == 0


def test_streams(spark, tmp_path):
    from keyless.streaming import operators as streams

    people, spec, _ = examples.people(spark)
    items = itembag.explode_items(people, spec)
    blocks = projected.maximal(items, 3).withColumn("block_id", F.xxhash64("anchor")).cache()
    people.repartition(3).write.parquet(str(tmp_path / "in"))
    live = spark.readStream.schema(people.schema).parquet(str(tmp_path / "in"))
    streams.assign_stream(live, blocks, spec, str(tmp_path / "out"), str(tmp_path / "check")).awaitTermination()
    got = {(r["rid"], r["block_id"]) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert got == {(rid, r["block_id"]) for r in blocks.collect() for rid in r["rids"]}


def test_sql_functions(spark):
    from keyless import sqlapi

    sqlapi.register(spark)
    assert [r["gram"] for r in spark.sql("SELECT * FROM qgrams('abcd', 3)").collect()] == ["abc", "bcd"]
    assert [r["suffix"] for r in spark.sql("SELECT * FROM suffixes('abcd', 3)").collect()] == ["abcd", "bcd"]
    assert spark.sql("SELECT round(jaro_winkler('martha', 'marhta'), 4)").first()[0] == 0.9611


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).columns == ["block", "size", "cohesion"]
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_qgram_pairs_are_those_with_equal_sublists(spark):
    draw = random.Random(6)
    keys = {i: "".join(draw.choice("abc") for _ in range(draw.randint(1, 9))) for i in range(40)}
    keys[40] = "a" * 9 + "b"
    records_ = spark.createDataFrame(list(keys.items()), "rid bigint, key string")
    for q, t in ((2, 0.7), (3, 0.9)):
        lists = {i: set(qgram_index.sublists([k[j : j + q] for j in range(max(1, len(k) - q + 1))], t)) for i, k in keys.items()}
        want = {(a, b) for a, b in combinations(sorted(keys), 2) if lists[a] & lists[b]}
        assert pairs(qgram_index.qgram_index(records_, F.col("key"), q, t)) == want


def test_vector_canopies_agree_with_one_seed_after_the_other(spark):
    draw = random.Random(8)
    centres = [[draw.gauss(0, 1) for _ in range(6)] for _ in range(5)]
    vectors = [(i, [c + draw.gauss(0, 0.35) for c in centres[i % 5]]) for i in range(60)]
    df = spark.createDataFrame(vectors, "vec_id bigint, embedding array<double>")
    order = [r["vec_id"] for r in df.orderBy(F.xxhash64(F.lit(5), "vec_id"), "vec_id").collect()]
    cos = lambda a, b: sum(x * y for x, y in zip(a, b, strict=True)) / math.sqrt(sum(x * x for x in a) * sum(y * y for y in b))
    v, left, want = dict(vectors), set(order), set()
    for seed in order:
        if seed in left:
            want |= {(seed, o) for o in v if o == seed or cos(v[seed], v[o]) >= 0.5}
            left -= {o for o in left if o == seed or cos(v[seed], v[o]) >= 0.8}
    got = {(r["canopy"], r["rid"]) for r in canopy.canopy_vectors(df, 0.5, 0.8, block=7).collect()}
    assert got == want


def test_sentences_of_whole_texts_make_blocks(spark):
    from keyless.plans.table_queries import sentence_blocks

    from .test_blocking import brute_blocks

    tail = "The last line is shared. It stands far behind the opening."
    texts = [(i, f"Opening number {i}. Words of its own {i}. {tail}") for i in range(3)]
    texts += [(10, "Quite another thing. Said twice"), (11, "Said twice! Quite  another thing?"), (12, "Alone."), (13, ""), (14, None)]
    bags = {i: {s.strip().lower() for s in t.replace("!", ".").replace("?", ".").replace("  ", " ").split(".") if s.strip()} for i, t in texts if t}
    got = {r["rid"]: r["k"] for r in sentence_blocks(spark.createDataFrame(texts, "doc_id bigint, text string"), [3, 2], min_score=0.2).settled().collect()}
    want = brute_blocks({r: b for r, b in bags.items()}, [3, 2], None, 0.2)
    assert got and got == {r: max(k for k, _, rids in want if r in rids) for _, _, rids in want for r in rids}


def test_good_blocks_of_a_group_agree_with_brute_force():
    """Every record that a maximal set of enough cohesion holds, and no other, is found; no Spark."""
    import numpy as np
    import pandas as pd

    from keyless.mining.cohesive import Group

    seen = 0
    for seed in range(150):
        rng = random.Random(seed)
        n, k, t, m = rng.randint(3, 11), rng.randint(2, 5), rng.choice([0.3, 0.5, 0.6, 0.8]), rng.randint(3, 14)
        bases = [rng.sample(range(m), rng.randint(1, min(m, 9))) for _ in range(rng.randint(1, 3))]
        bags = [{x: rng.choice([1] * 9 + [3]) for x in rng.choice(bases) if rng.random() < 0.9} or {0: 1} for _ in range(n)]
        bags = [dict(rng.choice(bags)) if rng.random() < 0.2 else b for b in bags]
        df = Counter(x for b in bags for x in b)
        w = {x: math.log((n + 5) / d) for x, d in df.items()}
        shared = {frozenset.intersection(*map(frozenset, some)) for some in combinations(bags, k)} - {frozenset()}
        want = set()
        for c in shared:
            if not any(c < o for o in shared):
                block = [i for i in range(n) if c <= set(bags[i])]
                tf = sum((Counter(bags[i]) for i in block), Counter())
                info = {x: w[x] * math.log1p(v) for x, v in tf.items()}
                if sum(info[x] for x in c) >= t * sum(info.values()):
                    want |= set(block)
        rows = []
        for b in bags:
            item = sorted(b, key=lambda x: (df[x], x))
            rows.append((1, 0.0, [x for x in item if df[x] >= k], np.array(item), [df[x] for x in item], [b[x] for x in item], [w[x] for x in item]))
        group = pd.DataFrame(rows, columns=["wt", "loss", "own", "item", "cnt", "occ", "w"])
        if any(r[2] for r in rows):
            assert set(np.flatnonzero(Group(group, [], k, t).settled()).tolist()) == want
        seen += len(want)
    assert seen > 200


def test_passages_are_found_as_by_search(spark):
    from keyless.plans.table_queries import containing

    rng = random.Random(5)
    words = ["one", "Two", "three\tfour", "fi ve", "\u00c4x", "six", "seven"]
    text = lambda n: " ".join(rng.choice(words) for _ in range(n))
    docs = [(1, None), (2, ""), (3, text(30)), (3, text(30)), (None, text(40)), *((10 + k, text(rng.randint(1, 60))) for k in range(40))]
    passages = [(1, None), (2, ""), (3, "o"), (4, "wo three"), (5, "zzz"), (6, docs[3][1].lower()), (7, docs[4][1][3:])]
    for k in range(30):
        of = rng.choice(docs[5:])[1]
        start = rng.randrange(len(of))
        passages.append((20 + k, of[start : start + rng.randint(1, 60)]))
    found = containing(spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(passages, "item_id bigint, text string"))
    want = Counter((i, d) for i, p in passages for d, t in docs if p is not None and t is not None and p.lower() in t.lower())
    assert Counter((r["item_id"], r["doc_id"]) for r in found.collect()) == want


def test_growing_blocks_keep_members_and_count_repeats(spark, tmp_path):
    from keyless.streaming import operators as streams

    for k, rows in enumerate([[(1, 7), (1, 8), (2, 7)], [(1, 8), (1, 9)]]):
        spark.createDataFrame(rows, "block_id bigint, rid bigint").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        live = spark.readStream.schema("block_id bigint, rid bigint").parquet(str(tmp_path / "in"))
        got = []
        query = streams.growing_blocks(live, idle_ms=None).writeStream.outputMode("update").option("checkpointLocation", str(tmp_path / "check")).trigger(availableNow=True)
        query = query.foreachBatch(lambda df, _, got=got: got.extend(map(tuple, df.collect()))).start()
        query.awaitTermination()
        assert sorted(got) == [[(1, 2, 0), (2, 1, 0)], [(1, 3, 1)]][k]


def test_idle_blocks_are_forgotten(spark, tmp_path):
    from keyless.streaming import operators as streams

    add = lambda: spark.createDataFrame([(1, 7), (1, 8)], "block_id bigint, rid bigint").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    add()
    got = []
    query = streams.growing_blocks(spark.readStream.schema("block_id bigint, rid bigint").parquet(str(tmp_path / "in")), idle_ms=1000).writeStream
    query = query.outputMode("update").option("checkpointLocation", str(tmp_path / "check")).foreachBatch(lambda df, _: got.extend(map(tuple, df.collect()))).start()
    try:
        for wanted in (1, 2):
            end = time.monotonic() + 30
            while len(got) < wanted and time.monotonic() < end:
                time.sleep(0.2)
            if wanted == 1:
                time.sleep(6)
                add()
    finally:
        query.stop()
    assert got == [(1, 2, 0), (1, 2, 0)]


def test_batches_are_bounded_in_rows_and_bytes(spark):
    from keyless.workspace import small_batches

    keys = [f"spark.sql.execution.arrow.{k}" for k in ("maxRecordsPerBatch", "maxBytesPerBatch")]
    before = [spark.conf.get(k) for k in keys]
    try:
        spark.conf.set(keys[0], "50")
        spark.conf.set(keys[1], "64m")
        small_batches(spark, rows=100, size=1 << 20)
        assert [spark.conf.get(k) for k in keys] == ["50", str(1 << 20)]

        def sizes(batches):
            for b in batches:
                yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], ["n", "size"])

        seen = spark.range(0, 120, 1, 1).select(F.repeat(F.lit("x"), 100_000).alias("t")).mapInArrow(sizes, "n long, size long").collect()
        assert sum(r["n"] for r in seen) == 120 and max(r["n"] for r in seen) < 50 and max(r["size"] for r in seen) < (1 << 20) + 110_000
    finally:
        for k, v in zip(keys, before, strict=True):
            spark.conf.set(k, v)
