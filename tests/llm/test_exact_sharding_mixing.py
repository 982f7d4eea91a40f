import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np

from keyless.llm import exact_dedup, mixing, sharding


def lowered(text):
    return (text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))


def test_dedup_matches_brute_force(edge):
    rows = [(r["doc_id"], r["text"]) for r in edge.collect()]
    groups = defaultdict(list)
    for d, t in rows:
        groups[lowered(t)].append(d)
    want = []
    for d, t in rows:
        ids = [x for x in groups[lowered(t)] if x is not None]
        keep = max(ids) if ids else None
        want.append((d, keep, len(groups[lowered(t)]), d == keep, hashlib.sha256(lowered(t).encode()).digest()))
    got = [(r["doc_id"], r["keep_id"], r["group_size"], r["kept"], bytes(r["digest"])) for r in exact_dedup.find_repeats(edge).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)


def test_deduplicate_returns_each_text_once(edge, empty):
    kept = exact_dedup.deduplicate(edge)
    assert kept.columns == edge.columns
    texts = [lowered(r["text"]) for r in kept.collect()]
    assert len(texts) == len(set(texts)) and set(texts) == {lowered(r["text"]) for r in edge.collect()}
    assert exact_dedup.deduplicate(empty).count() == 0


def test_dedup_against_history(spark):
    history = spark.createDataFrame([(100, "Old text"), (101, "old text"), (102, None)], "doc_id bigint, text string")
    batch = spark.createDataFrame([(1, "OLD TEXT"), (2, "new"), (3, "NEW"), (4, ""), (5, "x")], "doc_id bigint, text string")
    got = {r["doc_id"]: (r["keep_id"], r["kept"]) for r in exact_dedup.find_repeats(batch, history).collect()}
    assert got == {1: (101, False), 2: (3, False), 3: (3, True), 4: (102, False), 5: (5, True)}


def test_ids_keep_their_value_and_type(spark):
    big = 9007199254740993
    rows = [(big, "a"), (big + 2, "A"), (None, "a"), (None, "b"), (big + 4, "c")]
    got = sorted(((r["doc_id"], r["keep_id"], r["group_size"]) for r in exact_dedup.find_repeats(spark.createDataFrame(rows, "doc_id bigint, text string").coalesce(1)).collect()), key=str)
    assert got == sorted([(big, big + 2, 3), (big + 2, big + 2, 3), (None, big + 2, 3), (None, None, 1), (big + 4, big + 4, 1)], key=str)
    named = spark.createDataFrame([("x1", "a"), ("x2", "a"), (None, "q")], "doc_id string, text string")
    assert {(r["doc_id"], r["keep_id"]) for r in exact_dedup.find_repeats(named).collect()} == {("x1", "x2"), ("x2", "x2"), (None, None)}
    assert sorted(r["text"] for r in exact_dedup.deduplicate(named).collect()) == ["a", "q"]


def test_perfect_hash_is_minimal_and_checks_bytes():
    keys = np.frombuffer(b"".join(hashlib.sha256(str(i).encode()).digest() for i in range(5000)), np.uint8).reshape(-1, 32)
    sizes, levels, slot = exact_dedup.build(keys)
    assert sorted(slot) == list(range(5000))
    assert (exact_dedup.look_up(keys, sizes, [b.tobytes() for b in levels]) == slot).all()
    strangers = np.frombuffer(b"".join(hashlib.sha256(f"n{i}".encode()).digest() for i in range(500)), np.uint8).reshape(-1, 32)
    found = exact_dedup.look_up(strangers, sizes, [b.tobytes() for b in levels])
    stored = keys[np.argsort(slot)]
    assert not (stored[np.maximum(found, 0)] == strangers).all(axis=1).any()


def test_shuffle_is_a_permutation_and_grows_into_the_new_shard(edge, empty):
    for bytes_ in (1 << 25, 300):  # one bucket a shard, and many
        rows = sharding.shuffle_shards(edge, shards=4, bucket_bytes=bytes_).collect()
        assert len(rows) == edge.count()
        slots = defaultdict(list)
        for r in rows:
            slots[r["shard"]].append(r["slot"])
            assert r["grown_shard"] in (r["shard"], 4)
            assert r["size"] == len((r["doc"]["text"] or "").encode()) + 1
        assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert sharding.shuffle_shards(empty).count() == 0


def test_shuffle_agrees_on_reruns_and_by_id(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    one = {(r["doc"]["doc_id"], r["shard"], r["slot"]) for r in sharding.shuffle_shards(docs, bucket_bytes=20_000).collect()}
    assert one == {(r["doc"]["doc_id"], r["shard"], r["slot"]) for r in sharding.shuffle_shards(docs, bucket_bytes=20_000).collect()}
    part = sharding.shuffle_shards(docs.filter("doc_id < 50"))
    where = {d: s for d, s, _ in one}
    assert all(where[r["doc"]["doc_id"]] == r["shard"] for r in part.collect())


def test_text_crc(spark, sf):
    for r in sharding.op4_two_pass_shuffle(spark, sf).join(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text"), "doc_id").collect():
        assert r["text_crc32"] == zlib.crc32(r["text"].encode()) and r["law"] == "key"


def filled(sizes):
    names = sorted(sizes, key=lambda s: (s is None, s))
    weight = {s: i % 3 + 1 for i, s in enumerate(names)}
    total, fixed = sum(sizes.values()), {}
    while True:
        free = [s for s in names if s not in fixed]
        rest, w = total - sum(fixed.values()), sum(weight[s] for s in free)
        over = [s for s in free if rest * weight[s] / w > 3 * sizes[s]]
        if not over:
            return {**fixed, **{s: rest * weight[s] / w for s in free}}
        fixed.update({s: 3 * sizes[s] for s in over})


def test_mixing_meets_targets(spark, sf, edge, empty):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for df, tolerance in ((docs, 0.05), (edge, None)):
        rows = mixing.mix(df).collect()
        assert len(rows) == df.count()
        sizes, taken = Counter(), Counter()
        for r in rows:
            sizes[r["source"]] += r["size"]
            taken[r["source"]] += r["copies"] * r["size"]
            assert 0 <= r["copies"] <= 3
        want = filled(sizes)
        assert all(abs(r["target"] - want[r["source"]]) <= 1e-6 * max(1, want[r["source"]]) for r in rows)
        if tolerance:
            assert all(abs(taken[s] - want[s]) <= tolerance * want[s] for s in want)
    assert mixing.mix(empty).count() == 0
    size = {r["doc_id"]: r["size"] for r in mixing.mix(docs).collect()}
    assert all(size[r["doc_id"]] == len(re.findall(r"[^\x20\x09-\x0D]+", r["text"])) for r in docs.collect())


def tilted(sizes, target):
    """The multiplier by bisection, from sums over single documents."""
    x = np.array([s for s in sizes if s > 0], float)
    low, high = -60.0, 60.0
    for _ in range(200):
        at = (low + high) / 2
        low, high = (at, high) if (x * np.minimum(3, np.exp(np.minimum(50, at * x)))).sum() < target else (low, at)
    return at


def test_rates_solve_the_dual(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = mixing.mix(docs).collect()
    by = defaultdict(list)
    for r in rows:
        by[r["source"]].append(r)
    for own in by.values():
        at = tilted([r["size"] for r in own], own[0]["target"])
        want = [1.0 if r["size"] == 0 else min(3.0, np.exp(min(50, at * r["size"]))) for r in own]
        assert np.allclose([r["rate"] for r in own], want, rtol=1e-3, atol=1e-5)
        assert all(abs(r["copies"] - w) < 2 for r, w in zip(own, want, strict=True))
    assert len({r["rate"] for r in rows}) > len(by)  # rates depend on the document
    again = {(r["doc_id"], r["copies"]) for r in mixing.mix(docs.repartition(5)).collect()}
    assert again == {(r["doc_id"], r["copies"]) for r in rows}


def test_sources_that_give_all_or_nothing(spark):
    rows = [(i, "w " * (i % 5), "a") for i in range(20)] + [(100 + i, "w " * 400, "b") for i in range(10)] + [(200, None, "c"), (201, "", "c")]
    mixed = mixing.mix(spark.createDataFrame(rows, "doc_id bigint, text string, source string")).collect()
    by = defaultdict(list)
    for r in mixed:
        by[r["source"]].append(r)
    assert all(r["copies"] == 3 for r in by["a"] if r["size"])  # the target is three times the source
    assert all(r["target"] == 0 for r in by["c"])
    assert abs(sum(r["copies"] * r["size"] for r in by["b"]) - by["b"][0]["target"]) <= 400


def test_mixture_repeats_rows(edge):
    mixed = mixing.mixture(edge)
    assert mixed.columns == edge.columns and mixed.count() > 0


def test_shards_hold_whole_documents(spark, sf, monkeypatch):
    paths, write = [], sharding.write_shards
    monkeypatch.setattr(sharding, "write_shards", lambda df, path: (paths.append(path), write(df, path)))
    rows = {r["doc_id"]: r for r in sharding.op4_two_pass_shuffle(spark, sf).collect()}
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    shards = spark.read.parquet(paths[0])
    assert sorted(map(tuple, shards.select("doc.*").collect()), key=str) == sorted(map(tuple, docs.collect()), key=str)
    for r in shards.collect():
        assert (rows[r["doc"]["doc_id"]]["shard"], rows[r["doc"]["doc_id"]]["slot"]) == (r["shard"], r["slot"])
