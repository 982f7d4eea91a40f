import hashlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from keyless.llm import components, repeats, shingle_join

from .conftest import prose


def sets_of(texts, width):
    out = {}
    for d, t in texts:
        w = (t or "").encode().lower().split()
        out[d] = frozenset(tuple(w[i : i + width]) for i in range(len(w) - width + 1)) if len(w) >= width else frozenset([tuple(w)] if w else [])
    return out


def brute_components(sets, num, den):
    root = {d: d for d in sets}

    def find(a):
        while root[a] != a:
            a = root[a]
        return a

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            x, y = sets[a], sets[b]
            if x and y and den * len(x & y) >= num * len(x | y):
                p, q = find(a), find(b)
                root[max(p, q)] = min(p, q)
    return {d: find(d) for d in ids}


def near_copies():
    """An original, copies with some words changed (linked through it), a chain, passages shared by many, and short texts."""
    base = prose(200, 1).split()
    texts = [(0, " ".join(base))]
    for i in range(1, 60):
        words = list(base)
        for k in range(1 + i % 4):
            words[(i * 37 + k * 53) % 200] = f"changed{i}x{k}"
        texts.append((i, " ".join(words)))
    passage = prose(60, 2)
    texts += [(100 + i, prose(70 + i, 50 + i) + " " + passage) for i in range(30)]
    chain = prose(120, 3).split()
    for i in range(12):
        texts.append((200 + i, " ".join(chain[i * 3 : i * 3 + 90])))
    texts += [(300, "a b"), (301, "A  b"), (302, ""), (303, None), (304, "a"), (305, prose(200, 1))]
    return texts


@pytest.mark.parametrize("width,num,den", [(3, 90, 100), (5, 8, 10), (2, 1, 2)])
def test_components_match_brute_force(spark, width, num, den):
    texts = near_copies()
    df = spark.createDataFrame(texts, "doc_id bigint, text string").repartition(3)
    sets = sets_of(texts, width)
    want = brute_components(sets, num, den)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.classes(df, width=width, num=num, den=den).collect()}
    assert got == {d: (len(sets[d]), want[d]) for d in sets}


def test_join_edge_cases(edge, empty):
    rows = shingle_join.classes(edge, width=3, num=90, den=100)
    assert rows.count() == edge.count()
    assert shingle_join.classes(empty).count() == 0
    kept = shingle_join.keep_one(edge)
    assert kept.columns == edge.columns
    ids = [r["doc_id"] for r in kept.collect()]
    assert 1 in ids and 2 not in ids and 3 not in ids and 4 in ids


def test_rows_without_ids_link_like_others(spark):
    base = prose(200, 1).split()
    near = lambda k: " ".join(base[:k] + [f"other{k}"] + base[k + 1 :])
    rows = [(1, " ".join(base)), (None, near(50)), (None, prose(150, 7)), (None, " ".join(prose(150, 7).split()[:-1])), (9, prose(90, 8)), (None, prose(90, 8)), (None, None)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = sorted(((r["doc_id"], r["component_id"]) for r in shingle_join.classes(df, width=3, num=90, den=100).collect()), key=str)
    assert got == sorted([(1, 1), (None, 1), (None, None), (None, None), (9, 9), (None, 9), (None, None)], key=str)
    kept = [(r["doc_id"], r["text"]) for r in shingle_join.keep_one(df).collect()]
    assert sorted(kept, key=str) == sorted([rows[0], rows[2], rows[3], rows[4], rows[6]], key=str)


def test_star_components(spark):
    edges = [(i, i + 1) for i in range(1, 40)] + [(100, 200), (200, 300), (7, 7)]
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {**dict.fromkeys(range(1, 41), 1), **dict.fromkeys((100, 200, 300), 100)}


def brute_repeats(rows, length):
    counts = Counter(b[i : i + length] for _, b in rows for i in range(len(b) - length + 1))
    out = []
    for d, b in rows:
        covered = np.zeros(len(b), bool)
        for i in range(len(b) - length + 1):
            if counts[b[i : i + length]] > 1:
                covered[i : i + length] = True
        spans = int((np.diff(np.r_[0, covered.astype(int)]) == 1).sum())
        out.append((d, len(b), int(covered.sum()), spans, hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~covered])).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("most_listed", [20_000, 2])
def test_repeats_match_brute_force(spark, edge, most_listed):
    passage = prose(60, 9)
    texts = [(i, prose(40, 20 + i) + " " + passage + " " + prose(30, 60 + i)) for i in range(8)]
    texts += [(20, "ab" * 400), (21, "é" * 150 + passage[:230]), (22, passage), (23, passage[1:250]), (24, "x" * 199), (25, "x" * 199), (26, "y" * 200), (27, "y" * 200), (28, None), (29, prose(20000, 77) + passage + prose(9000, 78))]
    texts += [(r["doc_id"], r["text"]) for r in edge.collect()]
    df = spark.createDataFrame(texts, "doc_id bigint, text string").repartition(3)
    got = [(r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in repeats.find_repeated(df, most_listed=most_listed).collect()]
    assert sorted(got, key=str) == brute_repeats([(d, (t or "").encode()) for d, t in texts], 200)


def test_long_texts_are_sliced(monkeypatch):
    monkeypatch.setattr(repeats, "CHUNK_BITS", 12)
    repeats.tables.cache_clear()
    data = (prose(900, 5)).encode()
    whole = defaultdict(set)
    for parts in repeats.chunks([(1, data)], 200):
        for h, _, p, low, high, _ in zip(*repeats.anchors(parts, 200), strict=True):
            whole[p] |= set(range(p + low, p + high + 1))
    starts = set().union(*whole.values())
    repeats.tables.cache_clear()
    assert starts == set(range(len(data) - 199))


@pytest.mark.parametrize("length", [72, 128, 200])
def test_refinement_finds_equal_windows(length):
    draw = np.random.default_rng(1)
    width = length + 40
    rows = np.tile(draw.integers(97, 99, width, dtype=np.uint8), (60, 1))
    for row in rows:
        row[draw.integers(0, 30)] = 120
        row[width - 1 - draw.integers(0, 30)] = 120
    first = draw.integers(0, 20, 60)
    last = first + draw.integers(0, 20, 60)
    windows = Counter(bytes(r[c : c + length]) for r, a, b in zip(rows, first, last, strict=True) for c in range(a, b + 1))
    want = [[a <= c <= b and windows[bytes(r[c : c + length])] > 1 for c in range(width)] for r, a, b in zip(rows, first, last, strict=True)]
    got = repeats.repeated_windows(rows, first, last, length)
    assert (got == np.array(want)).all() and got.any() and not got.all()


def test_repeats_of_nothing(empty):
    assert repeats.find_repeated(empty).count() == 0
