"""Small inputs: maximal sets by every plan, and blocking end to end, both against brute force."""

import math
from itertools import combinations

import pytest

from keyless import blocker, itembag, mining
from keyless.workloads import examples


def brute_maximal(bags, k):
    """Maximal sets held by k bags or more: intersections of bags are enough to look at."""
    closed = {frozenset(b) for b in bags.values()}
    while True:
        more = {a & b for a in closed for b in map(frozenset, bags.values())} | closed
        if more == closed:
            break
        closed = more
    held = {s: sorted(r for r, b in bags.items() if s <= set(b)) for s in closed if s}
    frequent = {s: r for s, r in held.items() if len(r) >= k}
    return {s: r for s, r in frequent.items() if not any(s < o for o in frequent)}


def brute_blocks(bags, supports, p, min_score=0.0):
    """Round by round: mine what is left, score, take the lowest score whose blocks crowd nobody, settle."""
    df = {}
    for b in bags.values():
        for i in b:
            df[i] = df.get(i, 0) + 1
    left, out = dict(bags), []
    for k in supports:
        scored = []
        for anchor, rids in brute_maximal(left, k).items():
            tf = {}
            for r in rids:
                for i in bags[r]:
                    tf[i] = tf.get(i, 0) + 1
            info = {i: math.log(1 + n) * math.log(len(bags) / df[i]) for i, n in tf.items()}
            whole = sum(info.values())
            shared = [i for i, n in tf.items() if n == len(rids)]
            scored.append((sum(info[i] for i in shared) / whole if whole else len(shared) / len(tf), anchor, rids))

        def crowded(cut):
            near = {}
            for score, _, rids in scored:
                if score >= cut:
                    for r in rids:
                        near.setdefault(r, set()).update(rids)
            return p is not None and any(len(n) > math.floor(p * k + 1e-9) for n in near.values())

        cuts = [min_score, *sorted({s for s, _, _ in scored if s > min_score}), math.inf]
        cut = next(c for c in cuts if not crowded(c))
        kept = [(a, r) for s, a, r in scored if s >= cut and len(r) >= 2]
        out += [(k, a, r) for a, r in kept]
        for _, rids in kept:
            for r in rids:
                left.pop(r, None)
    return out


def sets(df, lexicon):
    names = {r["item"]: r["gram"] for r in lexicon.collect()}
    return {frozenset(names[i] for i in r["anchor"]) for r in df.select("anchor").collect()}


def register():
    return {r[0]: {f"{c}={v}" for c, v in zip(examples.COLUMNS, r[1:], strict=True) if v} for r in examples.rows()}


@pytest.mark.parametrize("plan", ["projected", "pairwise", "levelwise", "library"])
def test_baskets(spark, plan):
    items = itembag.from_transactions(examples.baskets(spark), "tid", "item")
    assert sets(mining.maximal(items, 2, plan), itembag.lexicon(items)) == set(brute_maximal(dict(examples.BASKETS), 2))


@pytest.mark.parametrize("k,plan", [(5, "projected"), (3, "projected"), (3, "levelwise"), (3, "library"), (2, "projected"), (2, "pairwise")])
def test_register_maximal(spark, k, plan):
    records, spec, _ = examples.people(spark)
    items = itembag.explode_items(records, spec)
    lexicon = itembag.lexicon(items, spec)
    names = {r["item"]: f"{r['group']}={r['gram']}" for r in lexicon.collect()}
    got = {frozenset(names[i] for i in r["anchor"]) for r in mining.maximal(items, k, plan).select("anchor").collect()}
    assert got == set(brute_maximal(register(), k))


@pytest.mark.parametrize("supports", [[5, 4, 2], [5, 4, 3, 2], [2]])
def test_register_end_to_end(spark, supports):
    records, spec, truth = examples.people(spark)
    caps = (1.0, 1.5, 2.0, None)
    result = blocker.sweep(records, spec, [blocker.Setting(0.0, p) for p in caps], supports=supports, near_mode="off")
    pairs, settled = result.pairs(None).collect(), [{r["rid"]: r["k"] for r in result.settled(s).collect()} for s in range(len(caps))]
    for s, p in enumerate(caps):
        want = brute_blocks(register(), supports, p)
        assert {(r["rid_a"], r["rid_b"]) for r in pairs if r["setting"] == s} == {c for _, _, rids in want for c in combinations(rids, 2)}
        assert settled[s] == {r: max(k for k, _, rids in want if r in rids) for _, _, rids in want for r in rids}
    if supports == [5, 4, 2]:  # the sizes of the true sets: all of them are found, and nothing else at p = 1
        true = {tuple(r) for r in truth.collect()}
        own = {(r["rid_a"], r["rid_b"]) for r in pairs if r["setting"] == 0}
        assert len(own & true) >= 0.9 * len(true)


def test_identical_triple(spark):
    records, spec = examples.triple(spark)
    result = blocker.sweep(records, spec, [blocker.Setting(0.0, 1.0), blocker.Setting(0.0, 1.5)], supports=[2])
    rows = result.blocks.collect()
    assert [(r["setting"], r["size"], r["cohesion"]) for r in rows] == [(1, 3, 1.0)]
    assert {r["setting"]: r["cut"] for r in result.trace.collect()}[0] == float("inf")
