"""Maximal sets by item-owned projections: the general plan.

Items are ranked by rarity, and an anchor is owned by its rarest item.  Two kinds of owners are worked on apart, so that
no task holds more than about ``slots`` items of records, whatever the data:

* Items of few records.  Their owners are dealt to as many groups as their load (records times mean length) demands; a
  record goes, whole, to each group that owns one of its items, which then sees every record that supports the anchor:
  what is maximal there is maximal.  In a group, sets jump to their closures, which keeps duplicate records (dozens of
  common items) from costing more than one step; a branch whose largest possible set lies in a known one is cut.  Pairs
  of an owner and another item are counted first, in arrays over the whole group: an owner without a frequent pair is a
  maximal set, and only for the others are records searched, cut to the items they make such pairs with.
* Items of many records.  Of their records only the items at and above the owner's rank are looked at; equal ones
  become one row with a weight.  An owner whose rows are still too many is split by the next item, and so on.  What is
  found is checked against all anchors, since a rarer item may extend it.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyless.workspace import written

SLOTS = 1_000_000
SCHEMA = "view int, anchor array<bigint>, rids array<bigint>"
COUNTED = "view int, anchor array<bigint>, support bigint"


class Shard:
    """Local search over records, each standing for ``weights`` many; items are numbers in the order of rarity.

    Items that fewer than k records of the shard hold are in no set and go; records that are then equal become one.  All
    that is kept is as long as the records, never items times records.
    """

    def __init__(self, records: list[Iterable[int]], k: int, weights: list[int] | None = None):
        self.k = k
        counts: Counter[int] = Counter()
        for at, record in enumerate(records):
            for item in record:
                counts[item] += 1 if weights is None else weights[at]
        equal: dict[tuple[int, ...], list[int]] = {}
        for at, record in enumerate(records):
            equal.setdefault(tuple(sorted(i for i in record if counts[i] >= k)), []).append(at)
        self.records, self.origins = list(equal), list(equal.values())
        self.weights = [len(o) if weights is None else sum(weights[at] for at in o) for o in self.origins]
        self.holders: dict[int, list[int]] = {}
        for at, record in enumerate(self.records):
            for item in record:
                self.holders.setdefault(item, []).append(at)

    def maximal_of(self, owner: int):
        """``(items, record places)`` of the maximal sets whose rarest item is the owner."""
        yield from self.search(self.holders.get(owner, []), owner)

    def search(self, places: Iterable[int] | None = None, owner: int = -1):
        """Maximal sets of the records at these places (all by default) whose items, but for the closure's, are above the owner."""
        seen: set[tuple[int, ...]] = set()
        known: dict[int, list[frozenset[int]]] = {}  # maximal sets found so far, by each of their items
        found = False

        def covered(items: frozenset[int]) -> bool:
            if not items:
                return found
            return any(items <= m for m in min((known.get(i, ()) for i in items), key=len))

        todo = [tuple(range(len(self.records)) if places is None else places)]
        while todo:
            at = todo.pop()
            if at in seen:
                continue
            seen.add(at)
            total = sum(self.weights[p] for p in at)
            if total < self.k:
                continue
            holders: dict[int, list[int]] = {}
            for p in at:
                for item in self.records[p]:
                    holders.setdefault(item, []).append(p)
            head = [i for i, held in holders.items() if len(held) == len(at)]
            if head and min(head) < owner:
                continue
            counts = {i: n for i, held in holders.items() if len(held) < len(at) and (n := sum(self.weights[p] for p in held)) >= self.k}
            if not counts:
                if not covered(named := frozenset(head)):
                    found = True
                    for i in named:
                        known.setdefault(i, []).append(named)
                    yield sorted(head), [o for p in at for o in self.origins[p]]
                continue
            tail = [i for i in counts if i > owner]
            if covered(frozenset(head).union(tail)):
                continue
            # the most frequent extension is searched first: it leads to the large sets that cut the others
            todo.extend(tuple(holders[i]) for i in sorted(tail, key=lambda i: counts[i]))


def bags_of(items: DataFrame, k: int) -> DataFrame:
    """``view, rid, bag``: the frequent items of a record as ``df, item``, the rarest first."""
    items = viewed(items).select("view", "rid", "item").distinct()
    counts = items.groupBy("view", "item").agg(F.count(F.lit(1)).alias("df")).filter(F.col("df") >= k)
    return items.join(counts, ["view", "item"]).groupBy("view", "rid").agg(F.array_sort(F.collect_list(F.struct("df", "item"))).alias("bag"))


def viewed(items: DataFrame) -> DataFrame:
    return items if "view" in items.columns else items.withColumn("view", F.lit(0))


def weighted(items: DataFrame) -> DataFrame:
    """``view, n, items, weight``: the different bags of items, numbered, and how many records have each."""
    bags = viewed(items).groupBy("view", "rid").agg(F.sort_array(F.collect_set("item")).alias("items"))
    bags = bags.groupBy("view", "items").agg(F.count(F.lit(1)).alias("weight"))
    return written(bags.select("view", F.monotonically_increasing_id().alias("n"), "items", "weight"), "weighted")


def _names(bag: Column) -> Column:
    return F.transform(bag, lambda b: b["item"])


def _pairs(records: list[np.ndarray], owned: np.ndarray, k: int, weights: np.ndarray):
    """Owner by owner: ``owner, its support, places, partners``; partners run along the places' records.

    Items are numbers in the order of rarity.  A place is a record that holds the owner, and its partners are the items
    that k records or more hold with the owner.  An owner is its own partner.
    """
    sizes = np.fromiter(map(len, records), np.int64, len(records))
    flat, starts = np.concatenate(records), np.cumsum(sizes) - sizes
    at = np.flatnonzero(np.isin(flat, owned))
    at = at[np.argsort(flat[at], kind="stable")]
    owner, place = flat[at], np.repeat(np.arange(len(records)), sizes)[at]
    lengths = sizes[place]
    slots = np.repeat(starts[place] - (np.cumsum(lengths) - lengths), lengths) + np.arange(lengths.sum())
    owners, places, partners = np.repeat(owner, lengths), np.repeat(place, lengths), flat[slots]
    _, back = np.unique(owners * (int(flat.max()) + 1) + partners, return_inverse=True)
    counts = np.bincount(back, weights=weights[places])
    kept = counts[back] >= k
    owners, places, partners, counts = owners[kept], places[kept], partners[kept], counts[back[kept]]
    begin = np.flatnonzero(np.diff(owners, prepend=-1))
    for lo, hi in zip(begin.tolist(), [*begin[1:].tolist(), len(owners)], strict=True):
        one = slice(lo, hi)
        own = int(owners[lo])
        yield own, int(counts[one][partners[one] == own][0]), places[one], partners[one]


def _local(records: list[np.ndarray], owned: np.ndarray, k: int, weights: np.ndarray):
    """``items, record places`` of the maximal sets whose rarest item is owned, all records that hold it being here."""
    for owner, _, places, partners in _pairs(records, owned, k, weights):
        most = int(partners.max())
        if most == owner:
            if int(partners.min()) == owner:
                yield [owner], places
            continue  # whatever may join it is rarer: another owner has the set
        cuts = np.flatnonzero(np.diff(places)) + 1
        held = places[np.concatenate(([0], cuts))]
        shard = Shard([part.tolist() for part in np.split(partners, cuts)], k, weights[held].tolist())
        for head, at in shard.maximal_of(owner):
            yield head, held[at]


def _found(items: DataFrame | None, k: int, shards: int | None, max_df: int | None, slots: int, different: DataFrame | None = None) -> tuple[DataFrame, DataFrame | None, DataFrame, int]:
    """Sets owned by rare items with their records, sets owned by frequent ones, the bags, and where frequent begins.

    From ``different`` (of ``weighted``), sets have their ``support`` and bags their ``weight`` in the place of records.
    """
    if different is None:
        bags = written(bags_of(items, k), "bags")
        # equal bags are searched once, with all their records
        equal = bags.groupBy("view", "bag").agg(F.count(F.lit(1)).alias("weight"), F.collect_list("rid").alias("rids"))
        room = F.size("bag") + F.size("rids") - 1
    else:
        long = different.select("view", "n", "weight", F.explode("items").alias("item"))
        counts = long.groupBy("view", "item").agg(F.sum("weight").alias("df")).filter(F.col("df") >= k)
        bags = long.join(counts, ["view", "item"]).groupBy("view", "n", "weight").agg(F.array_sort(F.collect_list(F.struct("df", "item"))).alias("bag"))
        equal = bags.groupBy("view", "bag").agg(F.sum("weight").alias("weight"))
        room = F.size("bag")
    equal = written(equal, "equal")
    if different is not None:
        bags = equal
    sums = equal.agg(F.sum(F.size("bag") * F.col("weight")), F.sum("weight"), F.max(F.element_at("bag", -1)["df"])).first()
    mean, most = (sums[0] / sums[1] if sums[1] else 1.0), sums[2]
    many = max(k, int(slots / mean))
    owns = (lambda b: b["df"] <= many) if max_df is None else (lambda b: b["df"] <= min(many, max_df))
    load = equal.agg(F.sum(F.size(F.filter("bag", owns)) * room)).first()[0]
    session = equal.sparkSession
    groups = max(shards or max(8, int(session.conf.get("spark.sql.shuffle.partitions"))), -(-2 * (load or 0) // slots))
    group = lambda b: F.pmod(F.xxhash64(F.lit(17), b["item"]), F.lit(groups)).cast("int")
    sent = equal.withColumn("group", F.explode(F.array_distinct(F.transform(F.filter("bag", owns), group))))
    stands = "weight" if different is not None else "rids"
    sent = sent.select("view", "group", stands, _names(F.col("bag")).alias("items"), F.transform("bag", lambda b: b["df"]).alias("dfs"), _names(F.filter("bag", lambda b: owns(b) & (group(b) == F.col("group")))).alias("owned"))

    def search(frame: pd.DataFrame) -> pd.DataFrame:
        sizes = np.cumsum([len(x) for x in frame["items"]])[:-1]
        names, first, back = np.unique(np.concatenate(frame["items"].tolist()), return_index=True, return_inverse=True)
        order = np.lexsort((names, np.concatenate(frame["dfs"].tolist())[first]))
        rank = np.empty(len(names), np.int64)
        rank[order] = np.arange(len(names))
        names = names[order]
        owned = rank[np.searchsorted(names[rank], np.unique(np.concatenate(frame["owned"].tolist())))]
        by_rid = stands == "rids"
        weights = np.fromiter(map(len, frame["rids"]), np.int64, len(frame)) if by_rid else frame["weight"].to_numpy(np.int64)
        rids, anchors, members = frame["rids"].tolist() if by_rid else None, [], []
        for head, at in _local(np.split(rank[back], sizes), owned, k, weights):
            anchors.append(np.sort(names[head]))
            members.append(np.sort(np.concatenate([rids[p] for p in at])) if by_rid else int(weights[at].sum()))
        view = pd.Series([int(frame["view"].iloc[0])] * len(anchors), dtype="int32")
        last = pd.Series(members, dtype=object) if by_rid else pd.Series(members, dtype="int64")
        return pd.DataFrame({"view": view, "anchor": pd.Series(anchors, dtype=object), "rids" if by_rid else "support": last})

    rare = sent.groupBy("view", "group").applyInPandas(search, SCHEMA if different is None else COUNTED)
    if most is None or most <= many:
        return rare, None, bags, many
    rare = written(rare, "rare")
    return rare, _frequent(equal, rare, k, many, max_df, slots), bags, many


def _frequent(bags: DataFrame, rare: DataFrame, k: int, many: int, max_df: int | None, slots: int) -> DataFrame:
    """``view, anchor`` of the maximal sets of frequent items only."""
    rows = bags.select("view", F.filter("bag", lambda b: b["df"] > many).alias("bag"), "weight").filter(F.size("bag") > 0)
    rows = written(rows.groupBy("view", "bag").agg(F.sum("weight").alias("weight")), "patterns")
    behind = lambda names, at: F.slice(names, at + 2, F.greatest(F.size(names) - at - 1, F.lit(0)))
    rows = rows.select("view", "weight", "bag", F.posexplode("bag").alias("at", "owner"))
    if max_df is not None:
        rows = rows.filter(F.col("owner.df") <= max_df)
    rows = rows.select("view", F.array("owner.item").alias("prefix"), behind(_names(F.col("bag")), F.col("at")).alias("rest"), "weight")
    found = []

    def search(frame: pd.DataFrame) -> pd.DataFrame:
        names = sorted({i for rest in frame["rest"] for i in rest})
        rank = {item: n for n, item in enumerate(names)}
        local = Shard([[rank[i] for i in rest.tolist()] for rest in frame["rest"]], k, frame["weight"].tolist())
        sets = [sorted([*frame["prefix"].iloc[0], *(names[i] for i in head)]) for head, _ in local.search()]
        return pd.DataFrame({"view": pd.Series([int(frame["view"].iloc[0])] * len(sets), dtype="int32"), "anchor": pd.Series(sets, dtype=object)})

    while True:
        rows = written(rows.groupBy("view", "prefix", "rest").agg(F.sum("weight").alias("weight")), "projections")
        loads = rows.groupBy("view", "prefix").agg(F.sum(F.size("rest") + 1).alias("load"), F.sum("weight").alias("support")).filter(F.col("support") >= k).drop("support")
        rows = written(rows.join(loads, ["view", "prefix"]), "loaded")
        found.append(rows.filter(F.col("load") <= slots).select("view", "prefix", "rest", "weight").groupBy("view", "prefix").applyInPandas(search, "view int, anchor array<bigint>"))
        large = rows.filter(F.col("load") > slots)
        if large.isEmpty():
            break
        ahead = large.select("view", "prefix", "rest", "weight", F.posexplode("rest").alias("at", "next"))
        # a prefix that no next item extends often enough is itself a candidate
        extended = ahead.groupBy("view", "prefix", "next").agg(F.sum("weight").alias("n")).filter(F.col("n") >= k).select("view", "prefix").distinct()
        found.append(large.select("view", "prefix").distinct().join(extended, ["view", "prefix"], "left_anti").select("view", F.array_sort("prefix").alias("anchor")))
        rows = ahead.select("view", F.concat("prefix", F.array("next")).alias("prefix"), behind(F.col("rest"), F.col("at")).alias("rest"), "weight")
    sets = found[0]
    for f in found[1:]:
        sets = sets.unionByName(f)
    sets = written(sets.distinct(), "candidates")
    # a superset holds the candidate's rarest item
    every = sets.unionByName(rare.select("view", "anchor"))
    long = every.select("view", F.col("anchor").alias("larger"), F.explode("anchor").alias("item"))
    uses = long.groupBy("view", "item").agg(F.count(F.lit(1)).alias("uses"))
    least = sets.select("view", "anchor", F.explode("anchor").alias("item")).join(uses, ["view", "item"]).groupBy("view", "anchor").agg(F.min(F.struct("uses", "item"))["item"].alias("item"))
    inside = (F.size("l.larger") > F.size("s.anchor")) & (F.size(F.array_except("s.anchor", "l.larger")) == 0)
    same = (F.col("s.view") == F.col("l.view")) & (F.col("s.item") == F.col("l.item"))
    return least.alias("s").join(long.alias("l"), same & inside, "left_anti").select("view", "anchor")


def _holders(anchors: DataFrame, bags: DataFrame, many: int, kept: str = "rid") -> DataFrame:
    """``view, anchor`` and the ``rid`` (or what is ``kept``) of each bag that holds a set of frequent items, met on the set's rarest item."""
    frequent = bags.select("view", kept, F.filter("bag", lambda b: b["df"] > many).alias("bag"))
    rows = frequent.select("view", kept, _names(F.col("bag")).alias("held"), F.explode("bag").alias("b")).select("view", kept, "held", "b.df", "b.item")
    dfs = rows.groupBy("view", "item").agg(F.first("df").alias("df"))
    rarest = anchors.select("view", "anchor", F.explode("anchor").alias("item")).join(dfs, ["view", "item"]).groupBy("view", "anchor").agg(F.min(F.struct("df", "item"))["item"].alias("item"))
    return rarest.join(rows.drop("df"), ["view", "item"]).filter(F.size(F.array_except("anchor", "held")) == 0).select("view", "anchor", kept)


def supports(different: DataFrame, k: int, shards: int | None = None, max_df: int | None = None, slots: int = SLOTS) -> DataFrame:
    """``view, anchor, support`` from the bags of ``weighted``: as ``maximal``, with the supporters counted and not listed."""
    rare, frequent, bags, many = _found(None, k, shards, max_df, slots, different)
    if frequent is None:
        return rare
    held = _holders(written(frequent, "frequent"), bags, many, "weight")
    return rare.unionByName(held.groupBy("view", "anchor").agg(F.sum("weight").alias("support")))


def maximal(items: DataFrame, k: int, shards: int | None = None, max_df: int | None = None, slots: int = SLOTS) -> DataFrame:
    """``view, anchor, rids`` from ``rid, item`` and, where given, ``view`` (searches that are apart).

    ``shards``: groups at least.  ``max_df`` (off by default, approximate) keeps items that are more frequent from being
    owners.  ``rids`` holds all supporters of a set in one row; ``blocks`` has them as rows.
    """
    rare, frequent, bags, many = _found(items, k, shards, max_df, slots)
    if frequent is None:
        return rare
    held = _holders(written(frequent, "frequent"), bags, many).groupBy("view", "anchor").agg(F.sort_array(F.collect_list("rid")).alias("rids"))
    return rare.unionByName(held)


def blocks(items: DataFrame, k: int, shards: int | None = None, max_df: int | None = None, slots: int = SLOTS) -> tuple[DataFrame, DataFrame]:
    """Blocks ``view, block_id, anchor, anchor_len, size`` and members ``view, block_id, rid``; supporters stay rows."""
    rare, frequent, bags, many = _found(items, k, shards, max_df, slots)
    rare = (rare if frequent is not None else written(rare, "rare")).withColumn("block_id", F.xxhash64("anchor"))
    made = rare.select("view", "block_id", "anchor", F.size("rids").cast("long").alias("size"))
    members = rare.select("view", "block_id", F.explode("rids").alias("rid"))
    if frequent is not None:
        held = written(_holders(written(frequent, "frequent"), bags, many), "holders").withColumn("block_id", F.xxhash64("anchor"))
        made = made.unionByName(held.groupBy("view", "block_id").agg(F.first("anchor").alias("anchor"), F.count(F.lit(1)).alias("size")).select(*made.columns))
        members = members.unionByName(held.select(*members.columns))
    return made.select("view", "block_id", "anchor", F.size("anchor").alias("anchor_len"), F.col("size").cast("int").alias("size")), members
