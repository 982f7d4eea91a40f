"""Which records lie in a cohesive block, support by support, without listing all maximal sets.

A group of n near copies, each lacking other items, may have a maximal set for each k of its records.  Who asks only at
which support a record settles needs one block of it that is good enough, or the proof that there is none.  Without a
cap and without near items the cohesion of a block is at least t when (1 - t) * info of what all members share reaches
t * info of what only some hold, and that bounds what may be in a block before it is known:

* A record is out when all its items of support k or more, at their largest info, do not make up for its other ones.
* Its items stand in the order of rarity.  The rarest item that a good block shares is among the first of each member,
  as long as the items behind make up for those before: the record's prefix.  So records meet under prefix items only.
  Items whose holders begin with the same record, by hash, own one group together, so near copies meet few times.
* Records that hold an owner and are out, or hold it behind their prefix, come along as ``shadow``: a set that one of
  them holds too is in no good block.
* In a group a record looks for k records, itself one of them: any k members of a maximal set share just that set.  The
  likeliest are tried first; a branch is cut when no size of block could reach t.

Records of equal bags are one with a weight.  All bounds are exact; nothing is capped or sampled.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keyless.workspace import written

PASSES = 2
SLACK = 1e-9


def settled(items: DataFrame, n: int, supports: Sequence[int], min_score: float) -> DataFrame:
    """``rid, k``: the largest support at which a record of ``rid, item, occ`` is in a maximal set's block of cohesion ``min_score`` or more.

    What settles leaves before the next support.  ``n`` is the number of all records, those without items included.
    """
    spark = items.sparkSession
    marks = [F.bit_xor(F.xxhash64(F.lit(salt), "item", "occ")) for salt in (1, 2)]
    classes = written(items.groupBy("rid").agg(F.xxhash64(*marks, F.count(F.lit(1))).alias("cls")), "classes")
    weights = classes.groupBy("cls").agg(F.count(F.lit(1)).alias("wt"), F.min("rid").alias("rid"))
    words = items.groupBy("item").agg(F.count(F.lit(1)).alias("df"))
    rows = items.select("rid", "item", "occ").join(weights, "rid").join(words, "item").withColumn("w", F.log(F.lit(float(n)) / F.col("df")))
    # an item of one record is never shared
    alone = F.when(F.col("df") < 2, F.col("w") * F.log1p(F.col("occ").cast("double")))
    packed = rows.groupBy("cls", "wt").agg(F.coalesce(F.sum(alone), F.lit(0.0)).alias("base"), F.collect_list(F.when(F.col("df") >= 2, F.struct("item", "occ", "w"))).alias("bag"))
    pool = written(packed.filter(F.size("bag") > 0), "pool")
    found = []
    for k in supports:
        if k < 2:
            break
        good = written(_good(pool, k, min_score), "good")
        found.append(good.withColumn("k", F.lit(k)))
        pool = written(pool.join(good, "cls", "left_anti"), "pool")
    if not found:
        return spark.createDataFrame([], "rid bigint, k int")
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return classes.join(out, "cls").select("rid", "k")


def _groups(pool: DataFrame, k: int, t: float) -> DataFrame:
    """Rows by ``owner``: the pool's classes that may be in a good block at support k, and their shadows (of ``wt`` 0)."""
    everything = pool.select("cls", "wt", "base", F.explode("bag").alias("b")).select("cls", "wt", "base", "b.*")
    rows = everything
    most, least = F.col("w") * F.log1p(F.col("tf").cast("double")), F.col("w") * F.log1p((F.col("wt") * F.col("occ")).cast("double"))
    often = F.col("cnt") >= k
    for _ in range(PASSES):
        counts = rows.groupBy("item").agg(F.sum("wt").alias("cnt"), F.count(F.lit(1)).alias("held"), F.sum(F.col("wt") * F.col("occ")).alias("tf"))
        counted = rows.join(counts, "item")
        sums = counted.groupBy("cls").agg(F.sum(F.when(often, most).otherwise(0.0)).alias("gain"), F.sum(F.when(often, 0.0).otherwise(least)).alias("loss"), F.count_if(often).alias("frequent"))
        counted = counted.join(sums, "cls").withColumn("loss", F.col("loss") + F.col("base"))
        counted = written(counted.filter((F.col("frequent") > 0) & ((1 - t) * F.col("gain") + SLACK >= t * F.col("loss"))), "counted")
        rows = counted.select(*everything.columns)
    before = Window.partitionBy("cls").orderBy("cnt", "item").rowsBetween(Window.unboundedPreceding, -1)
    spent = lambda c: F.coalesce(F.sum(c).over(before), F.lit(0.0))
    ahead = counted.filter(often).withColumn("reach", (1 - t) * (F.col("gain") - spent(most)) - t * (F.col("loss") + spent(least)))
    prefix = written(ahead.filter(F.col("reach") >= -SLACK).select("cls", "wt", "item"), "prefix")
    owners = prefix.groupBy("item").agg(F.sum("wt").alias("n"), F.min(F.xxhash64("cls")).alias("owner")).filter(F.col("n") >= k).select("item", "owner")
    owners = written(owners, "owners")
    sent = written(prefix.join(owners, "item").groupBy("cls", "owner").agg(F.collect_list("item").alias("own")), "sent")
    # what only one class holds and too few records have, is as good as alone
    single = (F.col("held") == 1) & ~often
    bags = counted.groupBy("cls", "wt", "base").agg(F.coalesce(F.sum(F.when(single, least)), F.lit(0.0)).alias("more"), F.array_sort(F.collect_list(F.when(~single, F.struct("cnt", "item", "occ", "w")))).alias("bag"))
    part = lambda name: F.transform("bag", lambda b: b[name]).alias(name)
    members = sent.join(bags, "cls").select("owner", "cls", "wt", (F.col("base") + F.col("more")).alias("loss"), "own", *[part(c) for c in ("item", "cnt", "occ", "w")])
    common = counted.filter(often).select("item").distinct()
    behind = everything.select("cls", "item").join(owners, "item").select("cls", "owner").distinct().join(sent, ["cls", "owner"], "left_anti")
    held = everything.select("cls", "item").join(common, "item").groupBy("cls").agg(F.collect_list("item").alias("item"))
    none = lambda kind: F.array().cast(f"array<{kind}>")
    shadows = behind.join(held, "cls").groupBy("owner", F.sort_array("item").alias("item")).agg(F.min("cls").alias("cls"))
    shadows = shadows.select("owner", "cls", F.lit(0).cast("long").alias("wt"), F.lit(0.0).alias("loss"), none("bigint").alias("own"), "item", none("bigint").alias("cnt"), none("int").alias("occ"), none("double").alias("w"))

    return members.unionByName(shadows)


def _good(pool: DataFrame, k: int, t: float) -> DataFrame:
    """``cls`` of the pool's classes that are in a good block at support k."""

    def search(frame: pd.DataFrame) -> pd.DataFrame:
        shadow = frame["wt"] == 0
        inside = frame[~shadow]
        if inside["wt"].sum() < k:
            return pd.DataFrame({"cls": pd.Series([], dtype="int64")})
        group = Group(inside, frame.loc[shadow, "item"], k, t)
        return pd.DataFrame({"cls": pd.Series(inside["cls"].to_numpy()[group.settled()], dtype="int64")})

    return _groups(pool, k, t).groupBy("owner").applyInPandas(search, "cls bigint").distinct()


class Group:
    """Records that may share a block with an owned item, and the search for one good block of each.

    ``members`` has ``wt, loss, own, item, cnt, occ, w``, items in the order of rarity; ``shadows`` are lists of items.
    """

    def __init__(self, members: pd.DataFrame, shadows: Iterable[np.ndarray], k: int, t: float):
        self.k, self.t = k, t
        self.wt = members["wt"].to_numpy(np.int64)
        self.loss = members["loss"].to_numpy(np.float64)
        sizes = np.fromiter(map(len, members["item"]), np.int64, len(members))
        flat = np.concatenate(members["item"].tolist())
        names, first, back = np.unique(flat, return_index=True, return_inverse=True)
        order = np.lexsort((names, np.concatenate(members["cnt"].tolist())[first]))
        rank = np.empty(len(names), np.int64)
        rank[order] = np.arange(len(names))
        self.flat, self.occ = rank[back], np.concatenate(members["occ"].tolist()).astype(np.float64)
        self.w = np.concatenate(members["w"].tolist())[first][order]
        self.ends = np.cumsum(sizes)
        self.starts = self.ends - sizes
        self.owned = np.zeros(len(names), bool)
        self.owned[rank[np.searchsorted(names, np.unique(np.concatenate(members["own"].tolist())))]] = True
        by = np.argsort(self.flat, kind="stable")
        self.holders = np.split(np.repeat(np.arange(len(sizes)), sizes)[by], np.cumsum(np.bincount(self.flat, minlength=len(names)))[:-1])
        self.behind: dict[int, set[int]] = {}
        for at, bag in enumerate(shadows):
            where = np.minimum(np.searchsorted(names, bag), len(names) - 1)
            for item in rank[where[names[where] == bag]].tolist():
                self.behind.setdefault(item, set()).add(at)
        self.done, self.out = np.zeros(len(sizes), bool), np.zeros(len(sizes), bool)

    def settled(self) -> np.ndarray:
        for d in np.argsort(self.loss, kind="stable").tolist():
            if not self.done[d]:
                self._look(d)
                if not self.done[d]:
                    self.out[d] = True  # whoever meets it later is in no good block with it
        return self.done

    def _look(self, d: int) -> None:
        own = slice(self.starts[d], self.ends[d])
        bag = self.flat[own]
        owners = bag[self.owned[bag]]
        if not len(owners):
            return
        near = np.unique(np.concatenate([self.holders[o] for o in owners.tolist()]))
        sizes = (self.ends - self.starts)[near]
        slots = np.repeat(self.starts[near] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
        row, item, wt = np.repeat(np.arange(len(near)), sizes), self.flat[slots], self.wt[near]
        held = wt[row] * self.occ[slots]
        column = np.full(len(self.w), -1)
        column[bag] = np.arange(len(bag))
        at = column[item]
        inner, outer = at >= 0, at < 0
        mine = np.log1p(self.wt[d] * self.occ[own]) * self.w[bag]
        theirs = self.loss[near] + np.bincount(row[outer], weights=(self.w[item] * np.log1p(held))[outer], minlength=len(near))
        theirs[near == d] = 0.0
        usable = ~self.out[near]
        row_in, at_in, held_in = row[inner], at[inner], held[inner]
        while True:
            live = usable[row_in]
            counts = np.bincount(at_in[live], weights=wt[row_in[live]], minlength=len(bag))
            tf = np.bincount(at_in[live], weights=held_in[live], minlength=len(bag))
            most = np.where(counts >= self.k, self.w[bag] * np.log1p(tf), 0.0)
            gain = np.bincount(row_in, weights=most[at_in], minlength=len(near))
            both = np.bincount(row_in, weights=np.where(counts >= self.k, mine, 0.0)[at_in], minlength=len(near))
            fits = usable & ((1 - self.t) * gain + SLACK >= self.t * (self.loss[d] + mine.sum() - both + theirs))
            fits &= np.bincount(row_in, weights=(counts >= self.k)[at_in], minlength=len(near)) > 0
            if not fits[near == d].all() or wt[fits].sum() < self.k:
                return
            if fits.sum() == usable.sum():
                break
            usable = fits
        live = usable[row]
        place = np.cumsum(usable) - 1
        cols, back = np.unique(item[live], return_inverse=True)
        table = np.zeros((int(usable.sum()), len(cols)))
        table[place[row[live]], back] = held[live]
        beside = np.zeros((len(near), len(bag)), bool)
        beside[row_in, at_in] = True
        Search(self, near, usable, table, cols, int(place[near == d][0]), bag[counts >= self.k], beside[~usable], column).run()

    def holding(self, items: np.ndarray) -> np.ndarray:
        """All members that hold these items."""
        found = self.holders[items[0]]
        for i in items[1:].tolist():
            found = found[np.isin(found, self.holders[i], assume_unique=True)]
        return found

    def shadowed(self, items: np.ndarray) -> bool:
        lists = sorted((self.behind.get(i, set()) for i in items.tolist()), key=len)
        return bool(lists[0].intersection(*lists[1:]))


class Search:
    """Good blocks around one record among the ``near`` ones that are usable; ``table`` has how often each holds what, ``beside`` what the others hold of the record's bag."""

    def __init__(self, group: Group, near: np.ndarray, usable: np.ndarray, table: np.ndarray, cols: np.ndarray, d: int, frequent: np.ndarray, beside: np.ndarray, column: np.ndarray):
        self.group, self.d, self.k, self.t = group, d, group.k, group.t
        self.rows, self.table, self.cols = near[usable], table, cols
        self.has = table > 0
        self.wt, self.loss, self.w = group.wt[self.rows], group.loss[self.rows], group.w[cols]
        most = np.maximum((table / self.wt[:, None]).max(0), 1.0)
        # fewer than k of a block hold what not all share, so each occurrence is worth so much at least
        tf = np.minimum(table.sum(0), (group.k - 1) * most)
        self.share = self.w * np.log1p(tf) / tf
        self.peak = self.w * np.log(most)
        self.frequent = np.isin(cols, frequent)
        self.beside, self.of = beside, column[cols]

    def run(self) -> None:
        d = self.d
        everyone = np.arange(len(self.rows))
        self._grow([d], self.has[d] & self.frequent, self.table[d].copy(), everyone[everyone != d])

    def _grow(self, chosen: list[int], shared: np.ndarray, tf: np.ndarray, ahead: np.ndarray) -> bool:
        """Whether the record has settled; ``ahead`` are the records that may join the chosen ones: those tried before are in no good block with them."""
        group = self.group
        allowed = np.append(chosen, ahead).astype(np.int64)
        kept = np.flatnonzero(shared)
        kept = kept[self.wt[allowed] @ self.has[np.ix_(allowed, kept)] >= self.k]
        # the rarest item of the block's set is owned here, so items before the first owned one are not shared
        owned = kept[group.owned[self.cols[kept]]]
        if not len(owned):
            return False
        kept = kept[kept >= owned[0]]
        # who holds all that may be shared is in the block
        inside = self.has[:, kept].all(1)
        if inside.sum() > inside[allowed].sum() or self.beside[:, self.of[kept]].all(1).any() or group.shadowed(self.cols[kept]):
            return False
        inside[chosen] = False
        more = np.flatnonzero(inside)
        if len(more):
            chosen, tf, ahead = [*chosen, *more.tolist()], tf + self.table[more].sum(0), ahead[~inside[ahead]]
        weight = int(self.wt[chosen].sum())
        if weight >= self.k:
            return self._leaf(chosen)
        shared = np.zeros_like(shared)
        shared[kept] = True
        lost = tf > 0
        lost[kept] = False
        own_loss = float((self.w[lost] * np.log1p(tf[lost])).sum() + self.loss[chosen].sum())
        unseen = tf == 0
        w, peak, here = self.w[kept], self.peak[kept], self.w[kept] * np.log1p(tf[kept])
        held = self.has[np.ix_(ahead, kept)].astype(np.float64)
        wt = self.wt[ahead]
        extra = self.table[ahead][:, unseen] @ self.share[unseen] + self.loss[ahead]
        total = weight + int(wt.sum())
        if total < self.k:
            return False
        sizes = np.unique(np.minimum(total, np.concatenate((np.arange(self.k, self.k + 8), np.geomspace(self.k + 8, max(total, self.k + 8), 16).astype(np.int64)))))
        most = np.log1p(np.append(sizes[1:] - 1, total))  # a step of sizes has the gain of its largest and the loss of its least
        # each record that lacks an item takes a share of what its end as a shared one costs
        part = (1.0 - held) * (wt[:, None] / np.maximum(wt @ (1.0 - held), 1.0))
        lacks = part @ np.stack((w, self.t * here + (1 - self.t) * peak), axis=1)
        price = self.t * extra[:, None] + lacks[:, :1] * ((1 - self.t) * np.log1p(sizes))[None, :] + lacks[:, 1:]
        left = (1 - self.t) * (w.sum() * most + peak.sum()) - self.t * own_loss - self._cheapest(price, wt, sizes - weight)
        if left.max() < -SLACK:
            return False
        gain, lift, missed = held @ w, held @ peak, here.sum() - held @ here
        loss = np.maximum(self._cheapest(np.repeat(extra[:, None], len(sizes), axis=1), wt, sizes - weight)[None, :], extra[:, None]) + (own_loss + missed)[:, None]
        margin = ((1 - self.t) * (gain[:, None] * most[None, :] + lift[:, None]) - self.t * loss).max(1)
        fits = margin >= -SLACK
        order = ahead[fits][np.argsort(-margin[fits], kind="stable")]
        left = int(self.wt[order].sum())
        for n, p in enumerate(order.tolist()):
            if weight + left < self.k:
                break
            left -= int(self.wt[p])
            if self._grow([*chosen, p], shared & self.has[p], tf + self.table[p], order[n + 1 :]):
                return True
        return False

    @staticmethod
    def _cheapest(price: np.ndarray, wt: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """For each column of prices, the least that so many records cost, the last class in part."""
        each = price / wt[:, None]
        by = np.argsort(each, axis=0, kind="stable")
        upto = np.cumsum(wt[by], axis=0)
        paid = np.cumsum(np.take_along_axis(price, by, axis=0), axis=0)
        at = np.minimum((upto < sizes[None, :]).sum(0), len(wt) - 1)
        column = np.arange(len(sizes))
        return paid[at, column] - np.maximum(upto[at, column] - sizes, 0) * each[by[at, column], column]

    def _leaf(self, chosen: list[int]) -> bool:
        group = self.group
        same = self.has[chosen].all(0)
        items = self.cols[same]
        if not len(items) or not group.owned[items[0]]:
            return False
        block = group.holding(items)
        at = np.minimum(np.searchsorted(self.rows, block), len(self.rows) - 1)
        if (self.rows[at] != block).any() or group.shadowed(items):
            return False
        counts = self.wt[at] @ self.has[at]
        if (counts[~same] >= self.k).any():
            return False
        tf = self.table[at].sum(0)
        info = self.w * np.log1p(tf)
        total = float(info.sum() + self.loss[at].sum())
        if total > 0 and info[same].sum() / total < self.t:
            return False
        group.done[block] = True
        return True
