"""Blocking with decreasing support: mine, score, cut, settle, lower the support, repeat on what is not settled.

Settings (score floor and crowding cap) are a column: a sweep is one run in which settings that have the same records
left share mining and scoring.  The driver sees a few numbers a setting and round; everything else stays in tables.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import blocks as B
from . import itembag, mining, near
from .records import RecordSpec, normalise
from .sparsity import cuts, room
from .workspace import written

TRACE = "setting int, round int, k int, remaining bigint, anchors bigint, passed_min bigint, cut double, forced_by string, kept bigint, settled bigint, seconds double"


@dataclass(frozen=True)
class Setting:
    min_score: float = 0.1
    p: float | None = 2.0


@dataclass
class BlockingResult:
    """``blocks``: setting, round, k, block_id, anchor, anchor_len, size, cohesion; ``members``: setting, round, k, block_id, rid."""

    blocks: DataFrame
    members: DataFrame
    trace: DataFrame
    records: DataFrame
    source_col: str | None = None

    def pairs(self, setting: int | None = 0) -> DataFrame:
        members = self.members if setting is None else self.members.filter(F.col("setting") == setting)
        keys = ("setting",) if setting is None else ()
        rows = members.withColumn("view", F.col("round"))
        return B.candidate_pairs(rows, self.records if self.source_col else None, "src", keys=keys)

    def settled(self, setting: int = 0) -> DataFrame:
        """``rid, k``: the largest support at which the record was settled."""
        return self.members.filter(F.col("setting") == setting).groupBy("rid").agg(F.max("k").alias("k"))

    def singletons(self, setting: int = 0) -> DataFrame:
        return self.records.select("rid").join(self.settled(setting), "rid", "left_anti")

    def explain(self) -> None:
        self.blocks.explain("formatted")
        self.members.explain("formatted")


def supports_of(k_start: int, step: int = 1) -> list[int]:
    return list(range(k_start, 1, -step))


def block(df: DataFrame, spec: RecordSpec, p: float | None = 2.0, min_score: float = 0.1, **options) -> BlockingResult:
    return sweep(df, spec, [Setting(min_score, p)], **options)


def sweep(
    df: DataFrame,
    spec: RecordSpec,
    settings: Sequence[Setting],
    k_start: int | None = None,
    step: int = 1,
    supports: Sequence[int] | None = None,
    score: str | Callable = "cohesion",
    score_attributes: Sequence[str] | None = None,
    near_mode: str = "representative",
    near_threshold: float = near.THRESHOLD,
    near_scope: str = "group",
    similarity: str = "jaro_winkler",
    idf_scope: str = "all",
    strict_cap: bool = False,
    count_self: bool = True,
    keep_settled: bool = False,
    cut_scope: str = "round",
    max_df: int | None = None,
    shards: int | None = None,
    items: DataFrame | None = None,
    seed: int = 7,
) -> BlockingResult:
    """Block records under all settings at once.

    ``supports`` (or ``k_start`` and ``step``) are the support floors, largest first.  ``score``: cohesion, jaccard or a
    function of a block's items; ``score_attributes`` limits it to some groups.  ``keep_settled`` never removes settled
    records; ``cut_scope='accumulated'`` cuts over all blocks so far, so later rounds may delete earlier blocks.
    """
    spark = df.sparkSession
    supports = list(supports) if supports is not None else supports_of(k_start or 2, step)
    if near_mode not in near.MODES:
        raise ValueError(f"unknown near_mode {near_mode!r}")
    records = normalise(df, spec) if items is None else df
    items = written((itembag.explode_items(records, spec, standardised=True) if items is None else items).select("rid", "item", "group", "gram", "occ"), "items")
    lexicon = written(itembag.lexicon(items, spec), "lexicon")
    n = records.select("rid").distinct().count()
    short = all(a.encoding == "qgram" and a.q <= 3 for a in spec.attributes)
    apart = cut_scope == "accumulated"

    def scored(members: DataFrame, n_left: int) -> DataFrame:
        words, n_all = (lexicon, n) if idf_scope == "all" else (itembag.lexicon(items.join(members.select("rid").distinct(), "rid", "left_semi"), spec), n_left)
        informed = B.information(B.census(members, items), words, n_all)
        if score_attributes is not None:
            informed = informed.filter(F.col("group").isin(list(score_attributes)))
        if callable(score):
            return B.user_score(informed, score)
        if score == "jaccard":
            return B.jaccard(informed)
        if near_mode == "off":
            return B.cohesion(informed)
        informed = written(informed, "informed")
        left = near.leftovers(informed, members, items, near_mode, seed)
        lowest = min(s.min_score for s in settings)
        if lowest > 0:  # a near search cannot lift a block over its bound
            hopeful = B.upper_bound(informed, left).filter(F.col("bound") >= lowest).select(*B.BLOCK)
            left = left.join(hopeful, B.BLOCK, "left_semi")
        return B.cohesion(informed, near.find(left, members, items, similarity, near_threshold, near_scope, short))

    remaining: DataFrame | None = None
    counts = dict.fromkeys(range(len(settings)), n)
    views = dict.fromkeys(counts, 0) if not apart else {s: s for s in counts}
    out_blocks: list[DataFrame] = []
    out_members: list[DataFrame] = []
    trace: list[tuple] = []
    for round_, k in enumerate(supports):
        began = time.time()
        live = [s for s in counts if counts[s] > 0]
        if k < 2 or not live:
            break
        if remaining is None or keep_settled:
            pool = items.select("rid", "item").withColumn("view", F.explode(F.array(*[F.lit(v) for v in sorted({views[s] for s in live})])))
        else:
            firsts = {v: s for s, v in reversed(list(views.items())) if s in live}
            of = spark.createDataFrame([(s, v) for v, s in firsts.items()], "setting int, view int")
            pool = remaining.join(F.broadcast(of), "setting").join(items.select("rid", "item"), "rid").select("view", "rid", "item")
        blocks, members = mining.projected.blocks(pool, k, shards, max_df)
        mined, members = written(blocks, "mined"), written(members, "members")
        blocks = mined
        scores = scored(members, max(counts.values()))
        blocks = written(blocks.join(scores, B.BLOCK), "blocks")
        if apart and out_blocks:
            blocks = written(blocks.unionByName(out_blocks[-1].select(*blocks.columns)), "blocks")
            members = written(members.unionByName(out_members[-1].select(*members.columns)), "members")
        ranks = {s: room(k, settings[s].p, strict_cap, count_self) for s in live}
        table = spark.createDataFrame([(s, views[s], float(settings[s].min_score), ranks[s]) for s in live], "setting int, view int, min_score double, rank int")
        found = {r["setting"]: r for r in cuts(blocks, members, table).collect()}
        cut = spark.createDataFrame([(s, views[s], max(float(settings[s].min_score), found[s]["cut"])) for s in live], "setting int, view int, cut double")
        kept = written(blocks.join(F.broadcast(cut), "view").filter(F.col("cohesion") >= F.col("cut")).withColumns({"round": F.lit(round_), "k": F.lit(k)}).drop("cut"), "kept")
        kept_members = written(members.join(kept.select("setting", *B.BLOCK, "round", "k"), B.BLOCK), "kept_members")
        if apart:
            out_blocks, out_members = [kept], [kept_members]
        else:
            out_blocks.append(kept)
            out_members.append(kept_members)
        settled_now = kept_members.select("setting", "rid").distinct()
        before = dict(counts)
        all_left = remaining if remaining is not None else records.select("rid").distinct().withColumn("setting", F.explode(F.array(*[F.lit(s) for s in counts])))
        remaining = written(all_left.join(settled_now, ["setting", "rid"], "left_anti"), "remaining")
        marks = {r["setting"]: (r["n"], r["mark"]) for r in remaining.groupBy("setting").agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("rid").cast("decimal(38,0)")).alias("mark")).collect()}
        counts = {s: marks[s][0] if s in marks else 0 for s in counts}
        if not apart:
            names = {m: i for i, m in enumerate(sorted(set(marks.values())))}
            views = {s: names[marks[s]] for s in marks}
        mined_by = {r["view"]: r["n"] for r in mined.groupBy("view").agg(F.count(F.lit(1)).alias("n")).collect()}
        passed = {r["setting"]: r["n"] for r in blocks.join(F.broadcast(table), "view").filter("cohesion >= min_score").groupBy("setting").agg(F.count(F.lit(1)).alias("n")).collect()}
        stays = {r["setting"]: r["n"] for r in kept.groupBy("setting").agg(F.count(F.lit(1)).alias("n")).collect()}
        old = {r["setting"]: r["view"] for r in table.collect()}
        for s in live:
            floor, worst = found[s]["floor"], found[s]["worst"]
            forced = None if floor is None and worst is None else "oversize" if worst is None or (floor is not None and floor >= worst) else "crowding"
            trace.append((s, round_, k, before[s], mined_by.get(old[s], 0), passed.get(s, 0), float(found[s]["cut"]), forced, stays.get(s, 0), before[s] - counts[s], time.time() - began))
    empty_blocks = "view int, block_id bigint, anchor array<bigint>, anchor_len int, size int, cohesion double, setting int, round int, k int"
    blocks = _union(out_blocks, spark.createDataFrame([], empty_blocks)).drop("view")
    members = _union(out_members, spark.createDataFrame([], "view int, block_id bigint, rid bigint, setting int, round int, k int")).drop("view")
    return BlockingResult(blocks, members, spark.createDataFrame(trace, TRACE), records, "src" if spec.source_col else None)


def _union(parts: list[DataFrame], empty: DataFrame) -> DataFrame:
    if not parts:
        return empty
    out = parts[0].select(*empty.columns)
    for p in parts[1:]:
        out = out.unionByName(p.select(*empty.columns))
    return out


def suggest_supports(sizes: DataFrame | None = None, sources: int = 1, quantiles: Sequence[float] = (1.0, 0.75, 0.25), clean_sources: bool = False) -> list[int]:
    """Support floors: 2 for two clean sources, else quantiles of ``size`` (known or sampled duplicate sets), largest first."""
    if sources == 2 and clean_sources or sizes is None:
        return [2]
    found = sizes.filter("size >= 2").agg(F.percentile_approx("size", list(quantiles), 10_000)).first()[0]
    return sorted({max(2, int(x)) for x in found or [2]} | {2}, reverse=True)
