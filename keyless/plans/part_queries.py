"""Queries over parts: whole-value itemsets, blocks, scores, cuts, each with the SQL that says the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyless import blocks as B
from keyless import itembag, metrics, mining, near, resolve, sparsity
from keyless.mining import cube, levelwise, maximality, pairwise, projected
from keyless.records import RecordSpec, normalise
from keyless.sources.io import load
from keyless.workspace import written

ATTRIBUTES = ["p_name", "p_brand", "p_type", "p_size"]
SPEC = RecordSpec.of(ATTRIBUTES, rid="p_partkey", encoding="value")
K, P, MIN_SCORE = 3, 2.0, 0.1

NORM = "norm AS (SELECT p_partkey AS rid, " + ", ".join(f"nullif(trim(regexp_replace(lower(CAST({a} AS VARCHAR)), '\\s+', ' ', 'g')), '') AS {a}" for a in ATTRIBUTES) + " FROM part)"
ITEMS = NORM + ", items AS (" + " UNION ALL ".join(f"SELECT rid, '{a}' AS grp, {a} AS gram, '{a}=' || {a} AS item FROM norm WHERE {a} IS NOT NULL" for a in ATTRIBUTES) + ")"


def cells(k: int) -> str:
    keys = ", ".join(f"CASE WHEN grouping({a}) = 0 THEN '{a}=' || {a} END" for a in ATTRIBUTES)
    every = ", ".join(ATTRIBUTES)
    return ITEMS + f", cells AS (SELECT list_sort(list_filter([{keys}], lambda x: x IS NOT NULL)) AS key, count(*) AS support FROM norm GROUP BY CUBE({every}) HAVING count(*) >= {k} AND grouping({every}) < 15)"


def maximal_sql(k: int) -> str:
    return cells(k) + ", maximal AS (SELECT key, support FROM cells c WHERE NOT EXISTS (SELECT 1 FROM cells d WHERE len(d.key) > len(c.key) AND list_has_all(d.key, c.key)))"


MEMBERS = maximal_sql(K) + ", bags AS (SELECT rid, list(item) AS bag FROM items GROUP BY rid), members AS (SELECT array_to_string(key, '|') AS block, key, rid FROM maximal, bags WHERE list_has_all(bag, key))"
CENSUS = MEMBERS + ", sizes AS (SELECT block, count(*) AS size FROM members GROUP BY block), census AS (SELECT m.block, i.item, i.grp, i.gram, count(*) AS holders, count(*) AS tf FROM members m JOIN items i USING (rid) GROUP BY ALL), lex AS (SELECT item, count(*) AS df FROM items GROUP BY item), n AS (SELECT count(DISTINCT rid) AS n FROM norm), informed AS (SELECT c.*, s.size, l.df, ln(1 + c.tf) * ln(n.n / CAST(l.df AS DOUBLE)) AS info, c.holders = s.size AS shared FROM census c JOIN sizes s USING (block) JOIN lex l USING (item), n)"
SCORED = CENSUS + ", scored AS (SELECT block, max(size) AS size, CASE WHEN sum(info) > 0 THEN sum(CASE WHEN shared THEN info ELSE 0 END) / sum(info) ELSE avg(CASE WHEN shared THEN 1.0 ELSE 0 END) END AS cohesion FROM informed GROUP BY block)"
CUT = SCORED + f", pairs AS (SELECT a.rid AS a, b.rid AS b, max(s.cohesion) AS best FROM members a JOIN members b ON a.block = b.block AND a.rid <> b.rid JOIN scored s ON s.block = a.block WHERE s.cohesion >= {MIN_SCORE} GROUP BY ALL), ranked AS (SELECT a, best, row_number() OVER (PARTITION BY a ORDER BY best DESC) AS n FROM pairs), lim AS (SELECT max(best) AS lim FROM ranked WHERE n = {int(K * P)}), cut AS (SELECT CASE WHEN lim IS NULL THEN {MIN_SCORE} ELSE coalesce((SELECT min(cohesion) FROM scored WHERE cohesion > lim), CAST('Infinity' AS DOUBLE)) END AS cut FROM lim)"


def _items(spark: SparkSession, sf: str) -> DataFrame:
    return itembag.explode_items(load(spark, sf, "part"), SPEC)


def named(sets: DataFrame, lexicon: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """Anchors of item ids to sorted texts ``group=gram`` joined by bars."""
    long = sets.select("anchor", *keep, F.explode("anchor").alias("item")).join(lexicon.select("item", F.concat_ws("=", "group", "gram").alias("text")), "item")
    return long.groupBy("anchor", *keep).agg(F.array_join(F.sort_array(F.collect_list("text")), "|").alias("block"))


def _mined(spark: SparkSession, sf: str, k: int = K) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """items, lexicon, blocks (with their text), members."""
    items = written(_items(spark, sf), "items")
    lexicon = written(itembag.lexicon(items, SPEC), "lexicon")
    mined = written(projected.maximal(items, k), "mined")
    blocks, members = B.form(mined)
    blocks = written(blocks.join(named(blocks, lexicon), "anchor"), "blocks")
    return items, lexicon, blocks, members


def _scored(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    items, lexicon, blocks, members = _mined(spark, sf)
    members = written(members, "members")
    n = load(spark, sf, "part").count()
    informed = written(B.information(B.census(members, items), lexicon, n), "informed")
    return items, informed, written(blocks.join(B.cohesion(informed), B.BLOCK), "scored"), members


def item_bag_value(spark, sf):
    return _items(spark, sf).select("rid", "group", "gram", "occ")


def item_bag_qgram(spark, sf):
    return itembag.explode_items(load(spark, sf, "part"), RecordSpec.of(["p_name", "p_type"], rid="p_partkey", q=3)).select("rid", "group", "gram", "occ")


def lexicon_df(spark, sf):
    return itembag.lexicon(_items(spark, sf), SPEC).select("group", "gram", "df")


def item_density(spark, sf):
    return metrics.density(_items(spark, sf)).select("records", "items", F.round("mean_items", 6).alias("mean_items"), "largest_df", "pair_bound")


def frequent_itemsets_cube(spark, sf):
    return cube.frequent(normalise(load(spark, sf, "part"), SPEC), ATTRIBUTES, K).select(F.array_join("key", "|").alias("block"), "support")


def maximal_itemsets_cube(spark, sf):
    return cube.maximal(normalise(load(spark, sf, "part"), SPEC), ATTRIBUTES, K).select(F.array_join("key", "|").alias("block"), "support")


def _maximal_by(find):
    def query(spark, sf):
        items = written(_items(spark, sf), "items")
        found = find(items)
        if "support" in found.columns:
            return named(found, itembag.lexicon(items), ("support",)).select("block", "support")
        if "rids" not in found.columns:
            found = found.withColumn("view", F.lit(0)).withColumn("block_id", F.xxhash64("anchor"))
            held = B.support(found, items).groupBy("block_id").agg(F.count(F.lit(1)).alias("support"))
            return named(found.join(held, "block_id"), itembag.lexicon(items), ("support",)).select("block", "support")
        return named(found.select("anchor", F.size("rids").cast("long").alias("support")), itembag.lexicon(items), ("support",)).select("block", "support")

    return query


def block_members(spark, sf):
    _, _, blocks, members = _mined(spark, sf)
    return blocks.select(*B.BLOCK, "block").join(members, B.BLOCK).select("block", "rid")


def block_support_by_division(spark, sf):
    items, _, blocks, _ = _mined(spark, sf)
    return B.support(blocks.select("view", "anchor"), items).join(blocks.select(*B.BLOCK, "block"), B.BLOCK).select("block", "rid")


def block_census(spark, sf):
    items, lexicon, blocks, members = _mined(spark, sf)
    counted = B.census(members, items).join(lexicon.select("item", "group", "gram"), "item")
    return counted.join(blocks.select(*B.BLOCK, "block"), B.BLOCK).select("block", "group", "gram", "holders", "tf", F.col("size").cast("long").alias("size"))


def item_information(spark, sf):
    _, informed, blocks, _ = _scored(spark, sf)
    return informed.join(blocks.select(*B.BLOCK, "block"), B.BLOCK).select("block", "group", "gram", F.round("info", 6).alias("info"), "shared")


def cohesion_no_near(spark, sf):
    return _scored(spark, sf)[2].select("block", F.col("size").cast("long").alias("size"), F.round("cohesion", 6).alias("cohesion"))


def cohesion_plain_jaccard(spark, sf):
    items, _, blocks, members = _mined(spark, sf)
    return blocks.join(B.jaccard(B.census(members, items)), B.BLOCK).select("block", F.round("cohesion", 6).alias("cohesion"))


def _near_cohesion(mode: str):
    def query(spark, sf):
        items, informed, blocks, members = _scored(spark, sf)
        left = near.leftovers(informed, members, items, mode)
        found = near.find(left, members, items, threshold=0.8, short=False)
        return blocks.drop("cohesion").join(B.cohesion(informed, found), B.BLOCK).select("block", F.round("cohesion", 6).alias("cohesion"))

    return query


def cohesion_user_score(spark, sf):
    _, informed, blocks, _ = _scored(spark, sf)
    share = B.user_score(informed, lambda b: (b["holders"] / b["size"]).mean())
    return blocks.drop("cohesion").join(share, B.BLOCK).select("block", F.round("cohesion", 6).alias("cohesion"))


def min_score_filter(spark, sf):
    return B.filter_min(_scored(spark, sf)[2], MIN_SCORE).select("block", F.round("cohesion", 6).alias("cohesion"))


def crowding_per_record(spark, sf):
    return sparsity.crowding(_mined(spark, sf)[3])


def sparse_measures(spark, sf):
    members = written(_mined(spark, sf)[3], "members")
    return metrics.crowding_profile(members).select("max", F.round("avg", 6).alias("avg"), "records")


def _cut(method: str, agg: str = "max"):
    def query(spark, sf):
        _, _, blocks, members = _scored(spark, sf)
        cut = sparsity.cut_score(blocks, members, K, P, MIN_SCORE, method=method, agg=agg)
        kept = blocks.filter(F.col("cohesion") >= cut)
        return kept.agg(F.count(F.lit(1)).alias("blocks"), F.round(F.min("cohesion"), 6).alias("lowest"))

    return query


def blocking_single_round(spark, sf):
    from keyless import blocker

    result = blocker.block(load(spark, sf, "part"), SPEC, p=P, min_score=MIN_SCORE, supports=[K], near_mode="off")
    lexicon = itembag.lexicon(_items(spark, sf))
    return named(result.blocks.select("anchor", F.col("size").cast("long").alias("size"), F.round("cohesion", 6).alias("cohesion")), lexicon, ("size", "cohesion")).select("block", "size", "cohesion")


def candidate_pairs(spark, sf):
    from keyless import blocker

    return blocker.block(load(spark, sf, "part"), SPEC, p=P, min_score=MIN_SCORE, supports=[K], near_mode="off").pairs()


def blocks_of_records(spark, sf):
    _, _, blocks, members = _mined(spark, sf)
    return blocks.select(*B.BLOCK, "block").join(members, B.BLOCK).groupBy("rid").agg(F.count(F.lit(1)).alias("blocks"), F.array_join(F.sort_array(F.collect_list("block")), ";").alias("names"))


def compactness_check(spark, sf):
    items = written(_items(spark, sf), "items")
    blocks, members = B.form(written(projected.maximal(items, K), "mined"))
    return sparsity.outsiders(blocks, members, items).agg(F.count(F.lit(1)).alias("outsiders"))


def blocking_measures(spark, sf):
    """Pairs of the blocks against pairs of parts that agree in name, brand and type."""
    members = written(_mined(spark, sf)[3], "members")
    records = normalise(load(spark, sf, "part"), SPEC)
    truth = metrics.pairs_of(records.select("rid", F.concat_ws("|", "p_name", "p_brand", "p_type").alias("entity_id")))
    row = metrics.pair_quality(B.candidate_pairs(members), truth, records.count())
    return row.select("compared", "found", "true_pairs", *[F.round(c, 6).alias(c) for c in ("pc", "pq", "f", "rr")])


def redundancy(spark, sf):
    members = written(_mined(spark, sf)[3], "members")
    return metrics.redundancy(members).select("comparisons", "pairs", F.round("redundancy", 6).alias("redundancy"))


def coverage(spark, sf):
    members = _mined(spark, sf)[3]
    return metrics.coverage(members, normalise(load(spark, sf, "part"), SPEC)).select("records", "settled", "singletons", F.round("share", 6).alias("share"))


COMPARE = {"p_name": "words", "p_brand": "equal", "p_type": "edit"}
WEIGHTS = {"p_name": 2.0, "p_brand": 1.0, "p_type": 1.0}


def _vectors(spark, sf):
    pairs = B.candidate_pairs(_mined(spark, sf)[3])
    return resolve.compare(pairs, normalise(load(spark, sf, "part"), SPEC), COMPARE)


def compare_vectors(spark, sf):
    return _vectors(spark, sf).select("rid_a", "rid_b", *[F.round(f"v.{c}", 6).alias(c) for c in COMPARE])


def classify_pairs(spark, sf):
    return resolve.classify(_vectors(spark, sf), WEIGHTS, 0.8).select("rid_a", "rid_b", F.round("score", 6).alias("score"))


def entity_clusters(spark, sf):
    records = normalise(load(spark, sf, "part"), SPEC)
    return resolve.cluster(written(resolve.classify(_vectors(spark, sf), WEIGHTS, 0.8), "matches"), records)


def keep_maximal_sets(spark, sf):
    """The superset filter alone, over all frequent cells."""
    sets = cube.frequent(normalise(load(spark, sf, "part"), SPEC), ATTRIBUTES, K).select(F.col("key").alias("anchor"), "support")
    return maximality.keep_maximal(written(sets, "sets")).select(F.array_join("anchor", "|").alias("block"), "support")


QUERIES = {
    "maximal_itemsets_cube": maximal_itemsets_cube,
    "item_bag_value": item_bag_value,
    "item_bag_qgram": item_bag_qgram,
    "lexicon_df": lexicon_df,
    "item_density": item_density,
    "frequent_itemsets_cube": frequent_itemsets_cube,
    "maximal_itemsets_projected": _maximal_by(lambda items: projected.maximal(items, K)),
    "maximal_itemsets_levelwise": _maximal_by(lambda items: levelwise.maximal(items, K)),
    "maximal_itemsets_pairwise": _maximal_by(pairwise.maximal),
    "maximal_itemsets_planned": _maximal_by(lambda items: mining.maximal(items, 2)),
    "keep_maximal_sets": keep_maximal_sets,
    "block_members": block_members,
    "block_support_by_division": block_support_by_division,
    "block_census": block_census,
    "item_information": item_information,
    "cohesion_no_near": cohesion_no_near,
    "cohesion_plain_jaccard": cohesion_plain_jaccard,
    "cohesion_near_representative": _near_cohesion("representative"),
    "cohesion_near_exhaustive": _near_cohesion("exhaustive"),
    "cohesion_user_score": cohesion_user_score,
    "min_score_filter": min_score_filter,
    "crowding_per_record": crowding_per_record,
    "sparse_measures": sparse_measures,
    "cut_score_rank": _cut("rank"),
    "cut_score_bisect": _cut("bisect"),
    "cut_score_mean": _cut("curve", "avg"),
    "blocking_single_round": blocking_single_round,
    "candidate_pairs": candidate_pairs,
    "blocks_of_records": blocks_of_records,
    "compactness_check": compactness_check,
    "blocking_measures": blocking_measures,
    "redundancy": redundancy,
    "coverage": coverage,
    "compare_vectors": compare_vectors,
    "classify_pairs": classify_pairs,
    "entity_clusters": entity_clusters,
}

GRAMS = "grams AS (" + " UNION ALL ".join(f"SELECT rid, '{a}' AS grp, unnest(CASE WHEN length({a}) < 3 THEN [{a}] ELSE list_transform(range(1, length({a}) - 1), lambda i: substring({a}, i, 3)) END) AS gram FROM norm WHERE {a} IS NOT NULL" for a in ("p_name", "p_type")) + ")"
PAIRS = MEMBERS + ", cand AS (SELECT DISTINCT a.rid AS rid_a, b.rid AS rid_b FROM members a JOIN members b ON a.block = b.block AND a.rid < b.rid)"
WORDS = "CAST(len(list_intersect(list_distinct(string_split(x.p_name, ' ')), list_distinct(string_split(y.p_name, ' ')))) AS DOUBLE) / len(list_distinct(list_concat(string_split(x.p_name, ' '), string_split(y.p_name, ' '))))"
VECTORS = PAIRS + f", vec AS (SELECT rid_a, rid_b, {WORDS} AS p_name, CASE WHEN x.p_brand = y.p_brand THEN 1.0 ELSE 0.0 END AS p_brand, 1.0 - levenshtein(x.p_type, y.p_type) / CAST(greatest(length(x.p_type), length(y.p_type), 1) AS DOUBLE) AS p_type FROM cand JOIN norm x ON x.rid = rid_a JOIN norm y ON y.rid = rid_b)"
MATCHES = VECTORS + ", matches AS (SELECT rid_a, rid_b, (2 * p_name + p_brand + p_type) / 4 AS score FROM vec WHERE (2 * p_name + p_brand + p_type) / 4 >= 0.8)"
PREFIX = "(CASE WHEN left(i.gram, 1) <> left(j.gram, 1) THEN 0 WHEN left(i.gram, 2) <> left(j.gram, 2) OR least(length(i.gram), length(j.gram)) < 2 THEN 1 WHEN left(i.gram, 3) <> left(j.gram, 3) OR least(length(i.gram), length(j.gram)) < 3 THEN 2 WHEN left(i.gram, 4) <> left(j.gram, 4) OR least(length(i.gram), length(j.gram)) < 4 THEN 3 ELSE 4 END)"
NEAR = CENSUS + f", best AS (SELECT i.block, i.item, m.rid, max(jaro_similarity(i.gram, j.gram) + {PREFIX} * 0.1 * (1 - jaro_similarity(i.gram, j.gram))) AS best, any_value(i.size) AS size FROM informed i JOIN members m ON m.block = i.block JOIN items j ON j.rid = m.rid AND j.grp = i.grp WHERE NOT i.shared GROUP BY i.block, i.item, m.rid), nearness AS (SELECT block, item, sum(best) / any_value(size) AS nearness FROM best GROUP BY block, item HAVING sum(best) / any_value(size) >= 0.8)"
MAXIMAL_SQL = f"WITH {maximal_sql(K)} SELECT array_to_string(key, '|') AS block, support FROM maximal"
MAXIMAL_2 = f"WITH {maximal_sql(2)} SELECT array_to_string(key, '|') AS block, support FROM maximal"
KEPT = f"WITH {CUT} SELECT count(*) AS blocks, round(min(cohesion), 6) AS lowest FROM scored, cut WHERE cohesion >= cut AND cohesion >= {MIN_SCORE}"
CROWD = MEMBERS + ", crowd AS (SELECT a.rid, count(DISTINCT b.rid) AS crowding FROM members a JOIN members b ON a.block = b.block GROUP BY a.rid)"

ORACLE_SQL = {
    "maximal_itemsets_cube": MAXIMAL_SQL,
    "maximal_itemsets_projected": MAXIMAL_SQL,
    "maximal_itemsets_levelwise": MAXIMAL_SQL,
    "keep_maximal_sets": MAXIMAL_SQL,
    "maximal_itemsets_pairwise": MAXIMAL_2,
    "maximal_itemsets_planned": MAXIMAL_2,
    "frequent_itemsets_cube": f"WITH {cells(K)} SELECT array_to_string(key, '|') AS block, support FROM cells",
    "item_bag_value": f"WITH {ITEMS} SELECT rid, grp AS \"group\", gram, CAST(1 AS INTEGER) AS occ FROM items",
    "item_bag_qgram": f"WITH {NORM}, {GRAMS} SELECT rid, grp AS \"group\", gram, CAST(count(*) AS INTEGER) AS occ FROM grams GROUP BY ALL",
    "lexicon_df": f"WITH {ITEMS} SELECT grp AS \"group\", gram, count(*) AS df FROM items GROUP BY ALL",
    "item_density": f"WITH {ITEMS}, d AS (SELECT item, count(*) AS df FROM items GROUP BY item) SELECT (SELECT count(DISTINCT rid) FROM items) AS records, count(*) AS items, round(sum(df) / CAST((SELECT count(DISTINCT rid) FROM items) AS DOUBLE), 6) AS mean_items, max(df) AS largest_df, CAST(sum(df * df) AS BIGINT) AS pair_bound FROM d",
    "block_members": f"WITH {MEMBERS} SELECT block, rid FROM members",
    "block_support_by_division": f"WITH {MEMBERS} SELECT block, rid FROM members",
    "block_census": f"WITH {CENSUS} SELECT block, grp AS \"group\", gram, holders, tf, size FROM census JOIN sizes USING (block)",
    "item_information": f"WITH {CENSUS} SELECT block, grp AS \"group\", gram, round(info, 6) AS info, shared FROM informed",
    "cohesion_no_near": f"WITH {SCORED} SELECT block, size, round(cohesion, 6) AS cohesion FROM scored",
    "cohesion_plain_jaccard": f"WITH {CENSUS} SELECT block, round(avg(CASE WHEN shared THEN 1.0 ELSE 0.0 END), 6) AS cohesion FROM informed GROUP BY block",
    "cohesion_near_exhaustive": f"WITH {NEAR} SELECT i.block, round(CASE WHEN sum(info) > 0 THEN sum(info * CASE WHEN shared THEN 1 ELSE coalesce(nearness, 0) END) / sum(info) ELSE avg(CASE WHEN shared THEN 1 ELSE coalesce(nearness, 0) END) END, 6) AS cohesion FROM informed i LEFT JOIN nearness USING (block, item) GROUP BY i.block",
    "cohesion_user_score": f"WITH {CENSUS} SELECT block, round(avg(holders / CAST(size AS DOUBLE)), 6) AS cohesion FROM informed GROUP BY block",
    "min_score_filter": f"WITH {SCORED} SELECT block, round(cohesion, 6) AS cohesion FROM scored WHERE cohesion >= {MIN_SCORE}",
    "crowding_per_record": f"WITH {CROWD} SELECT rid, crowding FROM crowd",
    "sparse_measures": f"WITH {CROWD} SELECT max(crowding) AS max, round(avg(crowding), 6) AS avg, count(*) AS records FROM crowd",
    "cut_score_rank": KEPT,
    "cut_score_bisect": KEPT,
    "cut_score_mean": f"WITH {CUT}, held AS (SELECT count(DISTINCT m.rid) AS n FROM members m JOIN scored s USING (block) WHERE s.cohesion >= {MIN_SCORE}), curve AS (SELECT best, sum(count(*)) OVER (ORDER BY best DESC) AS upto FROM pairs GROUP BY best), bad AS (SELECT max(best) AS bad FROM curve, held WHERE upto / CAST(n AS DOUBLE) + 1 > {K * P}), own AS (SELECT CASE WHEN bad IS NULL THEN {MIN_SCORE} ELSE coalesce((SELECT min(cohesion) FROM scored WHERE cohesion > bad), CAST('Infinity' AS DOUBLE)) END AS own FROM bad) SELECT count(*) AS blocks, round(min(cohesion), 6) AS lowest FROM scored, own WHERE cohesion >= own",
    "blocking_single_round": f"WITH {CUT} SELECT block, size, round(cohesion, 6) AS cohesion FROM scored, cut WHERE cohesion >= cut AND cohesion >= {MIN_SCORE}",
    "candidate_pairs": f"WITH {CUT} SELECT DISTINCT a.rid AS rid_a, b.rid AS rid_b FROM members a JOIN members b ON a.block = b.block AND a.rid < b.rid JOIN scored s ON s.block = a.block, cut WHERE s.cohesion >= cut AND s.cohesion >= {MIN_SCORE}",
    "blocks_of_records": f"WITH {MEMBERS} SELECT rid, count(*) AS blocks, string_agg(block, ';' ORDER BY block) AS names FROM members GROUP BY rid",
    "compactness_check": f"WITH {MEMBERS} SELECT count(*) AS outsiders FROM maximal, bags WHERE list_has_all(bag, key) AND (array_to_string(key, '|'), rid) NOT IN (SELECT (block, rid) FROM members)",
    "blocking_measures": f"WITH {PAIRS}, truth AS (SELECT a.rid AS rid_a, b.rid AS rid_b FROM norm a JOIN norm b ON a.rid < b.rid AND a.p_name = b.p_name AND a.p_brand = b.p_brand AND a.p_type = b.p_type), s AS (SELECT (SELECT count(*) FROM cand) AS compared, (SELECT count(*) FROM cand JOIN truth USING (rid_a, rid_b)) AS found, (SELECT count(*) FROM truth) AS true_pairs, (SELECT count(*) FROM norm) AS n) SELECT compared, found, true_pairs, round(coalesce(found / CAST(nullif(true_pairs, 0) AS DOUBLE), 0), 6) AS pc, round(coalesce(found / CAST(nullif(compared, 0) AS DOUBLE), 0), 6) AS pq, round(coalesce(2.0 * found / nullif(compared + true_pairs, 0), 0), 6) AS f, round(1 - compared / (n * (n - 1) / CAST(2 AS DOUBLE)), 6) AS rr FROM s",
    "redundancy": f"WITH {PAIRS}, s AS (SELECT CAST(sum(c * (c - 1) / 2) AS BIGINT) AS comparisons FROM (SELECT count(*) AS c FROM members GROUP BY block)), p AS (SELECT count(*) AS pairs FROM cand) SELECT comparisons, pairs, round(comparisons / CAST(pairs AS DOUBLE), 6) AS redundancy FROM s, p",
    "coverage": f"WITH {MEMBERS}, s AS (SELECT (SELECT count(*) FROM norm) AS records, count(DISTINCT rid) AS settled FROM members) SELECT records, settled, records - settled AS singletons, round(settled / CAST(records AS DOUBLE), 6) AS share FROM s",
    "compare_vectors": f"WITH {VECTORS} SELECT rid_a, rid_b, round(p_name, 6) AS p_name, CAST(p_brand AS DOUBLE) AS p_brand, round(p_type, 6) AS p_type FROM vec",
    "classify_pairs": f"WITH {MATCHES} SELECT rid_a, rid_b, round(score, 6) AS score FROM matches",
    "entity_clusters": f"WITH RECURSIVE {MATCHES}, edge AS (SELECT rid_a AS u, rid_b AS v FROM matches UNION SELECT rid_b, rid_a FROM matches), reach AS (SELECT rid AS u, rid AS v FROM norm UNION SELECT reach.u, edge.v FROM reach JOIN edge ON edge.u = reach.v) SELECT u AS rid, min(v) AS entity_id FROM reach GROUP BY u",
}
