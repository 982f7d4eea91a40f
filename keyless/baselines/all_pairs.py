"""No blocking: the yardstick for small inputs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MOST = 20_000
TILE = 2_000


def all_pairs(records: DataFrame, most: int | None = MOST, tile: int = TILE) -> DataFrame:
    """All ``rid_a, rid_b``; refuses inputs whose square is out of reach, but for ``most=None``.

    Records are dealt to tiles, and each two tiles meet in a join on their numbers: no side is broadcast, and a join key
    has about ``tile`` rows on either side.
    """
    n = records.count()
    if most is not None and n > most:
        raise ValueError(f"{n} records have {n * (n - 1) // 2} pairs; block them")
    tiles = max(1, -(-n // tile))
    rows = records.select("rid", F.pmod(F.xxhash64("rid"), F.lit(tiles)).alias("of"))
    one = rows.select(F.col("rid").alias("x"), F.col("of").alias("i"), F.explode(F.sequence("of", F.lit(tiles - 1).cast("long"))).alias("j"))
    two = rows.select(F.col("rid").alias("y"), F.col("of").alias("j"), F.explode(F.sequence(F.lit(0).cast("long"), "of")).alias("i"))
    tasks = max(1, tiles * (tiles + 1) // 8)  # few bytes make many pairs: a given number is not coalesced
    met = one.repartition(tasks, "i", "j").join(two.repartition(tasks, "i", "j"), ["i", "j"]).filter((F.col("x") < F.col("y")) | ((F.col("i") < F.col("j")) & (F.col("x") > F.col("y"))))
    return met.select(F.least("x", "y").alias("rid_a"), F.greatest("x", "y").alias("rid_b"))
