"""Connected components of links between hashed nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyless.components import components as of_pairs


def components(edges: DataFrame) -> DataFrame:
    """Edges ``a, b`` of longs to rows ``node, root``; root is the least node that can be reached."""
    found = of_pairs(edges.select(F.col("a").alias("rid_a"), F.col("b").alias("rid_b")))
    return found.select(F.col("rid").alias("node"), F.col("entity_id").alias("root"))
