"""Record linkage by the odds that fields agree among matches and among non-matches."""

from __future__ import annotations

import math
from collections.abc import Mapping, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def agreement(pairs: DataFrame, records: DataFrame, fields: Sequence[str]) -> DataFrame:
    """``rid_a, rid_b, pattern``: 1 where a field agrees, 0 where it differs or is missing."""
    side = lambda s: records.select(F.col("rid").alias(f"rid_{s}"), *[F.col(f).alias(f"{f}_{s}") for f in fields])
    both = pairs.select("rid_a", "rid_b").join(side("a"), "rid_a").join(side("b"), "rid_b")
    return both.select("rid_a", "rid_b", F.concat_ws("", *[F.coalesce((F.col(f"{f}_a") == F.col(f"{f}_b")).cast("int"), F.lit(0)).cast("string") for f in fields]).alias("pattern"))


def fit_mu(patterns: DataFrame, fields: Sequence[str], rounds: int = 50, share: float = 0.1) -> tuple[dict[str, float], dict[str, float]]:
    """m and u by expectation-maximisation on pattern counts: at most 2^fields rows reach the driver."""
    counts = {r["pattern"]: r["n"] for r in patterns.groupBy("pattern").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not counts:
        return dict.fromkeys(fields, 0.9), dict.fromkeys(fields, 0.1)
    total, low = sum(counts.values()), 1e-6
    m, u = [0.9] * len(fields), [0.1] * len(fields)
    for _ in range(rounds):
        weight = {}
        for p in counts:
            a = share * math.prod(x if c == "1" else 1 - x for c, x in zip(p, m, strict=True))
            b = (1 - share) * math.prod(x if c == "1" else 1 - x for c, x in zip(p, u, strict=True))
            weight[p] = a / (a + b) if a + b else 0.0
        matched = sum(weight[p] * n for p, n in counts.items())
        clamp = lambda x: min(1 - low, max(low, x))
        m = [clamp(sum(weight[p] * n for p, n in counts.items() if p[i] == "1") / max(matched, low)) for i in range(len(fields))]
        u = [clamp(sum((1 - weight[p]) * n for p, n in counts.items() if p[i] == "1") / max(total - matched, low)) for i in range(len(fields))]
        share = clamp(matched / total)
    return dict(zip(fields, m, strict=True)), dict(zip(fields, u, strict=True))


def log_odds(pairs: DataFrame, records: DataFrame, fields: Sequence[str], m: Mapping[str, float], u: Mapping[str, float], threshold: float) -> DataFrame:
    """``rid_a, rid_b, weight`` of pairs whose summed log odds reach the threshold."""
    patterns = agreement(pairs, records, fields)
    part = lambda i, f: F.when(F.substring("pattern", i + 1, 1) == "1", F.lit(math.log(m[f] / u[f]))).otherwise(F.lit(math.log((1 - m[f]) / (1 - u[f]))))
    return patterns.withColumn("weight", sum((part(i, f) for i, f in enumerate(fields)), F.lit(0.0))).filter(F.col("weight") >= threshold).select("rid_a", "rid_b", "weight")
