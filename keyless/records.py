"""Records: which attributes take part, how they are standardised, and how two sources become one."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

ENCODINGS = ("qgram", "value", "token", "soundex")


@dataclass(frozen=True)
class AttributeSpec:
    """One attribute.  Attributes of one ``group`` share item ids; ``prefix`` keeps the first characters only."""

    name: str
    group: str | None = None
    encoding: str = "qgram"
    q: int = 3
    prefix: int | None = None
    weight: float = 1.0

    def __post_init__(self) -> None:
        if self.encoding not in ENCODINGS:
            raise ValueError(f"unknown encoding {self.encoding!r}")

    @property
    def item_group(self) -> str:
        return self.group or self.name


@dataclass(frozen=True)
class RecordSpec:
    attributes: Sequence[AttributeSpec]
    rid: str = "rid"
    source_col: str | None = None
    accents: bool = True
    names: list[str] = field(init=False)

    def __post_init__(self) -> None:
        object.__setattr__(self, "names", [a.name for a in self.attributes])

    @classmethod
    def of(cls, names: Sequence[str], rid: str = "rid", source_col: str | None = None, weights: dict[str, float] | None = None, groups: dict[str, str] | None = None, **common) -> RecordSpec:
        made = [AttributeSpec(n, group=(groups or {}).get(n), weight=(weights or {}).get(n, 1.0), **common) for n in names]
        return cls(made, rid=rid, source_col=source_col)

    def with_(self, **common) -> RecordSpec:
        return replace_attributes(self, [replace(a, **common) for a in self.attributes])

    def grouped(self, groups: dict[str, str]) -> RecordSpec:
        return replace_attributes(self, [replace(a, group=groups.get(a.name, a.name)) for a in self.attributes])

    def weights(self) -> dict[str, float]:
        """Weight of each group; members of a group must agree, the largest counts."""
        out: dict[str, float] = {}
        for a in self.attributes:
            out[a.item_group] = max(out.get(a.item_group, 0.0), a.weight)
        return out


def replace_attributes(spec: RecordSpec, attributes: Sequence[AttributeSpec]) -> RecordSpec:
    return RecordSpec(attributes, rid=spec.rid, source_col=spec.source_col, accents=spec.accents)


#: Accented letters and their plain ones.
ACCENTED, PLAIN = "àáâãäåçèéêëìíîïñòóôõöùúûüýÿ", "aaaaaaceeeeiiiinooooouuuuyy"


def as_text(df: DataFrame, name: str) -> Column:
    kind = df.schema[name].dataType
    if isinstance(kind, T.DateType | T.TimestampType | T.TimestampNTZType):
        return F.date_format(F.col(f"`{name}`"), "yyyyMMdd")
    if isinstance(kind, T.ArrayType):
        return F.array_join(F.col(f"`{name}`").cast("array<string>"), " ")
    return F.col(f"`{name}`").cast("string")


def normalise(df: DataFrame, spec: RecordSpec) -> DataFrame:
    """``rid`` (and the source) with every attribute trimmed, lower-cased, single-spaced and cut to its prefix; empty is null."""
    out = [F.col(f"`{spec.rid}`").cast("long").alias("rid")]
    if spec.source_col:
        out.append(F.col(f"`{spec.source_col}`").cast("string").alias("src"))
    for a in spec.attributes:
        text = F.trim(F.regexp_replace(F.lower(as_text(df, a.name)), r"\s+", " "))
        if not spec.accents:
            text = F.translate(text, ACCENTED, PLAIN)
        if a.prefix:
            text = F.trim(F.substring(text, 1, a.prefix))
        out.append(F.nullif(text, F.lit("")).alias(a.name))
    return df.select(*out)


def integrate(left: DataFrame, right: DataFrame, mapping: dict[str, tuple[str | None, str | None]], source_col: str = "src", left_name: str = "a", right_name: str = "b") -> DataFrame:
    """Two sources under one header: each integrated column names the column it comes from on either side, or none."""

    def side(df: DataFrame, at: int, name: str) -> DataFrame:
        columns = [(F.col(f"`{pair[at]}`").cast("string") if pair[at] else F.lit(None).cast("string")).alias(out) for out, pair in mapping.items()]
        return df.select(F.lit(name).alias(source_col), *columns)

    return side(left, 0, left_name).unionByName(side(right, 1, right_name), allowMissingColumns=True)


def suggest_weights(df: DataFrame, spec: RecordSpec) -> DataFrame:
    """``attribute, fill, distinctness, weight``: how often an attribute is there times how well it tells records apart, both exact."""
    rows = normalise(df, spec)
    long = rows.select(F.explode(F.array(*[F.struct(F.lit(n).alias("attribute"), F.col(n).alias("value")) for n in spec.names])).alias("a")).select("a.*")
    counts = long.groupBy("attribute", "value").agg(F.count(F.lit(1)).alias("n")).groupBy("attribute").agg(F.sum("n").alias("n"), F.sum(F.when(F.col("value").isNotNull(), F.col("n")).otherwise(0)).alias("filled"), F.count("value").alias("distinct"))
    fill, tells = F.col("filled") / F.col("n"), F.col("distinct") / F.greatest("filled", F.lit(1))
    return counts.select("attribute", fill.alias("fill"), tells.alias("distinctness"), (fill * tells).alias("weight"))
