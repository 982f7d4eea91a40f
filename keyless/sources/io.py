"""Sources and sinks: the given tables, other file formats, and the layouts that results are kept in."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "csv", "json", "text", "orc", "jdbc")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str | None = None, schema: str | None = None, **options) -> DataFrame:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt!r}; known are {', '.join(FORMATS)}")
    reader = spark.read.format(fmt).options(**options)
    if schema:
        reader = reader.schema(schema)
    return reader.load(path) if path else reader.load()


def write_blocks(df: DataFrame, path: str) -> None:
    """Blocks or members, partitioned by round so that readers prune."""
    df.write.mode("overwrite").partitionBy("round").parquet(path)


def write_bucketed(df: DataFrame, table: str, key: str = "rid", buckets: int = 64) -> None:
    """A managed table whose joins on the key need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def write_report(df: DataFrame, path: str, fmt: str = "csv") -> None:
    df.coalesce(1).write.mode("overwrite").format(fmt).option("header", "true").save(path)


def run_only(df: DataFrame) -> None:
    """Execute a plan without keeping its rows."""
    df.write.format("noop").mode("overwrite").save()


def stream(spark: SparkSession, path: str, schema, fmt: str = "parquet", **options) -> DataFrame:
    return spark.readStream.format(fmt).schema(schema).options(**options).load(path)
