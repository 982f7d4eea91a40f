"""Tables that cut lineage: written to the folder that all executors share, then read again.

The folder is the one the session names in ``spark.checkpoint.dir``; only a session that runs on one machine
(``local``) may do without and gets a temporary folder, on a cluster the setting must be there.  Tables live until ``release`` is called for their scope or the
application ends.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections import defaultdict
from contextlib import suppress

from pyspark.sql import DataFrame, SparkSession

_scopes: dict[tuple[str, str], list[str]] = defaultdict(list)
_scope = "default"


def shared_folder(spark: SparkSession) -> str:
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = f"file://{tempfile.mkdtemp(prefix='keyless-')}"
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def enter(scope: str) -> None:
    """Name the scope that owns the tables written from now on."""
    global _scope
    _scope = scope


def reserved(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder, deleted with its scope."""
    path = f"{shared_folder(spark)}/keyless-{uuid.uuid4().hex}/{name}"
    _scopes[spark.sparkContext.applicationId, _scope].append(path)
    return path


def written(df: DataFrame, name: str) -> DataFrame:
    """Write a table into the shared folder and return it as a fresh scan."""
    spark = df.sparkSession
    path = reserved(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def small_batches(spark: SparkSession, rows: int = 2000, size: int = 4 << 20) -> None:
    """Bound what a Python worker holds at once when rows carry whole texts: rows, and bytes beyond the first row.

    Settings of the running session; a smaller bound that is there already stays.
    """
    size_of = spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes
    for name, most, read in (("maxRecordsPerBatch", rows, int), ("maxBytesPerBatch", size, size_of)):
        key = f"spark.sql.execution.arrow.{name}"
        if not 0 < read(spark.conf.get(key)) <= most:
            spark.conf.set(key, str(most))


def release(spark: SparkSession, scope: str = "default") -> None:
    """Delete the tables of a scope; results that still read them must have been written before."""
    hadoop = spark.sparkContext._jsc.hadoopConfiguration()
    for path in _scopes.pop((spark.sparkContext.applicationId, scope), []):
        folder = spark._jvm.org.apache.hadoop.fs.Path(path).getParent()
        with suppress(Exception):  # a folder that is gone already is no fault
            folder.getFileSystem(hadoop).delete(folder, True)


@atexit.register
def _at_exit() -> None:
    spark = SparkSession.getActiveSession()
    if spark is not None:
        with suppress(Exception):
            for app, scope in list(_scopes):
                if app == spark.sparkContext.applicationId:
                    release(spark, scope)
