"""Tables cut out of the lineage and kept where every executor can read them.

The folder is the one the session names in ``spark.checkpoint.dir``.  Only a
local-mode session that names none gets a folder of its own, removed at exit.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}
#: Bytes of an Arrow batch that goes to a Python worker; whole rows, so a longer row is a batch of its own.
BATCH_BYTES, _BATCH_KEY = 2 << 20, "spark.sql.execution.arrow.maxBytesPerBatch"
#: Whether a statement's shuffle files go when it ends.
_CLEAN_KEY = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_root(spark: SparkSession) -> str:
    """The shared folder of this session, without a trailing slash."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if named:
        return named.rstrip("/")
    if not sc.master.startswith("local[") and sc.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if sc.applicationId not in _own:
        _own[sc.applicationId] = tempfile.mkdtemp(prefix="slicegraph-")
        atexit.register(shutil.rmtree, _own[sc.applicationId], ignore_errors=True)
    return f"file://{_own[sc.applicationId]}"


def shared_path(spark: SparkSession, tag: str) -> str:
    """A new path under the shared folder."""
    return f"{shared_root(spark)}/slicegraph/{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex[:12]}"


def bound_batches(spark: SparkSession) -> None:
    """Bound the bytes of Arrow batches to Python workers, where the session has Spark's own bound of 64 MB; a runtime setting, so any session takes it."""
    if spark.conf.get(_BATCH_KEY).rstrip("b") == str(64 << 20):
        spark.conf.set(_BATCH_KEY, str(BATCH_BYTES))


@contextmanager
def cleaned(spark: SparkSession) -> Iterator[None]:
    """Statements inside leave no shuffle files: they go with the statement and not when the driver next collects garbage."""
    before = spark.conf.get(_CLEAN_KEY, "false")
    spark.conf.set(_CLEAN_KEY, "true")
    try:
        yield
    finally:
        spark.conf.set(_CLEAN_KEY, before)


def materialise(df: DataFrame, tag: str, *by: str) -> DataFrame:
    """Write ``df`` once and read it back: the result has no lineage, and losing an executor loses none of it.  A folder per value of ``by``.

    No plan reads the shuffles of a table that is written, so their files go.
    """
    spark = df.sparkSession
    path = shared_path(spark, tag)
    bound_batches(spark)
    with cleaned(spark):
        (df.write.partitionBy(*by) if by else df.write).parquet(path)
    out = spark.read.schema(df.schema).parquet(path).select(*[f"`{c}`" for c in df.columns])
    out.shared_path = path
    return out


def discard(*tables: DataFrame | None) -> None:
    """Remove tables of :func:`materialise` that no plan reads any more."""
    for df in tables:
        if df is not None:
            path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df.shared_path)
            path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def drop_shared(spark: SparkSession) -> None:
    """Remove what this application has written to the shared folder."""
    root = spark._jvm.org.apache.hadoop.fs.Path(f"{shared_root(spark)}/slicegraph/{spark.sparkContext.applicationId}")
    root.getFileSystem(spark._jsc.hadoopConfiguration()).delete(root, True)
