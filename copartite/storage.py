"""Intermediate tables in the folder that the cluster shares, to cut lineage."""

from __future__ import annotations

import contextlib
import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, str] = {}
#: Rows of a small table that are worth a task of their own.
ROWS_A_FILE = 5000
#: Shuffle files of a query go when it has ended; what it wrote is a table by then.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """A folder of this application in spark.checkpoint.dir; where that is unset (single-machine tests) a temporary one."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    app = spark.sparkContext.applicationId
    if base:
        return f"{base.rstrip('/')}/copartite-{app}"
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    if app not in _OWN:
        _OWN[app] = "file://" + tempfile.mkdtemp(prefix="copartite-")
    return _OWN[app]


@contextlib.contextmanager
def _no_shuffle_files_left(spark: SparkSession):
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)


def materialise(df: DataFrame, tag: str, codec: str = "zstd", rows: int | None = None) -> tuple[DataFrame, str]:
    """Write df as Parquet to the shared folder; return the table read back and its path.

    rows: a bound on its rows, where it is known; a small table then gets a task and a file for every
    ROWS_A_FILE rows instead of one for each shuffle partition."""
    spark = df.sparkSession
    if rows is not None and (n := max(1, -(-rows // ROWS_A_FILE))) < int(spark.conf.get("spark.sql.shuffle.partitions")):
        df = df.coalesce(n)
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    with _no_shuffle_files_left(spark):
        df.write.option("compression", codec).parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def release(spark: SparkSession, *paths: str) -> None:
    """Delete tables no longer read; without paths, let Spark drop what nothing refers to any more."""
    for path in paths:
        _delete(spark, path)
    if not paths:
        gc.collect()
        spark.sparkContext._jvm.System.gc()


def clear(spark: SparkSession) -> None:
    """Delete every intermediate table of this application; results that were not written elsewhere go with them."""
    _delete(spark, shared_dir(spark))
