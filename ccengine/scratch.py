"""Intermediate tables in the folder that all executors share.

Iterative plans are cut here: a step is written once as Parquet (or as a bucketed table)
below ``spark.checkpoint.dir`` and read back, so a lost executor costs a re-read and never
the lineage. Where the session names no folder (tests, one machine) a temporary one is used.
"""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession

_made: list[tuple[SparkSession, str]] = []


def root(spark: SparkSession) -> str:
    """URI of the shared folder of this session; a temporary one only where the master is local."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        set_later = spark.sparkContext._jsc.sc().getCheckpointDir()
        named = set_later.get() if set_later.isDefined() else None
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        named = getattr(root, "own", None)
        if named is None:
            named = root.own = "file://" + tempfile.mkdtemp(prefix="ccengine-")
            _made.append((spark, named))
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(named)
    full = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(where).toString()
    return full.replace("file:/", "file:///", 1) if full.startswith("file:/") and not full.startswith("file://") else full


def new_path(spark: SparkSession, name: str) -> str:
    """A path below the shared folder that nothing uses yet; removed when the process ends."""
    path = f"{root(spark)}/ccengine/{name}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def remove(spark: SparkSession, path: str) -> None:
    """Delete a path through Hadoop's file system, if it is there."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


#: Spark's switch that drops an execution's shuffle files as soon as it ends.
FREE_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def shuffles_freed(spark: SparkSession) -> Iterator[None]:
    """Within, shuffle files go when their execution ends (where this Spark has the switch); else they
    stay until the driver's garbage collector meets them. Stored tables never read them again."""
    before = spark.conf.get(FREE_SHUFFLES, None)
    if before is not None:
        spark.conf.set(FREE_SHUFFLES, "true")
    try:
        yield
    finally:
        if before is not None:
            spark.conf.set(FREE_SHUFFLES, before)


def stage(df: DataFrame, name: str = "t", bucket_by: str | None = None, buckets: int = 0) -> DataFrame:
    """Write df once and return the stored table. ``.staged_path`` of the result feeds drop().

    Bucketed tables are dealt by the bucket column first, so that a bucket is one file.
    """
    spark = df.sparkSession
    path = new_path(spark, name)
    with shuffles_freed(spark):
        if bucket_by and buckets:
            table = "ccengine_" + path.rsplit("/", 1)[1].replace("-", "_")
            df.repartition(buckets, bucket_by).write.bucketBy(buckets, bucket_by).sortBy(bucket_by).option("path", path).format("parquet").saveAsTable(table)
            out = spark.table(table)
            out.staged_table = table
        else:
            df.write.parquet(path)
            out = spark.read.schema(df.schema).parquet(path)
    out.staged_path = path
    return out


_passing: list[DataFrame] = []


def stage_for_one_plan(df: DataFrame, name: str = "t") -> DataFrame:
    """stage() of a part that a plan reads several times; free_passing() removes it once that plan was run."""
    out = stage(df, name)
    _passing.append(out)
    return out


def free_passing() -> None:
    """Remove the parts that plans run so far have staged for themselves."""
    while _passing:
        drop(_passing.pop())


def drop(df: DataFrame | None) -> None:
    """Remove what stage() wrote for df; other frames are left alone."""
    path = getattr(df, "staged_path", None)
    if df is None or path is None:
        return
    spark = df.sparkSession
    if table := getattr(df, "staged_table", None):
        spark.sql(f"DROP TABLE IF EXISTS {table}")
    remove(spark, path)


@atexit.register
def _clean() -> None:
    for spark, path in _made:
        with contextlib.suppress(Exception):  # the session may have ended first
            remove(spark, path)
