"""Intermediate tables in the folder that all executors share."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_ROOTS: list[str] = []


def shared_root(spark: SparkSession) -> str:
    """Folder named by ``spark.checkpoint.dir``. Where that is unset, a temporary one in local mode
    only: on a cluster other machines would not see it, so there the setting is asked for."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _ROOTS:
        folder = tempfile.mkdtemp(prefix="hypermat-")
        atexit.register(shutil.rmtree, folder, ignore_errors=True)
        _ROOTS.append(f"file://{folder}")
    return _ROOTS[0]


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark)}/hypermat-{name}-{uuid.uuid4().hex}"


#: Session setting by which Spark deletes the shuffle files of a query when the query ends.
DROP_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def shuffles_dropped(spark: SparkSession):
    """Within it, shuffle files of a query go when the query ends, rather than when the driver next
    collects garbage. For queries whose result is written or small, and that are not run again."""
    before = spark.conf.get(DROP_SHUFFLES, "false")
    spark.conf.set(DROP_SHUFFLES, "true")
    try:
        yield
    finally:
        spark.conf.set(DROP_SHUFFLES, before)


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: lineage ends here,
    and a lost executor costs nothing but a re-read."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def clear(spark: SparkSession) -> int:
    """Delete every table that :func:`cut` left in the shared folder; returns how many."""
    jvm = spark._jvm
    pattern = jvm.org.apache.hadoop.fs.Path(f"{shared_root(spark)}/hypermat-*")
    fs = pattern.getFileSystem(spark._jsc.hadoopConfiguration())
    found = list(fs.globStatus(pattern) or [])
    for status in found:
        fs.delete(status.getPath(), True)
    return len(found)
