"""Tables in the folder that driver and executors share: written once, read instead of computed again."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_MADE: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only a local session without one gets a temporary folder."""
    given = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if given is None:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors reach")
        given = "file://" + tempfile.mkdtemp(prefix="letterlink-")
        spark.sparkContext.setCheckpointDir(given)
    return given


def fresh_path(spark: SparkSession, kind: str) -> str:
    path = f"{shared_dir(spark).rstrip('/')}/letterlink-{kind}-{uuid.uuid4().hex}"
    _MADE.append(path)
    return path


def written(df: DataFrame, kind: str = "table") -> DataFrame:
    """Cut the lineage: write the rows as Parquet to the shared folder and read them back.

    A lost executor costs a reread of the files, not a recomputation of what led to them.
    """
    spark = df.sparkSession
    path = fresh_path(spark, kind)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def intermediates() -> list[str]:
    """Folders made by `fresh_path` that still stand, the oldest first."""
    return list(_MADE)


def discard(spark: SparkSession, paths: list[str]) -> None:
    """Delete folders that nothing reads any more."""
    for path in paths:
        remove(spark, path)
        if path in _MADE:
            _MADE.remove(path)


def remove(spark: SparkSession, path: str) -> None:
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)


def settled(df: DataFrame, kind: str) -> DataFrame:
    """The rows, written if there is a shared folder, else kept by Spark.

    What reads a written table has its files in its plan and not the plan that made it; the driver holds a plan in full
    each time that it occurs, also that of a table kept by Spark, and sends it out again after each stage.
    """
    try:
        shared_dir(df.sparkSession)
    except RuntimeError:
        return df.persist()
    return written(df, kind)
