"""Storage of loop state in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid
import weakref

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir is unset: name a folder that all executors share")
    return f"file://{tempfile.gettempdir()}/checkpoints"


def stored(df: DataFrame, tag: str) -> DataFrame:
    """Written once and read back: the plan of a loop stays as small as that of one round, and a lost executor
    costs the tasks that it ran, not the rounds before."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    _PATHS[back] = path
    return back


#: Folders of stored tables that are still in use.
_PATHS: weakref.WeakKeyDictionary[DataFrame, str] = weakref.WeakKeyDictionary()


def is_stored(df: DataFrame) -> bool:
    return df in _PATHS


def discard(*tables: DataFrame | None) -> None:
    """Delete stored tables that nothing reads any more, such as those of a loop's last round. Others are left alone."""
    for df in tables:
        if df is not None and (path := _PATHS.pop(df, None)):
            spark = df.sparkSession
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
