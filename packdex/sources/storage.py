"""Where intermediate tables go: the folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_LOCAL: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; in local mode without one, a temporary folder that goes with the process."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if not named and held.isDefined():
        return held.get().rstrip("/")
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        if not _LOCAL:
            _LOCAL.append(tempfile.mkdtemp(prefix="packdex-"))
            atexit.register(shutil.rmtree, _LOCAL[0], ignore_errors=True)
        named = "file://" + _LOCAL[0]
    if not held.isDefined():
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def fresh_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


def kept(df: DataFrame, what: str) -> DataFrame:
    """``df`` written once as Parquet in the shared folder and read again, so that it is cut from its lineage."""
    path = fresh_path(df.sparkSession, what)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def exists(spark: SparkSession, path: str) -> bool:
    """Whether a folder is there, on any file system that Spark knows."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at)


#: Paths of staging tables by session, name, folder of tables and collection.
_ONCE: dict[tuple, tuple[str, DataFrame]] = {}


def once(spark: SparkSession, what: str, sf_dir: str, kind: str, build) -> DataFrame:
    """A staging table of a collection, written by the first query of a session that needs it and read by the others."""
    key = (spark.sparkContext.applicationId, what, sf_dir, kind)
    if key not in _ONCE or not exists(spark, _ONCE[key][0]):
        path, df = fresh_path(spark, f"{what}-{kind}"), build()
        df.write.option("compression", "zstd").parquet(path)
        _ONCE[key] = path, spark.read.schema(df.schema).parquet(path)
    return _ONCE[key][1]
