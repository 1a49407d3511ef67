"""Tables written in the folder that all executors share.

A written table cuts lineage: a lost executor costs no recomputation of what
stands before it, and the next plan starts from a scan with known sizes.
"""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The session's spark.checkpoint.dir. Only a local master may go without one: it gets a temporary folder, as in tests."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        if not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="octmat"))
    return sc.getCheckpointDir()


#: Paths written and not yet forgotten, by application.
_PATHS: dict[str, list[str]] = {}


def _paths(spark: SparkSession) -> list[str]:
    return _PATHS.setdefault(spark.sparkContext.applicationId, [])


def _delete(spark: SparkSession, paths: list[str]) -> int:
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    for name in paths:
        path = jvm.org.apache.hadoop.fs.Path(name)
        path.getFileSystem(conf).delete(path, True)
        _paths(spark).remove(name)
    return len(paths)


def forget(spark: SparkSession) -> int:
    """Deletes what this application has written so far; only when no result that reads it is still wanted."""
    return _delete(spark, list(_paths(spark)))


def settled(df: DataFrame, name: str, since: int) -> DataFrame:
    """``df`` as a written table, and without the tables on which it stood: those written after the first ``since``."""
    out = written(df, name)
    spark = df.sparkSession
    _delete(spark, _paths(spark)[since:-1])
    return out


def count_written(spark: SparkSession) -> int:
    return len(_paths(spark))


def new_path(spark: SparkSession, name: str) -> str:
    """A path in the shared folder, which ``forget`` deletes."""
    path = f"{shared_dir(spark)}/octmat-{name}-{uuid.uuid4().hex}"
    _paths(spark).append(path)
    return path


def written(df: DataFrame, name: str = "step", by: str | None = None) -> DataFrame:
    """``df`` as a Parquet table in the shared folder, read back with its own schema; ``by`` gives each value of that column a directory."""
    path = new_path(df.sparkSession, name)
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
