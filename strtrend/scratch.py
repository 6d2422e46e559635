"""Tables that a query keeps for itself while it runs."""

from __future__ import annotations

import tempfile
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only a session on one machine may do without it."""
    sc = spark.sparkContext
    where = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if where is None:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = "file://" + tempfile.mkdtemp(prefix="strtrend-")
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(where)
    return where


def folder(spark: SparkSession, name: str) -> str:
    """A new folder of that name in the shared one."""
    return f"{shared_dir(spark)}/strtrend-{name}-{uuid4().hex}"


def written(df: DataFrame) -> DataFrame:
    """df, computed once and read from a table in the shared folder wherever it is used."""
    path = folder(df.sparkSession, "table")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
