"""Tables written once to the folder that all executors share, and read again from there."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder that all executors share (a temporary one only on one machine)."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        named = sc.getConf().get("spark.checkpoint.dir")
        if not named and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="celldex-checkpoint-"))
        where = sc._jvm.org.apache.hadoop.fs.Path(sc._jsc.sc().getCheckpointDir().get())
        where.getFileSystem(sc._jsc.hadoopConfiguration()).deleteOnExit(where)
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def kept(df: DataFrame) -> DataFrame:
    """df written as columns, so that it is made once, and Spark plans with its true size."""
    path = f"{shared_dir(df.sparkSession)}/kept-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
