"""Tables written to the folder all executors share: they cut lineage and outlive lost executors."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    own = spark.sparkContext._jsc.sc().getCheckpointDir()
    if own.isDefined():
        return own.get()
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    made = tempfile.mkdtemp(prefix="checkpoints-")  # one machine, and nothing names a folder
    spark.sparkContext.setCheckpointDir(made)
    return made


def new_path(spark: SparkSession, what: str) -> str:
    return os.path.join(shared_folder(spark), f"{what}-{uuid.uuid4().hex}")


def written(df: DataFrame, what: str = "table", *partition_by: str) -> DataFrame:
    path = new_path(df.sparkSession, what)
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    return df.sparkSession.read.parquet(path)
