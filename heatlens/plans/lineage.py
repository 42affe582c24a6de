"""Cuts lineage through the cluster's shared folder."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def work_dir(spark: SparkSession) -> str:
    """A new folder under the cluster's shared checkpoint folder; a local run, as in tests, gets a temporary one where none is set."""
    top = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not top:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        import tempfile

        top = tempfile.mkdtemp(prefix="heatlens-")
        spark.sparkContext.setCheckpointDir(top)
    return f"{top.rstrip('/')}/heatlens-{uuid.uuid4().hex}"


def stored(df: DataFrame) -> DataFrame:
    """The rows as Parquet under the shared folder, read again."""
    path = work_dir(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
