"""Cutting the lineage of loops by a reliable checkpoint in the folder that the session names."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir or set on the context.  A folder of this machine is taken only where the
    session is local and names none; on a cluster other machines could not read it."""
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    at = spark.conf.get("spark.checkpoint.dir", None) or (held.get() if held.isDefined() else None)
    if not at:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        at = "/tmp/checkpoints"
    if not held.isDefined():
        spark.sparkContext.setCheckpointDir(at)
    return at


def cut(df: DataFrame) -> DataFrame:
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """``df`` as a Parquet table in the shared folder.  It cuts lineage as ``cut`` does; a checkpoint holds rows as they are in
    memory, a table of packed graphs takes a small part of that and is read by column."""
    at = f"{shared_dir(df.sparkSession).rstrip('/')}/graphs-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(at)
    return df.sparkSession.read.schema(df.schema).parquet(at)
