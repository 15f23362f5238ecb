"""Tables written once to the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The session's checkpoint folder; on one machine, where none is set, a temporary one."""
    known = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not known:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir names no folder that driver and executors share")
        known = tempfile.mkdtemp(prefix="linechart-")
        spark.sparkContext.setCheckpointDir(known)
    return known.rstrip("/")


def stored(df: DataFrame, *parts: str) -> DataFrame:
    """``df`` written as Parquet, by folders of the columns ``parts``, and read back: evaluated once, short lineage."""
    path = f"{shared_folder(df.sparkSession)}/table-{uuid.uuid4().hex}"
    schema = df.schema
    writer = df.write.partitionBy(*parts) if parts else df.write
    writer.parquet(path)
    return df.sparkSession.read.schema(schema).parquet(path).select(*df.columns)
