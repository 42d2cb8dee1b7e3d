"""Where a pass's results are kept: the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir. Where none is set, a temporary folder in local mode, where driver and executors are one machine; on a cluster an error."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir is not set: it must name a folder that driver and executors share")
        found = f"file://{tempfile.mkdtemp(prefix='shared-')}"
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def materialize(df: DataFrame, mode: str = "parquet") -> DataFrame:
    """Fix a result and cut its lineage: as Parquet in the shared folder; or keep it on executors (recomputed if lost)."""
    if mode == "cache":
        return df.persist(StorageLevel.MEMORY_AND_DISK)
    spark = df.sparkSession
    if mode == "checkpoint":
        spark.sparkContext.setCheckpointDir(shared_folder(spark))
        return df.checkpoint()
    path = f"{shared_folder(spark)}/baskets/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
