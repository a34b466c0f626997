"""Stage boundaries: narrow tables written once to the folder that all executors share."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame

FREED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def stored(df: DataFrame, free: bool = False) -> DataFrame:
    """df written as a table under spark.checkpoint.dir and read back: what follows may read it several times, and a lost
    executor costs no more than its own tasks. Where that setting is unset a local master gets a local folder; on a
    cluster there is none that all could read. Removed when the driver's JVM ends. free: the shuffles that made it are deleted as
    soon as it is written."""
    spark = df.sparkSession
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    base = base or "file://" + os.path.join(tempfile.gettempdir(), "fardep-shared")
    path = f"{base.rstrip('/')}/stage-{uuid.uuid4().hex}"
    before = spark.conf.get(FREED)
    spark.conf.set(FREED, "true" if free else before)
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(FREED, before)
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    return spark.read.schema(df.schema).parquet(path)
