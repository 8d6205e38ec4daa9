"""Tables written to the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


SHUFFLES_GO = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``, or a folder of our own where that is unset (tests)."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        path = "file://" + tempfile.mkdtemp(prefix="attrloom-")
        spark.conf.set("spark.checkpoint.dir", path)
    return path


def saved(df: DataFrame) -> DataFrame:
    """``df`` written as Parquet to the shared folder and read again: cuts lineage, survives lost executors."""
    path, conf = f"{shared_dir(df.sparkSession)}/t-{uuid.uuid4().hex}", df.sparkSession.conf
    was = conf.get(SHUFFLES_GO, "false")
    conf.set(SHUFFLES_GO, "true")  # the shuffles behind it, which no later plan reads, go when it is written
    try:
        df.write.parquet(path)
    finally:
        conf.set(SHUFFLES_GO, was)
    return df.sparkSession.read.schema(df.schema).parquet(path)
