"""Sessions for tests and tools, and the shared scratch folder; library code takes the session it is given."""

from __future__ import annotations

import os
import tempfile
import uuid
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def local(cores: int = 4, shuffle: int = 8, memory: str = "8g") -> SparkSession:
    """A local session with UTC, adaptive execution and Arrow."""
    conf = {
        "spark.sql.shuffle.partitions": str(shuffle), "spark.sql.session.timeZone": "UTC", "spark.sql.adaptive.enabled": "true",
        "spark.sql.execution.arrow.pyspark.enabled": "true", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.driver.memory": memory,
    }
    spark = SparkSession.builder.master(f"local[{cores}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package also when the driver found it through sys.path alone."""
    root = str(Path(__file__).resolve().parents[1])
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(":"):
        env["PYTHONPATH"] = f"{root}:{env.get('PYTHONPATH', '')}".rstrip(":")


def scratch(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which all executors share; a folder of our own only where it is unset."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        found = os.path.join(tempfile.gettempdir(), "checkpoints")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def expire(spark: SparkSession, path: str) -> None:
    """Have path, which exists, deleted when the application ends."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(at)


def settle(df: DataFrame, packed: str | None = None) -> DataFrame:
    """Write df to the scratch folder and read it back, which ends its lineage; the files last as long as the application.

    packed: a compression other than Spark's default, for what is large and read seldom.
    """
    path = f"{scratch(df.sparkSession)}/settled-{uuid.uuid4().hex}"
    (df.write.option("compression", packed) if packed else df.write).parquet(path)
    expire(df.sparkSession, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def release(df: DataFrame) -> None:
    """Delete the files of a DataFrame that settle gave, which nothing may read any more."""
    files = df.inputFiles()
    if files:
        at = df.sparkSession._jvm.org.apache.hadoop.fs.Path(files[0]).getParent()
        at.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(at, True)
