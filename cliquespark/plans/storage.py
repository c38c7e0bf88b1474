"""Durable hand-offs between jobs, and checked broadcasts."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A table is broadcast only when its counted rows times their width stay under this many bytes.
BROADCAST_BYTES = 64 << 20


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir; in local mode without one, a temporary folder of this machine."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("spark.checkpoint.dir has to name a folder that all executors share")
        root = getattr(shared_folder, "local", None) or tempfile.mkdtemp(prefix="cliques-")
        shared_folder.local = root
    return root.rstrip("/")


def fresh_path(spark: SparkSession, what: str) -> str:
    return f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex[:12]}"


def stored(df: DataFrame, what: str, path: str | None = None, partition_by: tuple[str, ...] = ()) -> DataFrame:
    """Write df as Parquet and read it again: the restart point between two jobs; it survives lost executors and cuts the lineage."""
    spark = df.sparkSession
    path = path or fresh_path(spark, what)
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    return spark.read.parquet(path) if partition_by else spark.read.schema(df.schema).parquet(path)


def small_enough(df: DataFrame, row_bytes: int) -> bool:
    return df.count() * row_bytes <= BROADCAST_BYTES


def hinted(df: DataFrame, row_bytes: int) -> DataFrame:
    """df with a broadcast hint if its counted size allows; else unchanged, and the join shuffles."""
    return F.broadcast(df) if small_enough(df, row_bytes) else df
