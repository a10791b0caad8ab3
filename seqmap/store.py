"""Tables in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .session import ship

#: Rows of narrow keys that a join may broadcast (under 64 MB); more are merged.
BROADCAST_ROWS = 1_000_000


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; a local one only where that is unset and Spark runs locally."""
    ship(spark)
    told = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if told:
        return told.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    spark.sparkContext.setCheckpointDir(made := tempfile.mkdtemp(prefix="seqmap-"))
    return made


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/seqmap/{uuid.uuid4().hex}/{name}"


def settle(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as a table in the shared folder and read it again: cuts the lineage and survives lost executors."""
    path = fresh_path(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def either_way(keys: DataFrame) -> DataFrame:
    """A written table of narrow rows, hinted to be broadcast if its count allows and else to be merged."""
    return F.broadcast(keys) if keys.count() <= BROADCAST_ROWS else keys.hint("merge")


def bucketed(df: DataFrame, path: str, keys: list[str], order: list[str], buckets: int) -> DataFrame:
    """Write ``df`` bucketed by ``keys`` and sorted by ``order`` under ``path``, and read it as such."""
    df.repartition(buckets, *keys).write.option("compression", "zstd").bucketBy(buckets, *keys).sortBy(*order).option("path", path).saveAsTable(name := f"seqmap_{uuid.uuid4().hex}")
    return df.sparkSession.table(name)


def attach(spark: SparkSession, path: str, schema: str, keys: list[str], order: list[str], buckets: int) -> DataFrame:
    """A table that ``bucketed`` wrote, from another session."""
    name = f"seqmap_{uuid.uuid4().hex}"
    spark.sql(f"CREATE TABLE {name} ({schema}) USING parquet CLUSTERED BY ({', '.join(keys)}) SORTED BY ({', '.join(order)}) INTO {buckets} BUCKETS LOCATION '{path}'")
    return spark.table(name)


def folder_size(spark: SparkSession, path: str) -> tuple[int, int]:
    """(bytes, files) under a path of any store that Spark reaches."""
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    told = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(at)
    return told.getLength(), told.getFileCount()
