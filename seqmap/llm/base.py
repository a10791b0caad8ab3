"""What the operators of this subpackage share: shared-folder tables, column hygiene, Arrow text views."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import ship

#: White space of the contracts: blank and the five controls from tab to carriage return.
WHITE = " \t\n\x0b\x0c\r"
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (``spark.checkpoint.dir``); a local one only if it is unset and Spark runs locally."""
    ship(spark)
    told = spark.conf.get("spark.checkpoint.dir", None)
    if told:
        return told.rstrip("/")
    found = spark.sparkContext.getCheckpointDir()
    if found:
        return found.rstrip("/")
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


def forget(*tables: DataFrame) -> None:
    """Delete tables that ``settle`` wrote; what was made from them must be a written table itself by now."""
    for df in tables:
        for path in {name.rsplit("/", 1)[0] for name in df.inputFiles()}:
            at = df.sparkSession.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            if "/seqmap/" in path:
                at.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


#: Most bytes of an Arrow batch of texts; an executor and its Python workers hold a few such batches a task at once.
BATCH_BYTES, BATCH_KEY = "4m", "spark.sql.execution.arrow.maxBytesPerBatch"


def small_batches(spark: SparkSession) -> None:
    """Bound the batches that go to Python workers in this session, unless it has a bound of its own; results do not depend on them."""
    if spark.conf.get(BATCH_KEY, None) is None:
        spark.conf.set(BATCH_KEY, BATCH_BYTES)


#: Rows of narrow keys that a join may broadcast (under 64 MB); more are merged.
BROADCAST_ROWS = 1_000_000


def either_way(keys: DataFrame) -> DataFrame:
    """A written table of narrow keys, hinted to be broadcast if its count allows and else to be merged."""
    return F.broadcast(keys) if keys.count() <= BROADCAST_ROWS else keys.hint("merge")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(col: Column) -> Column:
    """Lower-case A-Z only.  The quick built-in serves texts without other letters; both ways agree there."""
    return F.when(F.octet_length(col) == F.char_length(col), F.lower(col)).otherwise(F.translate(col, UPPER, LOWER))


def once(df: DataFrame, **exprs: Column) -> DataFrame:
    """Add columns that are computed exactly once a row.

    A generator of one element stands between the expressions and their uses, so the
    optimizer cannot copy an expensive one into each lambda that refers to it.
    """
    packed = F.struct(*[e.alias(k) for k, e in exprs.items()])
    return df.select("*", F.inline(F.array(packed)))


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a string column and the n + 1 offsets of its rows; nulls are empty."""
    column = pc.fill_null(column, "").cast(pa.large_string())
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    _, offsets, data = column.buffers()
    ends = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[ends[0] : ends[-1]], ends - ends[0]


def slices(offsets: np.ndarray, most: int = 4 << 20):
    """Row ranges of at most ``most`` bytes, or of one row where that alone is longer."""
    start, n = 0, len(offsets) - 1
    while start < n:
        stop = max(start + 1, int(np.searchsorted(offsets, offsets[start] + most, "right")) - 1)
        yield start, min(stop, n)
        start = min(stop, n)


def cut_slices(raw: np.ndarray, offsets: np.ndarray, most: int = 256 << 10):
    """(first row, end row, bytes, offsets in them) of row ranges of at most ``most`` bytes; a longer row comes alone, in several parts."""
    for lo, hi in slices(offsets, most):
        at, stop = int(offsets[lo]), int(offsets[hi])
        if stop - at <= most:
            yield lo, hi, raw[at:stop].tobytes(), offsets[lo : hi + 1] - at
            continue
        while at < stop:
            end = min(stop, at + most)
            while end < stop and raw[end] & 0xC0 == 0x80:  # not inside a character
                end -= 1
            yield lo, hi, raw[at:end].tobytes(), np.array([0, end - at])
            at = end
