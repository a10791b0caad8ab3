"""Streaming forms of mapping and of event windows, each with a batch twin for its SQL.

The given events are the arrivals.  Runs end when what is there has been read (``availableNow``); results go to the
shared folder, so the returned frame is a plain table.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import index, mapper
from ..sources import tables as T
from ..store import shared_dir

QUERIES: dict = {}
SQL: dict[str, str] = {}


def _folder(spark: SparkSession) -> str:
    """A fresh folder in the shared one."""
    return f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"


def streamed(spark: SparkSession, d: str, name: str) -> DataFrame:
    """A table of the folder as a stream, be it one file or a folder of files.

    The stream's path is a pattern that the table alone matches, as Spark takes a path without one for a folder.
    """
    return spark.readStream.schema(T.table(spark, d, name).schema).parquet(f"{d}/[{name[0]}]{name[1:]}.parquet")


def arrivals(spark: SparkSession, d: str) -> DataFrame:
    """events as a stream with ``ts`` as a timestamp (watermarks need one)."""
    return streamed(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def finished(df: DataFrame, mode: str = "append", each=None) -> DataFrame:
    """Run a stream over what is there and read what it wrote; ``each`` maps every micro-batch.

    A batch writes to a folder of its own number, so that a replay after a failure takes the place of what the first try left.
    """
    spark = df.sparkSession
    out = _folder(spark)
    if each is None and mode == "append":
        writer = df.writeStream.format("parquet").option("path", f"{out}/rows").outputMode(mode)
    else:
        where = (lambda n: f"{out}/rows") if mode == "complete" else (lambda n: f"{out}/rows/batch={n}")
        write = lambda b, n: (each(b) if each else b).write.mode("overwrite").parquet(where(n))
        writer = df.writeStream.foreachBatch(write).outputMode(mode)
    writer.option("checkpointLocation", f"{out}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{out}/rows")


def query(sql: str):
    def add(f):
        QUERIES[f.__name__], SQL[f.__name__] = f, sql
        return f

    return add


@query("SELECT date_trunc('hour', ts) AS start, event_type, count(*)::BIGINT AS n FROM events GROUP BY ALL")
def stream_tumbling(spark: SparkSession, d: str) -> DataFrame:
    w = arrivals(spark, d).groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return finished(w, "complete").select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("SELECT time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE * s AS start, count(*)::BIGINT AS n FROM events, range(0, 2) t(s) GROUP BY ALL")
def stream_sliding(spark: SparkSession, d: str) -> DataFrame:
    w = arrivals(spark, d).groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return finished(w, "complete").select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT user_id, min(ts) AS start, count(*)::BIGINT AS n FROM (SELECT user_id, ts, sum(f) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS f FROM events)) GROUP BY user_id, g")
def stream_sessions(spark: SparkSession, d: str) -> DataFrame:
    s = arrivals(spark, d).groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return finished(s, "complete").select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT count(DISTINCT event_id)::BIGINT AS n FROM events")
def stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    """Arrivals that come twice are counted once within the watermark."""
    a = arrivals(spark, d)
    twice = a.unionByName(a).withWatermark("ts", "2 hours").dropDuplicatesWithinWatermark(["event_id"])
    return finished(twice.select("event_id")).agg(F.count("*").alias("n"))


@query("SELECT user_id, count(*)::BIGINT AS pairs FROM (SELECT a.user_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 3 HOUR) GROUP BY user_id")
def stream_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Two streams paired within three hours; state is dropped behind the watermark."""
    a = arrivals(spark, d).filter("event_type = 'view'").select("user_id", F.col("ts").alias("t1")).withWatermark("t1", "30 days")
    b = arrivals(spark, d).filter("event_type = 'purchase'").select(F.col("user_id").alias("u"), F.col("ts").alias("t2")).withWatermark("t2", "30 days")
    j = a.join(b, F.expr("user_id = u AND t2 > t1 AND t2 <= t1 + interval 3 hours"))
    return finished(j.select("user_id")).groupBy("user_id").agg(F.count("*").alias("pairs"))


def _streamed_sql() -> str:
    from ..plans.core_queries import EDIT

    return f"{EDIT}, o AS (SELECT read_id, row_number() OVER (ORDER BY read_id) - 1 AS n FROM reads), a AS (SELECT o.read_id, count(*) AS arrivals FROM events JOIN o ON event_id % (SELECT count(*) FROM reads) = o.n GROUP BY ALL) SELECT a.read_id, a.arrivals::BIGINT AS arrivals, count(s.pos)::BIGINT AS n_starts FROM a LEFT JOIN starts s USING (read_id) GROUP BY ALL"


def stream_map_reads(spark: SparkSession, d: str) -> DataFrame:
    """Reads arrive with the events and are mapped micro-batch by micro-batch against one index."""
    reads, ref = T.real_reads(spark, d), T.reference(spark, d)
    ordered = sorted((r["read_id"], r["seq"]) for r in reads.collect())  # the benchmark's windows, a stated set
    numbered = spark.createDataFrame([(i, a, s) for i, (a, s) in enumerate(ordered)], "n long, read_id long, seq string")
    ix, cfg = index.stored(ref, d, 10), mapper.Config(starts="all")

    def each(batch: DataFrame) -> DataFrame:
        came = batch.groupBy((F.col("event_id") % len(ordered)).alias("n")).agg(F.count("*").alias("arrivals")).join(numbered, "n")
        found = mapper.map_reads(came.select("read_id", "seq"), ref, ix, cfg).groupBy("read_id").agg(F.count("*").alias("n_starts"))
        return came.select("read_id", "arrivals").join(found, "read_id", "left").na.fill({"n_starts": 0})

    out = finished(arrivals(spark, d).select("event_id"), "append", each)
    return out.groupBy("read_id").agg(F.sum("arrivals").alias("arrivals"), F.max("n_starts").alias("n_starts"))


QUERIES["stream_map_reads"], SQL["stream_map_reads"] = stream_map_reads, _streamed_sql()


@query("SELECT count(*)::BIGINT AS on_time, (SELECT count(*) FROM events WHERE ts < (SELECT max(ts) FROM events) - INTERVAL 10 DAY)::BIGINT AS late FROM events WHERE ts >= (SELECT max(ts) FROM events) - INTERVAL 10 DAY")
def stream_late_data(spark: SparkSession, d: str) -> DataFrame:
    """The newest ten days come first; what comes after them is behind the watermark, and the state drops it.

    A batch is held against the watermark that stood when the one before it began, so a repeated arrival comes between.
    """
    events = T.table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    newest = events.agg(F.max("ts")).first()[0]
    fresh = events.filter(F.col("ts") >= F.lit(newest) - F.expr("interval 10 days"))
    late = events.filter(F.col("ts") < F.lit(newest) - F.expr("interval 10 days"))
    folder = _folder(spark)
    for n, part in enumerate((fresh, fresh.limit(1), late)):
        part.select("event_id", "ts").coalesce(1).write.parquet(f"{folder}/in/part={n}")
    stream = spark.readStream.schema("event_id long, ts timestamp").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(f"{folder}/in")
    kept = stream.withWatermark("ts", "10 days").dropDuplicates(["event_id", "ts"]).select("event_id")
    return finished(kept).agg(F.count("*").alias("on_time")).withColumn("late", F.lit(events.count()) - F.col("on_time"))


@query("")
def stream_index(spark: SparkSession, d: str) -> DataFrame:
    """Documents arrive as a stream; each micro-batch adds its postings and its frequencies, which are summed when read."""
    from ..functions import encode

    docs = streamed(spark, d, "documents")
    ref = docs.select(F.col("doc_id").alias("ref_id"), encode.dna4(F.col("text")).alias("seq")).filter("seq <> ''")
    grown = finished(ref, "append", lambda batch: encode.count_grams(batch, "seq", 8))
    return grown.groupBy("gram").agg(F.sum("freq").alias("freq")).select(encode.gram_text(F.col("gram"), 8).alias("gram"), "freq")


def _index_sql() -> str:
    from ..plans.core_queries import REF, _post

    return f"WITH {REF}, {_post(8)} SELECT gram, count(*)::BIGINT AS freq FROM post GROUP BY gram"


SQL["stream_index"] = _index_sql()
