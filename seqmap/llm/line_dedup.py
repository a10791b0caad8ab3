"""Line dedup over levelled sorted runs of line hashes.

Native DataFrame operations only.  A run is a table of line keys and the number of documents that hold them, bucketed
and sorted by key, one number of buckets for all; runs of a level are compacted into one of the next.  Each new batch is
shuffled by key once, merge-anti-joined with the runs, bucket by bucket, and then adds its own; the runs
themselves are never shuffled, neither for a batch nor for a compaction.

A line's key is the line without white space at its ends and with A-Z lower-cased; it travels
as two independent 64-bit hashes.

Edge cases: null and empty texts are one empty line; lines shorter than ``min_chars`` after
stripping are never dropped; rows that repeat a doc_id and text count as one document and each
keeps the same lines; a null doc_id is an id like any other, after all others; empty tables give empty results;
further columns of the input are carried untouched.
"""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import WHITE, ascii_lower, forget, fresh_path, once, settle

KEY = ["h1", "h2"]


def text_lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def line_key(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(WHITE)))


class LineRuns:
    """The levelled store.  ``levels[i]`` lists the tables of the sorted runs of level i; their files lie under ``path``."""

    def __init__(self, spark: SparkSession, path: str | None = None, fanout: int = 3):
        self.spark, self.path, self.fanout = spark, path or fresh_path(spark, "line_runs"), fanout
        self.buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.levels: list[list[str]] = []

    def _write(self, run: DataFrame, level: int) -> None:
        while len(self.levels) <= level:
            self.levels.append([])
        name = f"line_run_{uuid.uuid4().hex}"
        run.write.bucketBy(self.buckets, *KEY).sortBy(*KEY).option("compression", "zstd").option("path", f"{self.path}/{name}").saveAsTable(name)
        self.levels[level].append(name)
        if len(self.levels[level]) >= self.fanout:
            merged, self.levels[level] = self.levels[level], []
            self._write(self._sums(merged), level + 1)
            self._drop(merged)

    def _drop(self, names: list[str]) -> None:
        for name in names:
            forget(self.spark.table(name))
            self.spark.sql(f"DROP TABLE {name}")

    def _with(self, rows: DataFrame, names: list[str]) -> DataFrame:
        """``rows`` with ``held``: documents that hold the key by the runs ``names``."""
        for i, name in enumerate(names):
            rows = rows.join(self.spark.table(name).withColumnRenamed("n_docs", f"run_{i}").hint("merge"), KEY, "left")
        return rows.withColumn("held", reduce(lambda a, b: a + b, [F.coalesce(f"run_{i}", F.lit(0)) for i in range(len(names))], F.lit(0).cast("long")))

    def _sums(self, names: list[str]) -> DataFrame:
        """The runs' counts by key, each key by the first run that has it.

        Joins of equal buckets alone, no sum over a union: Spark 4.1 takes a union of bucketed tables for bucketed and then reads
        them unbucketed, which splits keys.
        """
        out = []
        for i, name in enumerate(names):
            own = self.spark.table(name)
            for other in names[:i]:
                own = own.join(self.spark.table(other).select(*KEY).hint("merge"), KEY, "left_anti")
            out.append(self._with(own, names[i + 1 :]).select(*KEY, (F.col("n_docs") + F.col("held")).alias("n_docs")))
        return reduce(DataFrame.unionByName, out) if out else self.spark.createDataFrame([], "h1 long, h2 long, n_docs long")

    def _names(self) -> list[str]:
        return [name for level in self.levels for name in level]

    def known(self, at_least: int = 1) -> DataFrame:
        """Keys that at least so many documents hold."""
        return self._sums(self._names()).filter(F.col("n_docs") >= at_least).select(*KEY)

    def fresh(self, batch: DataFrame, decided_at: int = 1) -> DataFrame:
        """The rows of ``batch`` whose key the runs hold for fewer than ``decided_at`` documents."""
        return self._with(batch, self._names()).filter(F.col("held") < decided_at).select(*batch.columns)

    def add(self, batch: DataFrame, decided_at: int = 1) -> None:
        """Add a batch's (h1, h2, n_docs), one row a key, less the keys already decided (``decided_at`` documents)."""
        self._write(self.fresh(batch, decided_at).select("h1", "h2", F.col("n_docs").cast("long").alias("n_docs")), 0)

    def close(self) -> None:
        """Forget the runs."""
        self._drop(self._names())
        self.levels = []


def _keyed(docs: DataFrame, min_chars: int) -> DataFrame:
    """(id, th, pos, h1, h2) of every line long enough to be dropped; th tells texts of one id apart."""
    lines = docs.select(
        F.col("doc_id").alias("id"), F.xxhash64("text").alias("th"),
        F.posexplode(F.transform(text_lines(F.col("text")), line_key)).alias("pos", "key"),
    ).filter(F.char_length("key") >= min_chars)
    return lines.select("id", "th", "pos", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(7), F.col("key")).alias("h2"))


def strip_lines(docs: DataFrame, dropped: DataFrame) -> DataFrame:
    """``docs`` packed in ``row`` with n_lines, n_dropped and ``kept`` text; ``dropped``: (id, th, drop array of places)."""
    d = dropped.select(F.col("id").alias("id_d"), F.col("th").alias("th_d"), "drop")
    packed = docs.select(F.struct("*").alias("row"), F.col("doc_id").alias("id"), F.xxhash64("text").alias("th"))
    # The same plan at every size: a small table of drops is not broadcast, so what is measured small holds large.
    joined = packed.join(d.hint("merge"), packed["id"].eqNullSafe(d["id_d"]) & (packed["th"] == d["th_d"]), "left")
    split = once(joined.select("row", "drop"), lines=text_lines(F.col("row.text")))
    places = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), F.col("drop"))
    kept = F.when(F.col("drop").isNull(), F.coalesce(F.col("row.text"), F.lit(""))).otherwise(
        F.array_join(F.transform(places, lambda i: F.element_at("lines", i + 1)), "\n")
    )
    return split.select(
        "row", F.size("lines").cast("long").alias("n_lines"), F.coalesce(F.size("drop"), F.lit(0)).cast("long").alias("n_dropped"), kept.alias("kept")
    )


def common_lines(docs: DataFrame, min_docs: int = 10, min_chars: int = 1, batches: int = 4, fanout: int = 3) -> DataFrame:
    """Drop every line whose key stands in at least ``min_docs`` documents: row, n_lines, n_dropped, kept.

    The table is taken in ``batches`` by a hash of the id; each adds its keys' document counts to the runs,
    less the keys that earlier batches have already decided.
    """
    spark = docs.sparkSession
    lines = settle(_keyed(docs, min_chars), "line_keys")
    # Two counts pre-aggregate before their shuffles, so a line of every document is no hot key.
    per_doc = lines.select("id", *KEY).distinct() if min_docs > 1 else lines
    batch = F.pmod(F.xxhash64("id", F.lit("batch")), F.lit(batches)).cast("int")
    counts = per_doc.groupBy(batch.alias("batch"), *KEY).agg(F.count("*").alias("n_docs"))
    path = fresh_path(spark, "line_counts")
    counts.write.option("compression", "zstd").partitionBy("batch").parquet(path)
    counts = spark.read.schema("h1 long, h2 long, n_docs long, batch int").parquet(path)
    runs = LineRuns(spark, fanout=fanout)
    for k in range(batches):
        runs.add(counts.filter(F.col("batch") == k).select(*KEY, "n_docs").repartition(runs.buckets, *KEY), decided_at=min_docs)
    hot = settle(runs.known(min_docs), "common_lines")
    runs.close()
    dropped = lines.join(hot, KEY, "left_semi").groupBy("id", "th").agg(F.sort_array(F.collect_set("pos")).alias("drop"))
    dropped = settle(dropped, "line_drops")
    forget(lines, counts)
    return strip_lines(docs, dropped)


def add_batch(docs: DataFrame, runs: LineRuns, min_chars: int = 1) -> DataFrame:
    """Incremental form: keep of each batch only the first holder of each line unknown to the runs, then add the batch.

    The first holder is the least (doc_id, text hash, place).  Returns row, n_lines, n_dropped, kept.
    """
    lines = settle(_keyed(docs, min_chars), "batch_lines")
    # A null id comes after all others.
    firsts = lines.groupBy(*KEY).agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "th", "pos")).alias("first"))
    firsts = settle(runs.fresh(firsts), "batch_firsts")
    kept = firsts.select(F.col("first.id").alias("ik"), F.col("first.th").alias("tk"), F.col("first.pos").alias("pk"))
    on = lines["id"].eqNullSafe(kept["ik"]) & (lines["th"] == kept["tk"]) & (lines["pos"] == kept["pk"])
    gone = lines.join(kept, on, "left_anti").groupBy("id", "th").agg(F.sort_array(F.collect_set("pos")).alias("drop"))
    out = strip_lines(docs, settle(gone, "batch_drops"))
    forget(lines)
    runs.add(firsts.select(*KEY, F.lit(1).cast("long").alias("n_docs")).repartition(runs.buckets, *KEY))
    return out


def keep_first_lines(docs: DataFrame, batches: int = 2, min_chars: int = 1, fanout: int = 3) -> DataFrame:
    """``docs``, each line kept in its first holder only, by (doc_id, text hash, place); rows that lose all their lines go.

    The batches are ranges of ascending ids (by approximate quantiles), so their number does not change what is first.
    """
    runs, out = LineRuns(docs.sparkSession, fanout=fanout), None
    cuts = docs.agg(F.percentile_approx(F.col("doc_id").cast("long"), [k / batches for k in range(1, batches)])).first()[0] if batches > 1 else []
    batch = reduce(lambda a, b: a + b, [(F.col("doc_id") > c).cast("int") for c in cuts or []], F.lit(0))
    batch = F.coalesce(batch, F.lit(batches - 1))
    for k in range(batches):
        kept = add_batch(docs.filter(batch == k), runs, min_chars)
        out = kept if out is None else out.unionByName(kept)
    runs.close()
    text = F.when(F.col("n_dropped") > 0, F.col("kept")).otherwise(F.col("row.text"))
    left = out.filter("n_dropped = 0 OR n_dropped < n_lines")
    return left.select(*[(text if c == "text" else F.col("row").getField(c)).alias(c) for c in docs.columns])
