"""References and reads on the given tables, and text formats in and out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.encode import dna4, encoded_rows, fold


#: Columns that the methods read, by table; a table may have more.
SCHEMAS = {
    "documents": {"doc_id": "bigint", "text": "string"}, "benchmark": {"item_id": "bigint", "text": "string"}, "pages": {"page_id": "bigint", "html": "string"},
    "conversations": {"conv_id": "bigint", "turn": "bigint", "role": "string", "text": "string"}, "labels": {"doc_id": "bigint", "quality": "int"}, "events": {"event_id": "bigint", "user_id": "bigint"},
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of the folder; one whose columns are not those that the methods read is refused by name."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    found = dict(df.dtypes)
    wrong = {c: found.get(c) for c, kind in SCHEMAS.get(name, {}).items() if found.get(c) not in (kind, "int" if kind == "bigint" else kind, "bigint" if kind == "int" else kind)}
    if wrong:
        raise ValueError(f"{name}: columns of other types or missing: {wrong}")
    return df


def _encoded(text, alphabet: str):
    return dna4(text) if alphabet == "dna4" else fold(text)


def reference(spark: SparkSession, sf_dir: str, alphabet: str = "dna4") -> DataFrame:
    """documents as contigs (ref_id, seq); null and empty texts have no contig."""
    return encoded_rows(table(spark, sf_dir, "documents").withColumnRenamed("doc_id", "ref_id"), "ref_id", "text", alphabet)


def page_text(html):
    """Text of a web page: scripts, styles, comments and tags dropped."""
    return F.regexp_replace(F.regexp_replace(html, "(?s)<(script|style)[^>]*>.*?</(script|style)>|<!--.*?-->", " "), "<[^>]*>", " ")


def page_reference(spark: SparkSession, sf_dir: str, alphabet: str = "dna4") -> DataFrame:
    pages = table(spark, sf_dir, "pages").select(F.col("page_id").alias("ref_id"), _encoded(page_text(F.col("html")), alphabet).alias("seq"))
    return pages.filter("seq <> ''")


def real_reads(spark: SparkSession, sf_dir: str, length: int = 100, stride: int | None = None, alphabet: str = "dna4") -> DataFrame:
    """(read_id, seq): windows of the benchmark passages, item * 1000 + window."""
    stride = stride or length // 2
    items = table(spark, sf_dir, "benchmark").select("item_id", _encoded(F.col("text"), alphabet).alias("t"))
    places = F.sequence(F.lit(0), F.floor((F.char_length("t") - length) / stride).cast("int"))
    cut = items.filter(F.char_length("t") >= length).select("item_id", "t", F.explode(places).alias("w"))
    return cut.select((F.col("item_id") * 1000 + F.col("w")).alias("read_id"), F.substring(F.col("t"), F.col("w") * stride + 1, F.lit(length)).alias("seq"))


def simulated_reads(ref: DataFrame, length: int, edits: int, every: int = 1, alphabet: str = "dna4") -> DataFrame:
    """(read_id, seq, origin_ref, origin_pos, n_edits): parts of every ``every``-th contig with planted edits, by arithmetic alone.

    The place is (7919 id) mod (contig - length - edits + 1), the number of edits (id div ``every``) mod (edits + 1); edit j stands at place
    (j + 1) * length / (edits + 2) and is in turn a substitution, a deletion and an insertion.
    """
    room = F.char_length("seq") - length - edits
    base = ref.filter((F.col("ref_id") % every == 0) & (room >= 0)).select(
        F.col("ref_id").alias("read_id"), "seq", F.pmod(F.col("ref_id") * 7919, room + 1).cast("int").alias("origin_pos"), F.pmod(F.floor(F.col("ref_id") / every), F.lit(edits + 1)).cast("int").alias("n_edits")
    )
    read = F.substring(F.col("seq"), F.col("origin_pos") + 1, F.lit(length + edits))
    if alphabet == "dna4":
        turned = lambda x: F.translate(x, "ACGT", "CGTA")
    else:
        turned = lambda x: F.translate(x, "abcdefghijklmnopqrstuvwxyz", "bcdefghijklmnopqrstuvwxyza")

    def edited(acc, j):
        at = F.floor((j + 1) * length / (edits + 2)).cast("int")
        head, symbol, tail = F.substring(acc, F.lit(1), at), F.substring(acc, at + 1, F.lit(1)), F.substring(acc, at + 2, F.lit(length * 2))
        new = F.when(j % 3 == 0, F.concat(head, turned(symbol), tail)).when(j % 3 == 1, F.concat(head, tail)).otherwise(F.concat(head, symbol, turned(symbol), tail))
        return F.when(F.col("n_edits") > j, new).otherwise(acc)

    # A fold, not nested columns: each of those would repeat the one before several times.
    if edits:
        read = F.aggregate(F.sequence(F.lit(0), F.lit(edits - 1)), read, edited)
    return base.select("read_id", F.substring(read, F.lit(1), F.lit(length)).alias("seq"), F.col("read_id").alias("origin_ref"), "origin_pos", "n_edits")


def noise_reads(spark: SparkSession, sf_dir: str, length: int = 100, alphabet: str = "dna4") -> DataFrame:
    """First symbols of users' turns: reads that should not map."""
    turns = table(spark, sf_dir, "conversations").filter("role = 'user'").select((F.col("conv_id") * 1000 + F.col("turn") + 10**9).alias("read_id"), _encoded(F.col("text"), alphabet).alias("t"))
    return turns.filter(F.char_length("t") >= length).select("read_id", F.substring("t", 1, length).alias("seq"))


def fragments(ref: DataFrame, length: int = 100, low: int = 110, high: int = 290, every: int = 1) -> DataFrame:
    """(frag_id, mate, seq, origin_ref, origin_pos): two windows of a contig; every fifth fragment is a decoy out of range."""
    gap = F.when(F.pmod(F.floor(F.col("ref_id") / every), F.lit(5)) == 4, F.lit(high + 110)).otherwise(F.lit(low) + F.pmod(F.col("ref_id") * 31, F.lit(high - low + 1))).cast("int")
    room = F.char_length("seq") - (high + 110 + length)
    base = ref.filter((F.col("ref_id") % every == 0) & (room >= 0)).select("ref_id", "seq", F.pmod(F.col("ref_id") * 7919, room + 1).cast("int").alias("p"), gap.alias("gap"))
    mates = base.select("ref_id", "seq", F.explode(F.array(F.struct(F.lit(1).alias("mate"), F.col("p").alias("at")), F.struct(F.lit(2).alias("mate"), (F.col("p") + F.col("gap")).alias("at")))).alias("m"))
    return mates.select(F.col("ref_id").alias("frag_id"), F.col("m.mate").alias("mate"), F.substring(F.col("seq"), F.col("m.at") + 1, F.lit(length)).alias("seq"), F.col("ref_id").alias("origin_ref"), F.col("m.at").alias("origin_pos"))


def read_fasta(spark: SparkSession, path: str) -> DataFrame:
    """(name, seq) of FASTA files: records are split at their header sign, so files split over tasks."""
    rows = spark.read.text(path, lineSep="\n>").filter("trim(value) <> ''")
    lines = F.split(F.regexp_replace("value", "^>", ""), "\n")
    return rows.select(F.get(lines, F.lit(0)).alias("name"), F.upper(F.array_join(F.slice(lines, 2, F.size(lines)), "")).alias("seq"))


def write_fasta(rows: DataFrame, path: str) -> None:
    rows.select(F.concat(F.lit(">"), F.col("name"), F.lit("\n"), F.col("seq")).alias("value")).write.mode("overwrite").text(path)


def read_fastq(spark: SparkSession, path: str) -> DataFrame:
    """(name, seq, quality) of four-line FASTQ records.

    Files are split at lines that begin with a header's sign.  A quality line may begin with it too; such a piece has no ``+`` line
    of its own and goes back to the piece before it, which lacks its quality.
    """
    rows = spark.read.text(path, lineSep="\n@").select(F.regexp_replace("value", "^@", "").alias("v"), F.col("_metadata.file_path").alias("file"), F.monotonically_increasing_id().alias("at")).filter("trim(v) <> ''")
    lines = F.split(F.rtrim("v", F.lit("\n")), "\n")
    whole = rows.withColumn("lines", lines).withColumn("head", (F.size("lines") >= 3) & (F.get("lines", F.lit(2)).startswith("+")))
    nxt = Window.partitionBy("file", F.spark_partition_id()).orderBy("at")
    joined = whole.withColumns({"next": F.lead("lines").over(nxt), "next_head": F.lead("head").over(nxt)}).filter("head")
    quality = F.when(F.size("lines") >= 4, F.get("lines", F.lit(3))).when(~F.col("next_head"), F.concat(F.lit("@"), F.get("next", F.lit(0)))).otherwise(F.lit(""))
    return joined.select(F.get("lines", F.lit(0)).alias("name"), F.get("lines", F.lit(1)).alias("seq"), quality.alias("quality"))


def read_csv(spark: SparkSession, path: str, alphabet: str = "dna4") -> DataFrame:
    """(read_id, seq) of CSV files with a header and these columns; the text is encoded."""
    rows = spark.read.schema("read_id long, seq string").option("header", True).csv(path)
    return rows.select("read_id", _encoded(F.col("seq"), alphabet).alias("seq"))


def read_json(spark: SparkSession, path: str, alphabet: str = "dna4") -> DataFrame:
    """(read_id, seq) of JSON lines; lines that do not parse are dropped."""
    rows = spark.read.schema("read_id long, seq string, bad string").option("columnNameOfCorruptRecord", "bad").json(path)
    return rows.filter("read_id IS NOT NULL").select("read_id", _encoded(F.col("seq"), alphabet).alias("seq"))


def write_mappings(mappings: DataFrame, path: str, form: str = "parquet", by: str | None = None) -> None:
    """Mappings as parquet, json or tab-separated text (``tsv``), parted by a column if told."""
    out = mappings.write.mode("overwrite")
    out = out.partitionBy(by) if by else out
    out.option("header", True).option("sep", "\t").csv(path) if form == "tsv" else out.format(form).save(path)


def write_fastq(rows: DataFrame, path: str) -> None:
    rows.select(F.concat(F.lit("@"), F.col("name"), F.lit("\n"), F.col("seq"), F.lit("\n+\n"), F.col("quality")).alias("value")).write.mode("overwrite").text(path)


def sam_lines(mappings: DataFrame, reads: DataFrame, ref: DataFrame) -> DataFrame:
    """SAM records of mappings, with CIGAR; positions are from 1."""
    import pyarrow as pa

    from ..operators.verify import cigar
    from ..session import ship

    ship(mappings.sparkSession)
    joined = mappings.join(reads.select("read_id", F.col("seq").alias("read")), "read_id").join(ref.select("ref_id", "seq"), "ref_id").select(
        "read_id", "ref_id", "pos", "dist", "read", F.substring(F.col("seq"), F.col("pos") + 1, F.col("end_pos") - F.col("pos")).alias("part")
    )

    def run(batches):
        for batch in batches:
            r, f, p, d, read, part = (batch.column(i).to_pylist() for i in range(6))
            out = [f"{a}\t0\t{b}\t{c + 1}\t255\t{cigar(x, y)}\t*\t0\t0\t{x}\t*\tNM:i:{e}" for a, b, c, e, x, y in zip(r, f, p, d, read, part)]
            yield pa.RecordBatch.from_arrays([pa.array(r, pa.int64()), pa.array(out, pa.string())], ["read_id", "value"])

    return joined.mapInArrow(run, "read_id long, value string")


def write_sam(mappings: DataFrame, reads: DataFrame, ref: DataFrame, path: str) -> None:
    sam_lines(mappings, reads, ref).select("value").write.mode("overwrite").text(path)
