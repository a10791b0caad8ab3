"""I-Match fingerprints over randomised subsets of a document-frequency band.

Native DataFrame operations only.  The lexicon holds the terms whose document frequency lies in a band of fixed shares of the
documents, hence whose inverse document frequency does.  A term in the band stands in at least ``low_share`` of the documents, so
the lexicon has at most (mean distinct terms a document) / ``low_share`` terms however many documents there are.  It is a written table
that is joined to the documents' terms: broadcast if its count allows, else merged.

Terms are 63-bit hashes.  A second, seeded hash deals the lexicon into ``DENSE`` random subsets (each term is in one) and into
``SPARSE`` thinner ones (each term is in one of them or, mostly, in none).  The subsets are the same for all documents and corpora.  A
document's distinct terms of a subset are sorted and hashed; a subset of which it has no term gives no entry.  Short texts have
their entries in the dense subsets; of long ones the thin subsets too hold only a few terms, so that an edit leaves some.

A document with few terms in the band, or with few for its length, also gets such entries (marked w) of all its distinct
terms.  So copies that are a large share of all documents, whose common terms are too frequent for the band, still match.

Edge cases: a null text counts as empty; an empty text has a fingerprint of its own, equal for all empty ones; equal
texts have equal fingerprints; rows that repeat doc_id and text are one document in the order of documents and each
appear in the result; a null doc_id comes last; of texts under one doc_id the order is that of their hashes; a single document is
its own next; an empty table gives an empty result; further columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .base import ascii_lower, either_way, once, settle

#: Random subsets that share out the lexicon, and thin ones that hold ``SPARSE`` in ``2 ** SPARSE_BITS`` of it.
DENSE, SPARSE, SPARSE_BITS = 64, 64, 10
SEED = 20
#: Band terms, and their share of all of a document's terms, below which all terms are used too.
FEW, FEW_SHARE = 4, 0.125
#: Thin subsets with a term of either text from which on they alone tell the likeness.
ENOUGH = 16
SPLIT = r"[\x20\x09-\x0D]+"
NONE = "none"


def term_hashes(text: Column) -> Column:
    """Distinct hashes of a text's words, A-Z lower-cased; the lowest bit is free."""
    words = F.split(ascii_lower(F.coalesce(text, F.lit(""))), SPLIT)
    return F.array_distinct(F.transform(F.filter(words, lambda w: w != ""), lambda w: F.xxhash64(w).bitwiseAND(F.lit(-2))))


def document_frequencies(docs: DataFrame) -> DataFrame:
    """(h, df): documents that hold each term; counted before the shuffle, so frequent terms are no hot keys."""
    return docs.select(F.explode(term_hashes(F.col("text"))).alias("h")).groupBy("h").agg(F.count("*").alias("df"))


def lexicon(docs: DataFrame, low_share: float = 0.005, high_share: float = 0.05) -> DataFrame:
    """(h): the terms that stand in ``low_share`` to ``high_share`` of the documents, and in two at least; a written table."""
    n = docs.count()
    low = max(2.0, low_share * n)
    df = document_frequencies(docs)
    return settle(df.filter((F.col("df") >= low) & (F.col("df") <= max(low, high_share * n))).select("h"), "lexicon")


def _subset(packed: Column) -> Column:
    return F.shiftrightunsigned(packed, 56)


def _hex(number: Column, digits: int) -> Column:
    return F.substring(F.lpad(F.lower(F.hex(number)), 16, "0"), 17 - digits, digits)


def with_entries(df: DataFrame, terms: str, out: str, mark: str) -> DataFrame:
    """``df`` with an array of entries of a column of distinct terms: ``mark``, two digits of the subset, six of the hash of its sorted terms."""
    # The subset above the term's first 56 bits: sorted, these lie subset by subset.
    packed = lambda subset, h: F.shiftleft(subset, 56).bitwiseOR(F.shiftrightunsigned(h, 8))
    dealt = lambda h: F.xxhash64(F.lit(SEED), h)
    dense = F.transform(terms, lambda h: packed(dealt(h).bitwiseAND(F.lit(DENSE - 1)), h))
    thin = lambda h: F.shiftright(dealt(h), 32).bitwiseAND(F.lit((1 << SPARSE_BITS) - 1))
    sparse = F.transform(F.filter(terms, lambda h: thin(h) < SPARSE), lambda h: packed(F.lit(DENSE) + thin(h), h))
    df = once(df, _packed=F.sort_array(F.concat(dense, sparse)))
    places = F.when(F.size("_packed") > 0, F.sequence(F.lit(0), F.size("_packed") - 1)).otherwise(F.array().cast("array<int>"))
    at = lambda i: F.get("_packed", i)
    df = once(df, _heads=F.filter(places, lambda i: (i == 0) | (_subset(at(i)) != _subset(at(i - 1)))))

    def entry(p: Column, j: Column) -> Column:
        own = F.slice("_packed", p + 1, F.coalesce(F.get("_heads", j + 1), F.size("_packed")) - p)
        return F.concat(F.lit(mark), _hex(_subset(at(p)), 2), _hex(F.xxhash64(own), 6))

    return once(df, **{out: F.transform("_heads", entry)}).drop("_heads", "_packed")


def fingerprint(df: DataFrame, terms: str, out: str) -> DataFrame:
    """``df`` with the fingerprint of a column of distinct term hashes, of which those of the lexicon have the lowest bit set."""
    bare = lambda h: h.bitwiseAND(F.lit(-2))
    df = once(df, _all=F.transform(terms, bare), _in=F.transform(F.filter(terms, lambda h: h.bitwiseAND(F.lit(1)) == 1), bare))
    few = (F.size("_in") < FEW) | (F.size("_in") < FEW_SHARE * F.size("_all"))
    df = once(df, _more=F.when(few, F.col("_all")).otherwise(F.array().cast("array<bigint>")))
    df = with_entries(with_entries(df, "_in", "_band", ""), "_more", "_whole", "w")
    # Only a text without a word has no entry.
    entries = F.when(F.size("_all") > 0, F.array_join(F.concat("_band", "_whole"), " "))
    return df.withColumn(out, F.coalesce(entries, F.lit(NONE))).drop("_all", "_in", "_more", "_band", "_whole")


def likeness(a: Column, b: Column) -> Column:
    """Share of the subsets of which either text has a term, in which both have the same hash: of the thin subsets if there are enough, else of all."""
    label = lambda e: F.substring(e, F.lit(1), F.char_length(e) - 6)
    thin = lambda e: F.substring(e, -8, 1) >= F.lit(f"{DENSE:02x}"[0])

    def met(x: Column, y: Column) -> tuple[Column, Column]:
        return F.size(F.array_intersect(x, y)), F.size(F.array_union(F.transform(x, label), F.transform(y, label)))

    x, y = F.split(a, " "), F.split(b, " ")
    (same, either), (thin_same, thin_either) = met(x, y), met(F.filter(x, thin), F.filter(y, thin))
    return F.when(thin_either >= ENOUGH, thin_same / thin_either).otherwise(same / either).cast("double")


KEY = ["kid", "kth"]
LAST = (1 << 63) - 1


def successors(keys: DataFrame) -> DataFrame:
    """``keys`` (kid, kth, id, n, rows) with the key of the document before in the order of descending id, and half of its length.

    Neighbours are found inside range partitions; only the partitions' last rows meet in one place.
    """
    order = [F.col("id").desc_nulls_last(), F.col("kth").asc()]
    ranged = keys.repartitionByRange(*order).withColumn("part", F.spark_partition_id())
    w = Window.partitionBy("part").orderBy(*order)
    me = F.struct(*KEY, "n")
    inner = settle(ranged.withColumns({"prev": F.lag(me).over(w), "last": F.lead("kth").over(w).isNull()}), "ordered_documents")
    edges = inner.filter("last").select("part", me.alias("end"))  # one row a range partition
    p = Window.orderBy("part")
    every = p.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    edges = edges.select("part", F.coalesce(F.lag("end").over(p), F.last("end").over(every)).alias("before"))
    joined = inner.join(F.broadcast(edges), "part").withColumn("prev", F.coalesce("prev", "before"))
    return joined.select(*KEY, "id", "n", "rows", F.col("prev.kid").alias("prev_kid"), F.col("prev.kth").alias("prev_kth"), F.floor(F.col("prev.n") / 2).cast("int").alias("lends"))


def fingerprint_edits(docs: DataFrame, low_share: float = 0.005, high_share: float = 0.05) -> DataFrame:
    """Fingerprints of all texts and of their edited texts, and how alike they and the next document's are."""
    # A document's key: its id (a null one has a place and hashes of its own) and its text's hash.
    th = F.when(F.col("doc_id").isNull(), F.xxhash64("text", F.lit(1))).otherwise(F.xxhash64("text"))
    keyed = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST)).alias("kid"), th.alias("kth"), F.col("doc_id").alias("id"), F.coalesce("text", F.lit("")).alias("text"))
    lex = lexicon(keyed, low_share, high_share)
    keys = keyed.select(*KEY, "id", F.char_length("text").alias("n")).groupBy(*KEY, "id", "n").agg(F.count("*").alias("rows"))
    order = settle(successors(keys), "document_order")
    texts = keyed.select(*KEY, "text").join(order.hint("merge"), KEY)
    if not order.filter("rows > 1").isEmpty():  # rows that repeat a key are one until the end
        texts = texts.dropDuplicates(KEY)
    # What a document lends to the one before it.
    lent = texts.select(F.col("prev_kid").alias("kid"), F.col("prev_kth").alias("kth"), F.expr("substring(text, 1, lends)").alias("lent"))
    kept = F.col("n") - F.floor(F.col("n") / 2).cast("int")
    both = texts.join(lent.hint("merge"), KEY).select(*KEY, "text", F.concat(F.substring(F.col("text"), F.lit(1), kept), F.col("lent")).alias("edited"))
    sides = F.array(F.struct(F.lit(0).alias("side"), term_hashes(F.col("text")).alias("terms")), F.struct(F.lit(1).alias("side"), term_hashes(F.col("edited")).alias("terms")))
    dealt = both.select(*KEY, F.sha2("edited", 256).alias("sha"), F.inline(sides)).select(*KEY, "side", "sha", F.posexplode_outer("terms").alias("at", "h"))
    # The digest travels with a document's first term only: these rows are many, and are kept narrow.
    dealt = dealt.select(*KEY, "side", F.when((F.col("side") == 0) & (F.coalesce("at", F.lit(0)) == 0), F.col("sha")).alias("sha"), "h")
    flagged = dealt.join(either_way(lex.select("h", F.lit(1).cast("long").alias("in_"))), "h", "left").select(*KEY, "side", "sha", F.col("h").bitwiseOR(F.coalesce("in_", F.lit(0).cast("long"))).alias("h"))
    found = flagged.groupBy(*KEY, "side").agg(F.collect_list("h").alias("terms"), F.max("sha").alias("sha"))
    prints = fingerprint(found, "terms", "fingerprint")
    side = lambda k: F.max(F.when(F.col("side") == k, F.col("fingerprint")))
    made = settle(prints.groupBy(*KEY).agg(F.max("sha").alias("sha"), side(0).alias("fingerprint"), side(1).alias("edited_fingerprint")), "fingerprints")
    placed = made.join(order.hint("merge"), KEY)
    following = placed.select(F.col("prev_kid").alias("kid"), F.col("prev_kth").alias("kth"), F.col("fingerprint").alias("next_fingerprint"))
    out = placed.join(following.hint("merge"), KEY).select(
        F.col("id").alias("doc_id"), F.col("n").cast("long").alias("n_chars"), F.col("sha").alias("edited_sha256"), "fingerprint", "edited_fingerprint",
        likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("near_edited"),
        likeness(F.col("fingerprint"), F.col("next_fingerprint")).alias("near_next"), "rows",
    )
    return out.select("*", F.explode(F.array_repeat(F.lit(0), F.col("rows").cast("int"))).alias("row_")).drop("rows", "row_")
