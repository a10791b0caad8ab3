"""Language identification: multinomial naive Bayes over hashed character n-grams.

Characters are code points.  Letters (and the marks on them) are lower-cased, every stretch of anything else is one blank, and the
n-grams of one to three such characters are hashed to buckets.  Fitting counts n-grams by language over the labelled rows (all of
them, or a bounded hash sample of ``max_fit_rows`` documents); what meets on the driver is one count row a language, so
its size is languages times buckets whatever the corpus.  The log-probability matrix is broadcast and documents are scored in
sparse batches: hashed n-grams are gathered from the matrix and summed by document.

Texts are taken in slices of 256 KiB, of which working memory is a small multiple; a single text that is longer is cut from its
own start on, so its result depends on itself alone (the two or three n-grams across each cut are not counted).

Edge cases: a null text, or one without a letter, is ``und`` with score 0; without any labelled row all documents are
``und``; ties go to the first language by code point; a null doc_id is never held out; rows are scored each by itself, so
repeated rows agree; all columns are carried by ``predict`` and none but the text is read.
"""

from __future__ import annotations

import unicodedata
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import cut_slices, small_batches, utf8

ORDERS = (1, 2, 3)
BITS = 16
UND = "und"
BLANK = 32
#: Code points of the first two planes; those behind them are told apart one by one.
TABLE = 0x20000


def held_out(doc_id: Column) -> Column:
    """The held-out third: crc32 of the id as text leaves 1 modulo 3; a null id is not of it."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def _class(c: int) -> int:
    x = chr(c)
    if unicodedata.category(x)[0] not in "LM":
        return BLANK
    low = x.lower()
    return ord(low) if len(low) == 1 else c


@lru_cache(1)
def tables() -> tuple[np.ndarray, np.ndarray]:
    """By code point: the character that n-grams see, and whether it is a letter."""
    return np.array([_class(c) for c in range(TABLE)], np.uint32), np.array([chr(c).isalpha() for c in range(TABLE)])


def characters(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """N-gram characters of UTF-8 bytes, and which of them are letters."""
    classes, letters = tables()
    points = np.frombuffer(raw.decode("utf-8", "replace").encode("utf-32-le", "surrogatepass"), np.uint32)
    near = np.minimum(points, TABLE - 1)
    seen, letter = classes[near], letters[near]
    far = np.flatnonzero(points >= TABLE)
    if len(far):
        own, at = np.unique(points[far], return_inverse=True)
        seen[far] = np.array([_class(int(c)) for c in own], np.uint32)[at]
        letter[far] = np.array([chr(int(c)).isalpha() for c in own])[at]
    return seen, letter


def features(raw: bytes, offsets: np.ndarray, bits: int = BITS):
    """For each order of n-grams the buckets and rows of all n-grams of the rows laid end to end (byte ``offsets``); none spans two rows.

    First comes, by row, whether it has a letter.
    """
    c, letter = characters(raw)
    # A byte that does not go on with a character begins one, so byte offsets become offsets in characters.
    begins = np.concatenate([[0], np.cumsum((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80, dtype=np.int64)])
    row = np.repeat(np.arange(len(offsets) - 1, dtype=np.int32), np.diff(begins[offsets]))
    yield np.bincount(row[letter], minlength=len(offsets) - 1) > 0
    if len(c):
        keep = np.ones(len(c), bool)
        keep[1:] = (c[1:] != BLANK) | (c[:-1] != BLANK) | (row[1:] != row[:-1])
        c, row = c[keep], row[keep]
    code = np.zeros(len(c), np.uint32)
    for n in range(1, max(ORDERS) + 1):
        if len(c) < n:
            return
        code = c + np.uint32(0) if n == 1 else (code[:-1] * np.uint32(0x01000193)) ^ c[n - 1 :]
        if n in ORDERS:
            ok = row[: len(code)] == row[n - 1 :]
            own = code[ok] + np.uint32(n)
            own ^= own >> np.uint32(15)
            own *= np.uint32(0x85EBCA6B)
            own ^= own >> np.uint32(13)
            own *= np.uint32(0xC2B2AE35)
            yield (own >> np.uint32(32 - bits)).astype(np.int32), row[: len(code)][ok]


class Model:
    """Languages by code point and the matrix of log probabilities, languages by buckets."""

    def __init__(self, langs: list[str], counts: np.ndarray, docs: np.ndarray, alpha: float = 0.5):
        self.langs = langs
        smooth = counts.astype(np.float64) + alpha
        self.matrix = np.log(smooth / smooth.sum(axis=1, keepdims=True)).astype(np.float32) if langs else np.zeros((0, 1), np.float32)
        self.prior = np.log(docs / docs.sum()) if langs else np.zeros(0)

    def predict(self, texts: pa.Array) -> tuple[list[str], np.ndarray]:
        """Language and posterior of every text."""
        n = len(texts)
        pred, score = [UND] * n, np.zeros(n)
        if not self.langs or not n:
            return pred, score
        raw, offsets = utf8(texts)
        logs, lettered = np.zeros((n, len(self.langs))), np.zeros(n, bool)
        for lo, hi, part, ends in cut_slices(raw, offsets):
            found = features(part, ends)
            lettered[lo:hi] |= next(found)
            for ids, rows in found:
                for k, known in enumerate(self.matrix):
                    logs[lo:hi, k] += np.bincount(rows, known[ids], hi - lo)
        logs += self.prior
        best = logs.argmax(axis=1)
        share = 1 / np.exp(logs - logs.max(axis=1, keepdims=True)).sum(axis=1)
        for i in np.flatnonzero(lettered).tolist():
            pred[i], score[i] = self.langs[best[i]], share[i]
        return pred, score


def fit(docs: DataFrame, max_fit_rows: int | None = 200_000, bits: int = BITS) -> Model:
    """Fit on rows (doc_id, text, lang) of non-null lang and text.

    Of more than ``max_fit_rows`` a hash sample of about as many is taken; None takes all.
    """
    rows = docs.filter("lang IS NOT NULL AND text IS NOT NULL").select("doc_id", "text", "lang")
    if max_fit_rows:
        n = rows.count()
        if n > max_fit_rows:
            rows = rows.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int(max_fit_rows / n * (1 << 20)))
    size = 1 << bits

    def run(batches):
        seen: dict[str, list] = {}
        for batch in batches:
            langs = batch.column(1).to_pylist()
            for name in langs:
                seen.setdefault(name, [np.zeros(size, np.int64), 0])[1] += 1
            raw, offsets = utf8(batch.column(0))
            for lo, hi, part, ends in cut_slices(raw, offsets):
                names = sorted(set(langs[lo:hi]))
                of = np.array([names.index(x) for x in langs[lo:hi]], np.int32)
                found = features(part, ends, bits)
                next(found)
                for ids, row in found:
                    counts = np.bincount(of[row] * size + ids, minlength=size * len(names)).reshape(-1, size)
                    for i, name in enumerate(names):
                        seen[name][0] += counts[i]
        for name, (counts, n) in seen.items():
            yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([n], pa.int64()), pa.array([counts.astype("<i8").tobytes()], pa.binary())], ["lang", "n", "counts"])

    def merge(key, part: pa.Table) -> pa.Table:
        counts = sum((np.frombuffer(c.as_py(), "<i8") for c in part.column("counts")), np.zeros(size, np.int64))
        return pa.table({"lang": [key[0].as_py()], "n": pa.array([sum(part.column("n").to_pylist())], pa.int64()), "counts": pa.array([counts.astype("<i8").tobytes()], pa.binary())})

    schema = "lang string, n long, counts binary"
    found = rows.select("text", "lang").mapInArrow(run, schema)
    # Two steps of summing, so that no task holds a language's rows of all partitions.
    for key in (("lang", F.pmod(F.spark_partition_id(), F.lit(64))), ("lang",)):
        found = found.groupBy(*key).applyInArrow(lambda k, t: merge(k, t), schema)
    got = sorted(found.collect(), key=lambda r: r["lang"])  # languages by buckets
    counts = np.array([np.frombuffer(r["counts"], "<i8") for r in got]).reshape(len(got), size)
    return Model([r["lang"] for r in got], counts, np.array([r["n"] for r in got], float))


def predicted(spark, models: list[Model], text: Column, which: Column) -> Column:
    """Struct of lang and score of ``text`` by the model number ``which``; only these two columns go to the Python workers."""
    told = spark.sparkContext.broadcast(models)

    @F.arrow_udf("struct<lang:string,score:double>")
    def run(texts: pa.Array, numbers: pa.Array) -> pa.Array:
        own = numbers.to_numpy(zero_copy_only=False)
        pred, score = np.full(len(texts), UND, object), np.zeros(len(texts))
        for k, model in enumerate(told.value):
            mine = np.flatnonzero(own == k)
            if len(mine):
                pred[mine], score[mine] = model.predict(texts if len(mine) == len(texts) else texts.take(pa.array(mine)))
        return pa.StructArray.from_arrays([pa.array(pred, pa.string()), pa.array(score)], ["lang", "score"])

    return run(text, which)


def predict(docs: DataFrame, model: Model, column: str = "text", outs: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """``docs`` with lang_pred string and score double (named ``outs``), the posterior of that language; ``column`` holds the text."""
    said = predicted(docs.sparkSession, [model], F.col(f"`{column}`"), F.lit(0))
    rows = docs.select(F.struct("*").alias("row"), said.alias("said"))
    return rows.select("row.*", F.col("said.lang").alias(outs[0]), F.col("said.score").alias(outs[1]))


def keep_known(docs: DataFrame, min_score: float = 0.5, languages: list[str] | None = None, max_fit_rows: int | None = 200_000) -> DataFrame:
    """``docs`` of a language that is known: those go that are ``und``, whose best language has a posterior under ``min_score``, or whose
    language is none of ``languages`` (None: all that were learned).

    Each half of the documents (by crc32 of the id) is judged by a model of the other half's labels, so that no document is judged
    by its own label; where one half has no labels its model is the other's.
    """
    small_batches(docs.sparkSession)
    half = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 2, F.lit(0)).cast("int")
    models = [fit(docs.filter(half != k), max_fit_rows and max_fit_rows // 2) for k in (0, 1)]
    models = [m if m.langs else other for m, other in zip(models, models[::-1])]
    said = predicted(docs.sparkSession, models, F.col("text"), half)
    rows = docs.select(F.struct("*").alias("row"), said.alias("said"))
    known = (F.col("said.lang") != UND) & (F.col("said.score") >= min_score)
    if languages is not None:
        known &= F.col("said.lang").isin(languages)
    return rows.filter(known).select("row.*")
