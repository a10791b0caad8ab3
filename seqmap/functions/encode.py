"""Encodings of text as sequences over a small alphabet, and gram codes.

Fixed values: the eleven accented letters of the tables and what they fold to, and the four letters
that a..z are dealt to in turn.
"""

from __future__ import annotations

from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import ship

ACCENTED, FOLDED = "éóèñüçäêößí", "eoenucaeosi"
LETTERS = "abcdefghijklmnopqrstuvwxyz"
BASES = "ACGT"
CYCLE = "".join(BASES[i % 4] for i in range(26))
#: Bits a symbol, by alphabet.
BITS = {"dna4": 2, "text": 5}


def fold(text: Column) -> Column:
    """Lower case, accents folded, all but a..z dropped; null stays null."""
    return F.regexp_replace(F.translate(F.lower(text), ACCENTED, FOLDED), "[^a-z]", "")


def dna4(text: Column) -> Column:
    """The folded text with its letters dealt to A, C, G, T in turn."""
    return F.translate(fold(text), LETTERS, CYCLE)


@cache
def _letters(alphabet: str) -> tuple[np.ndarray, list[tuple[bytes, int]]]:
    """Byte -> letter that ``fold`` or ``dna4`` leaves of it (0: none), and the letters of longer UTF-8 sequences."""
    deal = str.maketrans(LETTERS, CYCLE) if alphabet == "dna4" else {}
    table, longer = np.zeros(256, np.uint8), []
    for point in (*range(128), *_FOLDING):
        left = "".join(x for x in chr(point).lower().translate(str.maketrans(ACCENTED, FOLDED)) if x in LETTERS).translate(deal)
        if point < 128:
            table[point] = ord(left or "\0")
        else:
            longer.append((chr(point).encode(), ord(left)))
    return table, longer


#: Code points beyond ASCII of which lower case and folding leave a letter (each leaves one).
_FOLDING = sorted({ord(x) for y in ACCENTED for x in (y, y.upper()) if len(x) == 1} | {0x130, 0x1E9E, 0x212A})


def encoded_rows(rows: DataFrame, id_: str, text: str, alphabet: str = "dna4", name: str = "seq") -> DataFrame:
    """(``id_``, ``name``): ``dna4`` or ``fold`` of the texts, of which something is left, computed on bytes a stretch of an Arrow batch at a time."""

    def run(batches):
        table, longer = _letters(alphabet)
        for batch in batches:
            raw, offsets = packed_rows(batch.column(1))
            first = 0
            while first < batch.num_rows:
                last = max(first + 1, int(np.searchsorted(offsets, offsets[first] + STRETCH, "right")) - 1)
                own, ends = raw[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first]
                found = table[own]
                if len(own) and own.max() >= 128:
                    for seen, letter in longer:
                        at = np.flatnonzero(own[: len(own) - len(seen) + 1] == seen[0])
                        for j in range(1, len(seen)):
                            at = at[own[at + j] == seen[j]]
                        found[at] = letter
                left = np.concatenate([[0], np.cumsum(found != 0)])[ends].astype(np.int32)
                some = np.flatnonzero(np.diff(left))
                if len(some):
                    places = np.concatenate([left[some], left[-1:]])
                    texts = pa.StringArray.from_buffers(len(some), pa.py_buffer(places), pa.py_buffer(found[found != 0]))
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(first + some)), texts], [id_, name])
                first = last

    ship(rows.sparkSession)
    kind = rows.schema[id_].dataType.simpleString()
    return rows.select(id_, text).mapInArrow(run, f"`{id_}` {kind}, `{name}` string")


def symbol_table(alphabet: str) -> np.ndarray:
    """Byte -> symbol number; bytes outside the alphabet are 255."""
    out = np.full(256, 255, np.uint8)
    for i, x in enumerate(BASES if alphabet == "dna4" else LETTERS):
        out[ord(x)] = i
    return out


def packed_rows(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of the rows end to end, and their n + 1 offsets; nulls are empty."""
    column = pc.fill_null(column, "").cast(pa.large_string())
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    _, offsets, data = column.buffers()
    ends = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[ends[0] : ends[-1]], ends - ends[0]


#: Symbols whose grams are made at once, so that an Arrow batch of long rows takes no more memory than one of short ones.
STRETCH = 1 << 17


def codes_at(symbols: np.ndarray, q: int, bits: int) -> np.ndarray:
    """Code of the ``q`` symbols from each place on, put together from codes of doubled lengths; places outside the alphabet give any code."""
    code, width, out, done = symbols.astype(np.int64), 1, None, 0
    while True:
        if q & width:
            part = code[: len(symbols) - q + 1] if out is None else code[done : done + len(symbols) - q + 1]
            out = part if out is None else (out << (bits * width)) | part
            done += width
        if done == q:
            return out
        code = (code[:-width] << (bits * width)) | code[width:]
        width *= 2


def gram_codes(raw: np.ndarray, offsets: np.ndarray, q: int, alphabet: str = "dna4") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(code, row, position in the row) of every gram of ``q`` symbols that lies in one row and in the alphabet."""
    symbols, bits = symbol_table(alphabet)[raw], BITS[alphabet]
    n = len(symbols) - q + 1
    if n <= 0:
        none = np.zeros(0, np.int64)
        return none, none, none
    foreign = symbols == 255
    code = codes_at(np.where(foreign, 0, symbols), q, bits)
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    ok = row[:n] == row[q - 1 :]
    if foreign.any():
        before = np.concatenate([[0], np.cumsum(foreign)])
        ok &= before[q:] == before[:-q]
    at = np.flatnonzero(ok)
    return code[at], row[at], at - offsets[row[at]]


def gram_stretches(column: pa.Array, q: int, alphabet: str = "dna4"):
    """``gram_codes`` of a column's rows, some ``STRETCH`` places at a time."""
    raw, offsets = packed_rows(column)
    for first in range(0, len(raw) - q + 1, STRETCH):
        part = raw[first : first + STRETCH + q - 1]
        code, row, pos = gram_codes(part, np.clip(offsets - first, 0, len(part)), q, alphabet)
        yield code, row, pos + np.maximum(first - offsets[row], 0)


def explode_grams(rows: DataFrame, id_: str, seq: str, q: int, alphabet: str = "dna4") -> DataFrame:
    """(``id_`` long, pos int, gram long) of every overlapping gram, computed a stretch of an Arrow batch at a time."""
    if q * BITS[alphabet] > 62:
        raise ValueError("a gram code must fit 62 bits")

    def run(batches):
        for batch in batches:
            for code, row, pos in gram_stretches(batch.column(1), q, alphabet):
                ids = batch.column(0).take(pa.array(row))
                yield pa.RecordBatch.from_arrays([ids, pa.array(pos.astype(np.int32)), pa.array(code)], [id_, "pos", "gram"])

    ship(rows.sparkSession)
    return rows.select(F.col(id_).cast("long"), F.col(seq)).mapInArrow(run, f"`{id_}` long, pos int, gram long")


def count_grams(rows: DataFrame, seq: str, q: int, alphabet: str = "dna4", wanted: np.ndarray | None = None) -> DataFrame:
    """(gram, freq) of all rows' grams, or of the ``wanted`` ones (sorted codes), counted in the workers before anything leaves them."""
    if q * BITS[alphabet] > 62:
        raise ValueError("a gram code must fit 62 bits")

    sent = None if wanted is None else rows.sparkSession.sparkContext.broadcast(wanted)

    def only(batches):
        codes = sent.value
        if not len(codes):
            return
        seen, every = np.zeros(1 << 20, bool), np.zeros(len(codes), np.int64)
        seen[codes & 0xFFFFF] = True
        for batch in batches:
            for code, _, _ in gram_stretches(batch.column(0), q, alphabet):
                code = code[seen[code & 0xFFFFF]]
                at = np.minimum(np.searchsorted(codes, code), len(codes) - 1)
                every += np.bincount(at[codes[at] == code], minlength=len(every))
        yield told(codes[every > 0], every[every > 0])

    def told(code, n):
        return pa.RecordBatch.from_arrays([pa.array(code), pa.array(n.astype(np.int64))], ["gram", "n"])

    def run(batches):
        # Codes that are few are counted over all of a task, others a stretch at a time.
        every = np.zeros(1 << (q * BITS[alphabet]), np.int32) if q * BITS[alphabet] <= 24 else None
        for batch in batches:
            for code, _, _ in gram_stretches(batch.column(0), q, alphabet):
                if every is None:
                    yield told(*np.unique(code, return_counts=True))
                else:
                    some, n = np.unique(code, return_counts=True)
                    every[some] += n.astype(np.int32)
        if every is not None:
            at = np.flatnonzero(every)
            for some in np.array_split(at, max(1, -(-len(at) // STRETCH))):
                yield told(some, every[some])

    ship(rows.sparkSession)
    return rows.select(seq).mapInArrow(run if wanted is None else only, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("freq"))


def count_wanted(rows: DataFrame, seq: str, wanted: dict[int, np.ndarray], alphabet: str = "dna4") -> DataFrame:
    """(q, gram, freq) of the ``wanted`` grams (sorted codes by length) that the rows hold: all lengths in one pass, counted in the workers.

    The codes of shorter grams are the first symbols of the longest's.
    """
    bits, longest = BITS[alphabet], max(wanted)
    if longest * bits > 62:
        raise ValueError("a gram code must fit 62 bits")
    sent = rows.sparkSession.sparkContext.broadcast(wanted)
    low = (1 << 20) - 1

    def run(batches):
        search = {}
        for q, codes in sent.value.items():
            if len(codes):
                seen, slot = np.zeros(1 << max(20, min(25, (8 * len(codes)).bit_length())), bool), None
                seen[_mixed(codes, len(seen))] = True
                if q * bits <= 20:  # each code has a place of its own
                    slot = np.zeros(low + 1, np.int32)
                    slot[codes] = np.arange(len(codes))
                search[q] = codes, seen, slot, np.zeros(len(codes), np.int64)
        table = symbol_table(alphabet)
        for batch in batches:
            raw, offsets = packed_rows(batch.column(0))
            for first in range(0, len(raw), STRETCH):
                symbols = np.zeros(min(STRETCH, len(raw) - first) + longest - 1, np.uint8)
                own = table[raw[first : first + len(symbols)]]
                symbols[: len(own)] = own
                n = len(symbols) - longest + 1
                left = _left(symbols, np.clip(offsets - first, 0, len(own)))[:n]
                code = codes_at(np.where(symbols == 255, 0, symbols), longest, bits)
                for q, (codes, seen, slot, every) in search.items():
                    short = code >> (bits * (longest - q))
                    at = np.flatnonzero(seen[_mixed(short, len(seen))] & (left >= q))
                    short = short[at]
                    if slot is None:
                        at = np.minimum(np.searchsorted(codes, short), len(codes) - 1)
                        at = at[codes[at] == short]
                    else:
                        at = slot[short]
                    every += np.bincount(at, minlength=len(every))
        for q, (codes, _, _, every) in search.items():
            held = np.flatnonzero(every)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(held), q, np.int32)), pa.array(codes[held]), pa.array(every[held])], ["q", "gram", "n"])

    ship(rows.sparkSession)
    return rows.select(seq).mapInArrow(run, "q int, gram long, n long").groupBy("q", "gram").agg(F.sum("n").alias("freq"))


def _mixed(codes: np.ndarray, places: int) -> np.ndarray:
    """Places of codes among a power of two of them: the low bits where these are few, else bits of a product with an odd number."""
    if places == 1 << 20:
        return codes & (places - 1)
    return ((codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(65 - places.bit_length())).astype(np.int64)


def _left(symbols: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """How many symbols stand from each place on to the end of its row, or to the next outside the alphabet."""
    close = np.zeros(len(symbols), np.int64)
    sizes = np.diff(ends)
    close[: ends[-1]] = np.repeat(ends[1:], sizes)
    foreign = np.flatnonzero(symbols == 255)
    if len(foreign):
        places = np.concatenate([foreign, [len(symbols)]])
        close = np.minimum(close, places[np.searchsorted(foreign, np.arange(len(symbols)))])
    return close - np.arange(len(symbols))


def grams_sql(seq: Column, q: int) -> Column:
    """Declarative twin of the gram decomposition: array of (off, gram string)."""
    last = F.char_length(seq) - q
    return F.when(last >= 0, F.transform(F.sequence(F.lit(0), last), lambda i: F.struct(i.cast("int").alias("off"), F.substring(seq, i + 1, F.lit(q)).alias("gram")))).otherwise(
        F.array().cast("array<struct<off:int,gram:string>>")
    )


def gram_code(gram: Column, alphabet: str = "dna4") -> Column:
    """A gram's code from its string; null if a symbol is outside the alphabet."""
    letters = BASES if alphabet == "dna4" else LETTERS
    digits = "0123456789ABCDEFGHIJKLMNOPQRSTUV"[: len(letters)]
    return F.when(gram.rlike(f"^[{letters}]+$"), F.conv(F.translate(gram, letters, digits), 1 << BITS[alphabet], 10).cast("long"))


def gram_text(code: Column, q: int) -> Column:
    """A four-letter gram's string from its code."""
    return F.concat(*[F.substring(F.lit(BASES), (F.shiftright(code, 2 * (q - 1 - i)).bitwiseAND(F.lit(3)) + 1).cast("int"), F.lit(1)) for i in range(q)])


def reverse_complement(seq: Column) -> Column:
    return F.reverse(F.translate(seq, "ACGT", "TGCA"))
