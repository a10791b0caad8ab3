"""Worked examples, brute force and edge cases of the mapping methods."""

import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from seqmap.functions import encode
from seqmap.functions.cost import cheapest_tiles, q_good, q_upper, tiles
from seqmap.operators import accuracy, candidates, index, mapper, segments, select, verify
from seqmap.sources import tables as T

READ_FREQS = [31, 33, 30, 28, 44, 90, 24, 30, 42, 26, 22, 20]
LONGER = {(0, 4): 12, (0, 5): 10, (0, 6): 4, (1, 5): 22, (1, 6): 6, (2, 6): 9, (4, 8): 12, (4, 9): 7, (4, 10): 3, (5, 9): 12, (5, 10): 3, (6, 10): 7,
          (8, 12): 15, (8, 13): 7, (8, 14): 6, (9, 13): 10, (9, 14): 7, (10, 14): 14}


def test_dynamic_program_of_the_worked_example():
    q, length, choice = 4, 15, select.Choice(2, extra=1, mu_milli=1000, distance="hamming")
    counts = np.full((1, 12, 4), 10**6, np.int64)
    counts[0, :, 0] = READ_FREQS
    for (b, e), n in LONGER.items():
        counts[0, b, e - b + 1 - q] = n
    t = select.trace_one(READ_FREQS, q, choice, length, counts)
    at = lambda m, j, a: [int(x) for x in m[j][0, a : a + 4]]
    assert [x // 1000 for x in at(t.value, 1, 8)] == [151, 151, 252, 320]
    assert [x // 1000 for x in at(t.value, 2, 4)] == [425, 479, 479, 800]
    assert [x // 1000 for x in at(t.value, 3, 0)] == [690, 872, 959, 1248]
    assert (at(t.end, 1, 8), at(t.end, 2, 4), at(t.end, 3, 0)) == ([14] * 4, [9, 10, 10, 10], [5, 5, 5, 6])
    assert (at(t.start, 1, 8), at(t.start, 2, 4), at(t.start, 3, 0)) == ([9, 9, 10, 11], [4, 6, 6, 7], [0, 1, 2, 3])
    assert select.read_out(t, 3)[0].tolist() == [[0, 5], [6, 10], [11, 14]]


def test_least_sum_of_fixed_grams():
    chosen, _ = select.choose(np.array([READ_FREQS]), 4, select.Choice(2, extra=1, shape="fixed", distance="hamming"), 15)
    assert chosen[0, :, 0].tolist() == [2, 6, 11]


@pytest.mark.parametrize("length,k,upper,good", [(100, 5, 14, 12), (100, 6, 12, 11), (100, 7, 11, 10), (100, 8, 10, 9), (500, 20, 22, 21)])
def test_gram_bounds(length, k, upper, good):
    assert (q_upper(length, k), q_good(length, k)) == (upper, good)


def test_tiles_and_concat():
    assert tiles(2, 9, 4) == [2, 6] and tiles(2, 10, 4) == [2, 6, 7] and tiles(3, 6, 4) == [3]
    assert segments.concat((0, 4), (3, 4)) == (0, 7)
    with pytest.raises(ValueError):
        segments.concat((0, 2), (5, 2))


def test_candidates_keep_one_and_both(spark):
    hits = spark.createDataFrame([(1, 0, 7, 0), (1, 1, 7, 1), (1, 2, 7, 90), (2, 0, 7, 0), (2, 0, 7, 1)], "read_id long, sig_no int, ref_id long, npos int")
    places = lambda df: {(r.read_id, r.cpos) for r in df.collect()}
    assert places(candidates.keep_one(hits, 1)) == {(1, 0)}
    assert places(candidates.keep_both(hits, 1)) == {(1, 0), (1, 1)}
    assert places(candidates.coincide(hits)) == set()
    assert len(places(candidates.union(hits))) == 5


def test_supported_positions_by_brute_force(spark):
    rng = random.Random(3)
    lists = [[rng.randrange(200) for _ in range(20)] for _ in range(4)]
    hits = spark.createDataFrame([(1, i, 1, p) for i, x in enumerate(lists) for p in x], "read_id long, sig_no int, ref_id long, npos int")
    assert {r.cpos for r in candidates.keep_one(hits, 3).collect()} == candidates.merge_lists(lists, 3)


def test_accuracy_of_the_worked_example(spark):
    gold = {1: (12, 8, 0), 2: (12, 6, 4), 3: (15, 8, 0)}
    found = {1: (11, 7, 0), 2: (10, 6, 3), 3: (12, 7, 0)}
    rows = [(r, 2 - i, int(x < found[r][i])) for r, ns in gold.items() for i, n in enumerate(ns) for x in range(n)]
    hits = spark.createDataFrame(rows, "read_id long, dist int, hit int")
    got = {c: {r.dist: r.percent for r in accuracy.score(hits, c, by_distance=True).collect()} for c in ("all", "all_best", "any_best")}
    assert (got["all"][None], got["all"][1]) == (86.324, 91.667)
    assert (got["all_best"][None], got["all_best"][1]) == (83.333, 87.5)
    assert got["any_best"][None] == 100.0


def _edits(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j - 1] + (x != y), row[j] + 1, new[-1] + 1))
        row = new
    return row[-1]


def test_aligners_by_brute_force():
    rng = random.Random(5)
    for _ in range(60):
        n, k = rng.choice([rng.randint(4, 12), rng.randint(60, 70)]), rng.randint(1, 3)
        read = "".join(rng.choice("ACGT") for _ in range(n))
        window = "".join(rng.choice("ACGT") for _ in range(n + 2 * k))
        if rng.random() < 0.7:  # a read that is near
            window = "".join(rng.choice("ACGT") for _ in range(k)) + read[: n // 2] + rng.choice(["", "A", read[n // 2]]) + read[n // 2 + 1 :] + "GT"
            window = (window + "ACGT" * k)[: n + 2 * k]
        parts = {a: min(_edits(read, window[a:b]) for b in range(max(a, a + n - 8), min(len(window), a + n + 8) + 1)) if a + n - 8 <= len(window) else n for a in range(len(window) + 1)}
        one = lambda s: np.frombuffer(s.encode(), np.uint8)[None, :]
        assert verify.bit_parallel(one(read), one(window), np.array([len(window)]))[0] == min(parts.values()) or min(parts.values()) > 8
        got = verify.backward(one(read), one(window), np.zeros(1, np.int64), np.array([len(window)]), k)[0]
        for a in range(2 * k + 1):
            assert (got[a] <= k) == (parts[a] <= k) and (got[a] > k or got[a] == parts[a])


def test_many_pairs_at_once_give_what_each_gives_alone():
    """Pairs beyond k are dropped on the way; the others keep their distances."""
    rng = random.Random(6)
    pick = lambda n: [rng.choice(b"ACGT") for _ in range(n)]
    reads = np.array([pick(80) for _ in range(50)], np.uint8)
    wins = np.array([pick(4) + list(r) + pick(4) if i % 5 == 0 else pick(88) for i, r in enumerate(reads)], np.uint8)
    lo, hi = np.zeros(50, np.int64), np.full(50, 88)
    every = verify.backward(reads, wins, lo, hi, 4)
    alone = np.array([verify.backward(reads[i : i + 1], wins[i : i + 1], lo[:1], hi[:1], 4)[0] for i in range(50)])
    assert (np.minimum(every, 5) == np.minimum(alone, 5)).all() and (every.min(axis=1)[::5] == 0).all()
    both = verify.bit_parallel(reads, wins, hi)
    assert (both[::5] == 0).all() and (both == [verify.bit_parallel(reads[i : i + 1], wins[i : i + 1], hi[:1])[0] for i in range(50)]).all()


def test_cheapest_tiles():
    freqs = [5, 9, 9, 1, 9, 9, 9, 2, 9]
    assert cheapest_tiles(freqs, 0, 11, 4) == [0, 3, 7, 8] and cheapest_tiles(freqs, 0, 3, 4) == [0]
    import itertools

    rng = random.Random(8)
    for _ in range(30):
        f = [rng.randint(0, 9) for _ in range(9)]
        legal = [t for n in range(1, 9) for t in itertools.combinations(range(9), n) if t[0] == 0 and t[-1] == 8 and all(b - a <= 3 for a, b in zip(t, t[1:]))]
        assert sum(f[o] for o in cheapest_tiles(f, 0, 10, 3)) == min(sum(f[o] for o in t) for t in legal)
        choice = select.Choice(0, extra=1, distance="hamming", tiling="cheapest", mu_milli=0)
        assert select.segment_costs(np.array([f]), 3, choice, 11)[0, 0, 8] == 1000 * min(sum(f[o] for o in t) for t in legal)


@pytest.mark.parametrize("length", [0, 3, 5, 6, 9, 23, 40, 1400, 2600, 6000])
def test_reads_of_any_length_are_mapped(spark, length):
    """Exact parts, and parts with one symbol outside the alphabet, are found by both distances; reads of at most k symbols are told."""
    rng = random.Random(length)
    text = "".join(rng.choice("ACGT") for _ in range(9000))
    ref = spark.createDataFrame([(1, text), (2, text[:50])], "ref_id long, seq string")
    at = 2077
    part = text[at : at + length]
    reads = spark.createDataFrame([(1, part), (2, part[: length // 2] + "N" + part[length // 2 + 1 :] if length else None)], "read_id long, seq string")
    ix = index.build(ref, 8)
    for distance in ("edit", "hamming"):
        cfg = mapper.Config(k=3, distance=distance, starts="all")
        got = {(r.read_id, r.pos): r.dist for r in mapper.map_reads(reads, ref, ix, cfg).collect()}
        if length > 3:
            assert got[1, at] == 0 and got[2, at] == 1
        assert {r.read_id for r in mapper.unserved(reads, cfg).collect()} == (set() if length > 3 else {1, 2})


def test_mates_whose_signatures_cost_less_come_first(spark):
    rng = random.Random(9)
    text = "".join(rng.choice("ACGT") for _ in range(1500))
    ref = spark.createDataFrame([(1, text), (2, text[700:1000])], "ref_id long, seq string")
    frags = spark.createDataFrame([(7, 1, text[100:160]), (7, 2, text[300:360]), (8, 1, text[720:780]), (8, 2, text[1200:1260])], "frag_id long, mate int, seq string")
    ix, cfg = index.build(ref, 6), mapper.Config(k=2, starts="all")
    got = {(r.frag_id, r.ref_id, r.pos1, r.pos2) for r in mapper.pair_integrated(frags, ref, ix, cfg).collect() if r.dist1 + r.dist2 == 0}
    assert got == {(7, 1, 100, 300)}


def test_cigar():
    assert verify.cigar("ACGT", "ACGT") == "4="
    assert verify.cigar("ACGT", "AGT") == "1=1I2="
    assert verify.cigar("", "") == ""
    rng = random.Random(4)
    for _ in range(200):
        a, b = ("".join(rng.choice("AC") for _ in range(rng.randint(0, 14))) for _ in "ab")
        ops = [(int(n), op) for n, op in re.findall(r"([0-9]+)([=XID])", verify.cigar(a, b))]
        i = j = 0
        for n, op in ops:
            assert op not in "=X" or all((a[i + x] == b[j + x]) == (op == "=") for x in range(n))
            i, j = i + n * (op != "D"), j + n * (op != "I")
        assert (i, j) == (len(a), len(b)) and sum(n for n, op in ops if op != "=") == _edits(a, b)


CONTIGS = [(1, "ACGTTGCAACGTAGCTAGGATCCAGTACGATCGATTACGCATGCAACTGGTCA"), (2, "ACGTT"), (3, "TTTTTTTTTTTTTTTTTTTTTTTTTTTTTTTTTTTTTTTT"), (4, None), (5, "")]


@pytest.mark.parametrize("strategy", ["count", "join", "array"])
def test_edges_of_contigs_repeats_and_short_reads(spark, strategy):
    """Matches at a contig's start and end are found, duplicate reads both report, short reads too; null texts give no row."""
    ref = spark.createDataFrame(CONTIGS, "ref_id long, seq string")
    seq = CONTIGS[0][1]
    reads = spark.createDataFrame([(1, seq[:20]), (2, seq[-20:]), (3, seq[-20:]), (4, "ACG"), (5, "ACGTNCGTNCGTNCGTNCGT")], "read_id long, seq string")
    ix = index.build(ref.filter("seq <> ''"), 4)
    cfg = mapper.Config(k=1, strategy=strategy, starts="all")
    got = {(r.read_id, r.ref_id, r.pos) for r in mapper.map_reads(reads, ref.filter("seq <> ''"), ix, cfg).collect() if r.dist == 0}
    short = {(4, c, m.start()) for c, text in CONTIGS[:3] for m in re.finditer("ACG", text)}
    assert got == {(1, 1, 0), (2, 1, len(seq) - 20), (3, 1, len(seq) - 20)} | short


def test_empty_tables(spark):
    ref = spark.createDataFrame([], "ref_id long, seq string")
    reads = spark.createDataFrame([(1, "ACGTACGTACGTACGTACGT")], "read_id long, seq string")
    assert mapper.map_reads(reads, ref, index.build(ref, 4), mapper.Config(k=1)).count() == 0


def test_index_survives_storage_and_grows(spark, tmp_path):
    ref = spark.createDataFrame([c for c in CONTIGS if c[1]], "ref_id long, seq string")
    ix = index.build(ref, 4)
    kept = index.save(ix, str(tmp_path / "ix"), ref, salt_rows=5)
    assert index.size(kept)["postings"][0] > 0 and kept.postings.filter("salt > 0").count() > 0
    back = index.load(spark, str(tmp_path / "ix"))
    rows = lambda x: sorted(map(tuple, x.postings.select("gram", "ref_id", "pos").collect()))
    assert rows(back) == rows(ix) and (back.dense == ix.dense).all()
    reads = spark.createDataFrame([(1, "TTTTTTTTTTTTTTTT"), (2, CONTIGS[0][1][5:25])], "read_id long, seq string")
    found = [sorted(map(tuple, mapper.map_reads(reads, ref, x, mapper.Config(k=1, starts="all")).collect())) for x in (ix, kept, back)]
    assert found[0] == found[1] == found[2] and len(found[0]) > 20
    halves = index.append(index.build(ref.filter("ref_id = 1"), 4), ref.filter("ref_id <> 1"))
    assert (halves.dense == ix.dense).all()


def test_text_formats(spark, tmp_path):
    rows = spark.createDataFrame([("a", "ACGT", "IIII"), ("b", "GG", "I@"), ("c", "AC", "@I"), ("d", "T", "@")], "name string, seq string, quality string").coalesce(1)
    T.write_fasta(rows, str(tmp_path / "fa"))
    T.write_fastq(rows, str(tmp_path / "fq"))
    assert {tuple(r) for r in T.read_fasta(spark, str(tmp_path / "fa")).collect()} == {("a", "ACGT"), ("b", "GG"), ("c", "AC"), ("d", "T")}
    assert {tuple(r) for r in T.read_fastq(spark, str(tmp_path / "fq")).collect()} == {("a", "ACGT", "IIII"), ("b", "GG", "I@"), ("c", "AC", "@I"), ("d", "T", "@")}
    (tmp_path / "r.csv").write_text("read_id,seq\n1,abé\n2,\n")
    (tmp_path / "r.json").write_text('{"read_id": 1, "seq": "ab"}\nnot json\n')
    assert [tuple(r) for r in T.read_csv(spark, str(tmp_path / "r.csv")).collect()] == [(1, "ACA"), (2, None)]
    assert [tuple(r) for r in T.read_json(spark, str(tmp_path / "r.json")).collect()] == [(1, "AC")]
    found = spark.createDataFrame([(1, 2, 3, 4, 0), (2, 2, 3, 4, 1)], verify.MAPPINGS)
    for form in ("parquet", "json", "tsv"):
        T.write_mappings(found, str(tmp_path / form), form, by="dist")
        back = spark.read.format("csv" if form == "tsv" else form).options(header=True, sep="\t").load(str(tmp_path / form))
        assert sorted(int(r.read_id) for r in back.collect()) == [1, 2]


def test_tables_of_other_columns_are_refused(spark, tmp_path):
    spark.createDataFrame([("x",)], "text string").write.parquet(str(tmp_path / "documents.parquet"))
    with pytest.raises(ValueError, match="doc_id"):
        T.table(spark, str(tmp_path), "documents")


def test_signatures_by_joined_frequencies(spark, monkeypatch):
    """Codes too many for a dense array: the same signatures; and the longest gram of 100 symbols at five edits."""
    rng = random.Random(5)
    text = "".join(rng.choice("ACGT") for _ in range(600))
    reads = spark.createDataFrame([(i, text[40 * i : 40 * i + 100]) for i in range(10)] + [(90, "ACGT"), (91, text[:50] + "N" + text[51:100])], "read_id long, seq string")
    ref = spark.createDataFrame([(0, text)], "ref_id long, seq string")
    found = lambda q: sorted(map(str, select.signatures(reads, index.build(ref, q), select.Choice(5)).collect()))
    dense = found(8)
    monkeypatch.setattr(index, "DENSE", 100)
    assert found(8) == dense and len(dense) == 70
    assert len(found(q_upper(100, 5))) == 70


@pytest.mark.parametrize("name,table", [("stream_index", "documents"), ("stream_tumbling", "events")])
def test_streams_of_tables_in_folders(spark, same_as_sql, tmp_path, name, table):
    """A table may be one file or a folder of files."""
    from conftest import SMALL

    from seqmap.streaming import twins

    for t in {"documents", table}:
        spark.read.parquet(f"{SMALL}/{t}.parquet").repartition(3).write.parquet(f"{tmp_path}/{t}.parquet")
    same_as_sql(twins.QUERIES[name](spark, str(tmp_path)), twins.SQL[name], str(tmp_path))


@pytest.mark.parametrize("distance", ["hamming", "edit"])
def test_exhaustive_search_compares_what_can_be_near(monkeypatch, distance):
    """The same starts as by every row of every place's matrix, with far fewer comparisons: repeats, ends, short reads, foreign symbols."""
    from seqmap.operators import baselines

    rng, compared = random.Random(7), [0]
    whole = baselines.mismatches if distance == "hamming" else baselines.edits
    text = "".join(rng.choices("ACGT", k=900)) + "ACGTTGCATTAGCC" * 12 + "N" + "".join(rng.choices("AACGT", k=300))
    reads = [text[i : i + n] for i, n in ((0, 40), (5, 40), (len(text) - 40, 40), (905, 40), (930, 61), (20, 7), (50, 2), (10, 3), (1060, 30))]
    reads += [r[:11] + "G" + r[12:20] + r[21:] + "T" for r in reads[:5]] + ["A" * 40, ""]
    encoded = [r.encode() for r in reads]
    own = baselines.Places._compared
    monkeypatch.setattr(baselines.Places, "_compared", lambda self, t, row, *a: (compared.__setitem__(0, compared[0] + len(row)), own(self, t, row, *a))[1])
    monkeypatch.setattr(baselines, "STRETCH", 128)
    search = baselines.Places(encoded, 2, distance)
    for part in (text, text[:41], text[:1], text[900:1010]):
        raw = np.frombuffer(part.encode(), np.uint8)
        want = sorted((i, int(p), int(d)) for i, r in enumerate(encoded) for p, d in zip(*whole(np.frombuffer(r, np.uint8), raw, 2)))
        assert sorted(zip(*(x.tolist() for x in search.within(raw)))) == want
    assert 0 < compared[0] < len(reads) * len(text) / 10


def test_exhaustive_search_sends_reads_not_contigs(spark):
    """Blocks of reads each see every contig once; the edits' starts are those of the mapper."""
    from seqmap.operators import baselines

    rng = random.Random(11)
    texts = ["".join(rng.choices("ACGT", k=300)) for _ in range(4)]
    ref = spark.createDataFrame(list(enumerate(texts)), "ref_id long, seq string")
    own = [(i, t[50:70] + "A" + t[70:89]) for i, t in enumerate(texts)] + [(9, None)]
    reads = spark.createDataFrame(own, "read_id long, seq string")
    found = baselines.brute_force(reads, ref, 2, block=2)
    assert "Join" not in found._jdf.queryExecution().optimizedPlan().toString()
    want = mapper.map_reads(reads.filter("seq IS NOT NULL"), ref, index.build(ref, 6), mapper.Config(k=2, starts="all"))
    rows = lambda df: sorted(map(tuple, df.select("read_id", "ref_id", "pos", "dist").collect()))
    assert rows(found) == rows(want) and len({r[0] for r in rows(found)}) == 4


@pytest.mark.parametrize("name", ["map_dictionary", "map_long", "map_pairs", "map_pairs_integrated", "sweep_gram_length"])
def test_no_index_is_stored_for_one_pass(spark, monkeypatch, name):
    """Signatures are looked up in the contigs: no postings are written."""
    from conftest import SMALL

    from seqmap.plans import experiments

    def refused(*args, **told):
        raise AssertionError("an index was stored")

    monkeypatch.setattr(index, "_kept", {})
    monkeypatch.setattr(index, "save", refused)
    assert experiments.QUERIES[name](spark, SMALL).schema.names


def test_contigs_encoded_on_bytes(spark, monkeypatch):
    """The same contigs as by the column's expressions, with accents, capitals beyond ASCII and texts of which nothing is left; none of these expressions runs."""
    texts = [chr(c) + "x" for c in (*range(1, 0x250), 0x1E9E, 0x212A, 0x212B)] + ["ÉÖßñ Kİ \U0001f600 Zz", "12 3", "", None, "é" * 40]
    rows = spark.createDataFrame(list(enumerate(texts)), "ref_id int, text string")
    monkeypatch.setattr(encode, "STRETCH", 64)
    for alphabet, by_column in (("dna4", encode.dna4), ("text", encode.fold)):
        want = rows.select("ref_id", by_column(F.col("text")).alias("seq")).filter("seq <> ''")
        found = encode.encoded_rows(rows, "ref_id", "text", alphabet)
        assert found.dtypes == want.dtypes and sorted(found.collect()) == sorted(want.collect())


def test_grams_of_all_lengths_are_counted_in_one_pass(spark, monkeypatch):
    """The frequencies of each length's own pass, over rows' ends and foreign symbols, and also where a length has too many grams; the contigs are read once."""
    rng = random.Random(3)
    texts = ["".join(rng.choices("ACGTN" if i % 3 == 0 else "ACGT", k=rng.randrange(1, 90))) for i in range(60)] + ["ACGTA" * 30, "", "AC"]
    ref = spark.createDataFrame(list(enumerate(texts)), "ref_id long, seq string")
    reads = spark.createDataFrame([(i, t[3:]) for i, t in enumerate(texts[::4])] + [(900, "G" * 40)], "read_id long, seq string")
    rows = lambda ix: sorted(map(tuple, ix.freqs.select("gram", "freq").collect()))
    lengths, passes = [3, 6, 11, 14], []
    want = {q: rows(index.counted(ref, q, reads=reads)) for q in lengths}
    own = index.count_wanted
    monkeypatch.setattr(index, "count_wanted", lambda *a: (passes.append(1), own(*a))[1])
    assert {q: rows(ix) for q, ix in index.counted_for(ref, lengths, reads).items()} == want and len(passes) == 1
    assert all(want.values())
    few = index.counted_for(ref, [11], reads)[11]
    assert few.sent.value[0] is not None and few.sent is few.sent  # not 4^11 numbers, and once for all choices
    codes = np.arange(0, 4**11, 7)
    assert (index.looked_up(few.sent.value, codes) == few.dense[codes]).all()
    monkeypatch.setattr(index, "BROADCAST_ROWS", 64)  # of 3 symbols only
    told = {q: dict(rows(ix)) for q, ix in index.counted_for(ref, lengths, reads).items()}
    assert all(told[q][g] == n for q in lengths for g, n in want[q])


def test_band_of_a_word_equals_its_cells(monkeypatch):
    """The distances of a band as bits are those cell by cell: contigs' ends, foreign symbols, short reads, 0 to 31 edits, pairs dropped on the way; wider bands go by cells."""
    rng = np.random.default_rng(2)
    by_cells, used = verify._by_cells, []
    monkeypatch.setattr(verify, "_by_cells", lambda *a: (used.append(1), by_cells(*a))[1])
    monkeypatch.setattr(verify, "LOOKS", 4)
    near = lambda x, k: np.where(x <= k, x, verify.FAR)
    for k, n in ((0, 9), (1, 1), (2, 40), (5, 100), (5, 7), (20, 90), (31, 70)):
        pairs = 60
        wins = rng.choice(np.frombuffer(b"ACGT", np.uint8), (pairs, n + 2 * k))
        reads = np.stack([w[s : s + n] for w, s in zip(wins, rng.integers(0, 2 * k + 1, pairs))])
        for p in range(pairs):  # up to k + 1 substitutions, then a symbol left out
            reads[p, rng.integers(0, n, rng.integers(0, k + 2))] = rng.choice(np.frombuffer(b"ACGTN", np.uint8))
            if p % 3 == 0:
                reads[p, n // 2 : -1] = reads[p, n // 2 + 1 :].copy()
        wins[rng.random(wins.shape) < 0.01] = ord("N")
        lo, hi = rng.integers(0, k + 1, pairs) * rng.integers(0, 2, pairs), n + 2 * k - rng.integers(0, 2 * k + 2, pairs) * rng.integers(0, 2, pairs)
        want = near(by_cells(reads, wins, lo, hi, k), k)
        assert (near(verify.backward(reads, wins, lo, hi, k), k) == want).all() and (want <= k).any()
    assert not used
    verify.backward(reads, np.pad(wins, ((0, 0), (0, 2))), lo, hi, 32)
    assert used
