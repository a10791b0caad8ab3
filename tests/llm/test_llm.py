"""The ten operators and the pipeline: SQL, brute force and round trips on the small tables, on edge cases and on empty tables."""

import base64
import hashlib
import re
import time
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
import xxhash
from conftest import SMALL
from pyspark.sql import functions as F

import corpus_pipeline
from seqmap.llm import fingerprints, language, line_dedup, packing, secrets, simhash, substrings, topk, warc
from seqmap.llm.oracles import SQL
from seqmap.llm.queries import QUERIES

WORD = re.compile(r"[^\x20\x09-\x0D]+")
UPPER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
COUNTER_SIGNED = "eyJhbGciOiJIUzI1NiIsInR5cCI6IkpXVCJ9.eyJzdWIiOiIxMjM0NTY3ODkwIn0.c2lnbmF0dXJl"


def _documents(rows, path):
    """doc_id, text, lang, source and columns whose names clash with inner ones."""
    ids, texts, langs, sources = map(list, zip(*rows)) if rows else ([], [], [], [])
    n = len(rows)
    pq.write_table(pa.table({
        "doc_id": pa.array(ids, pa.int64()), "text": pa.array(texts, pa.string()), "lang": pa.array(langs, pa.string()), "source": pa.array(sources, pa.string()), "n_chars": pa.array([0] * n, pa.int64()),
        "row": pa.array(["x"] * n, pa.string()), "key": pa.array([1] * n, pa.int64()), "size": pa.array([None] * n, pa.int64()), "score": pa.array([0.5] * n, pa.float64()),
    }), f"{path}/documents.parquet")


def _others(vectors, pages, path):
    pq.write_table(pa.table({"vec_id": pa.array([v[0] for v in vectors], pa.int64()), "embedding": pa.array([v[1] for v in vectors], pa.list_(pa.float32())), "rank": pa.array([7] * len(vectors), pa.int64())}), f"{path}/embeddings.parquet")
    pq.write_table(pa.table({"page_id": pa.array([p[0] for p in pages], pa.int64()), "url": pa.array([p[1] for p in pages], pa.string()), "html": pa.array([p[2] for p in pages], pa.string()), "sha": pa.array(["s"] * len(pages), pa.string())}), f"{path}/pages.parquet")


@pytest.fixture(scope="session")
def edges(tmp_path_factory):
    """Nulls, empty and very long texts, ties and copies."""
    path = tmp_path_factory.mktemp("edges")
    passage = " ".join(f"w{i}" for i in range(80))
    rows = [(1, None, None, None), (2, "", "en", "a"), (3, " \t\n\x0b ", "de", ""), (4, "One two", "en", "a"), (5, "one TWO", None, "b"), (6, "é ß\nÉ x\n\n", "fr", None)]
    rows += [(10 + i, passage + f" tail{i}\nSame line \n same LINE", "en", "hot") for i in range(15)]
    rows += [(40, "long " * 60_000, "en", "long"), (41, "x" * 50_000, "en", "long"), (42, "Null\x00inside", "en", "b"), (43, f"password = hunter22 {COUNTER_SIGNED} AKIA{'A1' * 8} {'0a' * 14}", "en", "b")]
    rows += [(50 + i, "exact copy of a text of several words for all", "en", "hot") for i in range(20)]
    _documents(rows, path)
    same = [1.0, -0.5, 0.25]
    vectors = [(None, same), (0, same), (50, same), (1, same), (2, None), (3, [1.0, None, 0.0]), (4, [float("nan"), 0.0, 0.0]), (100, [float("inf"), 0.0, 0.0]), (5, [0.0] * 3), (6, [2.0, 0.0, 1.0]), (150, [0.1, 0.1, 0.1])]
    pages = [(1, "http://a", "<p>é</p>"), (2, None, None), (3, "http://b", ""), (4, "http://c", "<p>é</p>"), (5, "http://ü x", "z" * 100_000)]
    _others(vectors, pages, path)
    return str(path)


@pytest.fixture(scope="session")
def empty(tmp_path_factory):
    path = tmp_path_factory.mktemp("empty")
    _documents([], path)
    _others([], [], path)
    return str(path)


@pytest.fixture(scope="session")
def repeats(tmp_path_factory):
    """Rows that repeat an id, with the same text and with another, and rows without an id."""
    path = tmp_path_factory.mktemp("repeats")
    passage = " ".join(f"q{i}" for i in range(70))
    rows = [(1, "one two three\nline", "en", "a")] * 3 + [(1, "another text under one id", "fr", "b"), (2, passage, "en", "a"), (3, passage, "en", "a"), (3, passage, "en", "a")]
    rows += [(None, passage, "en", None), (None, passage, "en", None), (None, "token = abcdefgh", None, "a"), (None, None, None, None), (4, "", "de", "a"), (4, None, "de", "a")]
    _documents(rows, path)
    _others([(0, [1.0, 0.5]), (0, [1.0, 0.5]), (0, [0.25]), (None, [1.0]), (50, None), (50, [2.0, 2.0]), (7, [1.0, 1.0]), (7, [1.0, 1.0])], [(1, "u", "x"), (1, "u", "x"), (None, None, "x"), (2, None, None), (None, "u", None)], path)
    return str(path)


@pytest.mark.parametrize("name", QUERIES)
def test_repeated_rows_and_null_ids(spark, repeats, name):
    """Every row has its result, and equal rows have equal ones."""
    rows = QUERIES[name](spark, repeats).collect()
    ids = [r[0] for r in rows]
    if name == "op7_exact_top_k":
        assert set(ids) == {0, 50} and sorted(r.vec_id for r in rows if r.query_id == 0) == [7, 50]
    elif name == "op9_warc":
        assert sorted(str(i) for i in ids) == ["1", "1", "2", "None", "None"]
    elif name == "op10_best_fit_packing":
        assert [ids.count(i) for i in (1, 2, 3, 4, None)] == [4, 1, 2, 2, 4] and all(r.piece == 0 for r in rows)
    else:
        assert [ids.count(i) for i in (1, 2, 3, 4, None)] == [4, 1, 2, 2, 4]
        if name != "op1_mix_sources":  # there a repeat is a document of its own, taken by its rank
            texts = 1 if name == "op6_secret_scans" else 2  # neither text under id 1 holds a secret
            assert len({tuple(r) for r in rows if r[0] == 3}) == 1 and len({tuple(r) for r in rows if r[0] == 1}) == texts
    if name == "op5_substring_dedup":
        assert {(r.doc_id, r.n_removed) for r in rows if r.n_words == 70} == {(2, 0), (3, 70), (None, 70)}
    if name == "op8_language_id":
        assert all(r.held_out is not None for r in rows)


def test_pipeline_on_repeated_rows_and_null_ids(spark, repeats):
    rows = corpus_pipeline.run(spark, repeats).collect()
    assert len(rows) and {r.doc_id for r in rows} <= {1, 2, 3, None}


def _docs(sf_dir):
    return duckdb.execute(f"SELECT doc_id, text FROM read_parquet('{sf_dir}/documents.parquet') ORDER BY doc_id").fetchall()


@pytest.mark.parametrize("name", SQL)
@pytest.mark.parametrize("where", ["small", "edges"])
def test_against_sql(spark, same_as_sql, edges, name, where):
    sf_dir = SMALL if where == "small" else edges
    same_as_sql(QUERIES[name](spark, sf_dir), SQL[name], sf_dir)


@pytest.mark.parametrize("name", QUERIES)
def test_empty_tables(spark, empty, name):
    assert QUERIES[name](spark, empty).count() == 0


def _first_lines(rows):
    """(id, text) of ``rows`` with each line in its first holder only."""
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate(UPPER)
    holder = {}
    for i, t in rows:
        for at, line in enumerate((t or "").split("\n")):
            if key(line):
                rank = (i is None, i or 0, _xx(t) if t is not None else 42, at)
                holder[key(line)] = min(holder.get(key(line), rank), rank)
    out = []
    for i, t in rows:
        lines = list(enumerate((t or "").split("\n")))
        kept = [x for at, x in lines if not key(x) or holder[key(x)] == (i is None, i or 0, _xx(t), at)]
        if kept:
            out.append((i, "\n".join(kept) if len(kept) < len(lines) else t))
    return out


def test_first_lines_by_brute_force(spark):
    rng = np.random.default_rng(6)
    rows = [(int(i), "\n".join(f" Line {x} " if x % 3 else f"line {x}" for x in rng.integers(0, 150, 6))) for i in rng.permutation(120)]
    rows += [(None, "line 1\nonly here"), (None, None), (7, "line 2\nmore"), (500, ""), (501, "Line 4\n\nLINE 4"), (502, "a\na")]
    docs = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, h1 string")
    text = lambda got: sorted(map(repr, got))
    for batches in (1, 2, 5):
        kept = line_dedup.keep_first_lines(docs, batches=batches, fanout=2)
        assert kept.columns == docs.columns
        assert text((r.doc_id, r.text) for r in kept.collect()) == text(_first_lines(rows))


def test_runs_are_joined_and_compacted_without_a_shuffle(spark):
    runs = line_dedup.LineRuns(spark, fanout=3)
    batch = lambda lo, hi: spark.range(lo, hi).selectExpr("id AS h1", "id * 7 AS h2", "1L AS n_docs").repartition(runs.buckets, "h1", "h2")
    for k in range(5):
        runs.add(batch(10 * k, 10 * k + 15), decided_at=2)
    assert [len(level) for level in runs.levels] == [2, 1]
    plan = runs.fresh(batch(0, 60))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "SortMergeJoin" in plan
    assert "Exchange" not in runs._sums(runs.levels[0])._jdf.queryExecution().executedPlan().toString()
    assert runs.fresh(batch(0, 60)).count() == 5 and runs.known(2).count() == 20
    runs.close()


def _removed(rows, window):
    """(id, words, removed, digest) of each row, window by window."""
    first, out = {}, []
    for i, t in rows:
        words = WORD.findall(t or "")
        for k in range(len(words) - window + 1):
            key = tuple(words[k : k + window])
            first[key] = min(first.get(key, 1 << 62), 1 << 62 if i is None else i)
    for i, t in rows:
        words, gone = WORD.findall(t or ""), set()
        for k in range(len(words) - window + 1):
            if first[tuple(words[k : k + window])] < (1 << 62 if i is None else i):
                gone |= set(range(k, k + window))
        kept = " ".join(w for k, w in enumerate(words) if k not in gone)
        out.append((i, len(words), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(map(repr, out))


@pytest.mark.parametrize("hot", [1, 5, 2000])
def test_repeats_by_brute_force(spark, hot, monkeypatch):
    """A passage in many surroundings (a crowded minimiser at every level), copies, periodic and long texts, repeated rows, null ids."""
    rng = np.random.default_rng(9)
    monkeypatch.setattr(substrings, "PART", 300)
    passage = [f"p{i}" for i in range(30)]
    some = lambda n: [f"w{x}" for x in rng.integers(0, 10_000, n)]
    rows = [(int(i), " ".join(some(int(rng.integers(0, 30))) + passage[: int(rng.integers(15, 31))] + some(int(rng.integers(0, 30))))) for i in range(60)]
    rows += [(100 + i, "\n ".join(passage + passage[:9])) for i in range(4)] + [(200 + i, "a b " * 60 + f"c{i % 2}") for i in range(4)]
    rows += [(None, " ".join(passage)), (None, None), (5, rows[5][1]), (5, "other " * 30), (300, " ".join(some(400) + passage + some(400))), (301, ""), (302, "x" * 2000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = substrings.remove_repeats(docs, window=12, gram=4, hot=hot).collect()
    assert sorted(map(repr, map(tuple, got))) == _removed(rows, 12)


def _fingerprint(text):
    words = WORD.findall((text or "").translate(UPPER))
    grams = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


@pytest.mark.parametrize("where", ["small", "edges"])
def test_simhash_by_brute_force(spark, edges, where):
    sf_dir = SMALL if where == "small" else edges
    fp = {i: _fingerprint(t) for i, t in _docs(sf_dir)}
    of = {i: i for i in fp}
    for a in sorted(fp):
        for b in fp:
            if a < b and (fp[a] ^ fp[b]).bit_count() <= 3 and of[a] != of[b]:
                low, high = sorted((of[a], of[b]))
                of = {k: low if v == high else v for k, v in of.items()}
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in QUERIES["op2_simhash_near_dedup"](spark, sf_dir).collect()}
    assert got == {i: (f"{f:016x}", of[i]) for i, f in fp.items()}


def test_trie_pairs_by_brute_force():
    rng = np.random.default_rng(1)
    base = rng.integers(0, 1 << 63, 40, dtype=np.uint64)
    keys = np.unique(np.concatenate([base, *[base ^ (np.uint64(1) << rng.integers(0, 64, 40, dtype=np.uint64)) for _ in range(6)]]))
    want = {(a, b) for i, a in enumerate(keys.tolist()) for b in keys.tolist()[i + 1 :] if (a ^ b).bit_count() <= 3}
    got = set()
    for found in simhash.trie_pairs(keys, 3):
        u, v = found[0], found[1]
        got |= {tuple(sorted((int(keys[a]), int(keys[b])))) for a, b in zip(u.tolist(), v.tolist())}
    assert got == want


def _xx(*values, seed=42):
    """Spark's xxhash64 of words and whole numbers, one after the other."""
    for v in values:
        raw = v.encode() if isinstance(v, str) else v.to_bytes(8, "little", signed=True)
        seed = xxhash.xxh64_intdigest(raw, seed)
    return seed - (1 << 64) if seed >> 63 else seed


def _fingerprints(texts):
    """I-Match, one text at a time: function of a text, with the band of ``texts``."""
    terms = lambda t: {_xx(w) & ~1 for w in WORD.findall((t or "").translate(UPPER))}
    df = {}
    for t in texts:
        for h in terms(t):
            df[h] = df.get(h, 0) + 1
    low = max(2, 0.005 * len(texts))
    band = {h for h, n in df.items() if low <= n <= max(low, 0.05 * len(texts))}
    seed = xxhash.xxh64_intdigest((20).to_bytes(4, "little"), 42)

    def entries(own, mark):
        held = {}
        for h in own:
            dealt = _xx(h, seed=seed)
            held.setdefault(dealt & 63, []).append(h)
            if (thin := (dealt >> 32) & 1023) < 64:
                held.setdefault(64 + thin, []).append(h)
        packed = lambda k, h: k << 56 | (h & (1 << 64) - 1) >> 8
        return [f"{mark}{k:02x}{_xx(*sorted(packed(k, h) for h in held[k])) & 0xFFFFFF:06x}" for k in sorted(held)]

    def one(text):
        every = terms(text)
        own = every & band
        few = len(own) < 4 or len(own) < 0.125 * len(every)
        return " ".join(entries(own, "") + entries(every if few else (), "w")) or "none"

    return one


def _likeness(a, b):
    x, y = set(a.split(" ")), set(b.split(" "))
    thin = lambda es: {e for e in es if e[-8:-7] >= "4"}
    either = lambda p, q: len({e[: max(0, len(e) - 6)] for e in p | q})
    if either(thin(x), thin(y)) >= 16:
        x, y = thin(x), thin(y)
    return len(x & y) / either(x, y)


@pytest.mark.parametrize("where", ["small", "edges", "merged"])
def test_fingerprints(spark, edges, where, monkeypatch):
    from seqmap.llm import base

    if where == "merged":  # as with a lexicon too large to broadcast
        monkeypatch.setattr(base, "BROADCAST_ROWS", -1)
    sf_dir = edges if where == "edges" else SMALL
    docs = [(i, t or "") for i, t in _docs(sf_dir)][::-1]
    got = {r.doc_id: r for r in QUERIES["op4_fingerprints"](spark, sf_dir).collect()}
    assert len(got) == len(docs)
    prints = _fingerprints([t for _, t in docs])
    for at, (i, t) in enumerate(docs):
        following = docs[(at + 1) % len(docs)][1]
        half = len(t) // 2
        edited = t[: len(t) - half] + following[:half]
        assert (got[i].n_chars, got[i].edited_sha256) == (len(t), hashlib.sha256(edited.encode()).hexdigest())
        assert (got[i].fingerprint, got[i].edited_fingerprint) == (prints(t), prints(edited))
        assert got[i].near_edited == pytest.approx(_likeness(prints(t), prints(edited)))
        assert got[i].near_next == pytest.approx(_likeness(prints(t), prints(following)))
    if where == "small":
        assert np.mean([r.near_edited > r.near_next for r in got.values()]) > 0.9


def test_fingerprints_of_repeated_rows_and_null_ids(spark):
    rows = [(2, "b c d e f"), (2, "b c d e f"), (2, "other text of two"), (None, "b c d e f"), (None, None), (None, None), (1, "")]
    got = fingerprints.fingerprint_edits(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r.doc_id or 0, r.n_chars) for r in got) == sorted((i or 0, len(t or "")) for i, t in rows)
    assert len({r.fingerprint for r in got if r.n_chars == 9}) == 1 and {r.fingerprint for r in got if not r.n_chars} == {"none"}
    alone = fingerprints.fingerprint_edits(spark.createDataFrame([(7, "one two three four")], "doc_id long, text string")).collect()
    assert len(alone) == 1 and alone[0].near_next == 1.0


ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)


def test_fingerprints_of_a_large_group_of_near_copies(spark, tmp_path):
    """Copies that hold a third of all rows have their common terms above the band, and each one or two words of its own."""
    rows = [(3 * g + k, " ".join(f"w{g}x{k}y{i}" for i in range(60)), "en", "web") for g in range(100) for k in (1, 2)]
    rows += [(3 * g, " ".join([*(f"c{i}" for i in range(58)), f"own{g}", f"own{g // 2}"]), "en", "web") for g in range(100)]
    _documents(rows, tmp_path)
    made = {r.doc_id: r.fingerprint for r in QUERIES["op4_fingerprints"](spark, str(tmp_path)).collect()}
    assert min(_likeness(made[3 * g], made[3 * g + 3]) for g in range(99)) > 0.5
    assert not set(made[1].split()) & set(made[2].split())


@pytest.mark.parametrize("where", ["small", "edges"])
def test_secrets_base_by_brute_force(spark, edges, where):
    sf_dir = SMALL if where == "small" else edges
    got = {r.doc_id: r for r in QUERIES["op6_secret_scans"](spark, sf_dir).collect()}
    for i, t in _docs(sf_dir):
        t = t or ""
        found = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(t) if len(m[2]) >= 6]
        found += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
        found += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
        said = ",".join(f"{('assign', 'access', 'hex')[k]}:{s}:{e}" for s, k, e in sorted(found))
        assert got[i].base_sha256 == hashlib.sha256(said.encode()).hexdigest()
        assert [got[i].n_assign, got[i].n_access, got[i].n_hex] == [sum(k == x for _, k, _ in found) for x in range(3)]


def test_secrets_confirmation():
    assert [k for k, _, _ in secrets.find(COUNTER_SIGNED)] == ["token"]
    assert secrets.find("eyJhbGciOiJI.not_json_at_all.zzz") == []
    key = bytes([0x30, 26, 0x02, 1, 0, 0x04, 21, *range(21)])
    assert secrets.is_der_key(key) and not secrets.is_der_key(key[:-1]) and not secrets.is_der_key(b"\x30" * 40)


def _der(rng, size):
    body = bytes(rng.integers(0, 256, size, dtype=np.uint8))
    length = lambda n: bytes([n]) if n < 128 else bytes([0x82]) + n.to_bytes(2, "big") if n > 255 else bytes([0x81, n])
    inner = b"\x02\x01\x00" + b"\x04" + length(size) + body
    return b"\x30" + length(len(inner)) + inner


def _ssh(rng, private):
    field = lambda x: len(x).to_bytes(4, "big") + x
    public = field(b"ssh-ed25519") + field(bytes(rng.integers(0, 256, 32, dtype=np.uint8)))
    if not private:
        return public
    return secrets.SSH_MAGIC + field(b"none") + field(b"none") + field(b"") + (1).to_bytes(4, "big") + field(public) + field(bytes(rng.integers(0, 256, 64, dtype=np.uint8)))


def test_secrets_planted_in_all_forms():
    """Every form of key and token between other text is found, whole and nothing else; the same forms with a broken inside are not."""
    rng = np.random.default_rng(8)
    b64 = lambda x: base64.b64encode(x).decode()
    wrap = lambda x, end: end.join(x[i : i + 64] for i in range(0, len(x), 64))
    url = lambda x: base64.urlsafe_b64encode(x.encode()).decode().rstrip("=")
    for size in (40, 100, 190, 400):
        der, ssh, public = _der(rng, size), _ssh(rng, True), _ssh(rng, False)
        pem = lambda x, end, head="": f"-----BEGIN PRIVATE KEY-----{end}{head}{wrap(b64(x), end)}{end}-----END PRIVATE KEY-----"
        token = lambda head: f"{url(head)}.{url('{' + chr(34) + 'sub' + chr(34) + ':1}')}.c2ln"
        planted = [
            ("pem", pem(der, "\n")), ("pem", pem(ssh, "\r\n")), ("pem", pem(der, "\\n")), ("der", b64(der)), ("der", wrap(b64(der), "\n")), ("der", wrap(b64(der), "\\n")), ("der", der.hex()),
            ("ssh", b64(ssh)), ("ssh", b64(public)), ("token", token('{"alg":"none"}')), ("token", token('{ "alg": "HS256"}')), ("token", token('{\n "typ":"x","alg":"a"}')),
            ("pem", pem(bytes(48), "\n", "Proc-Type: 4,ENCRYPTED\nDEK-Info: AES-128-CBC,00\n\n")),
        ]
        broken = [pem(der[:-1], "\n"), b64(der[:-1]), b64(ssh + b"x"), b64(secrets.SSH_MAGIC + bytes(60)), der[:-2].hex(), token('{"typ":"x"}'), token("[1]"), pem(bytes(48), "\n")]
        text, want = "é ", []
        for k in rng.permutation(len(planted) + len(broken)):
            if k < len(planted):
                want.append((planted[k][0], len(text), len(text) + len(planted[k][1])))
            text += (planted[k][1] if k < len(planted) else broken[k - len(planted)]) + " ü \n ü "
        assert [x for x in secrets.find(text) if x[0] in secrets.ADDED] == want
    assert [x[1:] for x in secrets.find("see id_" + COUNTER_SIGNED) if x[0] == "token"] == [(7, 7 + len(COUNTER_SIGNED))]


@pytest.mark.parametrize("part", ["eyJ", "-ey-", "a", "eyJ.", "A" * 50 + "\n", "-----BEGIN KEY-----", "0a", "eyJhbGciOiJIUzI1NiJ9."])
def test_secrets_scan_is_linear(part):
    """A megabyte of what candidates begin with takes seconds at most."""
    began = time.perf_counter()
    secrets.find(part * (1_000_000 // len(part)))
    assert time.perf_counter() - began < 20


def _characters(text):
    """Letters and marks in lower case, all else blanks, one a stretch."""
    import unicodedata

    kept = [x if unicodedata.category(x)[0] in "LM" else " " for x in text]
    kept = [x.lower() if x != " " and len(x.lower()) == 1 else x for x in kept]
    return [ord(x) for i, x in enumerate(kept) if x != " " or i == 0 or kept[i - 1] != " "]


def _buckets(text):
    """Bucket of every n-gram of one to three characters, one by one."""
    c, low = _characters(text), 0xFFFFFFFF
    for n in (1, 2, 3):
        for i in range(len(c) - n + 1):
            h = c[i]
            for x in c[i + 1 : i + n]:
                h = (h * 0x01000193 & low) ^ x
            h = h + n & low
            h = (h ^ h >> 15) * 0x85EBCA6B & low
            yield ((h ^ h >> 13) * 0xC2B2AE35 & low) >> 16


def _bayes(fitted, asked):
    """(language, posterior) of the texts ``asked``, learned from (text, language) pairs; None for texts without a letter."""
    counts, docs = {}, {}
    for text, name in fitted:
        docs[name] = docs.get(name, 0) + 1
        for b in _buckets(text):
            own = counts.setdefault(name, {})
            own[b] = own.get(b, 0) + 1
    names, out = sorted(docs), []
    total = {name: sum(counts.get(name, {}).values()) + 0.5 * 65536 for name in names}
    for text in asked:
        if not any(x.isalpha() for x in text or ""):
            out.append(None)
            continue
        grams = list(_buckets(text))
        logs = [np.log(docs[name] / sum(docs.values())) + sum(np.log((counts.get(name, {}).get(b, 0) + 0.5) / total[name]) for b in grams) for name in names]
        out.append((names[int(np.argmax(logs))], 1 / sum(np.exp(x - max(logs)) for x in logs)))
    return out


def test_language_held_out_accuracy(spark):
    rows = QUERIES["op8_language_id"](spark, SMALL).collect()
    lang = dict(duckdb.execute(f"SELECT doc_id, lang FROM read_parquet('{SMALL}/documents.parquet')").fetchall())
    text = dict(_docs(SMALL))
    out = [r for r in rows if r.held_out and lang[r.doc_id] and r.lang_pred != "und"]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in rows)
    assert out and np.mean([r.lang_pred == lang[r.doc_id] for r in out]) >= 0.9
    assert all((r.lang_pred == "und") == (not any(c.isalpha() for c in text[r.doc_id] or "")) for r in rows)


@pytest.mark.parametrize("where", ["small", "edges"])
def test_language_by_brute_force(spark, edges, where):
    sf_dir = SMALL if where == "small" else edges
    docs = duckdb.execute(f"SELECT doc_id, text, lang FROM read_parquet('{sf_dir}/documents.parquet') ORDER BY doc_id").fetchall()
    docs = [d for d in docs if len(d[1] or "") < 20_000]  # only here: the slow count; long texts are left to the next test
    fitted = [(t, name) for i, t, name in docs if t is not None and name is not None and (i is None or zlib.crc32(str(i).encode()) % 3 != 1)]
    frame = spark.createDataFrame(docs, "doc_id long, text string, lang string").withColumn("held", language.held_out(F.col("doc_id")))
    model = language.fit(frame.filter("NOT held"))
    got = {(r.doc_id, r.text): (r.lang_pred, r.score) for r in language.predict(frame, model).collect()}
    for (i, t, _), want in zip(docs, _bayes(fitted, [t for _, t, _ in docs])):
        said, score = got[i, t]
        assert (said, score) == ("und", 0.0) if want is None else score == pytest.approx(want[1], abs=1e-3) and (said == want[0] or score < 0.51)


def test_language_of_very_long_texts():
    """Slices of one text agree with the whole, but for the n-grams across a cut."""
    text = "die straße führt 12 km übers land, 𠀀 the road leads on " * 40_000
    raw, offsets = np.frombuffer(text.encode(), np.uint8), np.array([0, len(text.encode())])
    parts = list(language.cut_slices(raw, offsets))
    assert len(parts) > 8 and b"".join(p[2] for p in parts) == text.encode() and all(len(p[2]) <= 256 << 10 for p in parts)
    total = lambda found: [next(found).sum() > 0, *(np.bincount(ids, minlength=1 << 16) for ids, _ in found)]
    whole, cut = total(language.features(text.encode(), offsets)), [total(language.features(p, e)) for _, _, p, e in parts]
    for n in (1, 2, 3):
        assert np.abs(whole[n] - sum(c[n] for c in cut)).sum() <= 2 * n * len(parts)


def test_language_edges(spark, edges):
    got = {r.doc_id: r for r in QUERIES["op8_language_id"](spark, edges).collect()}
    assert {i for i, r in got.items() if r.lang_pred == "und"} == {1, 2, 3}
    frame = spark.createDataFrame([(None, "the end", "en"), (7, "²", "en"), (7, "²", "en"), (8, "das ende", None)], "doc_id long, text string, lang string")
    assert [r.h for r in frame.select(language.held_out(F.col("doc_id")).alias("h")).collect()][0] is False
    assert language.predict(frame, language.fit(frame)).filter("lang_pred = 'und' AND score = 0").count() == 2
    assert language.predict(frame, language.fit(frame.filter("lang IS NULL"))).filter("lang_pred = 'und'").count() == 4


def test_keep_known_judges_by_the_other_half(spark):
    words = {"xx": "lorem ipsum dolor sit amet", "yy": "krk vlk prst skrz hrb"}
    rows = [(i, words[name], name) for i in range(40) for name in ("xx" if i % 4 < 2 else "yy",)] + [(100, "12 34", "xx"), (101, None, "yy"), (102, "k", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    assert {r.doc_id for r in language.keep_known(docs).collect()} >= set(range(40))
    assert not {100, 101} & {r.doc_id for r in language.keep_known(docs).collect()}
    assert {r.doc_id for r in language.keep_known(docs, languages=["yy"]).collect()} - {102} == {i for i in range(40) if i % 4 >= 2}
    sure = {r.doc_id for r in language.keep_known(docs, min_score=0.9999).collect()}
    assert set(range(40)) <= sure and 102 not in sure


def test_warc_salvage():
    parts = [warc.member(warc.record(i, f"http://x/{i}", b"payload %d" % i * 50, True, None, "1970-01-01T00:00:00Z")) for i in range(5)]
    whole = b"".join(parts)
    assert [h["warc-record-id"] for _, _, gap, h, _ in warc.salvage(whole) if gap is None] == [f"<urn:page:{i}>" for i in range(5)]
    at = len(parts[0]) + len(parts[1]) + 40
    broken = whole[:at] + bytes([whole[at] ^ 0xFF]) + whole[at + 1 :]
    found = list(warc.salvage(broken))
    assert [h["warc-record-id"] for _, _, gap, h, _ in found if gap is None] == [f"<urn:page:{i}>" for i in (0, 1, 3, 4)]
    assert [(a, n) for a, n, gap, _, _ in found if gap] == [(len(parts[0]) + len(parts[1]), len(parts[2]))]
    assert sum(n for _, n, _, _, _ in found) == len(broken)


def test_warc_salvage_inside_members(spark, tmp_path):
    """Records of one large member are recovered one by one, from a broken record and from a member cut short."""
    made = [warc.record(i, f"http://x/{i}", b"payload %d " % i * 500, True, None, "1970-01-01T00:00:00Z") for i in range(6)]
    ids = lambda data: [h["warc-record-id"] for _, _, gap, h, _ in warc.salvage(data) if gap is None]
    names = [f"<urn:page:{i}>" for i in range(6)]
    inner = made.copy()
    inner[2] = inner[2].replace(b"payload 2 ", b"payload X ", 1)
    whole = warc.member(b"".join(inner))
    assert ids(whole) == names[:2] + names[3:]
    (at, size, why, _, _), = [x for x in warc.salvage(whole) if x[2]]
    assert (at, size) == (0, 0) and f"{len(made[2])} bytes at {len(made[0]) + len(made[1])}" in why
    noise = np.random.default_rng(1).integers(0, 256, 200_000, dtype=np.uint8).tobytes()
    big = warc.member(b"".join([*made[:4], warc.record(9, None, noise, True, None, "1970-01-01T00:00:00Z"), made[4]]))
    cut = big[: len(big) - 5000]
    tail = warc.member(made[5])
    assert ids(cut + tail) == names[:4] + names[5:]
    assert sum(n for _, n, _, _, _ in warc.salvage(cut + tail)) == len(cut + tail)
    assert ids(b"junk" + made[0] + made[1][:-3] + made[2]) == [names[0], names[2]]


def test_warc_files_are_bounded_by_bytes(spark, tmp_path):
    rng = np.random.default_rng(2)
    rows = [(i, None, rng.integers(0, 1 << 30, 400).tobytes().hex()) for i in range(60)] + [(None, "u", "x"), (7, "again", "y"), (7, None, "y"), (3, None, "y")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1)
    warc.write(pages, str(tmp_path / "w"), file_bytes=20_000)
    sizes = [p.stat().st_size for p in (tmp_path / "w").glob("part-*")]
    assert len(sizes) > 3 and max(sizes) < 20_000 + 5_000
    got = warc.read(spark, str(tmp_path / "w")).collect()
    assert all(r.gap is None for r in got) and len(got) == len(rows)
    assert sorted((r.page_id, r.record_type, r.refers_to or -1) for r in got if r.payload_bytes == 1 and r.page_id) == [(3, "revisit", 7), (7, "response", -1), (7, "response", -1)]
    assert {bytes(r.payload).decode() for r in got if r.payload is not None} == {h for _, _, h in rows}


def test_packing_knows_added_tokens(spark):
    from seqmap import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = ["a <|endoftext|> b", "<|endoftext|>", "<|endoftext|", " x" * 3000 + "<|endoftext|>", "z" * 9000, None, ""]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)] + [(None, "x"), (0, texts[0])], "doc_id long, text string")
    got = packing.pieces(docs, with_ids=True).collect()
    for i, t in enumerate(texts):
        own = sorted({(r.piece, bytes(r.ids)) for r in got if r.doc_id == i})
        assert np.frombuffer(b"".join(x for _, x in own), "<u4").tolist() == [*tok.encode(t or "", add_special_tokens=False).ids, 2]
    assert packing.pack(docs).count() == len(got)


def test_packing_loads_tokenizers_for_texts_that_need_it_only(monkeypatch):
    import tokenizers

    loaded, whole = [], tokenizers.Tokenizer

    class Counted:
        @staticmethod
        def from_file(path):
            loaded.append(path)
            return whole.from_file(path)

    monkeypatch.setattr(tokenizers, "Tokenizer", Counted)
    paths = packing.public_paths()
    encode, own = packing.encoder.__wrapped__(paths), whole.from_file(paths[0])
    same = lambda t: encode(t).tolist() == own.encode(t, add_special_tokens=False).ids
    assert same("Some words, einige W\u00f6rter.\n") and same("") and loaded == []
    assert same("a <|endoftext|> b") and same("z" * 9000) and same("and words again") and loaded == [paths[0]]


def test_pipeline_bounds_batches_to_workers(spark):
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    told = pa.schema([("rows", pa.int64()), ("bytes", pa.int64())])

    def seen(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([x]) for x in (batch.num_rows, batch.nbytes)], schema=told)

    for stage in (language.keep_known, simhash.keep_one, packing.pack):
        own = spark.newSession()
        few = own.createDataFrame([(1, "some words", "en"), (2, "other words", "en")], "doc_id long, text string, lang string")
        stage(few).collect()
        # One text is longer than a batch may be; it comes whole.
        long = own.range(0, 4000, 1, 1).select(F.when(F.col("id") == 7, F.lit("x" * (9 << 20))).otherwise(F.repeat(F.lit("some words "), 300)).alias("text"))
        sizes = [tuple(r) for r in long.mapInArrow(seen, "rows long, bytes long").collect()]
        assert sum(n for n, _ in sizes) == 4000 and max(b for _, b in sizes) < 14 << 20 and sorted(b for _, b in sizes)[-2] < 5 << 20
        own.conf.set(key, "1m")
        stage(few).collect()
        assert own.conf.get(key) in ("1m", "1048576b")


@pytest.mark.parametrize("where", ["small", "edges"])
def test_packing_is_whole_and_gapless(spark, edges, where):
    from seqmap import _tokenizer_assets
    from tokenizers import Tokenizer

    sf_dir = SMALL if where == "small" else edges
    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rows = QUERIES["op10_best_fit_packing"](spark, sf_dir).collect()
    docs, seats = {}, {}
    for r in rows:
        docs.setdefault(r.doc_id, []).append(r)
        seats.setdefault(r.sequence_id, []).append(r)
    for i, t in _docs(sf_dir):
        ids = np.array([*tok.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        own = sorted(docs[i], key=lambda r: r.piece)
        assert [r.piece for r in own] == list(range(len(own))) and sum(r.length for r in own) == len(ids)
        assert len(own) == -(-len(ids) // 1024) and all(r.length == 1024 for r in own[1:])
        for r in own:
            assert zlib.crc32(ids[r.start : r.start + r.length].tobytes()) == r.ids_crc32
    for own in seats.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 1024
    assert len(seats) <= packed_count([r.length for r in rows])


def packed_count(lengths):
    """Sequences of sequential best-fit decreasing."""
    gaps = []
    for n in sorted(lengths, reverse=True):
        fit = [g for g in gaps if g >= n]
        if fit:
            gaps.remove(min(fit))
            gaps.append(min(fit) - n)
        else:
            gaps.append(1024 - n)
    return len(gaps)


@pytest.mark.parametrize("seed", range(8))
def test_sweeps_are_best_fit_decreasing(seed):
    """The seats hold every document once, none overlaps, and the sequences are those of sequential best-fit decreasing."""
    rng = np.random.default_rng(seed)
    top = [1024, 600, 300, 90, 1024, 1024, 513, 20][seed]
    lengths = np.minimum(1024, rng.geometric(3 / top, 600) if seed % 2 else rng.integers(1, top + 1, 600)).tolist()
    counts = {int(n): lengths.count(n) for n in set(lengths)}
    seen, held = {}, {}
    for length, rank, n, each, first, offset in packing.sweeps(counts, 1024):
        for k in range(n):
            seen.setdefault(length, []).append(rank + k)
            held.setdefault(first + k // each, []).append((offset + k % each * length, length))
    assert {length: sorted(r) for length, r in seen.items()} == {length: list(range(n)) for length, n in counts.items()}
    for own in held.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 1024
    assert len(held) == packed_count(lengths)


def test_branch_and_bound_by_brute_force():
    rng = np.random.default_rng(3)
    q, c = rng.integers(-40, 40, (37, 5)).astype(float), rng.integers(-40, 40, (37, 300)).astype(float)
    for j, (alive, scores) in enumerate(topk.branch_and_bound(q, c, 4, np.full(5, -np.inf), step=8)):
        want = topk.best(np.arange(300), q[:, j] @ c, 4)
        top = topk.best(alive, scores, 4)
        assert alive[top].tolist() == want.tolist()


def test_top_k_over_many_cells(spark, monkeypatch):
    """Cells, blocks and query blocks of a few rows; ragged vectors, null and repeated ids."""
    monkeypatch.setattr(topk, "BLOCK_ROWS", 7)
    monkeypatch.setattr(topk, "QUERY_ROWS", 3)
    rng = np.random.default_rng(4)
    rows = [(i, rng.integers(-9, 9, rng.integers(1, 6)).astype(float).tolist()) for i in range(90)]
    frame = lambda rows: spark.createDataFrame(rows, "vec_id long, v array<double>")
    given = frame(rows + rows[:5] + [(None, [9.0] * 5), (95, None), (None, None)])
    asked = frame([r for r in rows if r[0] % 4 == 0] + [(None, [1.0]), (200, [1.0, 1.0])])
    got = sorted(tuple(r) for r in topk.top_k(given, asked, k=4, dims=2, cell_bytes=8 * 5 * 10).collect())
    dot = lambda a, b: int(sum(x * y for x, y in zip(a, b)))
    want = []
    for i, v in [*(r for r in rows if r[0] % 4 == 0), (200, [1.0, 1.0])]:
        scored = sorted((-dot(v, w), j) for j, w in rows if j != i)[:4]
        want += [(i, n + 1, j, -s) for n, (s, j) in enumerate(scored)]
    assert got == sorted(want)


def test_near_duplicates_by_brute_force(spark):
    """Links at five-word shingles and a Jaccard similarity of 0.8; clean documents stay alone."""
    words = [f"t{i}" for i in range(200)]
    rows = [(1, " ".join(words)), (2, " ".join([*words[:-3], "x", "y", "z"])), (3, " ".join(words[::-1])), (4, " ".join(words[:100])), (5, " ".join(words)), (6, None), (7, "one two"), (8, "one two")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = {r.doc_id for r in simhash.keep_one(docs, size=5, similarity=0.8).collect()}
    assert {1, 2, 5} & kept and len({1, 2, 5} & kept) == 1
    assert {3, 4} <= kept and len({7, 8} & kept) == 1


def _variants(seed: int, length: int, tight: int, loose: int, groups: int):
    """Texts of different words by group: a base, variants of one changed word, and variants of four to six."""
    rng = np.random.default_rng(seed)
    rows = []
    for g in range(groups):
        for edits in [0, *[1] * tight, *rng.integers(4, 7, loose).tolist()]:
            words = [f"g{g}w{i}" for i in range(length)]
            for at in rng.choice(length, edits, replace=False):
                words[at] = f"x{rng.integers(1 << 40)}"
            rows.append((len(rows), " ".join(words)))
    return rows


def _linked(rows, size: int = 5, similarity: float = 0.8) -> dict:
    """The least id that links of all pairs reach."""
    sets = [set(simhash.shingle_hashes(t, size).tolist()) for _, t in rows]
    root = list(range(len(rows)))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    holders = {}
    for i, one in enumerate(sets):
        for h in one:
            holders.setdefault(h, []).append(i)
    for i, j in {(i, j) for held in holders.values() for i in held for j in held if i < j}:
        if (a := top(i)) != (b := top(j)):
            common = len(sets[i] & sets[j])
            if common >= similarity * (len(sets[i]) + len(sets[j]) - common):
                root[max(a, b)] = min(a, b)
    return {rows[i][0]: rows[top(i)][0] for i in range(len(rows))}


def test_links_that_fail_do_not_hide_others(spark):
    rows = _variants(seed=1, length=204, tight=20, loose=2, groups=30)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.doc_id: r.group_id for r in simhash.near_duplicates(docs).collect()} == _linked(rows)


def test_no_near_duplicate_is_missed(spark, monkeypatch):
    """Short texts at exactly 0.8, pairs about it, a shingle that many hold; holders dealt to several places give the same."""
    rows = []
    for g in range(150):
        words = [f"p{g}w{i}" for i in range(9)]
        rows += [(2 * g, " ".join(words[:8])), (2 * g + 1, " ".join(words))]
    rows += [(1000 + i, t) for i, t in _variants(seed=2, length=94, tight=3, loose=3, groups=30)]
    rows += [(5000 + i, f"a b c d e f u{i} v{i} w{i % 7}") for i in range(50)]
    docs, want = spark.createDataFrame(rows, "doc_id long, text string"), _linked(rows)
    assert {r.doc_id: r.group_id for r in simhash.near_duplicates(docs).collect()} == want
    monkeypatch.setattr(simhash, "HOLDERS", 3)
    monkeypatch.setattr(simhash, "MOST_FREQUENT", 0)
    assert {r.doc_id: r.group_id for r in simhash.near_duplicates(docs).collect()} == want


def test_near_duplicates_go_by_simhash_too(spark):
    """Links of brute force: 64-bit SimHashes of five-word shingles within three bits, or a Jaccard similarity of 0.8."""
    passage = [f"p{i}" for i in range(5)] * 40
    rows = [(10 + i, " ".join([*passage, *(f"tail{i}x{k}" for k in range(16))])) for i in range(6)]  # alike but for what is repeated
    rows += [(100 + i, t) for i, t in _variants(seed=3, length=150, tight=3, loose=3, groups=8)]
    rows += [(900, None), (901, " \n"), (902, "one two"), (9, rows[8][1]), (903, rows[0][1])]
    ids, sets = [i for i, _ in rows], [simhash.shingle_hashes(t, 5) for _, t in rows]
    fps = [sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h.tolist()) > len(h)) for h in sets]
    by_jaccard = {i: i for i in ids}
    of = dict(by_jaccard)
    for a, i in enumerate(ids):
        for b in range(a):
            common = len(set(sets[a].tolist()) & set(sets[b].tolist()))
            alike = common >= 0.8 * (len(set(sets[a].tolist())) + len(set(sets[b].tolist())) - common)
            for groups, linked in ((of, alike or (fps[a] ^ fps[b]).bit_count() <= 3), (by_jaccard, alike)):
                if linked and groups[i] != groups[ids[b]]:
                    low, high = sorted((groups[i], groups[ids[b]]))
                    groups.update({k: low for k, v in groups.items() if v == high})
    assert by_jaccard != of and len({of[i] for i in range(10, 16)}) == 1
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.doc_id: r.group_id for r in simhash.near_duplicates(docs, size=5, similarity=0.8).collect()} == of
    assert {r.doc_id for r in simhash.keep_one(docs, size=5, similarity=0.8).collect()} == set(of.values())


@pytest.mark.parametrize("where", ["small", "edges"])
def test_pipeline(spark, edges, where):
    sf_dir = SMALL if where == "small" else edges
    docs, columns = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = corpus_pipeline.settle(stage(spark, docs, sf_dir), name)
        assert out.columns == columns
        before, after = {r.doc_id for r in docs.select("doc_id").collect()}, {r.doc_id for r in out.select("doc_id").collect()}
        assert after <= before
        if name == "language_id":
            if where == "small":
                half = lambda i: zlib.crc32(str(i).encode()) % 2
                held = [tuple(r) for r in docs.select("doc_id", "text", "lang").collect()]
                for k in (0, 1):
                    mine = [d for d in held if half(d[0]) == k]
                    said = _bayes([(t, x) for i, t, x in held if half(i) != k and t is not None and x is not None], [t for _, t, _ in mine])
                    want = {i for (i, _, _), p in zip(mine, said) if p and p[1] >= 0.5}
                    assert {i for i in after if half(i) == k} == want
            assert before - after >= {i for i, t in _docs(sf_dir) if not any(c.isalpha() for c in t or "")}
        if name == "line_dedup":
            lines = [k for r in out.collect() for k in {x.strip(" \t\n\x0b\x0c\r").translate(UPPER) for x in r.text.split("\n")} if k]
            assert len(lines) == len(set(lines))
        docs = out
    rows = corpus_pipeline.STAGES[-1][1](spark, docs, sf_dir).collect()
    total = {}
    for r in rows:
        total[r.sequence_id] = total.get(r.sequence_id, 0) + r.length
    assert total and max(total.values()) <= 1024
    assert {r.doc_id for r in rows} == {r.doc_id for r in docs.select("doc_id").collect()}


def test_pipeline_on_empty_tables(spark, empty):
    assert corpus_pipeline.run(spark, empty).count() == 0
