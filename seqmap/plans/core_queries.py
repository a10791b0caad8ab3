"""Registered queries of the mapping methods, with DuckDB SQL where SQL can express them."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import store
from ..functions import encode
from ..functions.cost import work
from ..operators import accuracy, baselines, candidates, chunks, index, mapper, segments, select, verify
from ..operators.mapper import Config
from ..sources import tables as T

Q, K, L = 10, 5, 100
QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


# ---- SQL of the inputs -------------------------------------------------------------------------------------------
def _fold(c: str) -> str:
    return f"regexp_replace(translate(lower({c}), '{encode.ACCENTED}', '{encode.FOLDED}'), '[^a-z]', '', 'g')"


def _dna(c: str) -> str:
    return f"translate({_fold(c)}, '{encode.LETTERS}', '{encode.CYCLE}')"


def _code(g: str, q: int) -> str:
    return "(" + " + ".join(f"(instr('ACGT', substr({g}, {i + 1}, 1)) - 1) * {4 ** (q - 1 - i)}" for i in range(q)) + ")::BIGINT"


#: A column ``text``, encoded.
FOLDED = _dna("text")
#: Code of a column ``gram`` of the usual length.
BRIEF = _code("gram", Q)
REF = f"ref AS MATERIALIZED (SELECT doc_id AS ref_id, {_dna('text')} AS seq FROM documents WHERE {_dna('text')} <> '')"


def _reads(length: int = L, stride: int | None = None, name: str = "reads") -> str:
    """SQL of the real reads."""
    stride = stride or length // 2
    return (
        f"{name} AS MATERIALIZED (SELECT item_id * 1000 + w AS read_id, substr(t, (w * {stride} + 1)::BIGINT, {length}) AS seq FROM "
        f"(SELECT item_id, t, unnest(range(0, (length(t) - {length}) // {stride} + 1)) AS w FROM (SELECT item_id, {_dna('text')} AS t FROM benchmark) WHERE length(t) >= {length}))"
    )


def _post(q: int, name: str = "post") -> str:
    """Grams by place; cut in stretches of 64 first, as a part of a long string costs its offset."""
    return (
        f"{name} AS MATERIALIZED (SELECT ref_id, c * 64 + p AS pos, substr(ch, p + 1, {q}) AS gram FROM "
        f"(SELECT ref_id, c, substr(seq, c * 64 + 1, {63 + q}) AS ch FROM (SELECT ref_id, seq, unnest(range(0, (length(seq) - {q}) // 64 + 1)) AS c FROM ref WHERE length(seq) >= {q})), range(0, 64) t(p) WHERE p + {q} <= length(ch))"
    )


def _edit_starts(k: int = K, length: int = L, reads: str | None = None) -> str:
    """All starts within k edits: seeded by k + 1 equal parts, one of which must be intact, then every start and length compared."""
    step = length // (k + 1)
    return f"""{REF}, {reads or _reads(length)}, {_post(step, 'seedpost')},
parts AS (SELECT read_id, seq, i * {step} AS off, substr(seq, i * {step} + 1, {step}) AS part FROM reads, range(0, {k + 1}) t(i)),
cand AS (SELECT DISTINCT p.read_id, p.seq AS read, s.ref_id, s.pos - p.off AS l FROM parts p JOIN seedpost s ON s.gram = p.part),
places AS (SELECT DISTINCT read_id, read, ref_id, l + d AS pos FROM cand, range({-k}, {k + 1}) t(d) WHERE l + d >= 0),
tried AS (SELECT p.read_id, p.ref_id, p.pos, levenshtein(p.read, substr(r.seq, p.pos + 1, n)) AS dist FROM places p JOIN ref r USING (ref_id), range({length - k}, {length + k + 1}) t(n) WHERE p.pos + n <= length(r.seq)),
starts AS MATERIALIZED (SELECT read_id, ref_id, pos::INT AS pos, min(dist)::INT AS dist FROM tried WHERE dist <= {k} GROUP BY ALL)"""


LOCI = """isl AS (SELECT *, sum(f) OVER (PARTITION BY read_id, ref_id ORDER BY pos) AS i FROM (SELECT *, CASE WHEN pos - lag(pos) OVER (PARTITION BY read_id, ref_id ORDER BY pos) <= 1 THEN 0 ELSE 1 END AS f FROM starts)),
loci AS MATERIALIZED (SELECT read_id, ref_id, min(pos) AS lo, max(pos) AS hi, min(dist) AS dist FROM isl GROUP BY read_id, ref_id, i)"""


def _ref(spark, d):
    return T.reference(spark, d)


def _index(spark, d, q: int = Q) -> index.GramIndex:
    """The stored index of documents, built by the first query that needs it."""
    return index.stored(_ref(spark, d), d, q)


# ---- encoding and index ------------------------------------------------------------------------------------------
@query(f"SELECT doc_id, length(t)::INT AS n, md5(t) AS digest FROM (SELECT doc_id, {_fold('text')} AS t FROM documents)")
def encode_text(spark: SparkSession, d: str) -> DataFrame:
    t = encode.fold(F.col("text"))
    return T.table(spark, d, "documents").select("doc_id", F.char_length(t).alias("n"), F.md5(t).alias("digest"))


@query(f"SELECT doc_id, length(t)::INT AS n, md5(t) AS digest FROM (SELECT doc_id, {_dna('text')} AS t FROM documents)")
def encode_dna4(spark: SparkSession, d: str) -> DataFrame:
    t = encode.dna4(F.col("text"))
    return T.table(spark, d, "documents").select("doc_id", F.char_length(t).alias("n"), F.md5(t).alias("digest"))


@query(f"WITH {_reads()} SELECT read_id, reverse(translate(seq, 'ACGT', 'TGCA')) AS seq FROM reads")
def reverse_complement(spark: SparkSession, d: str) -> DataFrame:
    return T.real_reads(spark, d).select("read_id", encode.reverse_complement(F.col("seq")).alias("seq"))


@query(f"WITH {REF}, {_post(6)} SELECT ref_id, count(*)::BIGINT AS n, count(DISTINCT gram)::BIGINT AS n_distinct, max(pos)::INT AS last FROM post GROUP BY ref_id")
def gram_explode_q6(spark: SparkSession, d: str) -> DataFrame:
    return index.postings(_ref(spark, d), 6).groupBy("ref_id").agg(F.count("*").alias("n"), F.countDistinct("gram").alias("n_distinct"), F.max("pos").alias("last"))


@query(f"WITH {_reads()}, g AS (SELECT read_id, unnest(range(0, {L} - 5)) AS off, seq FROM reads) SELECT read_id, off::INT AS off, substr(seq, off + 1, 6) AS gram FROM g")
def gram_arrays_sql(spark: SparkSession, d: str) -> DataFrame:
    return T.real_reads(spark, d).select("read_id", F.explode(encode.grams_sql(F.col("seq"), 6)).alias("g")).select("read_id", "g.off", "g.gram")


@query(f"WITH {REF}, {_post(3)}, c AS (SELECT ref_id, gram, count(*) AS n FROM post GROUP BY ALL) SELECT ref_id, count(*)::INT AS n_grams, max(n)::BIGINT AS most FROM c GROUP BY ref_id")
def gram_profile_map(spark: SparkSession, d: str) -> DataFrame:
    c = index.postings(_ref(spark, d), 3).groupBy("ref_id", "gram").agg(F.count("*").alias("n"))
    m = c.groupBy("ref_id").agg(F.map_from_entries(F.collect_list(F.struct("gram", "n"))).alias("m"))
    return m.select("ref_id", F.size("m").alias("n_grams"), F.array_max(F.map_values("m")).alias("most"))


@query(f"WITH {REF}, {_post(8)} SELECT {_code('gram', 8)} AS gram, count(*)::BIGINT AS freq FROM post GROUP BY post.gram")
def gram_freq_q8(spark: SparkSession, d: str) -> DataFrame:
    return index.frequencies(index.postings(_ref(spark, d), 8))


@query(f"WITH {REF}, {_post(8)} SELECT gram, count(*)::BIGINT AS freq FROM post GROUP BY gram ORDER BY freq DESC, gram LIMIT 20")
def top_grams(spark: SparkSession, d: str) -> DataFrame:
    f = index.frequencies(index.postings(_ref(spark, d), 8)).select(encode.gram_text(F.col("gram"), 8).alias("gram"), "freq")
    return f.orderBy(F.col("freq").desc(), "gram").limit(20)


@query(f"WITH {REF}, {_post(8)}, f AS (SELECT gram, count(*) AS freq FROM post GROUP BY gram) SELECT (length(bin(freq)) - 1)::INT AS log2, count(*)::BIGINT AS n_grams, sum(freq)::BIGINT AS n_postings FROM f GROUP BY 1")
def index_list_histogram(spark: SparkSession, d: str) -> DataFrame:
    f = index.frequencies(index.postings(_ref(spark, d), 8))
    return f.groupBy((F.length(F.bin("freq")) - 1).cast("int").alias("log2")).agg(F.count("*").alias("n_grams"), F.sum("freq").alias("n_postings"))


@query(f"WITH {REF}, {_post(6)} SELECT {_code('gram', 6)} AS gram, count(DISTINCT (ref_id, pos // 65536))::BIGINT AS n_blocks, count(*)::BIGINT AS n, min(pos)::INT AS first, max(pos)::INT AS last FROM post GROUP BY post.gram")
def posting_blocks(spark: SparkSession, d: str) -> DataFrame:
    p = index.pack(index.postings(_ref(spark, d), 6))
    return p.groupBy("gram").agg(
        F.count("*").alias("n_blocks"), F.sum(F.size("positions")).alias("n"), F.min(F.element_at("positions", 1)).alias("first"), F.max(F.element_at("positions", -1)).alias("last")
    )


def _vectors(q: int) -> str:
    """Postings with the bits of the hashed grams that start up to 16 places behind."""
    return f"vecs AS MATERIALIZED (SELECT *, bit_or(1 << (({_code('gram', q)} * 2654435761) % 16)::INT) OVER (PARTITION BY ref_id ORDER BY pos RANGE BETWEEN CURRENT ROW AND 16 FOLLOWING) AS vec FROM post)"


@query(f"WITH {REF}, {_post(8)}, {_vectors(8)} SELECT ref_id, sum(vec)::BIGINT AS vec_sum, bit_xor(vec * (pos % 1009))::BIGINT AS vec_mix, count(*)::BIGINT AS n FROM vecs GROUP BY ref_id")
def neighbour_vectors(spark: SparkSession, d: str) -> DataFrame:
    """Checks of each contig's vectors."""
    v = index.neighbour_vector(_ref(spark, d), 8).withColumn("vec", F.col("vec").cast("long"))
    return v.groupBy("ref_id").agg(F.sum("vec").alias("vec_sum"), F.bit_xor(F.col("vec") * (F.col("pos") % 1009)).alias("vec_mix"), F.count("*").alias("n"))


# ---- segments ----------------------------------------------------------------------------------------------------
def _tiles_of(reads: DataFrame, b: int, e: int, q: int) -> DataFrame:
    """A signature [b..e] of every read as (read_id, sig_no, tiles)."""
    from ..functions.cost import tiles

    offs = tiles(b, e, q)
    grams = encode.explode_grams(reads, "read_id", "seq", q).filter(F.col("pos").isin(offs))
    return grams.groupBy("read_id").agg(F.collect_list(F.struct(F.col("pos").alias("off"), "gram", F.lit(0).cast("long").alias("freq"))).alias("tiles")).withColumn("sig_no", F.lit(0))


@query(f"WITH {REF}, {_reads()}, {_post(Q)} SELECT read_id, ref_id, (pos - 40)::INT AS npos FROM reads JOIN post ON gram = substr(seq, 41, {Q})")
def locate_gram(spark: SparkSession, d: str) -> DataFrame:
    ix = _index(spark, d)
    t = segments.exploded_tiles(_tiles_of(T.real_reads(spark, d), 40, 40 + Q - 1, Q))
    return segments.locate_gram(ix, t).select("read_id", "ref_id", "npos")


@query(f"WITH {REF}, {_post(6)} SELECT ref_id, pos::INT AS pos FROM post a WHERE gram = 'ACTACT' AND EXISTS (FROM post b WHERE b.ref_id = a.ref_id AND b.pos = a.pos + 2 AND b.gram = 'TACTAA')")
def positional_intersect(spark: SparkSession, d: str) -> DataFrame:
    p = index.postings(_ref(spark, d), 6).withColumn("g", encode.gram_text(F.col("gram"), 6))
    return segments.positional_intersect(p.filter("g = 'ACTACT'").select("ref_id", "pos"), p.filter("g = 'TACTAA'").select("ref_id", "pos"), 2)


def _located(strategy: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        return segments.locate(_tiles_of(T.real_reads(spark, d), 20, 44, Q), _index(spark, d), strategy).select("read_id", "ref_id", "npos")

    return run


for _s in ("count", "join", "array"):
    QUERIES[f"locate_segment_{_s}"] = _located(_s)
    SQL[f"locate_segment_{_s}"] = f"WITH {REF}, {_reads()}, {_post(25)} SELECT read_id, ref_id, (pos - 20)::INT AS npos FROM reads JOIN post ON gram = substr(seq, 21, 25)"


# ---- selection ---------------------------------------------------------------------------------------------------
def _enumerated(distance: str, estimate: str = "scaled", scan: bool = True, fixed: bool = False, length: int = 40, q: int = 8, k: int = 1) -> str:
    widest = q if fixed else length - 2 * q
    w = work(length, k, distance)
    est = "least * 1000" if estimate == "min" else f"CASE WHEN n = {q} THEN least * 1000 ELSE least * 1000 // (n - {q}) END"
    cost = ("1000 * scan" if scan else "0") + ("" if fixed else f" + 100 * {w} * ({est}) // 1000")
    return f"""WITH {REF}, {_reads(length, length)}, {_post(q)}, f AS (SELECT gram, count(*)::BIGINT AS freq FROM post GROUP BY gram),
g AS MATERIALIZED (SELECT read_id, off, coalesce(freq, 0) AS freq FROM (SELECT read_id, off, substr(seq, off + 1, {q}) AS gram FROM reads, range(0, {length - q + 1}) t(off)) LEFT JOIN f USING (gram)),
seg AS MATERIALIZED (SELECT a.read_id, a.off AS b, a.off + n - 1 AS e, n,
  min(c.freq) AS least, sum(c.freq) FILTER ((c.off - a.off) % {q} = 0 OR c.off = a.off + n - {q}) AS scan
  FROM g a, range({q}, {widest + 1}) t(n) JOIN g c ON c.read_id = a.read_id AND c.off BETWEEN a.off AND a.off + n - {q}
  WHERE a.off + n <= {length} GROUP BY ALL),
cs AS MATERIALIZED (SELECT read_id, b, e, ({cost})::BIGINT AS cost FROM seg),
best AS (SELECT x.read_id, min((x.cost + y.cost + z.cost, x.b, x.e, y.b, y.e, z.b, z.e)) AS m FROM cs x JOIN cs y ON x.read_id = y.read_id AND x.e < y.b JOIN cs z ON z.read_id = x.read_id AND y.e < z.b GROUP BY x.read_id)
SELECT read_id, m[1]::BIGINT AS cost, m[2]::INT AS b1, m[3]::INT AS e1, m[4]::INT AS b2, m[5]::INT AS e2, m[6]::INT AS b3, m[7]::INT AS e3 FROM best"""


def _selected(choice: select.Choice):
    def run(spark: SparkSession, d: str) -> DataFrame:
        sigs = select.signatures(T.real_reads(spark, d, 40, 40), _index(spark, d, 8), choice)
        first = [F.max(F.when(F.col("sig_no") == i, F.col(x))).alias(f"{x}{i + 1}") for i in range(3) for x in "be"]
        return sigs.groupBy("read_id").agg(F.sum("cost").alias("cost"), *first)

    return run


for _name, _choice, _sql in (
    ("select_optimal_edit", select.Choice(1), _enumerated("edit")),
    ("select_optimal_hamming", select.Choice(1, distance="hamming"), _enumerated("hamming")),
    ("select_min_estimate", select.Choice(1, estimate="min"), _enumerated("edit", "min")),
    ("select_least_frequent", select.Choice(1, scan=False), _enumerated("edit", scan=False)),
    ("fixed_grams", select.Choice(1, shape="fixed"), _enumerated("edit", fixed=True)),
    ("select_one_extra", select.Choice(2, extra=1, distance="hamming"), _enumerated("hamming", k=2)),
):
    QUERIES[_name], SQL[_name] = _selected(_choice), _sql


@query(_enumerated("edit"))
def enumerate_best(spark: SparkSession, d: str) -> DataFrame:
    length, q, choice = 40, 8, select.Choice(1)
    reads, ix = T.real_reads(spark, d, length, length), _index(spark, d, q)
    vectors = select.frequency_vectors(reads, ix)
    n = F.explode(F.sequence(F.lit(q), F.lit(length - 2 * q)))
    segs = vectors.select("read_id", "freqs", F.explode(F.sequence(F.lit(0), F.lit(length - q))).alias("b")).select("*", n.alias("n")).filter(F.col("b") + F.col("n") <= length)
    from ..functions.cost import cost_milli, estimate_milli, tiles_sql

    e = F.col("b") + F.col("n") - 1
    scan = F.aggregate(tiles_sql(F.col("b"), e, q), F.lit(0).cast("long"), lambda acc, t: acc + F.get("freqs", t))
    least = F.array_min(F.slice("freqs", F.col("b") + 1, F.col("n") - q + 1))
    costed = segs.select("read_id", "b", e.alias("e"), cost_milli(scan, estimate_milli(least, F.col("n"), q), choice.mu_milli, work(length, 1, "edit")).alias("cost"))
    return baselines.enumerate_best(costed, 3)


@query(
    f"WITH {REF}, {_reads()}, {_post(Q)}, f AS (SELECT gram, count(*)::BIGINT AS freq FROM post GROUP BY gram), s AS (SELECT read_id, i AS sig_no, (i * {L - Q}) // {K + 1} AS b, seq FROM reads, range(0, {K + 2}) t(i)) "
    f"SELECT read_id, sig_no::INT AS sig_no, b::INT AS b, (b + {Q - 1})::INT AS e, coalesce(freq, 0)::BIGINT AS freq FROM s LEFT JOIN f ON gram = substr(seq, b + 1, {Q})"
)
def even_grams(spark: SparkSession, d: str) -> DataFrame:
    sigs = select.signatures(T.real_reads(spark, d), _index(spark, d), select.Choice(K, shape="even"))
    return sigs.select("read_id", "sig_no", "b", "e", F.col("tiles")[0]["freq"].alias("freq"))


METHODS = {
    "variable_k2": Config(), "variable_k1": Config(extra=1, keep="union"), "fixed_k1": mapper.PREDECESSOR_1, "fixed_k2": mapper.PREDECESSOR_2,
    "even_k1": mapper.PLAIN_GRAMS, "least_frequent_k2": mapper.LEAST_FREQUENT,
}


# ---- candidates --------------------------------------------------------------------------------------------------
HITS = f"""{REF}, {_reads()}, {_post(Q)}, hits AS MATERIALIZED (SELECT read_id, sig_no, ref_id, pos - b AS npos FROM
  (SELECT read_id, i AS sig_no, (i * {L - Q}) // {K + 1} AS b, seq FROM reads, range(0, {K + 2}) t(i)) JOIN post ON gram = substr(seq, b + 1, {Q}))"""


def _even_hits(spark, d) -> DataFrame:
    ix = _index(spark, d)
    return segments.locate(select.signatures(T.real_reads(spark, d), ix, select.Choice(K, shape="even")), ix)


@query(f"WITH {HITS} SELECT DISTINCT read_id, ref_id, npos::INT AS cpos FROM hits")
def cand_union(spark: SparkSession, d: str) -> DataFrame:
    return candidates.union(_even_hits(spark, d))


@query(f"WITH {HITS} SELECT DISTINCT a.read_id, a.ref_id, a.npos::INT AS cpos FROM hits a JOIN hits b ON a.read_id = b.read_id AND a.ref_id = b.ref_id AND a.sig_no <> b.sig_no AND b.npos BETWEEN a.npos AND a.npos + {K}")
def cand_keep_one(spark: SparkSession, d: str) -> DataFrame:
    return candidates.keep_one(_even_hits(spark, d), K)


@query(f"WITH {HITS} SELECT DISTINCT a.read_id, a.ref_id, a.npos::INT AS cpos FROM hits a JOIN hits b ON a.read_id = b.read_id AND a.ref_id = b.ref_id AND a.sig_no <> b.sig_no AND b.npos BETWEEN a.npos - {K} AND a.npos + {K}")
def cand_keep_both(spark: SparkSession, d: str) -> DataFrame:
    return candidates.keep_both(_even_hits(spark, d), K)


@query(f"WITH {HITS} SELECT read_id, ref_id, npos::INT AS cpos, count(DISTINCT sig_no)::INT AS n_sig FROM hits GROUP BY ALL HAVING count(DISTINCT sig_no) >= 2")
def cand_coincide(spark: SparkSession, d: str) -> DataFrame:
    return candidates.coincide(_even_hits(spark, d))


@query(f"WITH {HITS}, c AS (SELECT DISTINCT read_id, ref_id, npos FROM hits) SELECT c.read_id, c.ref_id, c.npos::INT AS cpos FROM c JOIN ref USING (ref_id) WHERE c.npos >= -{K} AND c.npos + {L - K} <= length(ref.seq)")
def cand_in_bounds(spark: SparkSession, d: str) -> DataFrame:
    return candidates.in_bounds(candidates.union(_even_hits(spark, d)), T.real_reads(spark, d), _ref(spark, d), K)


@query(f"WITH {HITS}, r AS (SELECT *, row_number() OVER (PARTITION BY read_id, sig_no ORDER BY ref_id, npos) AS n FROM hits) SELECT read_id, sig_no::INT AS sig_no, ref_id, npos::INT AS npos FROM r WHERE n <= 3")
def capped_hits(spark: SparkSession, d: str) -> DataFrame:
    return baselines.capped_hits(_even_hits(spark, d), 3)


@query(f"WITH {HITS} SELECT (SELECT count(*) FROM hits)::BIGINT AS scanned, (SELECT count(*) * {K + 2} FROM reads)::BIGINT AS n_signatures")
def scanned_postings(spark: SparkSession, d: str) -> DataFrame:
    return accuracy.scanned(select.signatures(T.real_reads(spark, d), _index(spark, d), select.Choice(K, shape="even")))


@query(f"WITH {HITS}, c AS (SELECT DISTINCT read_id, ref_id, npos FROM hits) SELECT count(*)::BIGINT AS n_candidates, (count(*) * {work(L, K, 'edit')})::BIGINT AS work FROM c")
def verify_work(spark: SparkSession, d: str) -> DataFrame:
    return accuracy.verify_work(candidates.union(_even_hits(spark, d)), L, K)


# ---- mapping -----------------------------------------------------------------------------------------------------
EDIT = f"WITH {_edit_starts()}"


def _starts(spark, d, cfg: Config) -> DataFrame:
    return mapper.map_reads(T.real_reads(spark, d), _ref(spark, d), _index(spark, d), replace(cfg, starts="all")).select("read_id", "ref_id", "pos", "dist")


def _mapped(cfg: Config):
    return lambda spark, d: _starts(spark, d, cfg)


for _name, _cfg in METHODS.items():
    if _cfg.full:  # the one with the narrow window is with the experiments
        QUERIES[f"map_all_{_name}"] = _mapped(_cfg)
        SQL[f"map_all_{_name}"] = f"{EDIT} SELECT * FROM starts"


@query(f"{EDIT}, {LOCI} SELECT * FROM loci")
def map_loci(spark: SparkSession, d: str) -> DataFrame:
    return accuracy.loci(_starts(spark, d, Config()))


@query(f"{EDIT} SELECT read_id, ref_id, pos, dist FROM (SELECT *, rank() OVER (PARTITION BY read_id ORDER BY dist) AS r FROM starts) WHERE r = 1")
def map_all_best(spark: SparkSession, d: str) -> DataFrame:
    return mapper.report(_starts(spark, d, Config()), "all_best")


@query(f"{EDIT} SELECT read_id, ref_id, pos, dist FROM (SELECT *, row_number() OVER (PARTITION BY read_id ORDER BY dist, ref_id, pos) AS r FROM starts) WHERE r = 1")
def map_any_best(spark: SparkSession, d: str) -> DataFrame:
    return mapper.report(_starts(spark, d, Config()), "any_best")


@query(f"{EDIT} SELECT count(DISTINCT read_id)::BIGINT AS n FROM starts")
def mapped_reads(spark: SparkSession, d: str) -> DataFrame:
    return _starts(spark, d, Config()).agg(F.countDistinct("read_id").alias("n"))


@query(f"{EDIT} SELECT read_id, md5(seq) AS digest FROM reads WHERE read_id NOT IN (SELECT read_id FROM starts)")
def unmapped_reads_anti(spark: SparkSession, d: str) -> DataFrame:
    reads = T.real_reads(spark, d)
    return reads.join(_starts(spark, d, Config()), "read_id", "left_anti").select("read_id", F.md5("seq").alias("digest"))


@query(f"{EDIT} SELECT count(*)::BIGINT AS n_mappings, count(*) FILTER (pos < 0 OR pos >= length(ref.seq) OR dist > {K})::BIGINT AS n_invalid FROM starts JOIN ref USING (ref_id)")
def invalid_mappings(spark: SparkSession, d: str) -> DataFrame:
    """Mappings, and those whose text leaves the contig or is not as near as told."""
    reads, ref = T.real_reads(spark, d), _ref(spark, d)
    found = store.settle(mapper.map_reads(reads, ref, _index(spark, d), Config(starts="all")), "mappings")
    return found.agg(F.count("*").alias("n_mappings")).join(accuracy.invalid(found, reads, ref, K).agg(F.count("*").alias("n_invalid")))


@query(f"{EDIT} SELECT read_id, min(dist)::INT AS dist FROM starts GROUP BY read_id")
def bit_parallel_distance(spark: SparkSession, d: str) -> DataFrame:
    """Least distance of every mapped read, by the bit-parallel aligner over the windows of its candidates."""
    ix, reads = _index(spark, d), T.real_reads(spark, d)
    wins = verify.windows(mapper.candidate_positions(reads, ix, Config()), reads, ix.chunks, K)
    return verify.least_edits(wins).filter(F.col("dist") <= K).groupBy("read_id").agg(F.min("dist").alias("dist"))


@query(f"WITH {REF}, {_reads()}, {_post(L)} SELECT read_id, ref_id, pos::INT AS pos, 0::INT AS dist FROM reads JOIN post ON gram = seq")
def map_exact(spark: SparkSession, d: str) -> DataFrame:
    cfg = Config(k=0, extra=1, keep="union", distance="hamming")
    return mapper.map_reads(T.real_reads(spark, d), _ref(spark, d), _index(spark, d), cfg).select("read_id", "ref_id", "pos", "dist")


HAMMING = f"WITH {REF}, {_reads()}, {_post(L)}, ham AS MATERIALIZED (SELECT read_id, ref_id, pos::INT AS pos, hamming(seq, gram)::INT AS dist FROM reads, post WHERE hamming(seq, gram) <= {K})"


@query(f"{HAMMING} SELECT * FROM ham")
def map_hamming_variable(spark: SparkSession, d: str) -> DataFrame:
    cfg = Config(distance="hamming")
    return mapper.map_reads(T.real_reads(spark, d), _ref(spark, d), _index(spark, d), cfg).select("read_id", "ref_id", "pos", "dist")


@query(f"{HAMMING} SELECT * FROM ham")
def map_hamming_equal_parts(spark: SparkSession, d: str) -> DataFrame:
    return baselines.hamming_all_places(T.real_reads(spark, d), _ref(spark, d), K, L)


@query(f"{EDIT}, {LOCI}, r AS (SELECT * FROM loci), n AS (SELECT count(*)::BIGINT AS n FROM r) SELECT n FROM n")
def scan_plan_loci(spark: SparkSession, d: str) -> DataFrame:
    """The plan without an index: needed grams go to the reference."""
    reads, ref, cfg = T.real_reads(spark, d), _ref(spark, d), Config()
    cands = candidates.keep_one(mapper.scan_reads(reads, ref, _index(spark, d), cfg), K)
    found = verify.distinct_best(verify.align(verify.windows(cands, reads, chunks.cut(ref), K), K, "all"))
    return accuracy.loci(found).agg(F.count("*").alias("n"))


# ---- baselines ---------------------------------------------------------------------------------------------------
@query(f"WITH {_reads()} SELECT read_id, i::INT AS seg_no, (i * 16)::INT AS off, CASE WHEN i = 5 THEN substr(seq, 81) ELSE substr(seq, i * 16 + 1, 16) END AS part FROM reads, range(0, 6) t(i)")
def equal_segments(spark: SparkSession, d: str) -> DataFrame:
    return baselines.equal_segments(T.real_reads(spark, d), K)


@query(f"WITH {_reads()}, n AS (SELECT * FROM (VALUES (0), (1), (2)) v(level), range(0, 4) t(node) WHERE node < 1 << level) SELECT read_id, level::INT AS level, node::INT AS node, (node * {L} // (1 << level))::INT AS off, substr(seq, node * {L} // (1 << level) + 1, (node + 1) * {L} // (1 << level) - node * {L} // (1 << level)) AS part FROM reads, n")
def segment_tree(spark: SparkSession, d: str) -> DataFrame:
    return baselines.segment_tree(T.real_reads(spark, d), 2)


def _dictionary_sql(q_min: int, q_max: int, most: int) -> str:
    parts, outs = [REF], []
    for q in range(q_min, q_max + 1):
        parts.append(_post(q, f"p{q}"))
        open_ = f" WHERE substr(gram, 1, {q - 1}) IN (SELECT gram FROM f{q - 1} WHERE freq > {most})" if q > q_min else ""
        parts.append(f"f{q} AS MATERIALIZED (SELECT gram, count(*)::BIGINT AS freq FROM p{q}{open_} GROUP BY gram)")
        outs.append(f"SELECT {q} AS q, {_code('gram', q)} AS gram, freq FROM f{q}" + (f" WHERE freq <= {most}" if q < q_max else ""))
    return "WITH " + ", ".join(parts) + " " + " UNION ALL ".join(outs)


@query(_dictionary_sql(4, 7, 1000))
def gram_dictionary(spark: SparkSession, d: str) -> DataFrame:
    return baselines.gram_dictionary(_ref(spark, d), 4, 7, 1000)


@query(
    f"WITH {REF}, {_reads()}, {_post(Q)}, g AS (SELECT read_id, off, substr(seq, off + 1, {Q}) AS gram FROM reads, range(0, {L - Q + 1}) t(off)), h AS (SELECT read_id, ref_id, off, pos - off AS diag FROM g JOIN post USING (gram)), "
    f"b AS (SELECT read_id, ref_id, off, floor(diag / {K + 1})::BIGINT - s AS band FROM h, range(0, 2) t(s)) SELECT read_id, ref_id, band, count(DISTINCT off)::BIGINT AS shared FROM b GROUP BY ALL HAVING count(DISTINCT off) >= {L + 1 - Q * (K + 1)}"
)
def count_filter(spark: SparkSession, d: str) -> DataFrame:
    return baselines.count_filter(T.real_reads(spark, d), _index(spark, d), K)


@query(f"WITH {_edit_starts(2, 40, _reads(40, 120))} SELECT * FROM starts")
def brute_force_edit(spark: SparkSession, d: str) -> DataFrame:
    """Short reads at every place of every document."""
    return baselines.brute_force(T.real_reads(spark, d, 40, 120), _ref(spark, d), 2)


@query(f"WITH {REF}, {_reads(40, 120)}, {_post(40)} SELECT read_id, ref_id, pos::INT AS pos, hamming(seq, gram)::INT AS dist FROM reads, post WHERE hamming(seq, gram) <= 2")
def brute_force_hamming(spark: SparkSession, d: str) -> DataFrame:
    return baselines.brute_force(T.real_reads(spark, d, 40, 120), _ref(spark, d), 2, "hamming")


# ---- accuracy: what a mismatch-only search finds of the edit gold standard ----------------------------------------
def _accuracy_sql(category: str) -> str:
    best = "" if category == "all" else " WHERE dist = least"
    point = "max(hit)::DOUBLE" if category == "any_best" else "avg(hit)"
    return f"""{EDIT}, {LOCI}, {_post(L, 'lp')},
ham AS MATERIALIZED (SELECT read_id, ref_id, pos FROM reads, lp WHERE hamming(seq, gram) <= {K}),
h AS (SELECT l.read_id, l.ref_id, l.lo, l.hi, l.dist, max((x.pos IS NOT NULL)::INT) AS hit FROM loci l LEFT JOIN ham x ON x.read_id = l.read_id AND x.ref_id = l.ref_id AND x.pos BETWEEN l.lo AND l.hi GROUP BY ALL),
w AS (SELECT *, min(dist) OVER (PARTITION BY read_id) AS least FROM h), s AS (SELECT * FROM w{best}),
t AS (SELECT read_id, {point} AS p FROM s GROUP BY read_id), e AS (SELECT read_id, dist, {point} AS p FROM s GROUP BY read_id, dist)
SELECT NULL::INT AS dist, count(*)::BIGINT AS n_reads, round(avg(p) * 100, 3) AS percent FROM t UNION ALL SELECT dist::INT, count(*)::BIGINT, round(avg(p) * 100, 3) FROM e GROUP BY dist"""


def _scored(category: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        reads, ref = T.real_reads(spark, d), _ref(spark, d)
        found = baselines.hamming_all_places(reads, ref, K, L)
        return accuracy.score(accuracy.matched(accuracy.loci(_starts(spark, d, Config())), found), category, by_distance=True)

    return run


for _c in ("all", "all_best", "any_best"):
    QUERIES[f"accuracy_{_c}"], SQL[f"accuracy_{_c}"] = _scored(_c), _accuracy_sql(_c)


@query(
    f"{EDIT} SELECT d.lang, d.source, coalesce(b.quality, -1)::INT AS quality, count(DISTINCT s.ref_id)::BIGINT AS n_docs, count(DISTINCT s.read_id // 1000)::BIGINT AS n_items FROM starts s JOIN documents d ON d.doc_id = s.ref_id LEFT JOIN labels b ON b.doc_id = d.doc_id GROUP BY GROUPING SETS ((d.lang, d.source, b.quality))"
)
def contamination_by_source(spark: SparkSession, d: str) -> DataFrame:
    """Documents that carry benchmark passages, by language, source and label."""
    docs = T.table(spark, d, "documents").select("doc_id", "lang", "source")
    labels = T.table(spark, d, "labels").select("doc_id", "quality")
    s = _starts(spark, d, Config()).withColumnRenamed("ref_id", "doc_id").join(docs, "doc_id").join(labels, "doc_id", "left")
    return s.groupBy("lang", "source", F.coalesce("quality", F.lit(-1)).cast("int").alias("quality")).agg(F.countDistinct("doc_id").alias("n_docs"), F.countDistinct(F.floor(F.col("read_id") / 1000)).alias("n_items"))
