"""DuckDB SQL of signatures, candidates and mappings by any method: the dynamic program, level by level, and what follows from it."""

from __future__ import annotations

from ..functions.cost import work
from .core_queries import L, _post, _reads


def signatures(q: int, k: int, extra: int = 2, mu: int = 100, distance: str = "edit", estimate: str = "scaled", scan: bool = True, shape: str = "variable", length: int = L, tag: str = "", rate: int = 0) -> str:
    """CTEs that end in sig{tag}(read_id, sig_no, b, e, cost, scan, est) over reads and post{q}; ``rate``: estimates from counted places, of one place in so many."""
    n, t = k + extra, tag
    widest = length - (n - 1) * q if shape == "variable" else q
    w = work(length, k, distance)
    counted = f"coalesce(known, 0) * {rate * 1000}"
    est = counted if rate else "least * 1000" if estimate == "min" else f"CASE WHEN n = {q} THEN least * 1000 ELSE least * 1000 // (n - {q}) END"
    cost = ("1000 * scan" if scan else "0") + ("" if shape == "fixed" else f" + {mu * w} * ({est}) // 1000")
    out = [
        f"f{t} AS MATERIALIZED (SELECT gram, count(*)::BIGINT AS freq FROM post{q} GROUP BY gram)",
        f"g{t} AS MATERIALIZED (SELECT read_id, off, coalesce(freq, 0) AS freq FROM (SELECT read_id, off, substr(seq, off + 1, {q}) AS gram FROM reads, range(0, {length - q + 1}) t(off)) LEFT JOIN f{t} USING (gram))",
    ]
    if rate:
        sample = f" WHERE (ref_id * 7919 + pos - off) % {rate} = 0" if rate > 1 else ""
        out += [
            f"d{t} AS (SELECT read_id, ref_id, pos - off AS npos, off FROM (SELECT read_id, off, substr(seq, off + 1, {q}) AS gram FROM reads, range(0, {length - q + 1}) t(off)) JOIN post{q} USING (gram){sample})",
            f"r{t} AS (SELECT read_id, min(off) AS o1, max(off) AS o2 FROM (SELECT *, off - row_number() OVER (PARTITION BY read_id, ref_id, npos ORDER BY off) AS i FROM d{t}) GROUP BY read_id, ref_id, npos, i)",
            f"rc{t} AS MATERIALIZED (SELECT read_id, o1, o2, count(*)::BIGINT AS c FROM r{t} GROUP BY ALL)",
            f"kn{t} AS MATERIALIZED (SELECT read_id, b, n, sum(c)::BIGINT AS known FROM rc{t}, range(0, {length - q + 1}) x(b), range({q}, {widest + 1}) y(n) WHERE o1 <= b AND b + n - {q} <= o2 GROUP BY ALL)",
        ]
    known = f" LEFT JOIN kn{t} USING (read_id, b, n)" if rate else ""
    out += [
        f"""sg{t} AS MATERIALIZED (SELECT a.read_id, a.off AS b, a.off + n - 1 AS e, n, min(c.freq) AS least, sum(c.freq) FILTER ((c.off - a.off) % {q} = 0 OR c.off = a.off + n - {q})::BIGINT AS scan
  FROM g{t} a, range({q}, {widest + 1}) x(n) JOIN g{t} c ON c.read_id = a.read_id AND c.off BETWEEN a.off AND a.off + n - {q} WHERE a.off + n <= {length} GROUP BY ALL)""",
        f"cs{t} AS MATERIALIZED (SELECT read_id, b, e, scan, ({est})::BIGINT AS est, ({cost})::BIGINT AS cost FROM sg{t}{known})",
    ]
    if shape == "even":
        out.append(f"sig{t} AS MATERIALIZED (SELECT read_id, i::INT AS sig_no, b, e, cost, scan, est FROM cs{t} JOIN range(0, {n}) x(i) ON b = (i * {length - q}) // {max(1, n - 1)} AND e = b + {q - 1})")
        return ", ".join(out)
    for j in range(1, n + 1):
        join, add = (f" JOIN best{t}_{j - 1} p ON p.read_id = c.read_id AND p.i = c.e + 1", " + p.w[1]") if j > 1 else ("", "")
        out += [
            f"v{t}_{j} AS (SELECT c.read_id, c.b, min((c.cost{add}, c.e)) AS m FROM cs{t} c{join} WHERE c.b >= {(n - j) * q} AND c.e < {length - (j - 1) * q} GROUP BY c.read_id, c.b)",
            f"best{t}_{j} AS MATERIALIZED (SELECT read_id, b AS i, min((m[1], b, m[2])) OVER (PARTITION BY read_id ORDER BY b DESC ROWS UNBOUNDED PRECEDING) AS w FROM v{t}_{j})",
        ]
    for i in range(n):
        level = n - i
        came = f"best{t}_{level} p WHERE p.i = 0" if i == 0 else f"s{t}_{i - 1} s JOIN best{t}_{level} p ON p.read_id = s.read_id AND p.i = s.e + 1"
        out.append(f"s{t}_{i} AS MATERIALIZED (SELECT p.read_id, {i}::INT AS sig_no, p.w[2] AS b, p.w[3] AS e FROM {came})")
    every = " UNION ALL ".join(f"SELECT * FROM s{t}_{i}" for i in range(n))
    out.append(f"sig{t} AS MATERIALIZED (SELECT x.*, c.cost, c.scan, c.est FROM ({every}) x JOIN cs{t} c USING (read_id, b, e))")
    return ", ".join(out)


def hits(q: int, tag: str = "", cap: int | None = None) -> str:
    """CTE hits{tag}(read_id, sig_no, ref_id, npos): where the signatures' text stands."""
    t = tag
    ctes = [
        f"st{t} AS MATERIALIZED (SELECT s.read_id, s.sig_no, s.b, substr(r.seq, s.b + 1, s.e - s.b + 1) AS txt, substr(r.seq, s.b + 1, {q}) AS gram FROM sig{t} s JOIN reads r USING (read_id))",
        f"sp{t} AS MATERIALIZED (SELECT s.read_id, s.sig_no, s.b, s.txt, p.ref_id, p.pos FROM st{t} s JOIN post{q} p USING (gram))",
    ]
    body = f"SELECT s.read_id, s.sig_no, s.ref_id, s.pos - s.b AS npos FROM sp{t} s JOIN ref USING (ref_id) WHERE length(txt) = {q} OR starts_with(substr(ref.seq, s.pos + 1, length(txt)), txt)"
    if cap:
        body = f"SELECT read_id, sig_no, ref_id, npos FROM (SELECT *, row_number() OVER (PARTITION BY read_id, sig_no ORDER BY ref_id, npos) AS nth FROM ({body})) WHERE nth <= {cap}"
    return ", ".join([*ctes, f"hits{t} AS MATERIALIZED ({body})"])


def candidates(k: int, keep: str, tag: str = "") -> str:
    """CTE cand{tag}(read_id, ref_id, cpos)."""
    if keep == "union":
        return f"cand{tag} AS MATERIALIZED (SELECT DISTINCT read_id, ref_id, npos AS cpos FROM hits{tag})"
    low = f"a.npos - {k}" if keep == "both" else "a.npos"
    return f"""cand{tag} AS MATERIALIZED (SELECT DISTINCT a.read_id, a.ref_id, a.npos AS cpos FROM hits{tag} a JOIN hits{tag} b
  ON a.read_id = b.read_id AND a.ref_id = b.ref_id AND a.sig_no <> b.sig_no AND b.npos BETWEEN {low} AND a.npos + {k})"""


def best_of_windows(k: int, full: bool = True, length: int = L, tag: str = "") -> str:
    """CTE won{tag}(read_id, ref_id, pos, dist): the best start of each candidate's window."""
    low = f"greatest(c.cpos - {k}, 0)" if full else "greatest(c.cpos, 0)"
    return f"""won{tag} AS MATERIALIZED (SELECT DISTINCT read_id, ref_id, m[2]::INT AS pos, m[1]::INT AS dist FROM (
  SELECT c.read_id, c.ref_id, c.cpos, min((levenshtein(r.seq, substr(ref.seq, p + 1, n)), p)) AS m FROM cand{tag} c JOIN reads r USING (read_id) JOIN ref USING (ref_id), range(-{k}, {k + 1}) x(s), range({length - k}, {length + k + 1}) y(n), LATERAL (SELECT c.cpos + s AS p)
  WHERE p >= {low} AND p + n <= least(length(ref.seq), c.cpos + {length + k}) GROUP BY c.read_id, c.ref_id, c.cpos) WHERE m[1] <= {k})"""


def method(q: int, k: int, cfg, tag: str, length: int = L) -> str:
    """CTEs of a mapper's configuration up to its candidates."""
    sigs = signatures(q, k, cfg.extra, cfg.mu_milli, cfg.distance, cfg.estimate, cfg.scan, cfg.shape, length, tag)
    return ", ".join([sigs, hits(q, tag, cfg.max_hits), candidates(k, cfg.keep if cfg.extra >= 2 else "union", tag)])


def inputs(q: int, length: int = L) -> str:
    from .core_queries import REF

    return f"{REF}, {_reads(length)}, {_post(q, f'post{q}')}"
