"""Secret scans with structural confirmation.

Three base patterns report what looks like a secret.  The method adds spans of candidates that prove to be one:
base64 and hex stretches are decoded, and are reported only if their inside holds together as a key encoding
(nested DER lengths that add up, an SSH key's length-prefixed fields) or, for dotted tokens, if the head is a JSON object
that names an algorithm.  Base64 may be wrapped over lines, and line ends may be written as escapes (\\n), as in JSON
and source code.  An encrypted PEM body cannot be parsed; it counts if its header names the cipher and its length is whole blocks.

Scans run over the UTF-8 bytes, a document at a time, so memory is a document's; only matches are turned
into code-point offsets.  Every pattern starts at the beginning of a stretch and does not give back what it took, so a scan is
linear in the text.

Edge cases: null and empty texts have no spans and the digest of the empty string; every row is scanned by
itself, so repeated rows and ties need no rule; further columns are not read.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BASE = ("assign", "access", "hex")
ADDED = ("pem", "der", "ssh", "token")
KINDS = BASE + ADDED
ASSIGN = re.compile(rb"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I)
ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
HEX = re.compile(rb"[0-9a-f]{24,}")
LINE_END = rb"(?:\r?\n|(?:\\r)?\\n)"
PEM = re.compile(
    rb"-----BEGIN ([A-Z0-9 ]*KEY)-----((?:\s*+(?:\\r)?(?:\\n)?[A-Za-z0-9-]++:\x20[^\r\n\\]*+" + LINE_END + rb")*+)((?:[A-Za-z0-9+/=\s]++|\\[rnt])++)-----END \1-----"
)
BASE64 = re.compile(rb"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{40,}+(?:" + LINE_END + rb"[A-Za-z0-9+/_-]{4,}+)*+={0,2}")
LONG_HEX = re.compile(rb"(?<![0-9A-Fa-f])[0-9A-Fa-f]{48,}+")
TOKEN = re.compile(rb"(?<![A-Za-z0-9_-])([A-Za-z0-9_-]{4,}+)\.([A-Za-z0-9_-]{2,}+)\.[A-Za-z0-9_-]*+")
#: Where the head of a token may begin within a stretch: at its start or behind a joining sign; base64 of a brace begins so.
HEAD = re.compile(rb"(?:^|(?<=[_-]))e[yw]")
OBJECT = re.compile(rb'\s*\{\s*"[^"]*(?:"\s*:|$)')
ESCAPE = re.compile(rb"\\[rnt]")
#: Outer tags that a key encoding starts with.
SEQUENCE, SSH_MAGIC = 0x30, b"openssh-key-v1\x00"
SCAN = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"


def decode64(raw: bytes) -> bytes | None:
    """Standard or URL-safe base64, padded or not; white space and escaped line ends do not count."""
    bare = ESCAPE.sub(b"", raw).translate(bytes.maketrans(b"-_", b"+/"), b" \t\r\n=")
    if len(bare) % 4 == 1:
        return None
    try:
        return base64.b64decode(bare + b"=" * (-len(bare) % 4), validate=True)
    except binascii.Error:
        return None


def der_ends(data: bytes, at: int, stop: int, depth: int = 0) -> int | None:
    """Where the DER element at ``at`` ends, if it and all that is nested in its sequences fit; else None."""
    if at + 2 > stop or depth > 16:
        return None
    tag, n = data[at], data[at + 1]
    at += 2
    if n & 0x80:
        width = n & 0x7F
        if not 1 <= width <= 4 or at + width > stop:
            return None
        n = int.from_bytes(data[at : at + width], "big")
        if n < 0x80 or (width > 1 and n >> (8 * (width - 1)) == 0):
            return None  # a longer length than needed
        at += width
    end = at + n
    if end > stop:
        return None
    if tag & 0x20:
        inner = at
        while inner < end:
            inner = der_ends(data, inner, end, depth + 1)
            if inner is None:
                return None
    elif tag not in (0x01, 0x02, 0x03, 0x04, 0x05, 0x06, 0x0C, 0x13, 0x16, 0x17, 0x18, 0x80, 0x81, 0x82, 0x83):
        return None
    return end


def is_der_key(data: bytes | None) -> bool:
    """A sequence that ends with the data, with an integer or a nested sequence first, of more than one element."""
    if not data or len(data) < 24 or data[0] != SEQUENCE:
        return False
    if der_ends(data, 0, len(data)) != len(data):
        return False
    start = 2 + (data[1] & 0x7F if data[1] & 0x80 else 0)
    first = der_ends(data, start, len(data))
    return data[start] in (0x02, SEQUENCE) and first is not None and first < len(data)


def fields(data: bytes, at: int = 0, most: int | None = None) -> tuple[list[bytes], int] | None:
    """Length-prefixed fields from ``at`` on (``most``, or as many as fill the data) and where they end; None if one does not fit."""
    out: list[bytes] = []
    while len(out) < most if most is not None else at < len(data):
        n = int.from_bytes(data[at : at + 4], "big")
        if at + 4 > len(data) or n > len(data) - at - 4:
            return None
        out.append(data[at + 4 : at + 4 + n])
        at += 4 + n
    return out, at


KEY_TYPE = re.compile(rb"(ssh|ecdsa|sk)-[a-z0-9@.-]+")


def is_ssh_key(data: bytes | None) -> bool:
    """Length-prefixed fields that add up, the first of them a key type's name; or an OpenSSH private key: behind its magic cipher, key
    derivation and its options, a number of keys, each of these public keys, and the private part, which fills the rest."""
    if not data:
        return False
    if not data.startswith(SSH_MAGIC):
        got = fields(data)
        return got is not None and len(got[0]) >= 2 and KEY_TYPE.fullmatch(got[0][0]) is not None
    got = fields(data, len(SSH_MAGIC), 3)
    if got is None or not all(re.fullmatch(rb"[a-z0-9@.-]+", x) for x in got[0][:2]):
        return False
    n = int.from_bytes(data[got[1] : got[1] + 4], "big")
    if not 1 <= n <= len(data) // 8:
        return False
    keys = fields(data, got[1] + 4, n + 1)
    return keys is not None and keys[1] == len(data) and all(is_ssh_key(x) for x in keys[0][:-1]) and len(keys[0][-1]) % 8 == 0


def is_encrypted(head: bytes, data: bytes | None) -> bool:
    """Whole cipher blocks under a header that names the cipher."""
    return b"DEK-Info: " in head and b"ENCRYPTED" in head and bool(data) and len(data) % 8 == 0


def token_start(m: re.Match) -> int | None:
    """Where a signed token begins in a dotted stretch: its head decodes to a JSON object with an algorithm, its body to a JSON object."""
    try:
        claims = json.loads(decode64(m[2]) or b"")
    except (ValueError, RecursionError):
        return None
    if not isinstance(claims, dict):
        return None
    for h in HEAD.finditer(m[1]):
        if not OBJECT.match(decode64(m[1][h.start() : h.start() + 64][: (len(m[1]) - h.start()) // 4 * 4 or None]) or b""):
            continue
        try:
            told = json.loads(decode64(m[1][h.start() :]) or b"")
        except (ValueError, RecursionError):
            continue
        if isinstance(told, dict) and isinstance(told.get("alg"), str):
            return m.start() + h.start()
    return None


def base_spans(raw: bytes) -> list[tuple[str, int, int]]:
    """Byte spans of the three base patterns, leftmost and non-overlapping within each kind."""
    found = [("assign", m.start(), m.end()) for m in ASSIGN.finditer(raw) if len(m[2]) >= 6]
    found += [("access", m.start(), m.end()) for m in ACCESS.finditer(raw) if m.end() - m.start() >= 20]
    return found + [("hex", m.start(), m.end()) for m in HEX.finditer(raw)]


def key_kind(data: bytes | None) -> str | None:
    return "der" if is_der_key(data) else "ssh" if is_ssh_key(data) else None


def confirmed_spans(raw: bytes) -> list[tuple[str, int, int]]:
    """Byte spans of candidates whose structure confirms them."""
    found = []
    if b"-----BEGIN " in raw:
        for m in PEM.finditer(raw):
            data = decode64(m[3])
            if key_kind(data) or is_encrypted(m[2], data):
                found.append(("pem", m.start(), m.end()))
    armoured = iter([*found, ("", len(raw), len(raw))])
    _, low, high = next(armoured)
    for m in TOKEN.finditer(raw):
        if (start := token_start(m)) is not None:
            found.append(("token", start, m.end()))
    for m in BASE64.finditer(raw):
        while high < m.end():
            _, low, high = next(armoured)
        if m.start() < low:
            found += keys_of(raw, m.start(), m.end())
    for m in LONG_HEX.finditer(raw):
        kind = key_kind(bytes.fromhex(m[0].decode())) if len(m[0]) % 2 == 0 else None
        if kind:
            found.append((kind, m.start(), m.end()))
    return found


def keys_of(raw: bytes, start: int, end: int) -> list[tuple[str, int, int]]:
    """The key that a base64 stretch holds: in all its lines, or else those that its single lines hold."""
    if raw[start - 1 : start] == b"\\" and raw[start : start + 1] in (b"n", b"r", b"t"):
        start += 1  # an escape's letter
    if kind := key_kind(decode64(raw[start:end])):
        return [(kind, start, end)]
    out, at = [], start
    for m in [*re.finditer(LINE_END, raw[start:end]), None]:
        stop = start + m.start() if m else end
        if (at, stop) != (start, end) and stop - at >= 40 and (kind := key_kind(decode64(raw[at:stop]))):
            out.append((kind, at, stop))
        at = start + m.end() if m else end
    return out


def _points(raw: bytes, spans: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """Byte spans as code-point spans, by start, then kind as listed, then end."""
    if not spans:
        return []
    at, seen, place = 0, 0, {}
    for b in sorted({x for _, s, e in spans for x in (s, e)}):
        seen += len(raw[at:b].decode())
        at, place[b] = b, seen
    return sorted(((k, place[s], place[e]) for k, s, e in spans), key=lambda x: (x[1], KINDS.index(x[0]), x[2]))


def _said(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in spans)


def find(text: str | None) -> list[tuple[str, int, int]]:
    """All spans of a text as (kind, start, end) in code points, end exclusive."""
    raw = (text or "").encode()
    return _points(raw, base_spans(raw) + confirmed_spans(raw))


def scan(docs: DataFrame) -> DataFrame:
    """Each document's base counts, the digest of its base spans, and all its spans."""

    def run(batches):
        for batch in batches:
            rows: list[tuple] = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                spans = find(text.as_py())
                base = [x for x in spans if x[0] in BASE]
                counts = [sum(x[0] == k for x in base) for k in BASE]
                rows.append((doc_id, *counts, hashlib.sha256(_said(base).encode()).hexdigest(), _said(spans)))
            columns = list(zip(*rows)) or [()] * 6
            kinds = [pa.int64()] * 4 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], [f.split()[0] for f in SCAN.split(", ")])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, SCAN)
