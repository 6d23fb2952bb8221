"""Secret scans: an Aho-Corasick automaton over keywords, regular expressions anchored at its hits, embedded checksums.

Kinds, in this order: assign, access, hex, then forge (tokens of prefix, underscore, 30 characters and the base-62
CRC-32 of those in 6) and packed (npm_ tokens of the same build). A text is scanned as bytes; spans are code points.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

# Keywords and formats.
KEYWORDS = ("password", "passwd", "secret", "token", "api_key", "apikey")
ACCESS = "akia"
CHECKED = {"ghp_": "forge", "gho_": "forge", "ghu_": "forge", "ghs_": "forge", "ghr_": "forge", "npm_": "packed"}
ASSIGN_RE = re.compile(rb"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I)
ACCESS_RE = re.compile(rb"AKIA[A-Z0-9]+")
CHECKED_RE = re.compile(rb"(?:gh[pousr]|npm)_([A-Za-z0-9]{30})([A-Za-z0-9]{6})(?![A-Za-z0-9])")
ORDER = {k: i for i, k in enumerate(("assign", "access", "hex", "forge", "packed"))}
BASE = ("assign", "access", "hex")
_BASE62 = b"0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"
_HEX = bytes.maketrans(bytes(range(256)), bytes(1 if c in b"0123456789abcdef" else 0 for c in range(256)))

_FIND = ahocorasick.Automaton()
for _w in (*KEYWORDS, ACCESS, *CHECKED):
    _FIND.add_word(_w, (len(_w), _w))
_FIND.make_automaton()


def base62(n: int, width: int) -> bytes:
    out = b""
    while n:
        n, r = divmod(n, 62)
        out = _BASE62[r : r + 1] + out
    return out.rjust(width, b"0")


def find(text: str | None) -> list[tuple[str, int, int]]:
    """(kind, start, end) by start, then kind, in code points; base kinds leftmost and not overlapping per kind."""
    if not text:
        return []
    raw = text.encode("utf-8", "surrogatepass")
    found, after = [], dict.fromkeys(ORDER, 0)
    for end, (size, word) in _FIND.iter(raw.lower().decode("latin-1")):
        at = end + 1 - size
        kind, rule = ("access", ACCESS_RE) if word == ACCESS else (CHECKED[word], CHECKED_RE) if word in CHECKED else ("assign", ASSIGN_RE)
        if at < after[kind] or not (m := rule.match(raw, at)):
            continue
        if kind == "assign":
            good = len(m[2]) >= 8
        elif kind == "access":
            good = len(m[0]) >= 16
        else:
            good = base62(zlib.crc32(m[1]), 6) == m[2]
        if good or kind in BASE:  # a match that fails still takes its place
            after[kind] = m.end()
        if good:
            found.append((at, kind, m.end()))
    mask = raw.translate(_HEX)
    run, at = b"\1" * 32, 0
    while (at := mask.find(run, at)) >= 0:
        end = mask.find(b"\0", at)
        end = len(mask) if end < 0 else end
        found.append((at, "hex", end))
        at = end
    found.sort(key=lambda f: (f[0], ORDER[f[1]]))
    if len(raw) == len(text):
        return [(k, a, b) for a, k, b in found]
    if not found:
        return []
    # code points that start before each byte, counted once for the whole text
    before = np.concatenate([[0], np.cumsum(np.frombuffer(raw, np.uint8) & 0xC0 != 0x80)])
    return [(k, int(before[a]), int(before[b])) for a, k, b in found]


def _joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        spans = [find(t.as_py()) for t in b.column(1)]
        base = [[s for s in x if s[0] in BASE] for x in spans]
        n = [pa.array([sum(s[0] == k for s in x) for x in base], pa.int64()) for k in BASE]
        sha = [hashlib.sha256(_joined(x).encode()).hexdigest() for x in base]
        yield pa.RecordBatch.from_arrays([b.column(0), *n, pa.array(sha, pa.string()), pa.array([_joined(x) for x in spans], pa.string())], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans for every row of docs (doc_id, text, ...).

    Null texts are as empty ones: no spans. Counts and base_sha256 tell the three base kinds, spans all kinds, each as
    kind:start:end, end exclusive, over the whole match."""
    return docs.select("doc_id", "text").mapInArrow(_scan, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")
