"""Secret scan: keyword prefilter, anchored expressions near hits, checksum validation.

One Aho-Corasick automaton finds every keyword; an expression is only tried at a
keyword's place. Hexadecimal runs have no keyword and come from a vectorised run
length. Two further kinds carry a checksum (CRC-32 of the body in base 62 as the
last six characters) and are kept only if it holds.

Spans are half-open and count code points of the text. Null and empty texts have
none; spans of different kinds may overlap; repeated rows are scanned one by
one; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import re
import zlib

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textkernel import bounded_batches, slices, utf8

KINDS = ("assign", "access", "hex", "github", "npm")
ASSIGN_WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
GITHUB_WORDS = ("ghp_", "gho_", "ghu_", "ghs_", "ghr_")
_ASSIGN = re.compile(rb"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
_ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
_GITHUB = re.compile(rb"gh[pousr]_([A-Za-z0-9]{30})([A-Za-z0-9]{6})(?![A-Za-z0-9])")
_NPM = re.compile(rb"npm_([A-Za-z0-9]{30})([A-Za-z0-9]{6})(?![A-Za-z0-9])")
_BASE62 = b"0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"
_HEX = np.zeros(256, bool)
_HEX[48:58] = _HEX[97:103] = True
ASSIGN_LEAST, ACCESS_LEAST, HEX_LEAST = 6, 20, 24


def checksum62(body: bytes) -> bytes:
    n, out = zlib.crc32(body), b""
    for _ in range(6):
        n, r = divmod(n, 62)
        out = _BASE62[r : r + 1] + out
    return out


def _automaton():
    a = ahocorasick.Automaton()
    for kind, words in (("assign", ASSIGN_WORDS), ("access", ("akia",)), ("github", GITHUB_WORDS), ("npm", ("npm_",))):
        for w in words:
            a.add_word(w, (kind, len(w)))
    a.make_automaton()
    return a


def _accept(kind: str, m: re.Match) -> bool:
    if kind == "assign":
        return len(m[1]) >= ASSIGN_LEAST
    if kind == "access":
        return len(m[0]) >= ACCESS_LEAST
    return checksum62(m[1]) == m[2]


_RULES = {"assign": _ASSIGN, "access": _ACCESS, "github": _GITHUB, "npm": _NPM}


def _hex_runs(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    m = _HEX[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[1:-1] = m[1:] != m[:-1]
    edge[offs] = True
    edge[0] = edge[-1] = True
    cut = np.flatnonzero(edge)
    if len(cut) < 2:
        return cut[:0], cut[:0]
    a, b = cut[:-1], cut[1:]
    long = (b - a >= HEX_LEAST) & m[a]
    return a[long], b[long]


def _scan(batches):
    auto = _automaton()
    for batch in batches:
        for part in slices(batch, "text"):
            data, offs = utf8(part.column(1))
            ha, hb = _hex_runs(data, offs)
            hd = np.searchsorted(offs, ha, side="right") - 1
            raw = data.tobytes()
            low = raw.lower().decode("latin-1")
            rows = []
            for d in range(part.num_rows):
                at, to = int(offs[d]), int(offs[d + 1])
                spans, last, doc = [], dict.fromkeys(_RULES, 0), None
                hits = sorted((end - n + 1, kind) for end, (kind, n) in auto.iter(low, at, to)) if to > at else []
                for begin, kind in hits:
                    if begin < last[kind]:
                        continue
                    if m := _RULES[kind].match(raw, begin, to):
                        last[kind] = m.end()
                        if _accept(kind, m):
                            spans.append((m.start(), m.end(), kind))
                x, y = np.searchsorted(hd, (d, d + 1))
                spans += [(int(a), int(b), "hex") for a, b in zip(ha[x:y], hb[x:y], strict=True)]
                if spans:
                    doc = np.concatenate([[0], np.cumsum((data[at:to] & 0xC0) != 0x80)])
                    spans = [(int(doc[a - at]), int(doc[b - at]), k) for a, b, k in spans]
                    spans.sort(key=lambda s: (s[0], KINDS.index(s[2])))
                rows.append([{"kind": k, "start": a, "stop": b} for a, b, k in spans])
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(rows, pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("stop", pa.int64())])))], names=["doc_id", "spans"])


def scan(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(doc_id, spans): an array of (kind, start, stop), by start and then kind."""
    base = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    bounded_batches(docs.sparkSession)
    return base.mapInArrow(_scan, "doc_id long, spans array<struct<kind: string, start: long, stop: long>>")


def joined(spans):
    """``kind:start:end`` of an array of spans, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))), ",")
