"""Vectorised text kernels shared by the training-data operators.

Everything works on Arrow string columns as raw UTF-8 bytes: a slice of
documents is one byte array plus offsets, words are runs of bytes of a
256-entry table, and a word's 64-bit hash is a multilinear sum over its bytes.
Slices hold about ``SLICE_BYTES`` of text, so that memory stays bounded however
large an Arrow batch is; one longer text is hashed in pieces cut between words.
"""

from __future__ import annotations

import ctypes
import functools
import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

SLICE_BYTES = 500_000
#: Bytes that Spark sends to a worker at a time.
BATCH_BYTES = 4 << 20
_BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"

_U = np.uint64
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Words between ASCII white space.
SPACED = np.ones(256, bool)
SPACED[[0x20, *range(0x09, 0x0E)]] = False
#: Runs of ASCII digits and letters and of any character beyond ASCII.
ALNUM = np.zeros(256, bool)
ALNUM[48:58] = ALNUM[65:91] = ALNUM[97:123] = ALNUM[128:] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (splitmix64): a bijection that spreads every bit."""
    x = x + _U(0x9E3779B97F4A7C15)
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_coefs = mix(np.arange(1, 4097, dtype=np.uint64)) | _U(1)


def _coefficients(n: int) -> np.ndarray:
    global _coefs
    if n > len(_coefs):
        _coefs = mix(np.arange(1, 2 * n + 1, dtype=np.uint64)) | _U(1)
    return _coefs


def utf8(column) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of an Arrow string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    wide = pa.types.is_large_string(column.type)
    _, off, data = column.buffers()
    offs = np.frombuffer(off, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offs[0] : offs[-1]], offs - offs[0]


def bounded_batches(spark: SparkSession) -> None:
    """Lower the session's limit on Arrow batches to ``BATCH_BYTES``; a lower one of the caller's stays.

    Spark's own limits (10,000 rows, 64 MB) have a task hold some hundred MB on both sides of the pipe.
    """
    size = re.fullmatch(r"(\d+)([kmgtp]?)b?", spark.conf.get(_BATCH).strip().lower())
    if not size or int(size[1]) << 10 * " kmgtp".index(size[2] or " ") > BATCH_BYTES:
        spark.conf.set(_BATCH, str(BATCH_BYTES))


def carried(df: DataFrame, keep: list[str], text: str) -> tuple[DataFrame, str]:
    """The rows that a kernel needs and the name of their text, which is sent once even where it is kept."""
    bounded_batches(df.sparkSession)
    if text in keep and isinstance(df.schema[text].dataType, StringType):
        return df.select(*keep), text
    return df.select(*keep, F.col(text).cast("string").alias("__text")), "__text"


def slices(batch: pa.RecordBatch, text: str, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows with about ``most`` bytes of text each."""
    if not batch.num_rows:
        return
    _, offs = utf8(batch.column(batch.schema.get_field_index(text)))
    at = 0
    while at < batch.num_rows:
        to = max(at + 1, int(np.searchsorted(offs, offs[at] + most, side="right")) - 1)
        yield batch.slice(at, to - at)
        at = to


def _trim() -> None:
    """Give freed pages back to the system; where the C library has no such call, nothing happens."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def trimmed(run: Callable) -> Callable:
    """``run`` for ``mapInArrow``, with memory given back when a task ends: workers live on into the next stage."""
    @functools.wraps(run)
    def outer(batches):
        try:
            yield from run(batches)
        finally:
            _trim()

    return outer


def word_hashes(data: np.ndarray, offs: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words (A-Z as a-z) of all documents in order, and each document's word count."""
    n = len(data)
    docs = len(offs) - 1
    if not n:
        return np.zeros(0, np.uint64), np.zeros(docs, np.int64)
    found, starts_all = [], []
    firsts = offs[:-1][offs[:-1] < n]
    at = 0
    while at < n:
        to = min(n, at + SLICE_BYTES)
        while to < n:  # move the cut to the next byte outside words
            gap = np.flatnonzero(~table[data[to : to + 65536]])
            if len(gap):
                to += int(gap[0])
                break
            to = min(n, to + 65536)
        piece = data[at:to]
        inside = table[piece]
        head = inside.copy()
        head[1:] &= ~inside[:-1]
        own = firsts[(firsts >= at) & (firsts < to)] - at
        head[own] |= inside[own]
        starts = np.flatnonzero(head)
        if len(starts):
            where = np.flatnonzero(inside)
            word = np.cumsum(head)[where] - 1
            place = where - starts[word]
            coef = _coefficients(int(place.max()) + 1)
            value = (LOWER[piece[where]].astype(np.uint64) + _U(1)) * coef[place]
            begin = np.flatnonzero(head[where])
            length = np.diff(np.append(begin, len(where))).astype(np.uint64)
            found.append(mix(np.add.reduceat(value, begin) + length * _U(0xD6E8FEB86659FD93)))
            starts_all.append(starts + at)
        at = to
    if not found:
        return np.zeros(0, np.uint64), np.zeros(docs, np.int64)
    starts = np.concatenate(starts_all)
    edges = np.searchsorted(starts, offs)
    return np.concatenate(found), np.diff(edges)


def count_words(data: np.ndarray, offs: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Words of each document, without hashing."""
    docs = len(offs) - 1
    if not len(data):
        return np.zeros(docs, np.int64)
    inside = table[data]
    head = inside.copy()
    head[1:] &= ~inside[:-1]
    firsts = offs[:-1][offs[:-1] < len(data)]
    head[firsts] |= inside[firsts]
    total = np.concatenate([[0], np.cumsum(head)])
    return np.diff(total[offs])


def grams(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of k words of one stream; runs over document ends are the caller's to mask."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    total = np.full(n, k * 0x632BE59BD9B4E019 & 0xFFFFFFFFFFFFFFFF, np.uint64)
    coef = mix(np.arange(k, dtype=np.uint64) + _U(977)) | _U(1)
    for j in range(k):
        total += words[j : j + n] * coef[j]
    return mix(total)


def shingle_sets(data: np.ndarray, offs: np.ndarray, k: int = 5) -> list[np.ndarray]:
    """The sorted distinct k-word shingle hashes of each document; with fewer words the whole sequence is one; none without words."""
    words, counts = word_hashes(data, offs, SPACED)
    full = grams(words, k)
    out, at = [], 0
    for c in counts.tolist():
        if c >= k:
            s = np.sort(full[at : at + c - k + 1])
            out.append(s[np.concatenate([[True], s[1:] != s[:-1]])] if len(s) > 1 else s)
        elif c:
            out.append(grams(words[at : at + c], c))
        else:
            out.append(full[:0])
        at += c
    return out
