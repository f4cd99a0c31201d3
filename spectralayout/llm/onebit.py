"""Approximate nearest neighbours from randomly rotated one-bit codes.

A unit vector is rotated by random orthonormal columns into ``code_bits``
dimensions and keeps the signs, packed, and one correction scalar: the inner
product of the rotated vector with its own sign vector. Dividing by it makes the
estimate of an inner product with a rotated query unbiased, and gives its error
bound. Vectors whose estimate plus bound falls short of a query's fifth best so
far are left out; the others are reranked on the original vectors in double
precision.

Codes are written once, beside the vectors (``index``), and estimates are made on
the packed bits: a rotated query is rounded to ``LEVELS`` levels, whose bit planes
meet a code by AND and bit counts; the rounding's share enters the bound.

Queries are read in blocks of ``BLOCK_QUERIES`` rows, so that a broadcast has a
proven size; each block meets every code once, its result is written and its
broadcast is destroyed before the next. The rotation depends only on the
dimension and a seed: nothing is fitted, every vector is indexed.

Defined results: vectors that are null, zero or hold a null or non-finite
component take no part; only vectors of the query's dimension are its
candidates; a repeated id is a candidate row each time but appears once, with
its nearest; a query id with several rows uses its least vector in array order;
ties go to the smaller id; fewer candidates than asked give fewer rows; null ids
and empty tables give no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..storage import materialize

CODE_FACTOR = 4
#: Standard errors within which an estimate is trusted.
BOUND = 3.0
BLOCK_QUERIES = 1 << 15
#: Levels that a query's components are rounded to, a power of two.
LEVELS = 16
_CHUNK, _PART = 256, 2048


def rotation(dim: int, seed: int = 17, factor: int = CODE_FACTOR) -> np.ndarray:
    """Orthonormal columns: (code bits, dim)."""
    bits = max(64, -(-dim * factor // 64) * 64)
    q, r = np.linalg.qr(np.random.default_rng(seed).standard_normal((bits, dim)))
    return (q * np.sign(np.diag(r))).astype(np.float32)


def encode(x: np.ndarray, turn: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(packed signs, correction) of unit vectors."""
    z = x.astype(np.float32) @ turn.T
    return np.packbits(z > 0, axis=1, bitorder="little"), np.abs(z).sum(1) / np.float32(np.sqrt(turn.shape[0]))


def scaled(x: np.ndarray) -> np.ndarray:
    """Rows times a power of two, so that no square over- or underflows; cosines keep every bit."""
    _, e = np.frexp(np.abs(x).max(1))
    return np.ldexp(x, -e[:, None])


def _norm(x: np.ndarray) -> np.ndarray:
    return np.sqrt(np.add.reduce((x * x).T.copy(), axis=0))


def cosines(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Row by row, summed in component order, so that equal vectors get equal bits wherever they stand."""
    return _dots(a, b) / (_norm(a) * _norm(b))


def _dots(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.add.reduce((a * b).T.copy(), axis=0)


def _arrays(batch: pa.RecordBatch) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """(ids, vectors) by dimension of the rows that take part."""
    col = batch.column(1)
    ids = batch.column(0)
    ok = np.array(pa.compute.is_valid(col)) & np.array(pa.compute.is_valid(ids)) if batch.num_rows else np.zeros(0, bool)
    sizes = np.array(pa.compute.fill_null(pa.compute.list_value_length(col), 0)) if batch.num_rows else np.zeros(0, int)
    out = {}
    for dim in np.unique(sizes[ok]).tolist() if ok.any() else []:
        if not dim:
            continue
        take = np.flatnonzero(ok & (sizes == dim))
        x = col.take(pa.array(take)).flatten().cast(pa.float64())
        x = np.array(pa.compute.fill_null(x, float("nan"))).reshape(-1, dim)
        fine = np.isfinite(x).all(1) & (x != 0).any(1)
        if fine.any():
            out[dim] = (np.array(ids.take(pa.array(take[fine]))).astype(np.int64), scaled(x[fine]))
    return out


_INDEXED = "vec_id long, embedding array<double>, code binary, fix float, norm double"


def _indexed(seed: int):
    def run(batches):
        turns: dict[int, np.ndarray] = {}
        for batch in batches:
            for dim, (ids, x) in _arrays(batch).items():
                turn = turns.setdefault(dim, rotation(dim, seed))
                norm = _norm(x)
                code, fix = encode(x / norm[:, None], turn)
                rows = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * dim), pa.array(x.ravel()))
                codes = pa.Array.from_buffers(pa.binary(code.shape[1]), len(x), [None, pa.py_buffer(code.tobytes())]).cast(pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(ids), rows, codes, pa.array(fix.astype(np.float32)), pa.array(norm)], names=["vec_id", "embedding", "code", "fix", "norm"])

    return run


def index(vectors: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding", seed: int = 17) -> DataFrame:
    """Every vector that takes part (scaled by a power of two) with its code, correction and length, written once."""
    plain = vectors.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(embedding).cast("array<double>").alias("embedding"))
    return materialize(plain.mapInArrow(_indexed(seed), _INDEXED), "onebit-index")


class _Planes:
    """Rotated unit queries as bit planes of rounded components."""

    def __init__(self, z: np.ndarray):
        self.bits = z.shape[1]
        self.low = z.min(1)
        self.step = np.maximum(z.max(1) - self.low, 1e-30) / (LEVELS - 1)
        u = np.clip(np.rint((z - self.low[:, None]) / self.step[:, None]), 0, LEVELS - 1).astype(np.uint8)
        self.total = u.sum(1, dtype=np.int64)
        planes = [np.packbits((u >> k) & 1, axis=1, bitorder="little").view(np.uint64) for k in range(LEVELS.bit_length() - 1)]
        self.planes = planes
        self.error = self.step / np.sqrt(12.0) * np.sqrt(self.bits)

    def estimates(self, own: slice, code: np.ndarray, ones: np.ndarray) -> np.ndarray:
        """Inner products of queries ``own`` with the sign vectors of packed ``code`` (words of 64 bits)."""
        count = np.zeros((len(self.low[own]), len(code)), np.int32)
        for k, plane in enumerate(self.planes):
            for w in range(code.shape[1]):
                count += np.bitwise_count(plane[own, w, None] & code[None, :, w]).astype(np.int32) << k
        return self.low[own, None] * (2 * ones - self.bits) + self.step[own, None] * (2 * count - self.total[own, None])


def _search(queries_bc, k: int, seed: int):
    def run(batches):
        state = {}
        for dim, (qid, q) in queries_bc.value.items():  # by dimension: ids, vectors
            turn = rotation(dim, seed)
            z = ((q / _norm(q)[:, None]).astype(np.float32) @ turn.T) / np.float32(np.sqrt(turn.shape[0]))
            state[dim] = {"planes": _Planes(z), "norm": _norm(q), "id": qid, "q": q, "best": np.full(len(qid), -np.inf), "top": [[] for _ in qid]}
        for batch in batches:
            sizes = np.array(pa.compute.list_value_length(batch.column(1)))
            for dim in np.unique(sizes).tolist():
                if dim not in state:
                    continue
                s = state[dim]
                own_rows = batch.filter(pa.array(sizes == dim))
                ids = own_rows.column(0).to_numpy()
                x = own_rows.column(1).flatten().to_numpy().reshape(-1, dim)
                code = np.frombuffer(b"".join(own_rows.column(2).to_pylist()), np.uint64).reshape(len(ids), -1)
                fix, norm = own_rows.column(3).to_numpy(), own_rows.column(4).to_numpy()
                bits = s["planes"].bits
                spread = (1 - fix.astype(float) ** 2).clip(0) / fix.astype(float) ** 2 / (bits - 1)
                for at in range(0, len(ids), _PART):
                    part = slice(at, at + _PART)
                    ones = np.bitwise_count(code[part]).sum(1, dtype=np.int64)
                    for lo in range(0, len(s["id"]), _CHUNK):
                        own = slice(lo, lo + _CHUNK)
                        guess = s["planes"].estimates(own, code[part], ones) / fix[part]
                        err = BOUND * np.sqrt(spread[part] + (s["planes"].error[own, None] / fix[part]) ** 2)
                        guess[s["id"][own][:, None] == ids[part]] = -np.inf
                        floor = guess - err
                        sure = np.partition(floor, -k, axis=1)[:, -k] if floor.shape[1] >= k else np.full(len(floor), -np.inf)
                        limit = np.maximum(s["best"][own], sure)
                        i, j = np.nonzero((guess + err >= limit[:, None]) & np.isfinite(guess))
                        if not len(i):
                            continue
                        score = _dots(s["q"][own][i], x[part][j]) / (s["norm"][own][i] * norm[part][j])
                        cut = np.searchsorted(i, np.arange(len(floor) + 1))
                        for n in range(len(floor)):
                            if cut[n] < cut[n + 1]:
                                sl = slice(cut[n], cut[n + 1])
                                top = s["top"][lo + n] + list(zip((-score[sl]).tolist(), ids[part][j[sl]].tolist(), strict=True))
                                top = sorted({c: d for d, c in sorted(top, reverse=True)}.items(), key=lambda e: (e[1], e[0]))[:k]
                                s["top"][lo + n] = [(d, c) for c, d in top]
                                if len(top) == k:
                                    s["best"][lo + n] = -top[-1][1]
        rows = [(int(s["id"][n]), c, -d) for s in state.values() for n, top in enumerate(s["top"]) for d, c in top]
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.float64())], names=["query_id", "vec_id", "score"])

    return run


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 5, vec_id: str = "vec_id", embedding: str = "embedding", block: int = BLOCK_QUERIES, seed: int = 17, indexed: DataFrame | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score): each query's ``k`` nearest by cosine among all other ids. ``indexed`` may be an ``index`` of ``vectors`` made before."""
    spark = vectors.sparkSession
    base = index(vectors, vec_id, embedding, seed) if indexed is None else indexed
    asked = queries.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(embedding).cast("array<double>").alias("embedding"))
    asked = asked.where("vec_id is not null and embedding is not null and not exists(embedding, x -> x is null or isnan(x) or abs(x) = double('Infinity')) and exists(embedding, x -> x <> 0)")
    asked = asked.groupBy("vec_id").agg(F.min("embedding").alias("embedding"))
    blocks = max(1, -(-asked.count() // block))
    if blocks > 1:
        asked = materialize(asked, "queries")
    found = None
    for b in range(blocks):
        own = asked if blocks == 1 else asked.where(F.pmod(F.xxhash64("vec_id", F.lit(seed)), F.lit(blocks)) == b)
        part: dict[int, list] = {}
        for batch in own.toArrow().combine_chunks().to_batches():
            for dim, (ids, x) in _arrays(batch).items():
                part.setdefault(dim, []).append((ids, x))
        bc = spark.sparkContext.broadcast({d: (np.concatenate([i for i, _ in v]), np.concatenate([x for _, x in v])) for d, v in part.items()})
        got = base.mapInArrow(_search(bc, k, seed), "query_id long, vec_id long, score double")
        once = got.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
        rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
        got = once.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
        if blocks > 1:
            got = materialize(got, "nearest")
            bc.destroy()
        found = got if found is None else found.unionByName(got)
    return found
