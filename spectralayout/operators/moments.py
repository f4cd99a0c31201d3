"""Integer moment matrices of the distance columns, and the exact elimination on them.

With A = [1 b1 .. bs] and D the degrees: ``md`` = A'DA, ``mi`` = A'A (one scan of
the vertices) and ``w`` = B'LB as a sum over edges of outer products of distance
differences (one join). Only these small matrices reach the driver, as Python
integers; no column of the basis is ever materialised.
"""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import materialize, release


@dataclass(frozen=True)
class Moments:
    n: int
    md: list[list[int]]
    mi: list[list[int]]
    w: list[list[int]]

    @property
    def s(self) -> int:
        return len(self.w)


#: Bits of a limb: limbs' products of a million rows stay below 2**63.
_LIMB = 21
_SAFE = 1 << 62


def _limbs(x: np.ndarray) -> list[np.ndarray]:
    """x as a sum of limbs k times 2**(21 k), each with the sign of x."""
    size, out = np.abs(x), []
    while True:
        out.append(np.sign(x) * (size & ((1 << _LIMB) - 1)))
        size = size >> _LIMB
        if not size.any():
            return out


def _gram(columns: str, weight: str | None, lead: bool):
    """Partial sums of outer products of Arrow batches, exact in int64: numbers whose products could overflow are cut into limbs."""
    def run(batches):
        totals: dict[int, np.ndarray] = {}
        room: dict[int, int] = {}
        for batch in batches:
            for at in range(0, batch.num_rows, 1 << 19):
                piece = batch.slice(at, 1 << 19)
                col = piece.column(piece.schema.get_field_index(columns))
                x = col.flatten().to_numpy(zero_copy_only=False).astype(np.int64).reshape(piece.num_rows, -1)
                if lead:
                    x = np.concatenate([np.ones((len(x), 1), np.int64), x], 1)
                w = None if weight is None else piece.column(piece.schema.get_field_index(weight)).to_numpy(zero_copy_only=False).astype(np.int64)
                most, heavy = int(np.abs(x).max()), 1 if w is None else int(np.abs(w).max())
                if most * most * heavy * len(x) < _SAFE:
                    parts = [(0, x, x if w is None else x * w[:, None])]
                else:
                    ws = [np.ones(len(x), np.int64)] if w is None else _limbs(w)
                    own = _limbs(x)
                    parts = [(_LIMB * (i + j + k), u, _weighted(v, z)) for i, u in enumerate(own) for j, v in enumerate(own) for k, z in enumerate(ws)]
                for shift, u, v in parts:
                    if not isinstance(v, list):
                        v = [(0, v)]
                    for more, part in v:
                        k = shift + more
                        size = int(np.abs(u).max()) * int(np.abs(part).max()) * len(u)
                        if k in totals and room[k] + size >= _SAFE:  # hand over before a sum can overflow
                            yield _rows(totals.pop(k), k)
                        if k not in totals:
                            totals[k], room[k] = np.zeros((u.shape[1], part.shape[1]), np.int64), 0
                        totals[k] += u.T @ part
                        room[k] += size
        for k, total in totals.items():
            yield _rows(total, k)

    return run


def _weighted(x: np.ndarray, w: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """x times w, both limbs, again as limbs: (shift, limb)."""
    return [(_LIMB * k, v) for k, v in enumerate(_limbs(x * w[:, None]))]


def _rows(x: np.ndarray, shift: int = 0) -> pa.RecordBatch:
    i, j = np.indices(x.shape)
    return pa.RecordBatch.from_arrays([pa.array(i.ravel().astype(np.int32)), pa.array(j.ravel().astype(np.int32)), pa.array(x.ravel()), pa.array(np.full(x.size, shift, np.int32))], names=["i", "j", "part", "shift"])


def gram(df: DataFrame, columns: str = "dist", weight: str | None = None, lead: bool = True) -> DataFrame:
    """(i, j, value decimal) of the weighted Gram matrix, exact up to 38 digits; with ``lead`` index 0 is the constant column."""
    base = df.select(columns, *([weight] if weight else []))
    return summed(base.mapInArrow(_gram(columns, weight, lead), "i int, j int, part long, shift int"))


def summed(parts: DataFrame) -> DataFrame:
    """(i, j, value decimal) of the parts (i, j, part, shift) that ``_gram`` yields."""
    scale = F.lit(None).cast("decimal(38,0)")
    for k in range(6):
        scale = F.when(F.col("shift") == _LIMB * k, F.lit(str(1 << (_LIMB * k))).cast("decimal(38,0)")).otherwise(scale)
    parts = parts.groupBy("i", "j", "shift").agg(F.sum(F.col("part").cast("decimal(38,0)")).alias("part"))
    return parts.groupBy("i", "j").agg(F.sum((F.col("part") * scale).cast("decimal(38,0)")).alias("value"))


def edge_differences(edges: DataFrame, dist: DataFrame) -> DataFrame:
    """(diff array, affinity) of every edge: both end vectors by two joins."""
    a = dist.select(F.col("vid").alias("src"), F.col("dist").alias("x"))
    b = dist.select(F.col("vid").alias("dst"), F.col("dist").alias("y"))
    return edges.select("src", "dst", "affinity").join(a, "src").join(b, "dst").select(F.zip_with("x", "y", lambda p, q: p - q).alias("diff"), "affinity")


def edge_gram(edges: DataFrame, dist: DataFrame) -> DataFrame:
    return gram(edge_differences(edges, dist), "diff", "affinity", lead=False)


def _matrix(df: DataFrame) -> list[list[int]]:
    rows = df.collect()  # (s + 1) squared numbers
    k = 1 + max(r[0] for r in rows)
    out = [[0] * k for _ in range(k)]
    for i, j, v in rows:
        out[i][j] = int(v)
    return out


def moments(g, dist: DataFrame) -> Moments:
    if getattr(dist, "_columns", None) is not None:  # of a traversal in one task, with the products beside the distances
        from . import packed

        return Moments(g.n, *packed.moments(g.n, *dist._columns))
    with_deg = dist.join(g.vertices.select("vid", "deg"), "vid")
    return Moments(g.n, _matrix(gram(with_deg, "dist", "deg")), _matrix(gram(dist)), _matrix(edge_gram(g.edges, dist)))


def small_product(left: DataFrame, right: DataFrame) -> DataFrame:
    """(i, j, value) of X'Y for two tables (vid, array): the second step of S'(LS) after the Laplacian product."""
    def run(batches):
        total = None
        for batch in batches:
            if batch.num_rows:
                x, y = (batch.column(c).flatten().to_numpy(zero_copy_only=False).astype(float).reshape(batch.num_rows, -1) for c in (0, 1))
                total = x.T @ y if total is None else total + x.T @ y
        if total is not None:
            i, j = np.indices(total.shape)
            yield pa.RecordBatch.from_arrays([pa.array(i.ravel()), pa.array(j.ravel()), pa.array(total.ravel())], names=["i", "j", "part"])

    names = [c for c in left.columns if c != "vid"][0], [c for c in right.columns if c != "vid"][0]
    both = left.select("vid", F.col(names[0]).alias("x")).join(right.select("vid", F.col(names[1]).alias("y")), "vid").select("x", "y")
    return both.mapInArrow(run, "i long, j long, part double").groupBy("i", "j").agg(F.sum("part").alias("value"))


def laplacian_block(edges: DataFrame, block: DataFrame, column: str = "dist") -> DataFrame:
    """(vid, p array): the Laplacian times all columns in one shuffle of vectors, summed by position."""
    from .prep import arcs

    width = block.select(F.size(column)).first()[0]
    far = block.select(F.col("vid").alias("dst"), F.col(column).alias("y"))
    sums = [F.sum(F.col("affinity") * F.col("y")[k]).alias(f"s{k}") for k in range(width)]
    around = arcs(edges).select("src", "dst", "affinity").join(far, "dst").groupBy(F.col("src").alias("vid")).agg(F.sum("affinity").alias("deg"), *sums)
    return block.select("vid", F.col(column).alias("x")).join(around, "vid").select("vid", F.array(*[F.col("deg") * F.col("x")[k] - F.col(f"s{k}") for k in range(width)]).alias("p"))


def laplacian_columns(edges: DataFrame, block: DataFrame, column: str = "dist") -> DataFrame:
    """The same, one column and so one shuffle at a time: the form of a library's product of a matrix with a vector."""
    width, out = block.select(F.size(column)).first()[0], None
    for k in range(width):
        one = laplacian_block(edges, block.select("vid", F.array(F.col(column)[k]).alias(column)), column).select("vid", F.col("p")[0].alias(f"p{k}"))
        out = one if out is None else out.join(one, "vid")
    return out.select("vid", F.array(*[f"p{k}" for k in range(width)]).alias("p"))


def orthogonalise(dist: DataFrame, deg: DataFrame, how: str = "mgs", drop_tol: float = 1e-3, again: bool = False) -> tuple[DataFrame, list[int]]:
    """(vid, q array) and the kept columns: the vector form as distributed aggregates, columns D-orthogonal and of D-length 1.

    ``mgs`` takes the inner products with the columns before one after another, a job each; ``cgs`` takes all of a
    column's in one job (``again`` twice). Exact elimination (``eliminate``) needs one pass for all columns; this form is
    for comparison.
    """
    state = materialize(dist.join(deg, "vid").select("vid", "deg", F.transform("dist", lambda x: x.cast("double")).alias("b"), F.array(F.lit(1.0)).alias("q")), "ortho")
    width, kept = state.select(F.size("b")).first()[0], []
    norms = [float(state.agg(F.sum("deg")).first()[0])]
    for i in range(width):
        v, table = F.col("b")[i], state
        todo = [[k] for k in range(len(norms))] if how == "mgs" else [list(range(len(norms)))] * (2 if again else 1)
        for own in todo:
            c = table.agg(*[F.sum(F.col("deg") * v * F.col("q")[k]) for k in own]).first()
            for k, x in zip(own, c, strict=True):
                v = v - F.lit(float(x) / norms[k]) * F.col("q")[k]
            table = state
        length, size = table.agg(F.sum(v * v), F.sum(F.col("deg") * v * v)).first()
        if length**0.5 <= drop_tol:
            continue
        old, state = state, materialize(state.select("vid", "deg", "b", F.concat("q", F.array(v / F.lit(float(size) ** 0.5))).alias("q")), "ortho")
        release(old)
        norms.append(1.0)
        kept.append(i)
    return state.select("vid", F.slice("q", 2, len(kept)).alias("q") if kept else F.array().cast("array<double>").alias("q")), kept


def eliminate(m: Moments, metric: str = "degree", drop_tol: float = 1e-3, relative: bool = False, norm: str = "l2") -> tuple[np.ndarray, list[int]]:
    """Gram-Schmidt against the constant and all kept columns, on coefficients and in exact rationals.

    Returns T, (s + 1) x k with the constant dropped, and the kept columns. A
    column whose residual is at most ``drop_tol`` long goes. Modified and
    classical Gram-Schmidt coincide here, since nothing is rounded.
    """
    inner = m.md if metric == "degree" else m.mi
    size = m.s + 1

    def dot(x, y, mat):
        return sum(a * b * mat[i][j] for i, a in enumerate(x) if a for j, b in enumerate(y) if b)

    unit = lambda i: [Fraction(int(i == j)) for j in range(size)]
    basis, norms, kept = [unit(0)], [Fraction(inner[0][0])], []
    for i in range(1, size):
        v = unit(i)
        for t, d in zip(basis, norms, strict=True):
            c = dot(t, unit(i), inner) / d
            if c:
                v = [a - c * b for a, b in zip(v, t, strict=True)]
        length = dot(v, v, inner if norm == "d" else m.mi)
        most = Fraction(drop_tol) ** 2 * (m.mi[i][i] if relative else 1)
        if length <= most:
            continue
        basis.append(v)
        norms.append(dot(v, v, inner))
        kept.append(i - 1)
    t = np.array([[float(x) for x in v] for v in basis[1:]]).T.reshape(size, -1)
    scale = np.array([float(d) ** 0.5 for d in norms[1:]])
    return t / scale, kept


def gram_schmidt(b: np.ndarray, d: np.ndarray, drop_tol: float = 1e-3, how: str = "mgs", again: bool = False) -> tuple[np.ndarray, list[int]]:
    """The vector-space form (modified or classical, optionally repeated), for validation on graphs that fit one process."""
    out, kept = [np.ones(len(b)) / np.sqrt(d.sum())], []
    for i in range(b.shape[1]):
        v = b[:, i].astype(float)
        for _ in range(2 if again else 1):
            if how == "mgs":
                for q in out:
                    v = v - (q @ (d * v)) / (q @ (d * q)) * q
            else:
                q = np.stack(out, 1)
                v = v - q @ ((q.T @ (d * v)) / np.einsum("ij,i,ij->j", q, d, q))
        if np.linalg.norm(v) > drop_tol:
            out.append(v / np.sqrt(v @ (d * v)))
            kept.append(i)
    return np.stack(out[1:], 1) if kept else np.zeros((len(b), 0)), kept


def laplacian_times(edges: DataFrame, dist: DataFrame) -> DataFrame:
    """(vid, p array): deg * b - sum of the neighbours' b, without building the Laplacian."""
    from .prep import arcs

    b = dist.select(F.col("vid").alias("dst"), F.posexplode("dist").alias("k", "y"))
    own = dist.select(F.col("vid").alias("src"), F.posexplode("dist").alias("k", "x"))
    around = arcs(edges).select("src", "dst", "affinity").join(b, "dst").groupBy("src", "k").agg(F.sum(F.col("affinity") * F.col("y")).alias("sum"), F.sum("affinity").alias("deg"))
    return own.join(around, ["src", "k"]).select(F.col("src").alias("vid"), "k", (F.col("deg") * F.col("x") - F.col("sum")).alias("p"))


def laplacian_entries(edges: DataFrame) -> DataFrame:
    """The explicit sparse Laplacian (i, j, value): the baseline that the other forms avoid."""
    from .prep import arcs

    a = arcs(edges)
    diag = a.groupBy("src").agg(F.sum("affinity").alias("value")).select(F.col("src").alias("i"), F.col("src").alias("j"), "value")
    return diag.unionByName(a.select(F.col("src").alias("i"), F.col("dst").alias("j"), (-F.col("affinity")).alias("value")))
