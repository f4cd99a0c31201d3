"""The layout in vector form: the steps as they stand, without the shortcut over moments, and two older forms to compare with."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import materialize, release
from .layout import Layout, _signed, project
from .moments import laplacian_block, laplacian_columns, laplacian_entries, orthogonalise, small_product
from .pivots import _many, distances
from .prep import Graph


def explicit_product(g: Graph, block: DataFrame, column: str) -> DataFrame:
    """(vid, p array): the block times a Laplacian that is built as a table first."""
    width = block.select(F.size(column)).first()[0]
    entries = materialize(laplacian_entries(g.edges), "laplacian")
    sums = [F.sum(F.col("value") * F.col(column)[k]).alias(f"p{k}") for k in range(width)]
    out = entries.join(block.select(F.col("vid").alias("j"), column), "j").groupBy(F.col("i").alias("vid")).agg(*sums)
    return out.select("vid", F.array(*[f"p{k}" for k in range(width)]).alias("p"))


PRODUCTS = {"block": lambda g, q: laplacian_block(g.edges, q, "q"), "columns": lambda g, q: laplacian_columns(g.edges, q, "q"), "explicit": lambda g, q: explicit_product(g, q, "q")}


def _axes(q: DataFrame, z: np.ndarray, dims: int) -> tuple[DataFrame, list[float]]:
    values, y = np.linalg.eigh((z + z.T) / 2)
    coef = _signed(np.concatenate([np.zeros((1, dims)), y[:, :dims]]))
    return project(q, coef, "q"), values[:dims].tolist()


def _matrix(df: DataFrame, k: int) -> np.ndarray:
    z = np.zeros((k, k))
    for i, j, v in df.collect():
        z[i, j] = v
    return z


def vector_spectral(g: Graph, s: int = 10, pivots: str = "farthest", how: str = "mgs", again: bool = False, product: str = "block", metric: str = "degree", dims: int = 2, weighted: bool = False, tier: str = "auto", **more) -> Layout:
    """Distances, orthogonalised columns S, the product LS, then S'(LS), each written and timed on its own."""
    t = [time.perf_counter()]
    dist, own = distances(g, pivots, s, weighted=weighted, tier=tier, **more)
    t.append(time.perf_counter())
    deg = g.vertices.select("vid", F.col("deg") if metric == "degree" else F.lit(1).alias("deg"))
    q, kept = orthogonalise(dist, deg, how, again=again)
    if len(kept) < dims:
        raise ValueError(f"{len(kept)} independent columns are fewer than {dims} axes: use more pivots")
    t.append(time.perf_counter())
    p = materialize(PRODUCTS[product](g, q), "product")
    t.append(time.perf_counter())
    z = _matrix(small_product(q, p), len(kept))
    t.append(time.perf_counter())
    coords, values = _axes(q, z, dims)
    t.append(time.perf_counter())
    names = ("traversal", "orthogonalisation", "LS", "S'(LS)", "small problem")
    return Layout(coords, values, own, kept, dist, {n: b - a for n, a, b in zip(names, t, t[1:], strict=False)})


def earlier_parallel_form(g: Graph, s: int = 10, **more) -> Layout:
    """The structure of the earlier code: one column of the product at a time and an explicit matrix beside it untimed, columns orthogonalised one inner product after another."""
    return vector_spectral(g, s, how="mgs", product="columns", **more)


def coupled_spectral(g: Graph, s: int = 10, start: int = 0, dims: int = 2, drop_tol: float = 1e-3, tier: str = "auto") -> Layout:
    """The original coupling: a traversal over lengths, its column made orthogonal in the plain metric at once, then the next source.

    Equal to the decoupled form with ``metric="identity"`` and lengths; what it cannot do is run traversals together.
    """
    state = materialize(g.vertices.select("vid", F.array(F.lit(1.0)).alias("q"), F.lit(None).cast("long").alias("least")), "coupled")
    own, kept, norms, nxt = [], [], [float(g.n)], start
    while nxt is not None and len(own) < s:
        one = _many(g, [nxt], True, tier).select("vid", F.col("dist")[0].alias("d"))
        own.append(nxt)
        table = materialize(state.join(one, "vid").select("vid", "q", "d", F.least("least", "d").alias("least")), "coupled")
        v = F.col("d").cast("double")
        for k, norm in enumerate(norms):
            c = table.agg(F.sum(v * F.col("q")[k])).first()[0]
            v = v - F.lit(float(c) / norm) * F.col("q")[k]
        size = float(table.agg(F.sum(v * v)).first()[0])
        keep = size**0.5 > drop_tol
        old, state = state, materialize(table.select("vid", F.concat("q", F.array(v / F.lit(size**0.5))).alias("q") if keep else F.col("q"), "least"), "coupled")
        release(old)
        release(table)
        if keep:
            kept.append(len(own) - 1)
            norms.append(1.0)
        far = state.orderBy(F.desc("least"), "vid").select("vid", "least").first()
        nxt = far["vid"] if far["least"] > 0 else None
    q = materialize(state.select("vid", F.slice("q", 2, max(len(kept), 1)).alias("q")), "columns")
    z = _matrix(small_product(q, laplacian_block(g.edges, q, "q")), len(kept))
    coords, values = _axes(q, z, dims)
    return Layout(coords, values, own, kept, q)
