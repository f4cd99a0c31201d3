"""The layouts: subspace spectral, PCA-pivot and pivot-MDS."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import packed
from .moments import Moments, eliminate, gram, moments
from .pivots import distances
from .prep import Graph

_AXES = "xyz"


@dataclass
class Layout:
    coords: DataFrame
    eigenvalues: list[float]
    pivots: list[int]
    kept: list[int]
    dist: DataFrame
    seconds: dict[str, float] = field(default_factory=dict)


def _plain(dist: DataFrame, width: int, squared: bool = False) -> list[list[int]]:
    """A'A of the distances or of their squares, A = [1 B]."""
    if getattr(dist, "_chunks", None) is not None:
        return packed.gram(*dist._chunks[1:], squared)
    rows = gram(dist.select(_squares().alias("q")), "q") if squared else gram(dist)
    out = [[0] * (width + 1) for _ in range(width + 1)]
    for i, j, v in rows.collect():
        out[i][j] = int(v)
    return out


def _squares():
    return F.transform("dist", lambda d: d * d)


def _placed(dist: DataFrame, coef: np.ndarray, squared: bool = False) -> DataFrame:
    """``project`` of the distances or of their squares; from their chunks where one task found them."""
    if getattr(dist, "_chunks", None) is not None:
        g, _, cols, width = dist._chunks
        return packed.projected(g, cols, width, coef, [_AXES[k] if k < 3 else f"c{k}" for k in range(coef.shape[1])], squared)
    return project(dist.select("vid", _squares().alias("q")), coef, "q") if squared else project(dist, coef)


def project(dist: DataFrame, coef: np.ndarray, column: str = "dist") -> DataFrame:
    """(vid, x, y[, z]): one narrow projection with the coefficients as literals; row 0 of ``coef`` is the shift."""
    axes = []
    for k in range(coef.shape[1]):
        total = F.lit(float(coef[0, k]))
        for i in range(1, coef.shape[0]):
            if coef[i, k]:
                total = total + F.lit(float(coef[i, k])) * F.col(column)[i - 1]
        axes.append(total.alias(_AXES[k] if k < 3 else f"c{k}"))
    return dist.select("vid", *axes)


def _signed(coef: np.ndarray) -> np.ndarray:
    """A reproducible sign: the coefficient of largest size (the first of ties) is positive."""
    body = coef[1:]
    at = np.abs(np.round(body, 12)).argmax(0)
    return coef * np.where(body[at, np.arange(body.shape[1])] < 0, -1.0, 1.0)


def spectral_coefficients(m: Moments, dims: int = 2, metric: str = "degree", drop_tol: float = 1e-3, which: str = "smallest", coords_from: str = "basis") -> tuple[np.ndarray, list[float], list[int]]:
    """Coefficients of the axes on [1 b1 .. bs], the projected eigenvalues and the kept columns."""
    t, kept = eliminate(m, metric, drop_tol)
    if t.shape[1] < dims:
        raise ValueError(f"{t.shape[1]} independent columns are fewer than {dims} axes: use more pivots")
    z = t[1:].T @ np.array(m.w, float) @ t[1:]
    values, y = np.linalg.eigh((z + z.T) / 2)
    own = slice(0, dims) if which == "smallest" else slice(None, -dims - 1, -1)
    y = y[:, own]
    if coords_from == "distances":  # the printed form: raw distances of the kept columns times the eigenvectors
        coef = np.zeros((m.s + 1, dims))
        coef[[k + 1 for k in kept]] = y
        return _signed(coef), values[own].tolist(), kept
    return _signed(t @ y), values[own].tolist(), kept


def spectral(g: Graph, s: int = 10, pivots: str = "farthest", dims: int = 2, metric: str = "degree", weighted: bool = False, drop_tol: float = 1e-3, start: int = 0, seed: int = 1, which: str = "smallest", coords_from: str = "basis", tier: str = "auto", found: tuple[DataFrame, list[int]] | None = None, **more) -> Layout:
    """Distances from pivots, D-orthogonalisation against the constant, the Laplacian projected on what is left, its smallest eigenvectors. ``found``: distances and pivots of an earlier layout."""
    t0 = time.perf_counter()
    dist, own = found or distances(g, pivots, s, start, seed, weighted, tier=tier, **more)
    t1 = time.perf_counter()
    m = moments(g, dist)
    t2 = time.perf_counter()
    coef, values, kept = spectral_coefficients(m, dims, metric, drop_tol, which, coords_from)
    t3 = time.perf_counter()
    return Layout(_placed(dist, coef), values, own, kept, dist, {"traversal": t1 - t0, "moments": t2 - t1, "small problem": t3 - t2})


def pca_coefficients(mi: list[list[int]], n: int, dims: int = 2) -> tuple[np.ndarray, list[float]]:
    a = np.array(mi, float)
    mean = a[0, 1:] / n
    k = a[1:, 1:] - n * np.outer(mean, mean)
    values, y = np.linalg.eigh((k + k.T) / 2)
    y = y[:, : -dims - 1 : -1]
    return _signed(np.concatenate([-(mean @ y)[None], y])), values[: -dims - 1 : -1].tolist()


def pca_pivot(g: Graph, s: int = 10, pivots: str = "farthest", dims: int = 2, start: int = 0, seed: int = 1, weighted: bool = False, tier: str = "auto", found: tuple[DataFrame, list[int]] | None = None, **more) -> Layout:
    """Distance columns centred, projected on their leading principal axes; the means enter through one pass of moments."""
    dist, own = found or distances(g, pivots, s, start, seed, weighted, tier=tier, **more)
    coef, values = pca_coefficients(_plain(dist, len(own)), g.n, dims)
    return Layout(_placed(dist, coef), values, own, list(range(len(own))), dist)


def pivot_mds(g: Graph, s: int = 10, pivots: str = "farthest", dims: int = 2, start: int = 0, seed: int = 1, weighted: bool = False, squared: bool = True, tier: str = "auto", found: tuple[DataFrame, list[int]] | None = None, **more) -> Layout:
    """Doubly centred (squared) distances, projected on their leading principal axes."""
    dist, own = found or distances(g, pivots, s, start, seed, weighted, tier=tier, **more)
    k = len(own)
    a = np.array(_plain(dist, k, squared), float)
    mean = a[0, 1:] / g.n
    h = np.eye(k) - 1.0 / k
    c = 0.25 * h @ (a[1:, 1:] - g.n * np.outer(mean, mean)) @ h
    values, y = np.linalg.eigh((c + c.T) / 2)
    y = -0.5 * h @ y[:, : -dims - 1 : -1]
    coef = _signed(np.concatenate([-(mean @ y)[None], y]))
    return Layout(_placed(dist, coef, squared), values[: -dims - 1 : -1].tolist(), own, list(range(k)), dist)
