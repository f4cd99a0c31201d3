"""From a layout towards exact eigenvectors, and the exact ones where a graph is small."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import materialize
from .prep import Graph, arcs
from .traverse import Csr

_AXES = ("x", "y")


def _averaged(g: Graph, coords: DataFrame) -> DataFrame:
    """Each vertex half way to the weighted mean of its neighbours."""
    at = coords.select(F.col("vid").alias("dst"), F.col("x").alias("nx"), F.col("y").alias("ny"))
    mean = arcs(g.edges).select("src", "dst", "affinity").join(at, "dst").groupBy(F.col("src").alias("vid")).agg(*[(F.sum(F.col("affinity") * F.col(f"n{a}")) / F.sum("affinity")).alias(f"m{a}") for a in _AXES])
    return coords.join(mean, "vid").select("vid", *[((F.col(a) + F.col(f"m{a}")) / 2).alias(a) for a in _AXES])


def orthonormal(g: Graph, coords: DataFrame) -> DataFrame:
    """D-orthogonal to the constant and to each other, D-length 1: six sums and one projection."""
    j = coords.join(g.vertices.select("vid", "deg"), "vid")
    d = F.col("deg")
    r = j.agg(F.sum(d), F.sum(d * F.col("x")), F.sum(d * F.col("y")), F.sum(d * F.col("x") ** 2), F.sum(d * F.col("x") * F.col("y")), F.sum(d * F.col("y") ** 2)).first()
    sd, sx, sy, sxx, sxy, syy = map(float, r)
    mx, my = sx / sd, sy / sd
    cxx, cxy, cyy = sxx - sd * mx * mx, sxy - sd * mx * my, syy - sd * my * my
    p = cxy / cxx
    ly = cyy - p * cxy
    return coords.select("vid", ((F.col("x") - mx) / cxx**0.5).alias("x"), (((F.col("y") - my) - p * (F.col("x") - mx)) / ly**0.5).alias("y"))


def centroid_rounds(g: Graph, coords: DataFrame, rounds: int = 1) -> DataFrame:
    from . import placed

    if placed.takes(g) and rounds:
        return placed.centroid_rounds(g, coords, rounds)
    for _ in range(rounds):
        coords = materialize(orthonormal(g, _averaged(g, coords)), "centroid")
    return coords


def power_start(g: Graph, seed: int = 1) -> DataFrame:
    """A seeded random start: the same rounds from here are the power-iteration baseline."""
    u = [((F.shiftrightunsigned(F.xxhash64("vid", F.lit(seed + k)), 11)) / F.lit(2.0**53) - 0.5).alias(a) for k, a in enumerate(_AXES)]
    return g.vertices.select("vid", *u)


def rayleigh(g: Graph, coords: DataFrame) -> DataFrame:
    """Per axis x'Lx / x'Dx of the D-centred coordinates: the projected eigenvalue, at least the exact one."""
    from . import placed

    low = [(F.col(f"q{c}") - F.col(f"s{c}") ** 2 / F.col("d")).alias(f"l{c}") for c in _AXES]
    if placed.takes(g):
        return placed.rayleigh_sums(g, coords).select(*[f"t{c}" for c in _AXES], *low).select(*[(F.col(f"t{c}") / F.col(f"l{c}")).alias(f"rq_{c}") for c in _AXES])
    a = coords.select(F.col("vid").alias("src"), *[F.col(c).alias(f"p{c}") for c in _AXES])
    b = coords.select(F.col("vid").alias("dst"), *[F.col(c).alias(f"q{c}") for c in _AXES])
    top = g.edges.join(a, "src").join(b, "dst").agg(*[F.sum(F.col("affinity") * (F.col(f"p{c}") - F.col(f"q{c}")) ** 2).alias(f"t{c}") for c in _AXES])
    j = coords.join(g.vertices.select("vid", "deg"), "vid")
    sums = j.agg(F.sum("deg").alias("d"), *[e for c in _AXES for e in (F.sum(F.col("deg") * F.col(c) ** 2).alias(f"q{c}"), F.sum(F.col("deg") * F.col(c)).alias(f"s{c}"))])
    return top.crossJoin(sums.select(*low)).select(*[(F.col(f"t{c}") / F.col(f"l{c}")).alias(f"rq_{c}") for c in _AXES])  # one row each


def exact(g: Graph, dims: int = 2) -> tuple[np.ndarray, np.ndarray]:
    """Smallest non-trivial generalised eigenpairs by a dense solver, for graphs of a few thousand vertices."""
    if g.n > 4000:
        raise ValueError("too large for the dense solver")
    c = Csr.of(g)
    a = np.zeros((g.n, g.n))
    a[np.repeat(np.arange(g.n), c.deg), c.to] = 1
    h = 1 / np.sqrt(c.deg)
    values, vec = np.linalg.eigh(np.eye(g.n) - h[:, None] * a * h)
    return values[1 : dims + 1], h[:, None] * vec[:, 1 : dims + 1]


def rounds_to(csr: Csr, x: np.ndarray, residual: float, most: int = 20_000) -> int:
    """Rounds of centroid averaging (local form) until ||Lx - mu Dx|| <= residual * ||Dx|| on the first axis."""
    d = csr.deg.astype(float)
    cuts = [*range(0, len(d), 1 << 16), len(d)]

    def sums(x):  # of the neighbours, by pieces that stay in the cache
        return np.concatenate([np.add.reduceat(x[csr.to[csr.at[lo] : csr.at[hi]]], csr.at[lo:hi] - csr.at[lo]) for lo, hi in zip(cuts, cuts[1:], strict=False)])

    for k in range(most):
        x = x - (d @ x) / d.sum()
        x = x / np.sqrt(d @ (x * x))
        ax = sums(x)
        lx = d * x - ax
        mu = x @ lx
        if np.linalg.norm(lx - mu * d * x) <= residual * np.linalg.norm(d * x):
            return k
        x = 0.5 * (x + ax / d)
    return most


def _float_gram(df: DataFrame, column: str, weight: str, lead: bool) -> np.ndarray:
    """The weighted Gram matrix of an array column of doubles; as few numbers as its width squared reach the driver."""
    def run(batches):
        total = None
        for batch in batches:
            if not batch.num_rows:
                continue
            x = batch.column(0).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)
            if lead:
                x = np.concatenate([np.ones((len(x), 1)), x], 1)
            part = x.T @ (x * batch.column(1).to_numpy(zero_copy_only=False).astype(float)[:, None])
            total = part if total is None else total + part
        if total is not None:
            i, j = np.indices(total.shape)
            yield pa.RecordBatch.from_arrays([pa.array(i.ravel()), pa.array(j.ravel()), pa.array(total.ravel())], names=["i", "j", "part"])

    rows = df.select(column, weight).mapInArrow(run, "i long, j long, part double").groupBy("i", "j").agg(F.sum("part")).collect()
    out = np.zeros((1 + max(r[0] for r in rows),) * 2)
    for i, j, v in rows:
        out[i, j] = v
    return out


def _array(parts: list):
    return F.array(*parts)


def lobpcg(g: Graph, coords: DataFrame, rounds: int = 10) -> tuple[DataFrame, list[tuple[float, float]]]:
    """Block-preconditioned eigensolver (preconditioner D inverse) from a layout: (coords, eigenvalues after each round).

    A round joins the arcs once for the residual and once for the Gram matrix of
    [axes, residuals, last steps]; the small problem is solved on the driver.
    Directions that the others span to rounding are left out. Graphs whose arrays fit a task are worked on there.
    """
    from . import packed

    if packed.fits(g) and packed.plain(g):
        return packed.lobpcg(g, coords, rounds)
    deg = g.vertices.select("vid", "deg")
    total = float(deg.agg(F.sum("deg")).first()[0])
    state, history = coords.select("vid", _array([F.col(a).cast("double") for a in _AXES]).alias("x"), F.array().cast("array<double>").alias("p")), []
    mu = None
    for _ in range(rounds + 1):
        far = state.select(F.col("vid").alias("dst"), F.col("x").alias("n"))
        near = arcs(g.edges).select("src", "dst", "affinity").join(far, "dst").groupBy(F.col("src").alias("vid")).agg(*[(F.sum(F.col("affinity") * F.col("n")[k]) / F.sum("affinity")).alias(f"m{k}") for k in range(2)])
        if mu is None:
            basis = state.select("vid", F.col("x").alias("s"))
        else:
            r = _array([F.col("x")[k] * (1 - mu[k]) - F.col(f"m{k}") for k in range(2)])
            basis = state.join(near, "vid").select("vid", F.concat("x", r, "p").alias("s"))
        basis = materialize(basis, "block")
        md = _float_gram(basis.join(deg, "vid"), "s", "deg", True)
        ends = g.edges.select("src", "dst", "affinity").join(basis.select(F.col("vid").alias("src"), F.col("s").alias("a")), "src").join(basis.select(F.col("vid").alias("dst"), F.col("s").alias("b")), "dst")
        w = _float_gram(ends.select(F.zip_with("a", "b", lambda a, b: a - b).alias("s"), "affinity"), "s", "affinity", False)
        inner = md[1:, 1:] - np.outer(md[0, 1:], md[0, 1:]) / total
        size = np.sqrt(np.maximum(np.diag(inner), 1e-300))
        values, vec = np.linalg.eigh(inner / np.outer(size, size))
        own = values > 1e-10
        t = (vec[:, own] / np.sqrt(values[own])) / size[:, None]
        z = t.T @ w @ t
        mu, y = np.linalg.eigh((z + z.T) / 2)
        mu, y = mu[:2], t @ y[:, :2]
        history.append((float(mu[0]), float(mu[1])))
        shift = -(md[0, 1:] @ y) / total

        def combined(k, rows, y=y, shift=shift):
            out = F.lit(float(shift[k])) if 0 in rows else F.lit(0.0)
            for i in rows:
                out = out + F.lit(float(y[i, k])) * F.col("s")[i]
            return out

        width = len(y)
        step = _array([combined(k, range(2, width)) for k in range(2)]) if width > 2 else F.array().cast("array<double>")
        state = materialize(basis.select("vid", _array([combined(k, range(width)) for k in range(2)]).alias("x"), step.alias("p")), "axes")
    return state.select("vid", F.col("x")[0].alias("x"), F.col("x")[1].alias("y")), history


def stress_rounds(g: Graph, coords: DataFrame, dist: DataFrame, pivots: list[int], rounds: int = 5, weighted: bool = False) -> DataFrame:
    """Sparse stress majorisation from a layout: every vertex moves to the weighted mean of where its pivots and neighbours want it.

    Weights are the inverse squares of distances; ``weighted`` says that ``dist``
    counts lengths, not levels, so that neighbours keep their lengths too. The start is scaled to fit the
    pivots' distances; a round joins the arcs once and takes the pivots'
    coordinates, one row each, as literals. Levels that a task found are worked on in a task.
    """
    from . import placed

    if not weighted and placed.takes(g) and getattr(dist, "_chunks", None) is not None:
        return placed.stress_rounds(g, coords, dist, pivots, rounds)
    own = dist.select("vid", "dist")
    step = F.col("length").cast("double") if weighted else F.lit(1.0)

    def pull(px, py, d):
        e = F.greatest(F.hypot(F.col("x") - px, F.col("y") - py), F.lit(1e-12))
        w = 1.0 / (d * d)
        return F.struct((w * (px + d * (F.col("x") - px) / e)).alias("x"), (w * (py + d * (F.col("y") - py) / e)).alias("y"), w.alias("w"))

    def places(c):
        at = {r["vid"]: (float(r["x"]), float(r["y"])) for r in c.where(F.col("vid").isin(pivots)).collect()}
        return [at[v] for v in pivots]

    at = places(coords)
    ratio = F.array(*[F.when(F.col("dist")[k] > 0, F.hypot(F.col("x") - x, F.col("y") - y) / F.col("dist")[k]) for k, (x, y) in enumerate(at)])
    t = coords.join(own, "vid").select(F.explode(ratio).alias("r")).where("r is not null").agg(F.sum("r").alias("a"), F.sum(F.col("r") ** 2).alias("b")).first()
    scale = t["a"] / t["b"] if t["b"] else 1.0
    coords = materialize(coords.select("vid", *[(F.col(a) * scale).alias(a) for a in _AXES]), "stress")
    for _ in range(rounds):
        at = places(coords)
        ends = coords.select(F.col("vid").alias("dst"), F.col("x").alias("px"), F.col("y").alias("py"))
        mine = coords.withColumnRenamed("vid", "src")
        near = arcs(g.edges).select("src", "dst", "length").join(ends, "dst").join(mine, "src").select(F.col("src").alias("vid"), pull(F.col("px"), F.col("py"), step).alias("t"))
        pairs = F.array(*[F.when(F.col("dist")[k] > 0, pull(F.lit(x), F.lit(y), F.col("dist")[k].cast("double"))) for k, (x, y) in enumerate(at)])
        far = coords.join(own, "vid").select("vid", F.explode(pairs).alias("t")).where("t is not null")
        sums = near.unionByName(far).groupBy("vid").agg(*[F.sum(f"t.{c}").alias(c) for c in ("x", "y", "w")])
        coords = materialize(sums.select("vid", *[(F.col(a) / F.col("w")).alias(a) for a in _AXES]), "stress")
    return coords
