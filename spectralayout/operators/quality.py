"""Accuracy and cost measures of layouts and partitions; all but the cost model are distributed aggregates."""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .prep import Graph, arcs

_AXES = ("x", "y")


def residual(g: Graph, coords: DataFrame) -> DataFrame:
    """Per axis the size of Lx - mu Dx over that of Dx, for the D-centred axis and its own Rayleigh quotient mu."""
    from . import placed

    s = placed.residual_sums(g, coords) if placed.takes(g) else _residual_sums(g, coords)

    def one(c):
        mu = F.col(f"p{c}") / F.col(f"q{c}")
        return F.sqrt(F.greatest(F.lit(0.0), F.col(f"ll{c}") - 2 * mu * F.col(f"ld{c}") + mu**2 * F.col(f"dd{c}")) / F.col(f"dd{c}")).alias(f"res_{c}")

    return s.select(*[one(c) for c in _AXES])


def _residual_sums(g: Graph, coords: DataFrame) -> DataFrame:
    d = F.col("deg")
    at = coords.join(g.vertices.select("vid", "deg"), "vid")
    mean = at.agg(*[(F.sum(d * F.col(c)) / F.sum(d)).alias(c) for c in _AXES]).first()
    own = at.select("vid", "deg", *[(F.col(c) - mean[c]).alias(c) for c in _AXES])
    far = own.select(F.col("vid").alias("dst"), *[F.col(c).alias(f"n{c}") for c in _AXES])
    around = arcs(g.edges).select("src", "dst", "affinity").join(far, "dst").groupBy(F.col("src").alias("vid")).agg(*[F.sum(F.col("affinity") * F.col(f"n{c}")).alias(f"a{c}") for c in _AXES])
    lx = own.join(around, "vid").select("deg", *_AXES, *[(d * F.col(c) - F.col(f"a{c}")).alias(f"l{c}") for c in _AXES])
    return lx.agg(*[F.sum(e).alias(f"{k}{c}") for c in _AXES for k, e in (("p", F.col(c) * F.col(f"l{c}")), ("q", d * F.col(c) ** 2), ("ll", F.col(f"l{c}") ** 2), ("ld", d * F.col(c) * F.col(f"l{c}")), ("dd", (d * F.col(c)) ** 2))])


def orthogonality_loss(basis: np.ndarray, deg: np.ndarray) -> float:
    """The largest inner product of two columns over the largest length squared, in the degree metric."""
    m = basis.T @ (deg[:, None] * basis)
    return float(np.abs(m - np.diag(np.diag(m))).max() / np.diag(m).max()) if len(m) > 1 else 0.0


def pair_stress(g: Graph, coords: DataFrame, dist: DataFrame, pivots: list[int]) -> DataFrame:
    """Normalised stress over all (vertex, pivot) pairs at the best uniform scale: 0 when distances are met exactly.

    The pivots' coordinates are as many rows as there are pivots. Levels that a task found are measured in a task.
    """
    from . import placed

    if placed.takes(g) and getattr(dist, "_chunks", None) is not None:
        return _stress(placed.stress_sums(g, coords, dist, pivots).withColumn("pairs", F.col("pairs").cast("long")))
    places = {r["vid"]: (r["x"], r["y"]) for r in coords.where(F.col("vid").isin(pivots)).collect()}
    terms = F.array(*[F.struct(F.hypot(F.col("x") - places[v][0], F.col("y") - places[v][1]).alias("e"), F.col("dist")[k].cast("double").alias("d")) for k, v in enumerate(pivots)])
    t = coords.join(dist, "vid").select(F.explode(terms).alias("t")).select("t.e", "t.d").where("d > 0")
    sums = t.agg(F.sum(F.col("e") / F.col("d")).alias("a"), F.sum((F.col("e") / F.col("d")) ** 2).alias("b"), F.count("*").alias("pairs"))
    return _stress(sums)


def _stress(sums: DataFrame) -> DataFrame:
    return sums.select((1 - F.col("a") ** 2 / (F.col("b") * F.col("pairs"))).alias("stress"), "pairs")


def procrustes(a: DataFrame, b: DataFrame) -> float:
    """What is left of layout ``b`` after the best shift, turn, mirror and scale onto ``a``: 0 the same shape, 1 unrelated."""
    j = a.join(b.select("vid", F.col("x").alias("u"), F.col("y").alias("v")), "vid")
    names = ("x", "y", "u", "v")
    pairs = [(p, q) for i, p in enumerate(names) for q in names[i:]]
    r = j.agg(F.count("*").alias("n"), *[F.sum(c).alias(c) for c in names], *[F.sum(F.col(p) * F.col(q)).alias(p + q) for p, q in pairs]).first()
    cov = {p + q: r[p + q] - r[p] * r[q] / r["n"] for p, q in pairs}
    cross = np.array([[cov["xu"], cov["xv"]], [cov["yu"], cov["yv"]]])
    return float(1 - np.linalg.svd(cross, compute_uv=False).sum() ** 2 / ((cov["xx"] + cov["yy"]) * (cov["uu"] + cov["vv"])))


def partition_quality(g: Graph, labels: DataFrame) -> DataFrame:
    """(part, size, volume, cut, conductance) of every part of (vid, part)."""
    a = labels.select(F.col("vid").alias("src"), F.col("part").alias("p"))
    b = labels.select(F.col("vid").alias("dst"), F.col("part").alias("q"))
    per = arcs(g.edges).select("src", "dst").join(a, "src").join(b, "dst").groupBy(F.col("p").alias("part")).agg(F.count("*").alias("volume"), F.sum((F.col("p") != F.col("q")).cast("long")).alias("cut"))
    sizes = labels.groupBy("part").agg(F.count("*").alias("size"))
    least = F.least("volume", F.lit(2 * g.m) - F.col("volume"))
    return sizes.join(per, "part").select("part", "size", "volume", "cut", F.when(least > 0, F.col("cut") / least).otherwise(F.lit(0.0)).alias("conductance"))


def empty_discs(coords: DataFrame, cells: int = 10) -> DataFrame:
    """(cx, cy) of the raster cells within the drawing's box that hold no vertex: holes show as blocks of them."""
    r = coords.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    w, h = (r[1] - r[0]) or 1.0, (r[3] - r[2]) or 1.0
    used = coords.select(*[F.least(F.floor((F.col(c) - lo) / size * cells), F.lit(cells - 1)).cast("long").alias(f"c{c}") for c, lo, size in (("x", r[0], w), ("y", r[2], h))]).distinct()
    every = coords.sparkSession.range(cells * cells).select(F.floor(F.col("id") / cells).alias("cx"), (F.col("id") % cells).alias("cy"))
    return every.join(used, ["cx", "cy"], "left_anti")


def hole_count(coords: DataFrame, cells: int = 30, least: int = 4) -> int:
    """Holes of a drawing: connected blocks of at least ``least`` empty raster cells that do not touch its box (cells squared rows reach the driver)."""
    empty = {(r[0], r[1]) for r in empty_discs(coords, cells).collect()}
    found = 0
    while empty:
        block, todo = set(), [empty.pop()]
        while todo:
            x, y = todo.pop()
            block.add((x, y))
            for near in ((x + 1, y), (x - 1, y), (x, y + 1), (x, y - 1)):
                if near in empty:
                    empty.discard(near)
                    todo.append(near)
        inner = all(0 < x < cells - 1 and 0 < y < cells - 1 for x, y in block)
        found += inner and len(block) >= least
    return found


def principal_angle(g: Graph, a: DataFrame, b: DataFrame) -> float:
    """The largest angle between the planes of two layouts in the degree metric: 0 where they span the same."""
    j = a.join(b.select("vid", F.col("x").alias("u"), F.col("y").alias("v")), "vid").join(g.vertices.select("vid", "deg"), "vid")
    names, d = ("x", "y", "u", "v"), F.col("deg")
    r = j.agg(F.sum(d).alias("d"), *[F.sum(d * F.col(c)).alias(c) for c in names], *[F.sum(d * F.col(p) * F.col(q)).alias(p + q) for i, p in enumerate(names) for q in names[i:]]).first()
    m = np.array([[r[min(p, q, key=names.index) + max(p, q, key=names.index)] - r[p] * r[q] / r["d"] for q in names] for p in names], float)
    one, two = (np.linalg.inv(np.linalg.cholesky(m[s, s])) for s in (slice(0, 2), slice(2, 4)))
    return float(np.arccos(np.clip(np.linalg.svd(one @ m[:2, 2:] @ two.T, compute_uv=False).min(), -1, 1)))


_COSTS = ("numTasks", "executorRunTime", "executorCpuTime", "inputBytes", "shuffleReadBytes", "shuffleWriteBytes", "memoryBytesSpilled", "diskBytesSpilled", "peakExecutionMemory")
_COST_SCHEMA = "stage long, tasks long, run_ms long, cpu_ms long, input_bytes long, shuffle_read_bytes long, shuffle_write_bytes long, memory_spill_bytes long, disk_spill_bytes long, peak_memory_bytes long"


def spark_cost(spark: SparkSession, run: Callable[[], object]) -> DataFrame:
    """A row for each stage that ``run`` executed: tasks, times, bytes read, shuffled and spilled, peak execution memory.

    The session keeps the figures of its last ``spark.ui.retainedStages`` stages (1000 by default). A run that reaches
    that number raises, as some of its stages may be gone. Stages that Spark skipped have no row; nothing else may run
    in the session meanwhile.
    """
    sc = spark.sparkContext
    store, bus = sc._jsc.sc().statusStore(), sc._jsc.sc().listenerBus()

    def stages():
        bus.waitUntilEmpty()
        found = store.stageList(None, False, False, sc._gateway.new_array(sc._gateway.jvm.double, 0), sc._jvm.java.util.ArrayList())
        return [found.apply(i) for i in range(found.size())]

    before = max((s.stageId() for s in stages()), default=-1)
    run()
    own = [s for s in stages() if s.stageId() > before]
    if len(own) >= int(sc.getConf().get("spark.ui.retainedStages", "1000")):
        raise ValueError("the run has more stages than spark.ui.retainedStages keeps")
    rows = [(s.stageId(), *[int(getattr(s, c)()) for c in _COSTS]) for s in own if s.status().toString() != "SKIPPED"]
    rows = [(*r[:3], r[3] // 1_000_000, *r[4:]) for r in rows]  # CPU times come in nanoseconds
    return spark.createDataFrame(sorted(rows), _COST_SCHEMA)


def cost_model(n: int, m: int, s: int, levels: int, gamma: float = 1.0) -> list[tuple[str, float, float, float, float]]:
    """(phase, work, depth, operations a byte moved, extra numbers kept) by the usual work-depth counts."""
    log = math.log2(max(n, 2))
    return [
        ("traversal", s * (levels * n + gamma * m), s * max(levels, log), 1.0, float(s * n)),
        ("source selection", float(s * n), s * log, 1.0, float(n)),
        ("orthogonalisation", float(s * s * n), s * s * log, 1.0, float(n)),
        ("laplacian product", float(s * (m + n)), log, float(s) if m / n > s else 1.0, float(s * n)),
        ("small product", float(s * s * n), log, float(s), float(s * s)),
    ]
