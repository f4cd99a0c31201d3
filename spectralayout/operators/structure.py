"""Structural operators that users of a layout need: degrees, cores, triangles, extents, clusters and contraction."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import materialize
from . import packed
from .prep import Graph, arcs
from .traverse import bfs, local


def degree_histogram(g: Graph) -> DataFrame:
    return g.vertices.groupBy("deg").agg(F.count("*").alias("cnt"))


def adjacency(g: Graph) -> DataFrame:
    """(vid, near): sorted neighbour lists."""
    return arcs(g.edges).groupBy(F.col("src").alias("vid")).agg(F.array_sort(F.collect_list("dst")).alias("near"))


def triangles(g: Graph) -> DataFrame:
    """(a, b, c), a < b < c. Each edge points to its end of larger degree, which leaves no vertex more than sqrt(2m) to pair."""
    if not local(g) and g.m <= packed.TRIANGLE_EDGES:
        return packed.triangles(g)
    deg = g.vertices.select("vid", "deg")
    e = g.edges.select("src", "dst").join(deg.withColumnsRenamed({"vid": "src", "deg": "ds"}), "src").join(deg.withColumnsRenamed({"vid": "dst", "deg": "dd"}), "dst")
    up = F.struct("ds", "src") < F.struct(F.col("dd").alias("ds"), F.col("dst").alias("src"))
    out = e.select(F.when(up, F.col("src")).otherwise(F.col("dst")).alias("u"), F.when(up, F.col("dst")).otherwise(F.col("src")).alias("v"))
    wedges = out.join(out.select("u", F.col("v").alias("w")), "u").where("v < w")
    closed = wedges.join(g.edges.select(F.col("src").alias("v"), F.col("dst").alias("w")), ["v", "w"], "left_semi")
    s = F.array_sort(F.array("u", "v", "w"))
    return closed.select(s[0].alias("a"), s[1].alias("b"), s[2].alias("c"))


def k_core(g: Graph, k: int, most_rounds: int = 1000) -> DataFrame:
    """(src, dst) of the largest subgraph whose vertices all have ``k`` neighbours in it."""
    e = g.edges.select("src", "dst")
    before = g.m
    for _ in range(most_rounds):
        kept = arcs(e).groupBy("src").count().where(F.col("count") >= k).select(F.col("src").alias("v"))
        e = materialize(e.join(kept.withColumnRenamed("v", "src"), "src", "left_semi").join(kept.withColumnRenamed("v", "dst"), "dst", "left_semi").select("src", "dst"), "core")
        now = e.count()
        if now == before:
            return e
        before = now
    raise RuntimeError(f"the core did not settle in {most_rounds} rounds")


def eccentricity(g: Graph, v: int) -> tuple[int, int]:
    """(largest distance from ``v``, the vertex of least id there)."""
    r = bfs(g, v).orderBy(F.desc("dist"), "vid").first()
    return r["dist"], r["vid"]


def diameter_bound(g: Graph, v: int = 0, sweeps: int = 2) -> int:
    """A lower bound of the diameter: each sweep starts where the last one ended."""
    if packed.fits(g):
        return max([0, *packed.sweeps(g, v, sweeps)])
    best = 0
    for _ in range(sweeps):
        far, v = eccentricity(g, v)
        best = max(best, far)
    return best


def shortest_path(g: Graph, a: int, b: int) -> list[int]:
    """One shortest path, at each step the predecessor of least id; the driver holds one vertex a step."""
    dist = materialize(bfs(g, a), "path")
    at = dist.where(F.col("vid") == b).first()
    if at is None or at["dist"] < 0:
        raise ValueError("the vertices are not connected")
    out = [b]
    for level in range(at["dist"] - 1, -1, -1):
        near = arcs(g.edges).where(F.col("src") == out[-1]).select(F.col("dst").alias("vid"))
        out.append(dist.where(F.col("dist") == level).join(near, "vid", "left_semi").agg(F.min("vid")).first()[0])
    return out[::-1]


def low_diameter_clusters(g: Graph, beta: float = 0.3, seed: int = 1) -> DataFrame:
    """(vid, part): clusters of radius at most about log n / beta that cut about a share ``beta`` of the edges.

    Vertices wake after exponential delays and grow balls that stop where they
    meet; a vertex that two balls reach in one round goes to the smaller centre.
    All clusters grow together, so rounds do not depend on the graph's diameter.
    """
    u = (F.shiftrightunsigned(F.xxhash64("vid", F.lit(seed)), 11) + 0.5) / F.lit(2.0**53)
    most = math.log(max(g.n, 2)) / beta
    wake = F.floor(F.greatest(F.lit(0.0), F.lit(most) + F.log(u) / F.lit(beta))).cast("int")
    rest = materialize(g.vertices.select("vid", wake.alias("wake")), "wake")
    out, front, level, left = None, None, 0, g.n
    while left:
        woken = rest.where(F.col("wake") <= level).select("vid", F.col("vid").alias("part"))
        if front is not None:
            reached = arcs(g.edges).select("src", F.col("dst").alias("vid")).join(front.select(F.col("vid").alias("src"), "part"), "src").groupBy("vid").agg(F.min("part").alias("part"))
            reached = reached.join(rest, "vid", "left_semi").select("vid", "part")
            new = reached.unionByName(woken.join(reached, "vid", "left_anti"))
        else:
            new = woken
        front = materialize(new, "grown")
        out = front if out is None else out.unionByName(front)
        rest = materialize(rest.join(front, "vid", "left_anti"), "asleep")
        left = rest.count()
        level += 1
    return out


def contract(g: Graph, labels: DataFrame) -> DataFrame:
    """(src, dst, affinity): the graph between parts of (vid, part), parallel edges summed and inner ones dropped."""
    a = labels.select(F.col("vid").alias("src"), F.col("part").alias("p"))
    b = labels.select(F.col("vid").alias("dst"), F.col("part").alias("q"))
    e = g.edges.join(a, "src").join(b, "dst").where("p <> q")
    return e.groupBy(F.least("p", "q").alias("src"), F.greatest("p", "q").alias("dst")).agg(F.sum("affinity").alias("affinity"))
