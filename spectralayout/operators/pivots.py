"""Choosing the vertices whose distances span the subspace, and the distances themselves."""

from __future__ import annotations

import random

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import materialize
from . import packed
from .prep import Graph
from .traverse import LOCAL_EDGES, Csr, _table, block_distances, local, multi_bfs


def uniform(g: Graph, s: int, seed: int = 1) -> list[int]:
    """``s`` vertices without repetition: ids are dense, so a seeded draw needs no look at the data."""
    return random.Random(seed).sample(range(g.n), min(s, g.n))


def by_degree(g: Graph, s: int, seed: int = 1) -> list[int]:
    """Without repetition, in proportion to degree: least exponential keys with the degree as rate."""
    u = (F.shiftrightunsigned(F.xxhash64("vid", F.lit(seed)), 11) + 0.5) / F.lit(2.0**53)
    return [r[0] for r in g.vertices.orderBy(-F.log(u) / F.col("deg"), "vid").limit(s).select("vid").collect()]


def _far(dist: DataFrame, k: int = 1) -> list[tuple[int, int]]:
    """The vertices of largest least distance; ties to the smallest id."""
    return [(r[0], r[1]) for r in dist.select("vid", F.array_min("dist").alias("mind")).orderBy(F.desc("mind"), "vid").limit(k).collect()]


def distances(g: Graph, how: str = "farthest", s: int = 10, start: int = 0, seed: int = 1, weighted: bool = False, given: list[int] | None = None, per_round: int = 1, tier: str = "auto") -> tuple[DataFrame, list[int]]:
    """(vid, dist array) and the pivots.

    ``farthest``: each next pivot is the vertex farthest from all before it
    (``per_round`` at once for fewer, dearer rounds), stopping when none is left
    at a positive distance. ``uniform``, ``degree`` and ``given`` know all pivots
    beforehand, so that their traversals advance together.
    """
    most = LOCAL_EDGES if weighted else None
    if how == "farthest" and local(g, tier, most):
        csr = Csr.of(g)
        run = (lambda v: csr.sssp(v, 8)) if weighted else csr.bfs
        found, own, low, nxt = [], [], None, [start]
        while nxt and len(own) < s:
            for v in nxt:
                found.append(run(v))
                if (found[-1] < 0).any():
                    raise ValueError("the graph is not connected")
                low = found[-1] if low is None else np.minimum(low, found[-1])
            own += nxt
            k = min(per_round, s - len(own)) or 1
            best = [int(low.argmax())] if k == 1 else np.argsort(-low, kind="stable")[:k].tolist()  # ties to the smallest id
            nxt = [v for v in best if low[v] > 0]
        b = np.stack(found, 1)
        flat = np.ascontiguousarray(b).ravel()
        import pyarrow as pa

        rows = pa.FixedSizeListArray.from_arrays(pa.array(flat), b.shape[1]).cast(pa.list_(pa.int64()))
        return g.edges.sparkSession.createDataFrame(pa.table({"vid": pa.array(np.arange(g.n)), "dist": rows})), own
    if how == "farthest" and not weighted and packed.fits(g, tier):
        return packed.distances(g, None, s, start, per_round)
    if how == "farthest":
        own, table, nxt = [], None, [start]
        while nxt and len(own) < s:
            one = _many(g, nxt, weighted, tier)
            if table is None and not one.where(F.array_min("dist") < 0).isEmpty():
                raise ValueError("the graph is not connected")
            own += nxt
            table = one if table is None else table.join(one.withColumnRenamed("dist", "more"), "vid").select("vid", F.concat("dist", "more").alias("dist"))
            table = materialize(table, "pivots")
            nxt = [v for v, d in _far(table, min(per_round, s - len(own)) or 1) if d > 0]
        return table, own
    own = given if how == "given" else uniform(g, s, seed) if how == "uniform" else by_degree(g, s, seed)
    if not own or how == "given" and g.vertices.where(F.col("vid").isin(own)).count() != len(set(own)):
        raise ValueError("a pivot is not a vertex of the graph")
    if not weighted and packed.fits(g, tier):
        return packed.distances(g, own)
    out = _many(g, own, weighted, tier)
    if not out.where(F.array_min("dist") < 0).isEmpty():
        raise ValueError("the graph is not connected")
    return out, own


def _many(g: Graph, sources: list[int], weighted: bool, tier: str) -> DataFrame:
    if local(g, tier, LOCAL_EDGES if weighted else None):
        import pyarrow as pa

        csr = Csr.of(g)
        b = np.stack([csr.sssp(v, 8) for v in sources], 1) if weighted else csr.many_bfs(sources)
        rows = pa.FixedSizeListArray.from_arrays(pa.array(np.ascontiguousarray(b).ravel()), b.shape[1]).cast(pa.list_(pa.int64()))
        return g.edges.sparkSession.createDataFrame(pa.table({"vid": pa.array(np.arange(g.n)), "dist": rows}))
    if weighted or tier == "blocks":
        return materialize(block_distances(g, sources, weighted)[0], "distances")
    out = None
    for at in range(0, len(sources), 62):
        one = multi_bfs(g, sources[at : at + 62]).select("vid", F.col("dist").cast("array<long>").alias("more"))
        out = one.withColumnRenamed("more", "dist") if out is None else out.join(one, "vid").select("vid", F.concat("dist", "more").alias("dist"))
    return out


def radius(dist: DataFrame) -> DataFrame:
    """The cover radius: the largest least distance to a pivot."""
    return dist.agg(F.max(F.array_min("dist")).alias("radius"))


__all__ = ["_table", "by_degree", "distances", "radius", "uniform"]
