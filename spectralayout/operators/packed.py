"""Graphs whose adjacency fits one executor task: arrays packed by Spark into runs of vertices, worked on without a job a level.

A mesh of millions of vertices has thousands of levels, and a job for each takes hours. Packed, its arcs are 4 bytes
each; one task puts the runs together and traverses, and the driver sees pivots and small matrices only. Distances
leave the task as columns cut into chunks of vertices, each with its product with the Laplacian, so that the moments
are one pass over chunks instead of joins of the edges. Graphs beyond ``TASK_EDGES`` edges take the other tiers.
"""

from __future__ import annotations

import json
import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import materialize, release
from .prep import Graph
from .traverse import ALPHA, BETA, DRIVER_EDGES, Csr

#: Edges of a graph that one task holds: 8 bytes each, and 12 to 20 bytes a vertex.
TASK_EDGES = 40_000_000
#: Edges from which on ``prep.build`` takes the degrees from packed arcs; smaller graphs go to the driver as they are.
LEAST_EDGES = DRIVER_EDGES
#: Edges up to which several tasks may hold the graph at the same time, on executors of two cores and 1 GB beside the heap.
SHARED_EDGES, TASKS = 16_000_000, 3
RUN_ARCS = 2_000_000
#: Vertices of a chunk of a column.
CHUNK = 1 << 16
_RUN = "first long, plain boolean, deg binary, near binary"
_COLUMN = "k int, first long, pivot long, reached long, plain boolean, dist binary, lap binary, seconds double"


def small_batches(spark) -> None:
    """Arrow batches of at most 16 MB from now on: long columns and runs of arcs come some at a time."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(1 << 24))


def fits(g: Graph, tier: str = "auto") -> bool:
    from .traverse import local

    return tier == "task" or (tier == "auto" and not local(g, tier) and g.m <= TASK_EDGES)


def _runs(plain: bool):
    """One row for all arcs (src * 2**32 + dst) of a partition, which holds whole vertices: their degrees and their sorted neighbours."""
    def run(batches):
        own = [batch.column(0).to_numpy() for batch in batches if batch.num_rows]
        if own:
            arc = np.concatenate(own)
            own.clear()
            arc.sort()
            first = int(arc[0] >> 32)
            deg = np.bincount((arc >> 32) - first).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array([first]), pa.array([plain]), pa.array([deg.tobytes()]), pa.array([(arc & 0xFFFFFFFF).astype(np.int32).tobytes()])], names=["first", "plain", "deg", "near"])

    return run


def runs(edges: DataFrame, m: int) -> DataFrame:
    """(first, plain, deg, near) of ``m`` edges under dense ids below 2**31; an arc is one number, which halves what is shuffled."""
    one = edges.where("not affinity <=> 1").isEmpty()
    there, back = (F.shiftleft(a, 32).bitwiseOR(F.col(b)) for a, b in (("src", "dst"), ("dst", "src")))
    both = edges.select(F.explode(F.array(there, back)).alias("arc"))
    return materialize(both.repartitionByRange(max(1, -(-2 * m // RUN_ARCS)), F.shiftright("arc", 32)).mapInArrow(_runs(one), _RUN), "packed", stays=True)


#: Ids of a block, the unit by which pairs are dealt to tasks.
BLOCK = 1 << 12


def pair_runs(pairs: DataFrame, keys) -> DataFrame:
    """The runs of the simple graph of pairs (src, dst) under the keys' ranks; blocks of vertices are dealt by hash, which needs no sample of the arcs."""
    spark, count = pairs.sparkSession, pairs.count()
    bc = spark.sparkContext.broadcast((keys.lo, keys.bits))

    def both(batches):
        own = type(keys).of(*bc.value)
        for batch in batches:
            s, d = (own.rank(batch.column(c).to_numpy()) for c in range(2))
            arc = np.concatenate([s << 32 | d, d << 32 | s])
            yield pa.RecordBatch.from_arrays([pa.array(arc)], names=["arc"])

    def run(batches):
        own = [batch.column(0).to_numpy() for batch in batches if batch.num_rows]
        if not own:
            return
        arc = np.concatenate(own)
        own.clear()
        arc.sort()
        arc = arc[np.concatenate([[True], arc[1:] != arc[:-1]])]
        block = (arc >> 32) // BLOCK
        for lo, hi in zip(*_ends(block), strict=True):
            first = int(arc[lo] >> 32)
            deg = np.bincount((arc[lo:hi] >> 32) - first).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array([first]), pa.array([True]), pa.array([deg.tobytes()]), pa.array([(arc[lo:hi] & 0xFFFFFFFF).astype(np.int32).tobytes()])], names=["first", "plain", "deg", "near"])

    arcs = pairs.mapInArrow(both, "arc long")
    return materialize(arcs.repartition(max(1, -(-2 * count // RUN_ARCS)), F.shiftright("arc", 32 + BLOCK.bit_length() - 1)).mapInArrow(run, _RUN), "packed", stays=True)


def _ends(x: np.ndarray) -> tuple[list[int], list[int]]:
    """Where runs of equal numbers begin and end."""
    cut = np.flatnonzero(x[1:] != x[:-1]) + 1
    return [0, *cut.tolist()], [*cut.tolist(), len(x)]


def pairs_of(rows: DataFrame) -> DataFrame:
    """The edges (src, dst, length, affinity) of the runs of a graph of unit lengths and affinities."""
    def run(batches):
        for batch in batches:
            for first, deg, near in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
                deg, dst = np.frombuffer(deg.as_buffer(), np.int32), np.frombuffer(near.as_buffer(), np.int32)
                src = np.repeat(first + np.arange(len(deg)), deg)
                src, dst = src[up := dst > src], dst[up].astype(np.int64)
                one = pa.array(np.ones(len(src), np.int64))
                yield pa.RecordBatch.from_arrays([pa.array(src), pa.array(dst), one, one], names=["src", "dst", "length", "affinity"])

    return rows.select("first", "deg", "near").mapInArrow(run, "src long, dst long, length long, affinity long")


def pack(g: Graph) -> DataFrame:
    """The adjacency in runs of vertices; written once a graph."""
    if getattr(g, "_packed", None) is None:
        object.__setattr__(g, "_packed", runs(g.edges, g.m))
    return g._packed


def _loaded(n: int, m: int, batches) -> tuple[Csr, bool, list, dict]:
    """The adjacency arrays, whether all affinities are 1, and what is beside them: the rows of ``_vectors``, and the columns' chunks by their first vertex and number."""
    runs, more, plain, columns = [], [], True, {}
    for batch in batches:
        for i in range(batch.num_rows):
            first, one = batch.column(0)[i].as_py(), batch.column(1)[i].as_py()
            left, right = (batch.column(c)[i].as_buffer() for c in (2, 3))
            if one is not None:
                runs.append((first, np.frombuffer(left, np.int32), np.frombuffer(right, np.int32)))
                plain = plain and one
            elif batch.num_columns > 4 and (k := batch.column(4)[i].as_py()) is not None:
                columns.setdefault(first, {})[k] = _wide(left, min(CHUNK, n - first))
            else:
                more.append((first, np.frombuffer(left), np.frombuffer(right)))
    runs.sort(key=lambda r: r[0])
    if not runs:  # the adjacency was not asked for
        return None, plain, more, columns
    deg, to, end = np.zeros(n, np.int32), np.empty(2 * m, np.int32), 0
    for k, (first, own, near) in enumerate(runs):
        deg[first : first + len(own)] = own
        to[end : end + len(near)] = near
        end, runs[k] = end + len(near), None
    at = np.zeros(n + 1, np.int64)
    np.cumsum(deg, out=at[1:])
    return Csr(at, to, None, deg), plain, more, columns


def _vectors(coords: DataFrame, parts: int) -> DataFrame:
    """Coordinates (vid, x, y) as runs, to be read beside those of the adjacency; ids are dense."""
    def run(batches):
        all_ = pa.Table.from_batches([b for b in batches if b.num_rows]) if (batches := list(batches)) and any(b.num_rows for b in batches) else None
        if all_ is not None:
            vid, x, y = (all_.column(c).to_numpy() for c in range(3))
            by = np.argsort(vid)
            yield pa.RecordBatch.from_arrays([pa.array([int(vid.min())]), pa.array([None], pa.bool_()), pa.array([x[by].tobytes()]), pa.array([y[by].tobytes()])], names=["first", "plain", "deg", "near"])

    own = coords.select("vid", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    return own.repartitionByRange(parts, "vid").mapInArrow(run, _RUN)


def in_task(g: Graph, work: Callable[..., Iterator[pa.RecordBatch]], schema: str, coords: DataFrame | None = None, dist: DataFrame | None = None, adjacent: bool = True) -> DataFrame:
    """What ``work`` yields in one task that holds the packed graph (unless ``adjacent`` is false), and the coordinates (n x 2) if there are any.

    With ``dist``, whose columns were found in a task, ``work`` gets their chunks too: by the first vertex, then by number.
    Coordinates that are sums of columns are worked out from these in the task, those that a task wrote are read in chunks; others are shuffled.
    """
    n, m, rows = g.n, g.m, pack(g) if adjacent else None
    sums, chunks = (getattr(coords, a, None) for a in ("_sums", "_axes"))
    cols = [] if dist is None else [dist._chunks[2]]
    shared = sums is not None and (not cols or cols[0] is sums[0])  # numbers of columns are those of one table
    if shared and not cols:
        cols = [sums[0]]
    if coords is not None or cols:
        small_batches(g.vertices.sparkSession)
    if cols:
        beside = cols[0].where("k >= 0").select("first", F.lit(None).cast("boolean").alias("plain"), F.col("dist").alias("deg"), F.lit(b"").alias("near"), "k")
        rows = beside if rows is None else rows.withColumn("k", F.lit(None).cast("int")).unionByName(beside)
    spread = coords is not None and not shared and chunks is None
    if coords is not None and not shared:
        own = _vectors(coords, max(1, -(-n // 500_000))) if spread else chunks.select("first", F.lit(None).cast("boolean").alias("plain"), F.col("x").alias("deg"), F.col("y").alias("near"))
        rows = own if rows is None else rows.unionByName(own.withColumn("k", F.lit(None).cast("int")) if cols else own)
    coef, squared = (sums[2], sums[3]) if shared else (None, False)
    placing = dist is None

    def run(batches):
        csr, plain, more, columns = _loaded(n, m, batches)
        place = np.empty((n, 2)) if more or coef is not None else None
        for first, x, y in more:
            place[first : first + len(x), 0], place[first : first + len(y), 1] = x, y
        more.clear()
        for first in columns if coef is not None else ():
            own = columns[first]
            for axis in range(2):
                place[first : first + CHUNK, axis] = _axis([own[k] for k in range(len(own))], coef[:, axis], squared)
        if placing:
            columns.clear()
            yield from work(csr, plain, place)
        else:
            yield from work(csr, plain, place, columns)

    return rows.repartition(1).mapInArrow(run, schema) if spread else rows.coalesce(1).mapInArrow(run, schema)


def _axis(columns: list[np.ndarray], coef: np.ndarray, squared: bool = False) -> np.ndarray:
    """The sum of a chunk's columns or of their squares by ``coef``, whose first number is the shift."""
    total = np.full(len(columns[0]), float(coef[0]))
    for c, b in zip(coef[1:], columns, strict=True):
        if c:
            b = b.astype(np.int64)
            total += float(c) * (b * b if squared else b)
    return total


_PLACED = "first long, x binary, y binary"


def placed_rows(place: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Coordinates (n x 2) in chunks of vertices, as of ``_PLACED``."""
    for lo in range(0, len(place), CHUNK):
        yield pa.RecordBatch.from_arrays([pa.array([lo]), *(pa.array([place[lo : lo + CHUNK, axis].tobytes()]) for axis in range(2))], names=["first", "x", "y"])


def placed(n: int, chunks: DataFrame) -> DataFrame:
    """(vid, x, y) of chunks of coordinates; the chunks stay with the table, for later tasks."""
    def rows(batches):
        for batch in batches:
            for first, x, y in zip(*(batch.column(c) for c in range(3)), strict=True):
                x, y = np.frombuffer(x.as_buffer()), np.frombuffer(y.as_buffer())
                yield pa.RecordBatch.from_arrays([pa.array(first.as_py() + np.arange(len(x))), pa.array(x), pa.array(y)], names=["vid", "x", "y"])

    parts = max(1, -(-n // 500_000))
    out = chunks.repartition(parts, "first").mapInArrow(rows, "vid long, x double, y double")
    out._axes = chunks
    return out


def _small(x: np.ndarray) -> bytes:
    """The integers in as few bytes each as all of them need."""
    lo, hi = int(x.min()), int(x.max())
    return x.astype(next(t for t in (np.int8, np.int16, np.int32, np.int64) if np.iinfo(t).min <= lo and hi <= np.iinfo(t).max)).tobytes()


def _wide(data: bytes, count: int) -> np.ndarray:
    return np.frombuffer(data, np.dtype(f"i{len(data) // count}"))


def _chunks(csr: Csr, k: int, pivot: int, d: np.ndarray, plain: bool, seconds: float = 0.0):
    """A column's rows; k = -1 holds the degrees. ``lap`` is the product of the column with the Laplacian, ``seconds`` those of all traversals so far."""
    reached = int((d >= 0).sum()) if k >= 0 else len(d)
    for lo in range(0, len(d), CHUNK):
        own, lap = d[lo : lo + CHUNK], b""
        if k >= 0 and plain and reached == len(d) > 1:
            at = csr.at[lo : lo + len(own) + 1]
            lap = _small(csr.deg[lo : lo + CHUNK] * own.astype(np.int64) - np.add.reduceat(d[csr.to[at[0] : at[-1]]], at[:-1] - at[0], dtype=np.int64))
        values = [k, lo, pivot, reached, plain, _small(own), lap, seconds]
        yield pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(values, (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.binary(), pa.binary(), pa.float64()), strict=True)], names=["k", "first", "pivot", "reached", "plain", "dist", "lap", "seconds"])


def columns(g: Graph, sources: list[int] | None = None, s: int = 10, start: int = 0, per_round: int = 1, strategy: str = "auto", most: int | None = None) -> DataFrame:
    """Columns of levels in chunks, from ``sources`` or from farthest-first pivots."""
    n = g.n

    def farthest(csr, plain, _):
        yield from _chunks(csr, -1, -1, csr.deg, plain)
        low, nxt, k, took = None, [start], 0, 0.0
        while nxt and k < s:
            for v in nxt:
                t = time.perf_counter()
                d = csr.bfs(v)
                took += time.perf_counter() - t
                yield from _chunks(csr, k, v, d, plain, took)
                if (d < 0).any():
                    return
                low, k = d if low is None else np.minimum(low, d), k + 1
            new = min(per_round, s - k) or 1
            best = [int(low.argmax())] if new == 1 else np.argsort(-low, kind="stable")[:new].tolist()  # ties to the smallest id
            nxt = [v for v in best if low[v] > 0]

    def given(part, parts):
        def work(csr, plain, _):
            if part == 0:
                yield from _chunks(csr, -1, -1, csr.deg, plain)
            for k in range(part, len(sources), parts):
                yield from _chunks(csr, k, sources[k], csr.bfs(sources[k], strategy, most), plain)

        return work

    if sources is None:
        return materialize(in_task(g, farthest, _COLUMN), "columns")
    if not all(0 <= v < n for v in sources):
        raise ValueError("a pivot is not a vertex of the graph")
    parts = min(len(sources), TASKS) if g.m <= SHARED_EDGES else 1
    out = in_task(g, given(0, parts), _COLUMN)
    for part in range(1, parts):
        out = out.unionByName(in_task(g, given(part, parts), _COLUMN))
    return materialize(out, "columns")


def unpacked(g: Graph, cols: DataFrame, width: int) -> DataFrame:
    """(vid, dist array) of the columns' chunks."""
    n = g.n

    def run(table: pa.Table) -> pa.Table:
        first, b = _chunk(table, n, width, False)
        return pa.table({"vid": pa.array(first + np.arange(len(b))), "dist": pa.FixedSizeListArray.from_arrays(pa.array(b.ravel()), width).cast(pa.list_(pa.int64()))})

    return cols.where("k >= 0").select("k", "first", "dist").groupBy("first").applyInArrow(run, "vid long, dist array<long>")


def distances(g: Graph, sources: list[int] | None = None, s: int = 10, start: int = 0, per_round: int = 1) -> tuple[DataFrame, list[int]]:
    """(vid, dist array) and the pivots, as of ``pivots.distances``; the columns stay with the table for ``moments``."""
    return _found(g, columns(g, sources, s, start, per_round))[:2]


def _found(g: Graph, cols: DataFrame) -> tuple[DataFrame, list[int], float]:
    """(vid, dist array), the pivots and the seconds of the traversals."""
    found = cols.where("k >= 0").select("k", "pivot", "reached", "plain", "seconds").distinct().collect()  # a row a pivot
    if any(r["reached"] < g.n for r in found):
        raise ValueError("the graph is not connected")
    own = [r["pivot"] for r in sorted(found)]
    out = unpacked(g, cols, len(own))
    out._chunks = g, g.n, cols, len(own)
    if all(r["plain"] for r in found) and g.n > 1:
        out._columns = cols, len(own)
    return out, own, max(r["seconds"] for r in found)


def prefixes(g: Graph, sizes: tuple[int, ...]) -> list[tuple[DataFrame, list[int], float]]:
    """Distances, farthest-first pivots and seconds for each size, from the traversals of the largest: fewer pivots are the first of more."""
    cols = columns(g, None, max(sizes))
    return [_found(g, cols.where(F.col("k") < s)) for s in sizes]


def bfs(g: Graph, source: int, strategy: str = "auto", most: int | None = None) -> DataFrame:
    """(vid, dist) of every vertex reached."""
    cols = columns(g, [source], strategy=strategy, most=most)
    return unpacked(g, cols, 1).select("vid", F.col("dist")[0].alias("dist")).where("dist >= 0")


def by_source(g: Graph, sources: list[int]) -> DataFrame:
    """(source, vid, dist) of every vertex reached from each source."""
    n = g.n

    def run(batches):
        for batch in batches:
            for first, pivot, data in zip(*(batch.column(c) for c in range(3)), strict=True):
                d = _wide(data.as_buffer(), min(CHUNK, n - first.as_py())).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(d), pivot.as_py())), pa.array(first.as_py() + np.arange(len(d))), pa.array(d)], names=["source", "vid", "dist"])

    cols = columns(g, sources).where("k >= 0").select("first", "pivot", "dist")
    return cols.repartition("first", "pivot").mapInArrow(run, "source long, vid long, dist long").where("dist >= 0")


def _products(x: np.ndarray, y: np.ndarray):
    """Parts of x'y, each exact: in doubles while all sums stay below 2**53, else in pieces of rows whose sums stay below 2**62."""
    most = max(1, int(np.abs(x).max())) * max(1, int(np.abs(y).max()))
    if most * len(x) < 1 << 53:
        yield (x.T.astype(float) @ y.astype(float)).astype(np.int64)
        return
    rows = (1 << 62) // most
    if not rows:
        raise OverflowError("products beyond 64 bits")
    for lo in range(0, len(x), rows):
        yield x[lo : lo + rows].T @ y[lo : lo + rows]


def moments(n: int, cols: DataFrame, width: int) -> list[list[list[int]]]:
    """A'DA, A'A and B'LB of the columns, A = [1 B], in one pass over the chunks."""
    def run(table: pa.Table) -> pa.Table:
        first = table.column("first")[0].as_py()
        count = min(CHUNK, n - first)
        a, p = np.ones((count, width + 1), np.int64), np.empty((count, width), np.int64)
        for k, data, lap in zip(table.column("k").to_pylist(), table.column("dist"), table.column("lap"), strict=True):
            if k < 0:
                deg = _wide(data.as_buffer(), count).astype(np.int64)
            else:
                a[:, k + 1], p[:, k] = _wide(data.as_buffer(), count), _wide(lap.as_buffer(), count)
        out = []
        for kind, x, y in ((0, a, a * deg[:, None]), (1, a, a), (2, a[:, 1:], p)):
            for part in _products(x, y):
                i, j = np.indices(part.shape)
                out.append((np.full(part.size, kind), i.ravel(), j.ravel(), part.ravel()))
        return pa.table({c: pa.array(np.concatenate([o[k] for o in out]).astype(np.int64)) for k, c in enumerate(("kind", "i", "j", "part"))})

    rows = cols.select("k", "first", "dist", "lap").groupBy("first").applyInArrow(run, "kind long, i long, j long, part long").groupBy("kind", "i", "j").agg(F.sum(F.col("part").cast("decimal(38,0)"))).collect()
    out = [[[0] * size for _ in range(size)] for size in (width + 1, width + 1, width)]
    for kind, i, j, v in rows:
        out[kind][i][j] = int(v)
    return out


def _chunk(table: pa.Table, n: int, width: int, squared: bool) -> tuple[int, np.ndarray]:
    """The first vertex of a chunk and its rows of all columns."""
    first = table.column("first")[0].as_py()
    b = np.empty((min(CHUNK, n - first), width), np.int64)
    for k, data in zip(table.column("k").to_pylist(), table.column("dist"), strict=True):
        b[:, k] = _wide(data.as_buffer(), len(b))
    return first, b * b if squared else b


def gram(n: int, cols: DataFrame, width: int, squared: bool = False) -> list[list[int]]:
    """A'A of the columns or of their squares, A = [1 B], exact as in ``moments.gram``, without an array a vertex."""
    from .moments import _gram, summed

    part = _gram("b", None, True)

    def run(table: pa.Table) -> pa.Table:
        b = _chunk(table, n, width, squared)[1]
        rows = pa.FixedSizeListArray.from_arrays(pa.array(b.ravel()), width)
        return pa.Table.from_batches(part([pa.RecordBatch.from_arrays([rows], names=["b"])]))

    parts = cols.where("k >= 0").select("k", "first", "dist").groupBy("first").applyInArrow(run, "i int, j int, part long, shift int")
    out = [[0] * (width + 1) for _ in range(width + 1)]
    for i, j, v in summed(parts).collect():
        out[i][j] = int(v)
    return out


def projected(g: Graph, cols: DataFrame, width: int, coef: np.ndarray, names: list[str], squared: bool = False) -> DataFrame:
    """``layout.project`` of the columns or of their squares from their chunks: the same sums in the same order."""
    n = g.n

    def run(table: pa.Table) -> pa.Table:
        first, b = _chunk(table, n, width, squared)
        out = {"vid": pa.array(first + np.arange(len(b)))}
        for axis, name in enumerate(names):
            out[name] = pa.array(_axis(list(b.T), coef[:, axis]))
        return pa.table(out)

    out = cols.where("k >= 0").select("k", "first", "dist").groupBy("first").applyInArrow(run, ", ".join(["vid long", *(f"{c} double" for c in names)]))
    if names[:2] == ["x", "y"]:
        out._sums = cols, width, coef, squared
    return out


def examined(g: Graph, source: int, strategies: tuple[str, ...]) -> list[int]:
    """Arcs that ``Csr.bfs`` looks at by each strategy, counted from one traversal.

    A level's cost depends on the levels alone: top-down all arcs of the level, bottom-up all arcs of what lies beyond
    the next one and, for the next one, a vertex's arcs up to its first neighbour in this one.
    """
    n = g.n

    def work(csr, plain, _):
        d = csr.bfs(source)
        levels = int(d.max()) + 1
        count, deg, scan = (np.zeros(levels + 1, np.int64) for _ in range(3))
        for lo in range(0, n, CHUNK):
            own, at = d[lo : lo + CHUNK], csr.at[lo : lo + CHUNK + 1]
            size = np.diff(at)
            pos = np.repeat(np.arange(len(own)), size)
            hit = np.flatnonzero(d[csr.to[at[0] : at[-1]]] == own[pos] - 1)
            first = np.zeros(len(own), np.int64)
            first[pos[hit[::-1]]] = hit[::-1] - (at[:-1] - at[0])[pos[hit[::-1]]] + 1
            for total, part in ((count, np.ones(len(own), np.int64)), (deg, size), (scan, np.where(own > 0, first, 0))):
                np.add.at(total, np.where(own < 0, levels, own), part)  # what is not reached comes last
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(levels + 1)), pa.array(count), pa.array(deg), pa.array(scan)], names=["level", "n", "deg", "scan"])

    by = materialize(in_task(g, work, "level long, n long, deg long, scan long"), "levels")
    rows = [r[1:] for r in sorted(by.collect())]  # a row a level
    release(by)
    out = []
    for strategy in strategies:
        looked, left, up = 0, 2 * g.m, False
        beyond = sum(r[1] for r in rows)
        for level, (count, deg, _) in enumerate(rows[:-1]):
            left, beyond = left - deg, beyond - deg
            if strategy == "auto":
                up = (deg > left / ALPHA) if not up else count > n / BETA
            if up or strategy == "bottom_up":
                nxt = rows[level + 1] if level + 2 < len(rows) else (0, 0, 0)
                looked += beyond - nxt[1] + nxt[2]
            else:
                looked += deg
        out.append(looked)
    return out


def _neighbour_sums(csr: Csr, x: np.ndarray, lo: int, hi: int) -> np.ndarray:
    """The sums of the neighbours' rows of ``x`` for the vertices from lo to hi; each has a neighbour."""
    at = csr.at[lo : hi + 1]
    return np.add.reduceat(x[csr.to[at[0] : at[-1]]], at[:-1] - at[0], axis=0)


def lobpcg(g: Graph, coords: DataFrame, rounds: int) -> tuple[DataFrame, list[tuple[float, float]]]:
    """``refine.lobpcg`` in the task that holds the graph, where all affinities are 1: axes, residuals and last steps as rows of one array."""
    n, step = g.n, CHUNK

    def work(csr, plain, place):
        if not plain:
            raise ValueError("affinities differ from 1")
        s = np.zeros((n, 6))
        s[:, :2], width, mu = place, 2, None
        del place
        total, history = float(csr.deg.sum(dtype=np.int64)), []
        for k in range(rounds + 1):
            if mu is not None:
                for lo in range(0, n, step):
                    hi = min(lo + step, n)
                    s[lo:hi, 2:4] = s[lo:hi, :2] * (1 - mu) - _neighbour_sums(csr, s[:, :2], lo, hi) / csr.deg[lo:hi, None]
                width = 4 if k == 1 else 6
            lead, inner, w = np.zeros(width), np.zeros((width, width)), np.zeros((width, width))
            for lo in range(0, n, step):
                hi = min(lo + step, n)
                own, deg = s[lo:hi, :width], csr.deg[lo:hi, None].astype(float)
                weighted = deg * own
                lead += weighted.sum(0)
                inner += own.T @ weighted
                w += own.T @ (weighted - _neighbour_sums(csr, s[:, :width], lo, hi))
            inner -= np.outer(lead, lead) / total
            size = np.sqrt(np.maximum(np.diag(inner), 1e-300))
            values, vec = np.linalg.eigh(inner / np.outer(size, size))
            kept = values > 1e-10
            t = (vec[:, kept] / np.sqrt(values[kept])) / size[:, None]
            z = t.T @ ((w + w.T) / 2) @ t
            mu, y = np.linalg.eigh((z + z.T) / 2)
            mu, y = mu[:2], t @ y[:, :2]
            history.append(mu)
            shift = -(lead @ y) / total
            for lo in range(0, n, step):
                hi = min(lo + step, n)
                new = s[lo:hi, :width] @ y + shift
                s[lo:hi, 4:6] = s[lo:hi, 2:width] @ y[2:] if width > 2 else 0.0
                s[lo:hi, :2] = new
        yield pa.RecordBatch.from_arrays([pa.array([-1]), *(pa.array([np.array([h[axis] for h in history]).tobytes()]) for axis in range(2))], names=["first", "x", "y"])
        yield from placed_rows(s)

    out = materialize(in_task(g, work, _PLACED, coords), "axes")
    done = out.where("first < 0").first()
    history = list(zip(np.frombuffer(done["x"]).tolist(), np.frombuffer(done["y"]).tolist(), strict=True))
    return placed(n, out.where("first >= 0")), history


def product_costs(g: Graph, sources: list[int]) -> tuple[float, float, float, list[list[int]], list[list[int]]]:
    """In the task that holds the graph, where all affinities are 1: the mean gap of sorted neighbours, the seconds of B'LB over the edges and of LB with a Laplacian that is built first, and B'LB of both."""
    def work(csr, plain, _):
        if not plain:
            raise ValueError("affinities differ from 1")
        n, width = len(csr.deg), len(sources)
        b = np.empty((n, width), np.int32)
        for k, v in enumerate(sources):
            b[:, k] = csr.bfs(v)
        if (b < 0).any():
            raise ValueError("the graph is not connected")
        spans = csr.to[csr.at[1:] - 1].astype(np.int64) - csr.to[csr.at[:-1]]
        gap, found = float(spans.sum()) / (len(csr.to) - n), [np.zeros((width, width), object) for _ in range(2)]
        start = time.perf_counter()
        for lo in range(0, n, CHUNK):
            hi = min(lo + CHUNK, n)
            src, dst = np.repeat(np.arange(lo, hi), csr.deg[lo:hi]), csr.to[csr.at[lo] : csr.at[hi]]
            own = dst > src
            diff = b[src[own]].astype(np.int64) - b[dst[own]]
            if len(diff):
                found[0] += sum(x.astype(object) for x in _products(diff, diff))
        edges = time.perf_counter() - start
        start = time.perf_counter()
        at = csr.at + np.arange(n + 1)
        near, value, beside = np.empty(at[-1], np.int32), np.full(at[-1], -1, np.int32), np.ones(at[-1], bool)
        near[at[:-1]], value[at[:-1]], beside[at[:-1]] = np.arange(n), csr.deg, False
        near[beside] = csr.to
        del beside
        matrix = time.perf_counter() - start
        for lo in range(0, n, CHUNK):
            hi = min(lo + CHUNK, n)
            start = time.perf_counter()
            a, z = at[lo], at[hi]
            p = np.add.reduceat(value[a:z, None].astype(np.int64) * b[near[a:z]], at[lo:hi] - a, axis=0)
            matrix += time.perf_counter() - start
            found[1] += sum(x.astype(object) for x in _products(b[lo:hi].astype(np.int64), p))
        yield pa.RecordBatch.from_arrays([pa.array([gap]), pa.array([edges]), pa.array([matrix]), *(pa.array([json.dumps(x.tolist())]) for x in found)], names=["gap", "edges", "matrix", "w", "p"])

    gap, edges, matrix, w, p = in_task(g, work, "gap double, edges double, matrix double, w string, p string").first()
    return gap, edges, matrix, json.loads(w), json.loads(p)


def sweeps(g: Graph, v: int, count: int) -> list[int]:
    """The largest distances of ``count`` traversals, each from the vertex of least id where the last one ended, in one task."""
    def work(csr, *_):
        at = v
        for k in range(count):
            d = csr.bfs(at)
            at = int(d.argmax())  # ties to the smallest id
            yield pa.RecordBatch.from_arrays([pa.array([k]), pa.array([int(d[at])])], names=["k", "far"])

    return [r["far"] for r in sorted(in_task(g, work, "k long, far long").collect())]  # a row a sweep


def plain(g: Graph) -> bool:
    """Whether all affinities are 1; looked up once a graph."""
    if getattr(g, "_plain", None) is None:
        object.__setattr__(g, "_plain", pack(g).where("not plain").isEmpty())
    return g._plain


def rounds_to(g: Graph, coords: DataFrame, residual: float, seed: int = 1) -> tuple[int, int]:
    """``refine.rounds_to`` of the first axis and of a random start, in the task that holds the graph."""
    from .refine import rounds_to as count

    def work(csr, _, place):
        drawn = np.random.default_rng(seed).standard_normal(len(place))
        yield pa.RecordBatch.from_arrays([pa.array([count(csr, place[:, 0].copy(), residual)]), pa.array([count(csr, drawn, residual)])], names=["x", "y"])

    return tuple(in_task(g, work, "x long, y long", coords).first())


#: Edges up to which each of TRIANGLE_TASKS tasks holds one direction of all edges, 4 bytes each, and the wedges looked at together.
TRIANGLE_EDGES, TRIANGLE_TASKS, WEDGES = 120_000_000, 6, 1 << 20


def triangles(g: Graph) -> DataFrame:
    """(a, b, c), a < b < c: arcs point to their end of larger degree, and the lists of an arc's two ends are intersected in memory, so that no wedge is written."""
    n, m, spark = g.n, g.m, g.vertices.sparkSession
    small_batches(spark)
    all_deg = np.zeros(n, np.int32)
    for first, own in pack(g).select("first", "deg").collect():  # 4 bytes a vertex
        all_deg[first : first + len(own) // 4] = np.frombuffer(own, np.int32)
    bc = spark.sparkContext.broadcast(all_deg)

    def orient(batches):
        degree = bc.value
        for batch in batches:
            for first, deg, near in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
                deg, dst = np.frombuffer(deg.as_buffer(), np.int32), np.frombuffer(near.as_buffer(), np.int32)
                src = np.repeat(np.arange(first, first + len(deg)), deg)
                up = (degree[src] < degree[dst]) | (degree[src] == degree[dst]) & (src < dst)
                out = np.bincount(src[up] - first, minlength=len(deg)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array([first]), pa.array([out.tobytes()]), pa.array([dst[up].tobytes()])], names=["first", "deg", "near"])

    def closed(part):
        def run(batches):
            to, start, deg, runs, end = np.empty(m, np.int32), np.zeros(n, np.int64), np.zeros(n, np.int32), [], 0
            for batch in batches:
                for first, own, near in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
                    own, near = np.frombuffer(own.as_buffer(), np.int32), np.frombuffer(near.as_buffer(), np.int32)
                    deg[first : first + len(own)] = own
                    start[first : first + len(own)] = end + np.cumsum(own, dtype=np.int64) - own
                    to[end : end + len(near)] = near
                    if first // BLOCK % TRIANGLE_TASKS == part:
                        runs.append((first, len(own), end, end + len(near)))
                    end += len(near)
            for first, count, lo, hi in runs:
                u = np.repeat(np.arange(first, first + count), deg[first : first + count])
                ends = np.cumsum(deg[to[lo:hi]], dtype=np.int64)
                if not len(ends) or not ends[-1]:
                    continue
                cut = np.unique(np.searchsorted(ends, np.arange(WEDGES, ends[-1], WEDGES), "right"))
                for a, z in zip([0, *cut.tolist()], [*cut.tolist(), hi - lo], strict=True):
                    if a == z:
                        continue
                    own, v = u[a:z], to[lo + a : lo + z]
                    size, least, most = deg[v], own[0], own[-1]
                    pos = np.repeat(np.arange(z - a), size)
                    w = to[np.repeat(start[v] - np.cumsum(size, dtype=np.int64) + size, size) + np.arange(len(pos))]
                    keys = np.repeat(np.arange(most - least + 1) * n, deg[least : most + 1]) + to[start[least] : start[most] + deg[most]]
                    wanted = (own - least)[pos] * n + w
                    hit = np.flatnonzero(keys[np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)] == wanted)
                    found = np.sort(np.stack([own[pos[hit]], v[pos[hit]].astype(np.int64), w[hit].astype(np.int64)]), axis=0)
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], names=["a", "b", "c"])

        return run

    rows, out = materialize(pack(g).select("first", "deg", "near").mapInArrow(orient, "first long, deg binary, near binary"), "oriented"), None
    for part in range(TRIANGLE_TASKS):
        one = rows.coalesce(1).mapInArrow(closed(part), "a long, b long, c long")
        out = one if out is None else out.unionByName(one)
    return out
