"""Distances from source vertices.

Tiers. *Local*: a graph of at most ``DRIVER_EDGES`` edges goes to the driver
as compressed adjacency arrays, and a level is a few array operations. *Task*: the
same arrays packed into one executor task (``packed``), up to its ``TASK_EDGES``.
*Superstep*: any graph; a level is one join of the frontier with the arcs and one
aggregate, only what a level reached is written to the shared folder, and only
counters reach the driver. *Block-wise*: any graph; ranges of vertices settle in
one task each and exchange what leaves them, for graphs of many levels. ``tier='auto'`` picks by the checked edge count.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import materialize, release, shared_folder
from .prep import Graph, arcs

#: Edges that a process may hold as 64-bit arrays with lengths, and those up to which the driver is that process for levels.
LOCAL_EDGES, DRIVER_EDGES = 4_000_000, 700_000
#: Arcs that one array operation takes at a time; levels of fewer vertices are walked one by one; arcs scanned one after another before the rest at once.
PIECE, FEW, SCAN = 4_000_000, 16, 32
#: Levels of a local traversal from which several sources are worth advancing together.
SHARED_LEVELS = 32
#: Direction switch of the usual heuristic: bottom-up while the frontier's arcs exceed the unvisited ones / ALPHA, top-down again below n / BETA.
ALPHA, BETA = 15, 18


@dataclass
class Csr:
    """Adjacency arrays of a graph that fits one process."""

    at: np.ndarray
    to: np.ndarray
    length: np.ndarray
    deg: np.ndarray
    examined: int = 0
    levels: int = field(default=0)

    @classmethod
    def of(cls, g: Graph, most: int = LOCAL_EDGES) -> Csr:
        if g.m > most:
            raise ValueError(f"{g.m} edges are more than the local tier holds")
        e = g.edges.select("src", "dst", "length").toArrow()
        return cls.from_arrays(g.n, *(e.column(i).to_numpy() for i in range(3)))

    @classmethod
    def from_arrays(cls, n: int, u: np.ndarray, v: np.ndarray, length: np.ndarray | None = None) -> Csr:
        length = np.ones(len(u), np.int64) if length is None else length
        s, d, w = np.concatenate([u, v]), np.concatenate([v, u]), np.concatenate([length, length])
        by = np.lexsort((d, s))
        return cls(np.searchsorted(s[by], np.arange(n + 1)), d[by], w[by], np.bincount(s, minlength=n))

    def neighbours(self, who: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(position in ``who``, arc index) of all arcs that leave ``who``."""
        size = self.at[who + 1] - self.at[who]
        pos = np.repeat(np.arange(len(who)), size)
        return pos, self.at[who][pos] + np.arange(size.sum()) - (np.cumsum(size) - size)[pos]

    def arcs_of(self, who: np.ndarray) -> np.ndarray:
        """The indices of all arcs that leave ``who``."""
        begin = self.at[who]
        size = self.at[who + 1] - begin
        ends = np.cumsum(size)
        return np.repeat(begin - ends + size, size) + np.arange(ends[-1] if len(ends) else 0)

    def pieces(self, who: np.ndarray) -> list[np.ndarray]:
        """``who`` in parts of about ``PIECE`` arcs."""
        ends = np.cumsum(self.deg[who], dtype=np.int64)
        if not len(who) or ends[-1] <= PIECE:
            return [who]
        return np.split(who, np.unique(np.searchsorted(ends, np.arange(PIECE, ends[-1], PIECE), "right")))

    def _climb(self, rest: np.ndarray, dist: np.ndarray, level: int) -> np.ndarray:
        """Those of ``rest`` with a neighbour one level up; a scan ends at its first hit."""
        found, j = [], 0
        while len(rest) and j < SCAN:
            hit = dist[self.to[self.at[rest] + j]] == level - 1
            self.examined += len(rest)
            found.append(rest[hit])
            rest, j = rest[~hit], j + 1
            rest = rest[self.deg[rest] > j]
        for who in self.pieces(rest):
            pos, arc = self.neighbours(who)
            hit = dist[self.to[arc]] == level - 1
            first = np.full(len(who), -1)
            idx = np.flatnonzero(hit)[::-1]
            first[pos[idx]] = idx
            begin = np.cumsum(self.deg[who], dtype=np.int64) - self.deg[who]
            self.examined += int(np.where(first >= 0, first - begin + 1, self.deg[who]).sum()) - j * len(who)
            found.append(who[first >= 0])
        return np.sort(np.concatenate(found)) if found else rest

    def _walk(self, dist: np.ndarray, front: np.ndarray, level: int, left: int, strategy: str, most: int | None) -> tuple[np.ndarray, int, int]:
        """Top-down over levels of few vertices, one vertex after another, which costs less than an array operation each."""
        at, to, d, now = memoryview(self.at), memoryview(self.to), memoryview(dist), front.tolist()
        while 0 < len(now) <= FEW and (most is None or level < most):
            out = sum(at[v + 1] - at[v] for v in now)
            if out > PIECE or strategy == "auto" and out > (left - out) / ALPHA:
                break
            left, level, new = left - out, level + 1, []
            self.examined += out
            for v in now:
                for a in range(at[v], at[v + 1]):
                    w = to[a]
                    if d[w] < 0:
                        d[w] = level
                        new.append(w)
            now = new
        return np.sort(np.array(now, np.int64)), level, left

    def bfs(self, source: int, strategy: str = "auto", most: int | None = None) -> np.ndarray:
        """Levels from ``source`` (-1: not reached). Counts arcs looked at in ``examined``."""
        n = len(self.deg)
        dist = np.full(n, -1, self.to.dtype)
        dist[source] = 0
        front, level, left, up = np.array([source]), 0, int(self.deg.sum()), False
        while len(front) and (most is None or level < most):
            if not up and strategy != "bottom_up" and len(front) <= FEW:
                front, level, left = self._walk(dist, front, level, left, strategy, most)
                if not len(front) or (most is not None and level >= most):
                    break
            level += 1
            out = int(self.deg[front].sum())
            left -= out
            if strategy == "auto":
                up = (out > left / ALPHA) if not up else len(front) > n / BETA
            if up or strategy == "bottom_up":
                rest = np.flatnonzero(dist < 0)
                front = self._climb(rest[self.deg[rest] > 0], dist, level)
            else:
                new = []
                for who in self.pieces(front):
                    to = self.to[self.arcs_of(who)]
                    self.examined += len(to)
                    new.append(np.unique(to[dist[to] < 0]))
                    dist[new[-1]] = level
                front = new[0] if len(new) == 1 else np.sort(np.concatenate(new))
            dist[front] = level
        self.levels += level
        return dist

    def many_bfs(self, sources: list[int]) -> np.ndarray:
        """Levels (n x sources). Where one traversal takes many levels, all others advance together on (source, vertex) keys."""
        n = len(self.deg)
        out = np.full((len(sources), n), -1, np.int64)
        out[0] = self.bfs(sources[0])
        if int(out[0].max()) <= SHARED_LEVELS:
            for i, v in enumerate(sources[1:], 1):
                out[i] = self.bfs(v)
            return out.T
        flat, turn = out.ravel(), np.empty(out.size, np.int64)
        front = np.arange(1, len(sources)) * n + np.array(sources[1:], np.int64)
        flat[front], level = 0, 0
        while len(front):
            level += 1
            pos, arc = self.neighbours(front % n)
            key = (front - front % n)[pos] + self.to[arc]
            key = key[flat[key] < 0]
            turn[key] = np.arange(len(key))
            front = key[turn[key] == np.arange(len(key))]  # one of equal keys
            flat[front] = level
        return out.T

    def sssp(self, source: int, delta: float) -> np.ndarray:
        """Delta-stepping: light arcs of a bucket to a fixpoint, then its heavy arcs once."""
        far = np.iinfo(np.int64).max // 4
        dist = np.full(len(self.deg), far, np.int64)
        dist[source] = 0
        settled = np.zeros(len(dist), bool)

        def relax(who: np.ndarray, light: bool) -> np.ndarray:
            pos, arc = self.neighbours(who)
            own = self.length[arc] <= delta if light else self.length[arc] > delta
            pos, arc = pos[own], arc[own]
            to, new = self.to[arc], dist[who][pos] + self.length[arc]
            better = ~settled[to] & (new < dist[to])
            to, new = to[better], new[better]
            np.minimum.at(dist, to, new)
            return np.unique(to)

        while True:
            open_ = np.flatnonzero(~settled & (dist < far))
            if not len(open_):
                break
            bucket = int(dist[open_].min() // delta) if np.isfinite(delta) else 0
            inside = lambda x: x[(dist[x] // delta == bucket)] if np.isfinite(delta) else x
            now, seen = inside(open_), np.zeros(0, np.int64)
            while len(now):
                seen = np.union1d(seen, now)
                now = inside(relax(now, True))
            relax(seen, False)
            settled[seen] = True
        return np.where(dist >= far, -1, dist)


def _table(spark, columns: dict[str, np.ndarray]) -> DataFrame:
    return spark.createDataFrame(pa.table({k: pa.array(v) for k, v in columns.items()}))


def local(g: Graph, tier: str = "auto", most: int | None = None) -> bool:
    return tier == "local" or (tier == "auto" and g.m <= (DRIVER_EDGES if most is None else most))


def bfs(g: Graph, source: int, strategy: str = "auto", tier: str = "auto", most: int | None = None) -> DataFrame:
    """(vid, dist) of every vertex reached."""
    if local(g, tier):
        d = Csr.of(g).bfs(source, strategy, most)
        return _table(g.edges.sparkSession, {"vid": np.flatnonzero(d >= 0), "dist": d[d >= 0]})
    from . import packed

    if packed.fits(g, tier):
        return packed.bfs(g, source, strategy, most)
    return bfs_steps(g, source, strategy, most)[0].select("vid", "dist")


#: Frontier rows that are broadcast to the arcs (8 to 24 bytes each); larger ones are joined by a shuffle.
BROADCAST_ROWS = 1_000_000


def _level(base: str, level: int, rows: DataFrame) -> DataFrame:
    """Write one level's rows below ``base`` and read them back."""
    rows.write.mode("overwrite").parquet(f"{base}/level={level}")
    return rows.sparkSession.read.schema(rows.schema).parquet(f"{base}/level={level}")


def _near(rows: DataFrame, count: int) -> DataFrame:
    return F.broadcast(rows) if count <= BROADCAST_ROWS else rows


def multi_bfs(g: Graph, sources: list[int], most: int | None = None) -> DataFrame:
    """(vid, dist array) for up to 62 sources that advance together: a vertex keeps a bit mask of the sources that reached it.

    A level writes the vertices that it reached and nothing else. In an undirected graph a vertex next to level k is
    at level k - 1 or later, so the last two levels tell what is new and no table of all vertices is read or written
    before the end, when the levels are put together in one aggregate.
    """
    if not 0 < len(sources) <= 62:
        raise ValueError("1 to 62 sources a call")
    spark, a = g.edges.sparkSession, materialize(arcs(g.edges).select("src", "dst").repartition("src"), "arcs")
    base = f"{shared_folder(spark)}/levels-{uuid.uuid4().hex}"
    start = spark.createDataFrame([(int(v), sum(1 << i for i, s in enumerate(sources) if s == v)) for v in dict.fromkeys(sources)], "vid long, mask long")
    front = _level(base, 0, start)
    before, count, level = front.limit(0), len(set(sources)), 0
    while count and (most is None or level < most):
        level += 1
        sent = a.join(_near(front.withColumnsRenamed({"vid": "src"}), count), "src").groupBy(F.col("dst").alias("vid")).agg(F.bit_or("mask").alias("mask"))
        seen = front.unionByName(before).groupBy("vid").agg(F.bit_or("mask").alias("seen"))
        new = sent.join(seen, "vid", "left").select("vid", F.expr("mask & ~coalesce(seen, 0L)").alias("mask")).where("mask <> 0")
        before, front = front, _level(base, level, new)
        count = front.count()
    return _assembled(g, spark.read.schema("vid long, mask long, level int").parquet(base), len(sources))


def _assembled(g: Graph, levels: DataFrame, width: int) -> DataFrame:
    at = [F.min(F.when(F.expr(f"(shiftright(mask, {i}) & 1) = 1"), F.col("level"))).alias(f"d{i}") for i in range(width)]
    found = levels.groupBy("vid").agg(*at)
    dist = F.array(*[F.coalesce(f"d{i}", F.lit(-1)).cast("int") for i in range(width)]).alias("dist")
    return materialize(g.vertices.select("vid").join(found, "vid", "left").select("vid", dist), "bfs")


def bfs_steps(g: Graph, source: int, strategy: str = "auto", most: int | None = None) -> tuple[DataFrame, list[tuple[int, str, int, int]]]:
    """(vid, dist, parent) and, for each level, (level, direction, vertices reached, arcs of the side that was looked from).

    Top-down joins the frontier with its arcs; bottom-up joins the arcs of what is not reached yet with the frontier.
    ``auto`` goes bottom-up while the frontier's arcs are more than 1 / ``ALPHA`` of those that leave unreached vertices,
    and back once it is smaller than n / ``BETA``. A parent is the neighbour of least id one level up, whichever way.
    """
    spark, a = g.edges.sparkSession, materialize(arcs(g.edges).select("src", "dst").repartition("src"), "arcs")
    base, deg = f"{shared_folder(spark)}/levels-{uuid.uuid4().hex}", g.vertices.select("vid", F.col("deg").cast("long").alias("deg"))
    schema = "vid long, parent long, deg long"
    front = _level(base, 0, deg.where(F.col("vid") == source).select("vid", F.lit(None).cast("long").alias("parent"), "deg"))
    before, log, up, left, level = front.limit(0), [], False, 2 * g.m, 0
    count, out = front.agg(F.count("*"), F.coalesce(F.sum("deg"), F.lit(0))).first()
    while count and (most is None or level < most):
        level += 1
        left -= out
        if strategy == "auto":
            up = (out > left / ALPHA) if not up else count > g.n / BETA
        if up or strategy == "bottom_up":
            rest = deg.join(spark.read.schema(schema).parquet(base), "vid", "left_anti")
            looked, way = left, "bottom_up"
            new = a.join(rest.select(F.col("vid").alias("src")), "src").join(_near(front.select(F.col("vid").alias("dst")), count), "dst").groupBy(F.col("src").alias("vid")).agg(F.min("dst").alias("parent"))
        else:
            looked, way = out, "top_down"
            new = a.join(_near(front.select(F.col("vid").alias("src")), count), "src").groupBy(F.col("dst").alias("vid")).agg(F.min("src").alias("parent"))
            new = new.join(front.select("vid").unionByName(before.select("vid")), "vid", "left_anti")
        before, front = front, _level(base, level, new.join(deg, "vid").select("vid", "parent", "deg"))
        count, out = front.agg(F.count("*"), F.coalesce(F.sum("deg"), F.lit(0))).first()
        if count:
            log.append((level, way, count, int(looked)))
    found = spark.read.schema(schema + ", level int").parquet(base)
    return found.select("vid", F.col("level").cast("long").alias("dist"), "parent"), log


def parents(g: Graph, dist: DataFrame) -> DataFrame:
    """(vid, dist, parent) of a traversal's distances: the neighbour of least id one level up, null for the source."""
    near = arcs(g.edges).select("src", "dst").join(dist.select(F.col("vid").alias("src"), F.col("dist").alias("up")), "src").join(dist.select(F.col("vid").alias("dst"), F.col("dist").alias("own")), "dst")
    best = near.where("up = own - 1").groupBy(F.col("dst").alias("vid")).agg(F.min("src").alias("parent"))
    return dist.select("vid", "dist").join(best, "vid", "left")


def bfs_per_task(g: Graph, sources: list[int], most_edges: int = LOCAL_EDGES) -> DataFrame:
    """(source, vid, dist): one traversal a task, all at the same time, over adjacency arrays that every worker gets once.

    The arrays are broadcast up to ``most_edges`` edges. Beyond, tasks read them packed, at the same time where executors
    can hold several; ``block_distances`` has no bound.
    """
    if g.m > most_edges:
        from . import packed

        if not packed.fits(g, "task") or g.m > packed.TASK_EDGES:
            raise ValueError(f"{g.m} edges are more than a task holds")
        return packed.by_source(g, list(dict.fromkeys(sources)))
    spark, c = g.edges.sparkSession, Csr.of(g, most_edges)
    bc = spark.sparkContext.broadcast(vars(c))  # plain values: a broadcast names its classes, and workers need not have the package

    def run(batches):
        own = Csr(**bc.value)
        for batch in batches:
            for v in batch.column(0).to_pylist():
                d = own.bfs(v)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(d), v)), pa.array(np.arange(len(d))), pa.array(d)], names=["source", "vid", "dist"])

    own = spark.createDataFrame([(int(v),) for v in dict.fromkeys(sources)], "source long").repartition(max(1, len(set(sources))))
    return own.mapInArrow(run, "source long, vid long, dist long").where("dist >= 0")


#: Arcs that one block of a block-wise traversal holds in memory, and those followed at a time for all sources.
BLOCK_ARCS, STEP_ARCS = 1_000_000, 250_000
_FAR = np.iinfo(np.int64).max // 4
#: Rows by kind: 0 a block's arcs (degrees, neighbours, lengths), 1 its distances so far, 2 news (sources' numbers, vertices, distances).
_BLOCK = "block long, kind int, a binary, b binary, c binary"


def _row(block: int, kind: int, *columns: np.ndarray) -> pa.RecordBatch:
    values = [c.tobytes() for c in columns] + [b""] * (3 - len(columns))
    return pa.RecordBatch.from_arrays([pa.array([block], pa.int64()), pa.array([kind], pa.int32()), *[pa.array([v], pa.binary()) for v in values]], names=["block", "kind", "a", "b", "c"])


def _block_arcs(ids: type, unit: bool):
    """One row for all arcs of a partition, which holds whole vertices; the block's name is its first vertex."""
    def run(batches):
        own = [[batch.column(c).to_numpy() for c in range(2 if unit else 3)] for batch in batches if batch.num_rows]
        if own:
            src, dst, *length = (np.concatenate(c) for c in zip(*own, strict=True))
            own.clear()
            first, by = int(src.min()), np.argsort(src, kind="stable")
            yield _row(first, 0, np.bincount(src - first).astype(np.int32), dst[by].astype(ids), *[w[by] for w in length])

    return run


def _settle(n: int, firsts: list[int], sources: int, unit: bool, ids: type):
    """One block's turn: relax within the block until nothing falls, then tell other blocks what their vertices could have."""
    def run(table: pa.Table) -> pa.Table:
        block = table.column("block")[0].as_py()
        k = firsts.index(block)
        lo, hi = block if k else 0, firsts[k + 1] if k + 1 < len(firsts) else n
        size = hi - lo
        deg, near, length = np.zeros(size, np.int64), np.zeros(0, ids), None
        told, news = np.full(sources * size, _FAR, np.int64), []
        for kind, *data in zip(*(table.column(c) for c in ("kind", "a", "b", "c")), strict=True):
            x, y, z = (np.frombuffer(v.as_buffer(), t) for v, t in zip(data, ((np.int32, np.int64, np.int32)[kind.as_py()], ids, np.int64), strict=True))
            if kind.as_py() == 0:
                deg[block - lo : block - lo + len(x)], near, length = x, y, z
            elif kind.as_py() == 2:
                news.append((x, y, z))
            elif len(x):
                told = x
        dist = told.copy()
        for source, vid, value in news:
            np.minimum.at(dist, source.astype(np.int64) * size + vid - lo, value)
        news.clear()
        at = np.concatenate([[0], np.cumsum(deg)])

        def followed(flat: np.ndarray):
            """(source, end, distance over the arc) of the arcs that leave (source, vertex) keys, some at a time."""
            ends = np.cumsum(deg[flat % size])
            for who in np.split(flat, np.unique(np.searchsorted(ends, np.arange(STEP_ARCS, ends[-1], STEP_ARCS), "right"))) if len(flat) else []:
                v = who % size
                count = deg[v]
                pos = np.repeat(np.arange(len(who)), count)
                e = (at[v] - np.cumsum(count) + count)[pos] + np.arange(len(pos))
                yield (who // size)[pos], near[e].astype(np.int64), dist[who][pos] + (1 if unit else length[e])

        now = np.flatnonzero(dist < told)
        while len(now):
            fell = [np.zeros(0, np.int64)]
            for source, to, value in followed(now):
                own = (to >= lo) & (to < hi)
                key, value = source[own] * size + to[own] - lo, value[own]
                better = value < dist[key]
                np.minimum.at(dist, key[better], value[better])
                fell.append(np.unique(key[better]))
            now = np.unique(np.concatenate(fell))
        out, starts = [_row(block, 1, dist)], np.array(firsts)
        for source, to, value in followed(np.flatnonzero(dist < told)):  # what fell goes over the arcs that leave the block
            cross = (to < lo) | (to >= hi)
            source, to, value = source[cross], to[cross], value[cross]
            by = np.lexsort((value, source, to))
            source, to, value = source[by], to[by], value[by]
            best = np.ones(len(to), bool)
            best[1:] = (to[1:] != to[:-1]) | (source[1:] != source[:-1])
            source, to, value = source[best], to[best], value[best]
            cut = np.searchsorted(to, starts)
            for j, (i, e) in enumerate(zip([0, *cut[1:]], [*cut[1:], len(to)], strict=True)):
                if i < e:
                    out.append(_row(firsts[j], 2, source[i:e].astype(np.int32), to[i:e].astype(ids), value[i:e]))
        return pa.Table.from_batches(out)

    return run


def block_distances(g: Graph, sources: list[int], weighted: bool = False, blocks: int | None = None) -> tuple[DataFrame, int]:
    """((vid, dist array), rounds): all sources together, by levels or lengths, in as many rounds as shortest paths cross blocks.

    Vertices are cut into ranges of ids that have about as many arcs each. In a round each block that got news settles
    its own vertices in one task and sends what leaves it; blocks without news are not touched but for copying their
    distances. Arcs, distances and news are packed arrays, a row each. Graphs of long paths, whose levels would each be
    a job, need few rounds when neighbours have near ids.
    """
    spark, n, width = g.edges.sparkSession, g.n, len(sources)
    ids = np.int32 if n < 1 << 31 else np.int64
    blocks = max(1, min(n, blocks or -(-2 * g.m // BLOCK_ARCS)))
    own = arcs(g.edges).select("src", "dst", *([F.col("length").cast("long")] if weighted else [])).repartitionByRange(blocks, "src").mapInArrow(_block_arcs(ids, not weighted), _BLOCK)
    own = materialize(own, "blocks")
    firsts = sorted(r[0] for r in own.select("block").collect()) or [0]  # a row a block
    home = [firsts[max(0, int(np.searchsorted(firsts, v, "right")) - 1)] for v in sources]
    start = [(b, 1, b"", b"", b"") for b in firsts] + [(b, 2, np.int32(k).tobytes(), ids(v).tobytes(), np.int64(0).tobytes()) for k, (b, v) in enumerate(zip(home, sources, strict=True))]
    state = materialize(spark.createDataFrame(start, _BLOCK), "block-state")
    rounds = 0
    while True:
        news = state.where("kind = 2").select("block").distinct()
        if news.isEmpty():
            break
        rounds += 1
        live = state.unionByName(own).join(F.broadcast(news), "block", "left_semi")
        turn = live.groupBy("block").applyInArrow(_settle(n, firsts, width, not weighted, ids), _BLOCK)
        old, state = state, materialize(state.join(F.broadcast(news), "block", "left_anti").unionByName(turn), "block-state")
        release(old)
    release(own)

    def rows(batches):
        for batch in batches:
            for block, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                k = firsts.index(block)
                lo, hi = block if k else 0, firsts[k + 1] if k + 1 < len(firsts) else n
                d = np.frombuffer(data.as_buffer(), np.int64).reshape(width, -1)
                for i in range(lo, hi, 1 << 16):
                    part = d[:, i - lo : min(i + (1 << 16), hi) - lo].T if d.size else np.full((min(1 << 16, hi - i), width), _FAR)
                    values = pa.array(np.where(part < _FAR, part, -1).ravel())
                    yield pa.RecordBatch.from_arrays([pa.array(np.arange(i, i + len(part))), pa.FixedSizeListArray.from_arrays(values, width).cast(pa.list_(pa.int64()))], names=["vid", "dist"])

    return state.where("kind = 1").select("block", "a").repartition(len(firsts), "block").mapInArrow(rows, "vid long, dist array<long>"), rounds


def multi_sssp(g: Graph, sources: list[int], blocks: int | None = None) -> DataFrame:
    """(vid, dist array) over lengths, all sources in the same rounds."""
    return block_distances(g, sources, True, blocks)[0]


def ball(g: Graph, v: int, hops: int, tier: str = "auto") -> DataFrame:
    """(vid, dist) of the vertices within ``hops`` of ``v``."""
    return bfs(g, v, tier=tier, most=hops)


def default_delta(g: Graph) -> int:
    mean = g.edges.agg(F.avg("length")).first()[0] or 1
    return max(1, round(mean / max(1.0, 2 * g.m / max(g.n, 1))))


def sssp(g: Graph, source: int, delta: float | None = None, tier: str = "auto") -> DataFrame:
    """(vid, dist) by delta-stepping over integer lengths; the answer does not depend on ``delta``."""
    delta = default_delta(g) if delta is None else delta
    if local(g, tier, LOCAL_EDGES):
        d = Csr.of(g).sssp(source, delta)
        return _table(g.edges.sparkSession, {"vid": np.flatnonzero(d >= 0), "dist": d[d >= 0]})
    finite = np.isfinite(delta)
    bucket = F.floor(F.col("dist") / F.lit(float(delta))).cast("long") if finite else F.lit(0).cast("long")
    a = materialize(arcs(g.edges).select("src", "dst", "length").repartition("src"), "arcs")
    light, heavy = (a.where(F.col("length") <= delta), a.where(F.col("length") > delta)) if finite else (a, a.limit(0))
    far = F.lit(None).cast("long")
    state = materialize(g.vertices.select("vid", F.when(F.col("vid") == source, F.lit(0)).otherwise(far).cast("long").alias("dist"), F.lit(False).alias("settled"), F.lit(False).alias("now"), F.lit(False).alias("used")), "sssp")

    def relaxed(state: DataFrame, who: str, own: DataFrame) -> DataFrame:
        sent = state.where(who).select(F.col("vid").alias("src"), "dist").join(own, "src").groupBy(F.col("dst").alias("vid")).agg(F.min(F.col("dist") + F.col("length")).alias("new"))
        joined = state.join(sent, "vid", "left")
        return joined.withColumn("better", ~F.col("settled") & F.col("new").isNotNull() & (F.col("dist").isNull() | (F.col("new") < F.col("dist")))).withColumn("dist", F.when(F.col("better"), F.col("new")).otherwise(F.col("dist")))

    while True:
        k = state.where("not settled and dist is not null").agg(F.min(bucket)).first()[0]
        if k is None:
            break
        state = materialize(state.withColumn("now", ~F.col("settled") & F.coalesce(bucket == k, F.lit(False))).withColumn("used", F.col("now")), "sssp")
        while not state.where("now").isEmpty():
            state = relaxed(state, "now", light).withColumn("now", F.col("better") & (bucket == k))
            state = materialize(state.withColumn("used", F.col("used") | F.col("now")).select("vid", "dist", "settled", "now", "used"), "sssp")
        state = relaxed(state, "used", heavy).withColumn("settled", F.col("settled") | F.col("used"))
        state = materialize(state.select("vid", "dist", "settled", F.lit(False).alias("now"), F.lit(False).alias("used")), "sssp")
    return state.where("dist is not null").select("vid", "dist")


def bellman_ford(g: Graph, source: int, tier: str = "auto") -> DataFrame:
    """Plain relaxation rounds: delta-stepping with one bucket."""
    return sssp(g, source, float("inf"), tier)
