"""From raw edge tables to a connected simple graph with dense ids."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..storage import materialize, release
from .components import star_components


@dataclass(frozen=True)
class Graph:
    """``edges`` (src < dst, unique, dense ids, columns length and affinity), ``vertices`` (vid, orig, deg)."""

    edges: DataFrame
    vertices: DataFrame
    n: int
    m: int

    @property
    def arcs(self) -> DataFrame:
        return arcs(self.edges)


class PackedGraph(Graph):
    """A graph that was packed from its pairs; ``edges`` is worked out and written when it is first read. ``unit``: all lengths are 1."""

    def __init__(self, rows: DataFrame, vertices: DataFrame, n: int, m: int, work_out, unit: bool):
        for k, v in {"_packed": rows, "vertices": vertices, "n": n, "m": m, "_work_out": work_out, "unit": unit}.items():
            object.__setattr__(self, k, v)

    @cached_property
    def edges(self) -> DataFrame:
        return materialize(self._work_out(), "edges")


def drop_loops(e: DataFrame) -> DataFrame:
    return e.where("src <> dst")


def undirect(e: DataFrame) -> DataFrame:
    return e.withColumns({"src": F.least("src", "dst"), "dst": F.greatest("src", "dst")})


def dedupe(e: DataFrame) -> DataFrame:
    """One row per pair: the least length, the sum of affinities (1 each where there is none)."""
    length = F.col("length") if "length" in e.columns else F.lit(1).cast("long")
    affinity = F.col("affinity") if "affinity" in e.columns else F.lit(1).cast("long")
    kept = e.select("src", "dst", length.alias("length"), affinity.alias("affinity"))
    weighted = "affinity" in e.columns
    return kept.groupBy("src", "dst").agg(F.min("length").alias("length"), (F.sum("affinity") if weighted else F.max("affinity")).alias("affinity"))


def arcs(e: DataFrame) -> DataFrame:
    """Both directions of every edge, from one scan."""
    more = [c for c in e.columns if c not in ("src", "dst")]
    there, back = F.struct("src", "dst", *more), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"), *more)
    return e.select(F.inline(F.array(there, back)))


def simple_edges(raw: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """Loops and parallel edges removed, directions ignored; null keys and lengths below 1 are errors."""
    e = raw.withColumnsRenamed({src: "src", dst: "dst"})
    bad = F.col("src").isNull() | F.col("dst").isNull()
    if "length" in e.columns:
        bad = bad | F.coalesce(F.col("length") <= 0, F.lit(True))
    # one condition with the loop filter: a comparison with null would drop the row before any later check sees it
    e = e.where(F.when(bad, F.raise_error("null key or length below 1").cast("boolean")).otherwise(F.col("src") != F.col("dst")))
    return dedupe(undirect(e))


def relabel(e: DataFrame, order: str = "orig") -> tuple[DataFrame, DataFrame]:
    """Dense ids 0..n-1 in key order: a range sort, counts per partition and an offset, never one global window.

    Returns (edges under new ids, vertices (vid, orig)). ``order`` may be any
    SQL expression over ``orig``, for example a hash for a random renumbering.
    """
    keys = e.select(F.explode(F.array("src", "dst")).alias("orig")).distinct().withColumn("__o", F.expr(order))
    dealt = materialize(keys.repartitionByRange(F.col("__o"), F.col("orig")).withColumn("part", F.spark_partition_id()), "keys")
    counts = dealt.groupBy("part").count().withColumn("before", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    rank = F.row_number().over(Window.partitionBy("part").orderBy("__o", "orig")) - 1
    ids = dealt.withColumn("r", rank).join(F.broadcast(counts.select("part", "before")), "part").select((F.col("r") + F.col("before")).cast("long").alias("vid"), "orig")
    ids = materialize(ids, "ids")
    out = e.join(ids.select(F.col("orig").alias("src"), F.col("vid").alias("s")), "src").join(ids.select(F.col("orig").alias("dst"), F.col("vid").alias("d")), "dst")
    more = [c for c in e.columns if c not in ("src", "dst")]
    return out.select(F.least("s", "d").alias("src"), F.greatest("s", "d").alias("dst"), *more), ids


#: Range of integer keys up to which a bitmap of the keys (8 MB, broadcast) ranks them; wider ranges and other keys are sorted.
SPAN = 1 << 26
_BLOCK = 1 << 16


@dataclass(frozen=True)
class Keys:
    """The integer keys in use as bits from ``lo`` on, with the number of keys before each byte."""

    lo: int
    bits: np.ndarray
    before: np.ndarray

    @classmethod
    def of(cls, lo: int, bits: np.ndarray) -> Keys:
        before = np.zeros(len(bits) + 1, np.int64)
        np.cumsum(np.bitwise_count(bits), out=before[1:])
        return cls(lo, bits, before)

    def rank(self, key: np.ndarray) -> np.ndarray:
        """The dense ids of keys in use."""
        byte, bit = (key - self.lo) >> 3, ((key - self.lo) & 7).astype(np.uint8)
        return self.before[byte] + np.bitwise_count(self.bits[byte] >> (7 - bit)) - 1

    def keys(self, first: int, last: int) -> np.ndarray:
        """The keys of the ids from ``first`` to ``last``, which is not one of them."""
        at, end = (int(x) for x in (np.searchsorted(self.before, first, "right") - 1, np.searchsorted(self.before, last, "left")))
        skip = first - int(self.before[at])
        return self.lo + 8 * at + np.flatnonzero(np.unpackbits(self.bits[at:end]))[skip : skip + last - first]


def integer_keys(e: DataFrame) -> Keys | None:
    """Which keys the edges use, if they are integers of a range that a bitmap holds."""
    if any(e.schema[c].dataType.typeName() not in ("byte", "short", "integer", "long") for c in ("src", "dst")):
        return None
    lo, hi = e.agg(F.least(F.min("src"), F.min("dst")).cast("long"), F.greatest(F.max("src"), F.max("dst")).cast("long")).first()
    if lo is None or hi - lo >= SPAN:
        return None
    width = -(-(hi - lo + 1) // _BLOCK) * _BLOCK

    def used(batches):
        mask = np.zeros(width, bool)
        for batch in batches:
            for c in range(2):
                mask[batch.column(c).to_numpy().astype(np.int64) - lo] = True
        for at in range(0, width, _BLOCK):
            if mask[at : at + _BLOCK].any():
                yield pa.RecordBatch.from_arrays([pa.array([at]), pa.array([np.packbits(mask[at : at + _BLOCK]).tobytes()])], names=["at", "bits"])

    def both(table: pa.Table) -> pa.Table:
        own = np.bitwise_or.reduce([np.frombuffer(x.as_buffer(), np.uint8) for x in table.column("bits")])
        return pa.table({"at": table.column("at")[:1], "bits": pa.array([own.tobytes()])})

    bits = np.zeros(width // 8, np.uint8)
    for at, own in e.select("src", "dst").mapInArrow(used, "at long, bits binary").groupBy("at").applyInArrow(both, "at long, bits binary").collect():  # a bit a key of the range
        bits[at // 8 : (at + _BLOCK) // 8] = np.frombuffer(own, np.uint8)
    return Keys.of(lo, bits)


def ranked(e: DataFrame, keys: Keys) -> DataFrame:
    """The edges under the keys' ranks: each task looks them up, without a shuffle."""
    bc, more = e.sparkSession.sparkContext.broadcast((keys.lo, keys.bits)), [c for c in e.columns if c not in ("src", "dst")]

    def run(batches):
        own = Keys.of(*bc.value)
        for batch in batches:
            s, d = (own.rank(batch.column(c).to_numpy().astype(np.int64)) for c in range(2))
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(s, d)), pa.array(np.maximum(s, d)), *(batch.column(c + 2) for c in range(len(more)))], names=["src", "dst", *more])

    schema = ", ".join(["src long", "dst long", *(f"{c} {e.schema[c].dataType.simpleString()}" for c in more)])
    return e.select("src", "dst", *more).mapInArrow(run, schema)


def named(keys: Keys, runs: DataFrame) -> DataFrame:
    """(vid, deg, orig) of the runs (first, deg) of a packed graph."""
    bc = runs.sparkSession.sparkContext.broadcast((keys.lo, keys.bits))

    def run(batches):
        own = Keys.of(*bc.value)
        for batch in batches:
            for first, deg in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                deg = np.frombuffer(deg.as_buffer(), np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(first + np.arange(len(deg))), pa.array(deg.astype(np.int64)), pa.array(own.keys(first, first + len(deg)))], names=["vid", "deg", "orig"])

    return runs.select("first", "deg").mapInArrow(run, "vid long, deg long, orig long")


def largest_component(e: DataFrame) -> DataFrame:
    """The edges of the component with most vertices; ties go to the component of the smallest id."""
    comp = materialize(star_components(e), "components")
    top = comp.groupBy("comp").count().orderBy(F.desc("count"), "comp").limit(1)
    own = comp.join(F.broadcast(top.select("comp")), "comp").select(F.col("vid").alias("src"))
    return e.join(own, "src", "left_semi")


def degrees(e: DataFrame, weighted: bool = False) -> DataFrame:
    """(vid, deg): neighbours, or the sum of affinities."""
    return arcs(e).groupBy(F.col("src").alias("vid")).agg((F.sum("affinity") if weighted else F.count("*")).alias("deg"))


def build(raw: DataFrame, src: str = "src", dst: str = "dst", connected: bool = False, order: str = "orig", weighted: bool = False) -> Graph:
    """Clean, keep the largest component (skipped for ``connected`` input) and renumber in key order."""
    if connected and order == "orig" and not weighted and hasattr(raw, "_pairs") and (g := _packed_graph(raw, src, dst)):
        return g
    e = simple = materialize(simple_edges(raw, src, dst), "simple")  # else keys, their ranges and both joins would each work the edges out anew
    if not connected:
        ids_, names = relabel(e)
        e = materialize(ids_, "simple")
        e = largest_component(e).withColumnsRenamed({"src": "s", "dst": "d"})
        back = names.withColumnRenamed("vid", "k")
        e = e.join(back.select(F.col("k").alias("s"), F.col("orig").alias("src")), "s").join(back.select(F.col("k").alias("d"), F.col("orig").alias("dst")), "d").drop("s", "d")
    keys = integer_keys(e) if connected and order == "orig" and not weighted and e.schema["src"].dataType.typeName() == "long" else None
    if keys is not None and (g := _ranked_graph(e, keys)):
        release(simple)
        return g
    e, ids = relabel(e, order)
    e = materialize(e, "edges")
    if connected:
        release(simple)
    v = materialize(degrees(e, weighted).join(ids, "vid"), "vertices")
    n, m = v.count(), e.count()
    return Graph(e, v, n, m)


def _packed_graph(raw: DataFrame, src: str, dst: str) -> Graph | None:
    """The graph packed from its pairs under the keys' ranks: one shuffle of numbers, which also drops repeated pairs.

    None for keys that are not ranked by a bitmap, and for a graph that a process holds.
    """
    from . import packed

    pairs, most = raw._pairs
    if any(pairs.schema[c].dataType.typeName() != "long" for c in (src, dst)) or most() <= packed.LEAST_EDGES:
        return None
    pairs = pairs.withColumnsRenamed({src: "src", dst: "dst"})
    bad = F.col("src").isNull() | F.col("dst").isNull()
    pairs = materialize(pairs.where(F.when(bad, F.raise_error("null key or length below 1").cast("boolean")).otherwise(F.col("src") != F.col("dst"))), "pairs")
    keys = integer_keys(pairs)
    rows = packed.pair_runs(pairs, keys) if keys is not None else None
    release(pairs)
    if rows is None:
        return None
    v = materialize(named(keys, rows), "vertices")
    n, m = v.agg(F.count("*"), F.sum("deg")).first()
    if m // 2 <= packed.LEAST_EDGES:
        release(rows)
        release(v)
        return None
    more = "length" in raw.columns
    return PackedGraph(rows, v, n, m // 2, lambda: ranked(simple_edges(raw, src, dst), keys) if more else packed.pairs_of(rows), not more)


def _ranked_graph(simple: DataFrame, keys: Keys) -> Graph | None:
    """The graph under the keys' ranks, with the degrees of its packed arcs; None for one that a process holds or that does not fit a task."""
    from . import packed

    m = simple.count()
    if m <= packed.LEAST_EDGES or m > packed.TASK_EDGES:
        return None
    e = materialize(ranked(simple, keys), "edges")
    runs = packed.runs(e, m)
    v = materialize(named(keys, runs), "vertices")
    g = Graph(e, v, int(keys.before[-1]), m)
    object.__setattr__(g, "_packed", runs)
    return g


def validate(g: Graph) -> Graph:
    """``g`` itself if it is what all operators assume: dense ids, canonical unique edges, positive lengths, one component; else an error."""
    e = g.edges
    bad = e.where("src >= dst or src < 0 or length < 1 or src is null or dst is null").count()
    pairs = e.select("src", "dst").distinct().count()
    lo, hi, n = g.vertices.agg(F.min("vid"), F.max("vid"), F.countDistinct("vid")).first()
    ends = arcs(e).select("src").distinct()
    stray = ends.join(g.vertices, ends.src == g.vertices.vid, "left_anti").count()
    parts = star_components(e).select("comp").distinct().count()
    faults = {"edges that are no canonical pairs or have lengths below 1": bad, "repeated edges": g.m - pairs, "ids that are not dense": int(n != g.n or g.n > 0 and (lo != 0 or hi != g.n - 1)), "ends without a vertex": stray, "further components": max(0, parts - 1)}
    if any(faults.values()):
        raise ValueError(", ".join(f"{v} {k}" for k, v in faults.items() if v))
    return g


def gaps(e: DataFrame) -> DataFrame:
    """Differences of consecutive sorted neighbours; deg - 1 rows a vertex, 2m - n in all."""
    w = Window.partitionBy("src").orderBy("dst")
    return arcs(e).select("src", (F.col("dst") - F.lag("dst").over(w)).alias("gap")).where("gap is not null")


def fibonacci_edges(most: int) -> list[int]:
    out = [0, 1]
    a, b = 1, 2
    while out[-1] <= most:
        out.append(b)
        a, b = b, a + b
    return out


def gap_histogram(e: DataFrame) -> DataFrame:
    """(lo, hi, cnt) over bins [lo, hi) with Fibonacci bounds; the bin is found by arithmetic on a literal table of some ninety bounds."""
    g = gaps(e).groupBy("gap").agg(F.count("*").alias("c"))
    bounds = fibonacci_edges(1 << 62)
    bins = e.sparkSession.createDataFrame(list(zip(bounds[:-1], bounds[1:], strict=True)), "lo long, hi long")
    return g.join(F.broadcast(bins), (F.col("gap") >= F.col("lo")) & (F.col("gap") < F.col("hi"))).groupBy("lo", "hi").agg(F.sum("c").alias("cnt"))
