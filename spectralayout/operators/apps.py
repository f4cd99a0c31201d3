"""Uses of a layout: zoom, partitions, edge classes, coarsening, drawing."""

from __future__ import annotations

import itertools
import struct
import zlib

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..storage import materialize
from .layout import Layout, spectral
from .prep import Graph, arcs, build
from .traverse import ball


def zoom_edges(g: Graph, v: int, hops: int = 10) -> DataFrame:
    """The edges among the vertices within ``hops`` of ``v``: two semi-joins."""
    own = ball(g, v, hops)
    return g.edges.join(own.select(F.col("vid").alias("src")), "src", "left_semi").join(own.select(F.col("vid").alias("dst")), "dst", "left_semi").select("src", "dst", "length", "affinity")


def zoom(g: Graph, v: int, hops: int = 10, **options) -> tuple[Graph, Layout]:
    """A layout of the neighbourhood of ``v``; a ball is connected, so no component step."""
    inner = build(zoom_edges(g, v, hops).select("src", "dst", "length"), connected=True)
    return inner, spectral(inner, **options)


def coordinate_bisection(coords: DataFrame, levels: int = 2) -> DataFrame:
    """(vid, part): recursive halves along alternating axes, ties by id; the first half of an odd part is the larger.

    A half's end is found by counting: rows are sorted by range over all tasks and numbered within each, the counts of
    the tasks (a row each) give every part's offsets. No part, not even the first with all vertices, is one task.
    """
    out = coords.select("vid", "x", "y", F.lit(0).cast("long").alias("part"))
    for k in range(levels):
        axis = "xy"[k % 2]
        dealt = materialize(out.repartitionByRange("part", axis, "vid").withColumn("task", F.spark_partition_id()), "halves")
        counts = dealt.groupBy("task", "part").agg(F.count("*").alias("rows"))
        before = F.coalesce(F.sum("rows").over(Window.partitionBy("part").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        counts = counts.select("task", "part", before.alias("before"), F.sum("rows").over(Window.partitionBy("part")).alias("all"))
        place = F.row_number().over(Window.partitionBy("task", "part").orderBy(axis, "vid")) + F.col("before")
        half = (F.col("place") > F.ceil(F.col("all") / 2)).cast("long")
        out = dealt.join(F.broadcast(counts), ["task", "part"]).withColumn("place", place).select("vid", "x", "y", (F.col("part") * 2 + half).alias("part"))
    return out.select("vid", "part")


def sphere_partition(coords: DataFrame, parts: int = 4) -> DataFrame:
    """(vid, part): equal sectors around the drawing's centre, by angle, cut at exact ranks."""
    c = coords.agg(F.avg("x").alias("x"), F.avg("y").alias("y")).first()
    own = coords.select("vid", F.atan2(F.col("y") - c["y"], F.col("x") - c["x"]).alias("angle"))
    dealt = materialize(own.repartitionByRange("angle", "vid").withColumn("task", F.spark_partition_id()), "sectors")
    counts = dealt.groupBy("task").agg(F.count("*").alias("rows"))
    before = F.coalesce(F.sum("rows").over(Window.orderBy("task").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    total = coords.count()
    place = F.row_number().over(Window.partitionBy("task").orderBy("angle", "vid")) + F.col("before") - 1
    return dealt.join(F.broadcast(counts.select("task", before.alias("before"))), "task").select("vid", F.floor(place * parts / total).cast("long").alias("part"))


def edge_classes(g: Graph, labels: DataFrame) -> DataFrame:
    """(src, dst, inside): whether both ends share a label (vid, part)."""
    a, b = labels.select(F.col("vid").alias("src"), F.col("part").alias("p")), labels.select(F.col("vid").alias("dst"), F.col("part").alias("q"))
    return g.edges.join(a, "src").join(b, "dst").select("src", "dst", (F.col("p") == F.col("q")).alias("inside"))


def cut_size(g: Graph, labels: DataFrame) -> DataFrame:
    return edge_classes(g, labels).agg(F.sum(F.when(F.col("inside"), 0).otherwise(1)).cast("long").alias("cut"), F.sum(F.when(F.col("inside"), 1).otherwise(0)).cast("long").alias("inner"))


def move_gains(g: Graph, labels: DataFrame) -> DataFrame:
    """(vid, part, gain): edges to other parts minus edges within, the gain of a move in Kernighan-Lin refinement."""
    a, b = labels.select(F.col("vid").alias("src"), F.col("part").alias("p")), labels.select(F.col("vid").alias("dst"), F.col("part").alias("q"))
    return arcs(g.edges).join(b, "dst").join(a, "src").groupBy(F.col("src").alias("vid"), F.col("p").alias("part")).agg(F.sum(F.when(F.col("p") != F.col("q"), 1).otherwise(-1)).cast("long").alias("gain"))


def refine_partition(g: Graph, labels: DataFrame, rounds: int | None = None) -> DataFrame:
    """Rounds of paired moves between parts 0 and 1: the best of each side swap while their gains add up to more than 0.

    Only vertices without a better neighbour move, so that a round never undoes its own gain. Rounds go on until no
    pair is left (each pair lessens the cut, so they end), or for ``rounds`` of them.
    """
    for _ in itertools.count() if rounds is None else range(rounds):
        gains = move_gains(g, labels)
        near = arcs(g.edges).join(gains.select(F.col("vid").alias("dst"), F.col("gain").alias("other")), "dst").groupBy(F.col("src").alias("vid")).agg(F.max(F.struct("other", (-F.col("dst")).alias("k"))).alias("best"))
        free = gains.join(near, "vid").where((F.col("gain") > 0) & (F.struct(F.col("gain").alias("other"), (-F.col("vid")).alias("k")) > F.col("best")))
        rank = F.row_number().over(Window.partitionBy("part").orderBy(F.desc("gain"), "vid"))
        ranked = materialize(free.select("vid", "part", "gain").withColumn("rank", rank), "ranked")
        both = ranked.groupBy("rank").agg(F.count("*").alias("sides")).where("sides = 2")
        if both.isEmpty():
            break
        moved = ranked.join(both, "rank").select("vid", F.lit(True).alias("moved"))
        labels = materialize(labels.join(moved, "vid", "left").select("vid", F.when(F.col("moved"), 1 - F.col("part")).otherwise(F.col("part")).alias("part")), "labels")
    return labels


def matching(g: Graph) -> DataFrame:
    """(src, dst): edges that are the heaviest of both ends (ties by ids): one round of mutual-best matching for coarsening."""
    best = arcs(g.edges).groupBy("src").agg(F.max(F.struct("affinity", (-F.least("src", "dst")).alias("a"), (-F.greatest("src", "dst")).alias("b"))).alias("e"))
    own = best.select("src", (-F.col("e.a")).alias("u"), (-F.col("e.b")).alias("v"))
    return own.groupBy("u", "v").count().where("count = 2").select(F.col("u").alias("src"), F.col("v").alias("dst"))


def _drawn(g: Graph, coords: DataFrame, size: int) -> DataFrame:
    """(src, dst, px, py): the raster cells of each straight edge."""
    r = coords.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    w, h = (r[1] - r[0]) or 1.0, (r[3] - r[2]) or 1.0
    at = coords.select("vid", F.floor((F.col("x") - r[0]) / w * (size - 1) + 0.5).alias("px"), F.floor((F.col("y") - r[2]) / h * (size - 1) + 0.5).alias("py"))
    a, b = at.withColumnsRenamed({"vid": "src", "px": "x0", "py": "y0"}), at.withColumnsRenamed({"vid": "dst", "px": "x1", "py": "y1"})
    e = g.edges.select("src", "dst").join(a, "src").join(b, "dst")
    steps = F.greatest(F.abs(F.col("x1") - F.col("x0")), F.abs(F.col("y1") - F.col("y0")), F.lit(1))
    e = e.withColumn("steps", steps).withColumn("k", F.explode(F.sequence(F.lit(0).cast("long"), "steps")))
    px, py = (F.floor(F.col(f"{c}0") + (F.col(f"{c}1") - F.col(f"{c}0")) * F.col("k") / F.col("steps") + 0.5).cast("int") for c in "xy")
    return e.select("src", "dst", px.alias("px"), py.alias("py"))


def pixels(g: Graph, coords: DataFrame, size: int = 256) -> DataFrame:
    """(px, py, n): straight edges drawn on a ``size`` x ``size`` raster and counted per pixel, all on executors."""
    return _drawn(g, coords, size).groupBy("px", "py").agg(F.count("*").alias("n"))


def class_pixels(g: Graph, coords: DataFrame, labels: DataFrame, size: int = 256) -> DataFrame:
    """(px, py, inside, n): the same, edges within a part of (vid, part) apart from those between parts."""
    a, b = labels.select(F.col("vid").alias("src"), F.col("part").alias("p")), labels.select(F.col("vid").alias("dst"), F.col("part").alias("q"))
    return _drawn(g, coords, size).join(a, "src").join(b, "dst").groupBy("px", "py", (F.col("p") == F.col("q")).alias("inside")).agg(F.count("*").alias("n"))


def _file(img: np.ndarray, kind: int) -> bytes:
    def chunk(name: bytes, data: bytes) -> bytes:
        return struct.pack(">I", len(data)) + name + data + struct.pack(">I", zlib.crc32(name + data))

    rows = b"".join(b"\0" + line.tobytes() for line in img)
    return b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", struct.pack(">IIBBBBB", img.shape[1], img.shape[0], 8, kind, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(rows, 9)) + chunk(b"IEND", b"")


def png(raster: DataFrame, size: int = 256) -> bytes:
    """A grey PNG of at most size squared raster rows."""
    img = np.full((size, size), 255, np.uint8)
    for r in raster.collect():
        img[size - 1 - r["py"], r["px"]] = max(0, 160 - 30 * min(int(r["n"]), 5))
    return _file(img, 0)


def colour_png(raster: DataFrame, size: int = 256, within: tuple[int, int, int] = (60, 60, 60), between: tuple[int, int, int] = (210, 40, 40)) -> bytes:
    """A coloured PNG of (px, py, inside, n): edges between parts lie over those within."""
    img = np.full((size, size, 3), 255, np.uint8)
    for r in sorted(raster.collect(), key=lambda r: not r["inside"]):
        img[size - 1 - r["py"], r["px"]] = within if r["inside"] else between
    return _file(img, 2)
