"""Connected components: alternating star contraction, plain label spreading, and trees per task before the stars."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..skew import salted_join
from ..storage import materialize, release


def star_components(edges: DataFrame, a: str = "src", b: str = "dst", most_rounds: int = 60) -> DataFrame:
    """(vid, comp) for every vertex of ``edges``; comp is the smallest id of its component.

    Each round is two joins against per-vertex minima, never a collected
    neighbour list, and a hub's rows are salted, so that the centre of a large
    component is no task of its own; the number of rounds is logarithmic in the
    largest component, and a call that has not settled after ``most_rounds``
    raises. Loops and nulls are ignored; an empty edge table gives an empty result.
    """
    e = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct()
    e = materialize(e, "star")
    state = None
    for _ in range(most_rounds):
        both = e.select(F.inline(F.array(F.struct(F.col("u").alias("x"), F.col("v").alias("y")), F.struct(F.col("v").alias("x"), F.col("u").alias("y")))))
        low = both.groupBy("x").agg(F.least(F.min("y"), F.col("x")).alias("m"), F.count("*").alias("rows"))
        large = salted_join(both.where("y > x"), low.select("x", "m"), "x", "y", counts=low).select(F.col("y").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.inline(F.array(F.struct(F.greatest("v", "m").alias("u"), F.least("v", "m").alias("v")), F.struct("u", F.col("m").alias("v"))))).where("u <> v").distinct()
        old, e = e, materialize(small, "star")
        release(old)
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state = now
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    stars = e.groupBy("u").agg(F.min("v").alias("comp")).withColumnRenamed("u", "vid")
    centres = e.select(F.col("v").alias("vid"), F.col("v").alias("comp")).distinct()
    return stars.unionByName(centres)


def label_components(edges: DataFrame, a: str = "src", b: str = "dst", most_rounds: int = 10_000) -> DataFrame:
    """The same by spreading the least label along arcs: as many rounds as the longest shortest path, each linear. Only
    labels that fell send in the next round. The simple form to compare ``star_components`` with."""
    e = materialize(edges.select(F.inline(F.array(F.struct(F.col(a).alias("x"), F.col(b).alias("y")), F.struct(F.col(b).alias("x"), F.col(a).alias("y"))))).where("x <> y").distinct(), "arcs")
    state = materialize(e.groupBy(F.col("x").alias("vid")).agg(F.least(F.min("y"), F.col("x")).alias("comp")).withColumn("new", F.lit(True)), "labels")
    for _ in range(most_rounds):
        sent = e.join(state.where("new").select(F.col("vid").alias("y"), "comp"), "y").groupBy(F.col("x").alias("vid")).agg(F.min("comp").alias("got"))
        old, state = state, materialize(state.drop("new").join(sent, "vid", "left").select("vid", F.least("comp", "got").alias("comp"), F.coalesce(F.col("got") < F.col("comp"), F.lit(False)).alias("new")), "labels")
        release(old)
        if state.where("new").isEmpty():
            return state.select("vid", "comp")
    raise RuntimeError(f"components did not settle in {most_rounds} rounds")


def _forest(batches):
    """One spanning forest of each Arrow batch of integer edges: (vertex, least vertex of its tree)."""
    for batch in batches:
        ids, at = np.unique(np.concatenate([batch.column(0).to_numpy(), batch.column(1).to_numpy()]), return_inverse=True)
        u, v = np.split(at, 2)
        low = np.arange(len(ids))
        while True:  # pointer jumping: hook each root on the least neighbouring root, then shorten paths
            x, y = low[u], low[v]
            open_ = x != y
            if not open_.any():
                break
            np.minimum.at(low, np.maximum(x, y)[open_], np.minimum(x, y)[open_])
            while (low[low] != low).any():
                low = low[low]
        other = np.flatnonzero(low != np.arange(len(ids)))
        yield pa.RecordBatch.from_arrays([pa.array(ids[other]), pa.array(ids[low[other]])], names=["src", "dst"])


def two_phase_components(edges: DataFrame, a: str = "src", b: str = "dst") -> DataFrame:
    """Integer edges first shrink to one forest a batch in every task (no shuffle), stars join the forests."""
    e = edges.select(F.col(a).cast("long").alias("src"), F.col(b).cast("long").alias("dst")).where("src <> dst")
    return star_components(e.mapInArrow(_forest, "src long, dst long"))


def components(edges: DataFrame, method: str = "star", a: str = "src", b: str = "dst") -> DataFrame:
    """(vid, comp) by ``star``, ``minlabel`` or ``two_phase``; all give the same rows."""
    return {"star": star_components, "minlabel": label_components, "two_phase": two_phase_components}[method](edges, a, b)
