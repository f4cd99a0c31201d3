"""Experiments and further forms: traversals in blocks and steps, vector forms, drawings, streams."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import apps, baselines, components, layout, moments, packed, pivots, prep, quality, refine, traverse, vectors
from ..sources import fixtures
from ..storage import shared_folder
from ..streaming import edges as streams
from . import more
from .catalog import ORACLES as _CATALOG
from .catalog import _bfs, _dense, _dist3, _graph, _mesh, _mesh_parts, _pixels_sql, _reach, _sssp, _three

FIVE = ("order_part", "customer_supplier", "event_grid", "part_supplier", "geo_tree")

# ---- traversal ------------------------------------------------------------


def _rooted(found):
    """The source's parent as -1."""
    return found.select("vid", "dist", F.coalesce("parent", F.lit(-1)).alias("parent"))


def bfs_parents(spark, d):
    return _rooted(traverse.bfs_steps(_graph(spark, d, "order_part"), 0)[0])


def bfs_bottom_up_superstep(spark, d):
    return _rooted(traverse.bfs_steps(_graph(spark, d, "customer_supplier"), 0, "bottom_up")[0])


def local_parents(spark, d):
    g = _graph(spark, d, "order_part")
    return _rooted(traverse.parents(g, traverse.bfs(g, 0)))


def traversal_steps(spark, d):
    """Vertices reached and arcs looked at by level, top-down and bottom-up, on the graph of few levels."""
    g, rows = _graph(spark, d, "customer_supplier"), []
    for way in ("top_down", "bottom_up"):
        rows += [(way, level, count, looked) for level, _, count, looked in traverse.bfs_steps(g, 0, way)[1]]
    return spark.createDataFrame(rows, "way string, level long, reached long, arcs long")


def block_bfs(spark, d):
    """The mesh's levels, some hundred of them, in a few rounds over eight blocks."""
    dist, _ = traverse.block_distances(_graph(spark, d, "event_grid"), [0, 77], blocks=8)
    return dist.select("vid", F.col("dist")[0].alias("d0"), F.col("dist")[1].alias("d1"))


def block_path(spark, d):
    dist, _ = traverse.block_distances(_graph(spark, d, "event_path"), [0], blocks=8)
    return dist.select("vid", F.col("dist")[0].alias("dist"))


def multi_sssp(spark, d):
    dist = traverse.multi_sssp(_graph(spark, d, "event_grid"), [0, 77], blocks=8)
    return dist.select("vid", F.col("dist")[0].alias("dist"))


def sssp_unit(spark, d):
    """Lengths of 1 give levels."""
    g = _graph(spark, d, "event_grid")
    unit = prep.Graph(g.edges.withColumn("length", F.lit(1).cast("long")), g.vertices, g.n, g.m)
    return traverse.sssp(unit, 0, 1)


def bfs_per_task(spark, d):
    return traverse.bfs_per_task(_graph(spark, d, "order_part"), [0, 1, 6])


def components_form(method):
    def run(spark, d):
        e, names = prep.relabel(prep.simple_edges(fixtures.page_links(spark, d)))
        own = components.components(e, method).join(names.withColumnRenamed("orig", "key"), "vid")
        return own.join(names.select(F.col("vid").alias("comp"), F.col("orig").alias("component")), "comp").select("key", "component")

    return run


def traversal_counts(spark, d):
    """Levels and vertices by level from vertex 0 of five graphs: what a traversal's time depends on."""
    out = []
    for name in FIVE:
        dist = traverse.bfs(_graph(spark, d, name), 0)
        out.append(dist.groupBy("dist").agg(F.count("*").alias("n")).agg(F.lit(name).alias("graph"), F.max("dist").alias("levels"), F.max("n").alias("widest")))
    return reduce(DataFrame.unionByName, out)


# ---- products and vector forms ---------------------------------------------


def _long(df):
    return df.select("vid", F.posexplode("p").alias("k", "p")).select("vid", F.col("k").cast("long").alias("k"), F.col("p").cast("long").alias("p"))


def laplacian_block(spark, d):
    g, dist = _dist3(spark, d)
    return _long(moments.laplacian_block(g.edges, dist))


def laplacian_columns(spark, d):
    g, dist = _dist3(spark, d)
    return _long(moments.laplacian_columns(g.edges, dist))


def laplacian_explicit(spark, d):
    g, dist = _dist3(spark, d)
    return _long(baselines.explicit_product(g, dist, "dist"))


def small_product(spark, d):
    g, dist = _dist3(spark, d)
    out = moments.small_product(dist, moments.laplacian_block(g.edges, dist))
    return out.select("i", "j", F.round("value").cast("long").alias("value"))


def _s2(run, digits=9):
    """On order_part's first two vertices, where the small problem has a closed form."""
    def query(spark, d):
        out = run(_graph(spark, d, "order_part")).coords
        return out.select("vid", F.round("x", digits).alias("x"), F.round("y", digits).alias("y"))

    return query


def pivot_mds_path_s2(spark, d):
    """Both ends of the long path: squares of distances whose products leave 64 bits at larger scales."""
    g = _graph(spark, d, "event_path")
    out = layout.pivot_mds(g, 2, "given", given=[0, g.n - 1]).coords
    return out.select("vid", F.round("x", 3).alias("x"))


def spectral_superstep(spark, d):
    return layout.spectral(_graph(spark, d, "order_part"), 6, tier="superstep").coords


def spectral_blocks(spark, d):
    return layout.spectral(_graph(spark, d, "holed_grid"), 6, "uniform", tier="blocks").coords


def vector_forms(spark, d):
    """Kept columns and eigenvalues of the vector form by each orthogonalisation and product, beside the form over moments."""
    g, rows = _graph(spark, d, "customer_supplier"), []
    if packed.fits(g) and packed.plain(g) and vectors.unit_lengths(g):  # beyond the driver, a join of the edges with all columns would be written for each form
        r = layout.spectral(g, 6)
        ways = {"mgs": ("mgs", False, "block"), "cgs": ("cgs", False, "block"), "cgs twice": ("cgs", True, "block"), "explicit matrix": ("mgs", False, "explicit"), "earlier form": ("mgs", False, "columns"), "coupled": None}
        rows = [("moments", len(r.kept), *map(float, r.eigenvalues)), *((name, kept, *values) for name, _, kept, values, _ in vectors.forms(g, (6,), ways))]
        return spark.createDataFrame(rows, "form string, kept int, mu1 double, mu2 double")
    for name, run in (
        ("moments", lambda: layout.spectral(g, 6)), ("mgs", lambda: baselines.vector_spectral(g, 6)), ("cgs", lambda: baselines.vector_spectral(g, 6, how="cgs")), ("cgs twice", lambda: baselines.vector_spectral(g, 6, how="cgs", again=True)),
        ("explicit matrix", lambda: baselines.vector_spectral(g, 6, product="explicit")), ("earlier form", lambda: baselines.earlier_parallel_form(g, 6)), ("coupled", lambda: baselines.coupled_spectral(g, 6)),
    ):
        r = run()
        rows.append((name, len(r.kept), *map(float, r.eigenvalues)))
    return spark.createDataFrame(rows, "form string, kept int, mu1 double, mu2 double")


def substep_seconds(spark, d):
    """Seconds of every step of the vector form on two graphs: what the reference's breakdowns show."""
    rows = []
    for n in ("customer_supplier", "holed_grid"):
        g = _graph(spark, d, n)
        if packed.fits(g) and packed.plain(g):
            rows += [(n, s, k, v) for _, s, _, _, seconds in vectors.forms(g, (5, 10), {"cgs": ("cgs", False, "block")}) for k, v in seconds.items()]
        else:
            rows += [(n, s, k, float(v)) for s in (5, 10) for k, v in baselines.vector_spectral(g, s, how="cgs").seconds.items()]
    return spark.createDataFrame(rows, "graph string, s int, step string, seconds double")


# ---- measures ----------------------------------------------------------------


def rayleigh_grid(spark, d):
    """Rayleigh quotients of the mesh's own rows and columns."""
    g, coords, _ = _mesh_parts(spark, d)
    return refine.rayleigh(g, coords).select(F.round("rq_x", 12).alias("rq_x"), F.round("rq_y", 12).alias("rq_y"))


def residual_grid(spark, d):
    g, coords, _ = _mesh_parts(spark, d)
    return quality.residual(g, coords).select(F.round("res_x", 9).alias("res_x"), F.round("res_y", 9).alias("res_y"))


def stress_grid(spark, d):
    g, coords, _ = _mesh_parts(spark, d)
    dist, own = pivots.distances(g, "given", given=[0, 77])
    return quality.pair_stress(g, coords, dist, own).select(F.round("stress", 9).alias("stress"), "pairs")


# ---- drawings ---------------------------------------------------------------


def partition_pixels(spark, d):
    """The mesh drawn with its cut edges apart: the colours of a partition's drawing."""
    g, coords, parts = _mesh_parts(spark, d)
    return apps.class_pixels(g, coords, parts, 64)


def _variants(spark, d):
    g = _graph(spark, d, "holed_grid")
    r = layout.spectral(g, 10)
    yield "spectral", g, r.coords
    yield "uniform pivots", g, layout.spectral(g, 10, "uniform").coords
    yield "pca", g, layout.pca_pivot(g, 10, found=(r.dist, r.pivots)).coords
    yield "pivot mds", g, layout.pivot_mds(g, 10, found=(r.dist, r.pivots)).coords
    yield "eigensolver", g, refine.lobpcg(g, r.coords, 5)[0]


def drawings(spark, d):
    """A PNG of the holed mesh for each layout, and one of the partition's colours."""
    rows = [(name, bytearray(apps.png(apps.pixels(g, c, 128), 128))) for name, g, c in _variants(spark, d)]
    rows.append(("partition", bytearray(apps.colour_png(partition_pixels(spark, d), 64))))
    return spark.createDataFrame(rows, "variant string, png binary")


def layout_holes(spark, d):
    """Blocks of empty cells inside each drawing of the mesh with four holes."""
    return spark.createDataFrame([(n, quality.hole_count(c, 30)) for n, _, c in _variants(spark, d)], "variant string, holes long")


# ---- streams ------------------------------------------------------------------


def _streamed(spark, d, transform, mode="append"):
    """What a stream over the events writes until it has read all of them."""
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    schema = spark.read.parquet(f"{d}/events.parquet").schema
    events = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d).withColumn("ts", F.col("ts").cast("timestamp"))
    out = streams.run_to_table(transform(events), folder, mode)
    return out.withColumn("start", F.col("start").cast("timestamp_ntz")) if "start" in out.columns else out


def stream_window_degrees(spark, d):
    return _streamed(spark, d, streams.window_degrees)


def stream_sliding_degrees(spark, d):
    return _streamed(spark, d, lambda e: streams.sliding_degrees(e, "2 hours", "1 hour"))


def stream_session_degrees(spark, d):
    return _streamed(spark, d, streams.session_degrees)


def stream_running_degrees(spark, d):
    out = _streamed(spark, d, streams.running_degrees, "update")
    return out.groupBy("vid").agg(F.max("deg").alias("deg"))


QUERIES = {f.__name__: f for f in (bfs_parents, bfs_bottom_up_superstep, local_parents, traversal_steps, block_bfs, block_path, multi_sssp, sssp_unit, bfs_per_task, traversal_counts, laplacian_block, laplacian_columns, laplacian_explicit, small_product, pivot_mds_path_s2, spectral_superstep, spectral_blocks, vector_forms, substep_seconds, rayleigh_grid, residual_grid, stress_grid, partition_pixels, drawings, layout_holes, stream_window_degrees, stream_sliding_degrees, stream_session_degrees, stream_running_degrees)}
QUERIES |= {
    "components_minlabel": components_form("minlabel"), "components_two_phase": components_form("two_phase"),
    "spectral_superstep_s2": _s2(lambda g: layout.spectral(g, 2, "given", given=[0, 1], tier="superstep")), "spectral_blocks_s2": _s2(lambda g: layout.spectral(g, 2, "given", given=[0, 1], tier="blocks")),
    "vector_mgs_s2": _s2(lambda g: baselines.vector_spectral(g, 2, "given", given=[0, 1])), "vector_cgs_s2": _s2(lambda g: baselines.vector_spectral(g, 2, "given", "cgs", given=[0, 1])),
    "earlier_form_s2": _s2(lambda g: baselines.earlier_parallel_form(g, 2, pivots="given", given=[0, 1])),
}

_PARENTS = "SELECT b.vid, b.dist, coalesce((SELECT min(a.dst) FROM a JOIN b o ON o.vid = a.dst WHERE a.src = b.vid AND o.dist = b.dist - 1), -1) AS parent FROM b"
_STEPS = (
    _bfs("customer_supplier") + ", g AS (SELECT src AS vid, count(*) AS deg FROM a GROUP BY 1), l AS (SELECT dist, count(*) AS reached, sum(deg) AS arcs FROM b JOIN g USING (vid) GROUP BY 1), t AS (SELECT *, sum(arcs) OVER (ORDER BY dist) AS so_far, lag(arcs) OVER (ORDER BY dist) AS before FROM l) "
    "SELECT 'top_down' AS way, dist AS level, reached, CAST(before AS BIGINT) AS arcs FROM t WHERE dist > 0 UNION ALL SELECT 'bottom_up', dist, reached, CAST((SELECT sum(arcs) FROM l) - (so_far - arcs) AS BIGINT) FROM t WHERE dist > 0"
)
_EVENTS_CLOSED = "(SELECT max(ts) FROM events) - INTERVAL 1 HOUR"
_GRID = ", deg AS (SELECT src AS vid, CAST(count(*) AS DOUBLE) AS deg FROM a GROUP BY 1)"


def _counts_sql() -> str:
    one = "(WITH RECURSIVE {dense}, {b}, n AS (SELECT dist, count(*) AS n FROM b GROUP BY 1) SELECT '{name}' AS graph, max(dist) AS levels, max(n) AS widest FROM n)"
    return " UNION ALL ".join(one.format(dense=_dense(x), b=_reach("b", "0"), name=x) for x in FIVE)


def _residual_sql() -> str:
    axes = []
    for c in "xy":
        axes.append(f"SELECT sqrt(sum((l - mu * deg * v) * (l - mu * deg * v)) / sum(deg * v * deg * v)) AS res_{c} FROM (SELECT *, (SELECT sum(v * l) / sum(deg * v * v) FROM l{c}) AS mu FROM l{c})")
    parts = "".join(f", c{c} AS (SELECT vid, deg, {c} - (SELECT sum(deg * {c}) / sum(deg) FROM c JOIN deg USING (vid)) AS v FROM c JOIN deg USING (vid)), l{c} AS (SELECT p.vid, p.deg, p.v, p.deg * p.v - s.s AS l FROM c{c} p JOIN (SELECT a.src AS vid, sum(q.v) AS s FROM a JOIN c{c} q ON q.vid = a.dst GROUP BY 1) s USING (vid))" for c in "xy")
    return _mesh(_GRID + parts + f" SELECT round(res_x, 9) AS res_x, round(res_y, 9) AS res_y FROM ({axes[0]}), ({axes[1]})")


ORACLES = {
    "bfs_parents": _bfs("order_part") + _PARENTS, "local_parents": _bfs("order_part") + _PARENTS, "bfs_bottom_up_superstep": _bfs("customer_supplier") + _PARENTS,
    "traversal_steps": _STEPS,
    "block_bfs": f"WITH RECURSIVE {_dense('event_grid')}, {_reach('b', '0')}, {_reach('c', '77')} SELECT vid, b.dist AS d0, c.dist AS d1 FROM b JOIN c USING (vid)",
    "block_path": "SELECT range AS vid, range AS dist FROM range((SELECT count(*) FROM events))",
    "multi_sssp": _sssp("event_grid"),
    "sssp_unit": _bfs("event_grid") + "SELECT vid, dist FROM b",
    "bfs_per_task": _three() + " UNION ALL ".join(f"SELECT CAST({s} AS BIGINT) AS source, vid, dist FROM b{k}" for k, s in enumerate((0, 1, 6))),
    "traversal_counts": _counts_sql(),
    "laplacian_block": _CATALOG["laplacian_times"], "laplacian_columns": _CATALOG["laplacian_times"], "laplacian_explicit": _CATALOG["laplacian_times"],
    "small_product": _CATALOG["edge_gram"],
    "components_minlabel": _CATALOG["components_pages"], "components_two_phase": _CATALOG["components_pages"],
    **{k: more.ORACLES["spectral_layout_s2"] for k in ("spectral_superstep_s2", "spectral_blocks_s2", "vector_mgs_s2", "vector_cgs_s2", "earlier_form_s2")},
    "pivot_mds_path_s2": "WITH n AS (SELECT CAST(count(*) AS DOUBLE) AS n FROM events), d AS (SELECT event_id AS vid, CAST(event_id AS DOUBLE) * event_id AS q0, (n - 1 - event_id) * (n - 1 - event_id) AS q1 FROM events, n) SELECT vid, round((q0 - (SELECT avg(q0) FROM d) - q1 + (SELECT avg(q1) FROM d)) * 0.5 * sqrt(0.5), 3) AS x FROM d",
    "rayleigh_grid": _mesh(_GRID + ", t AS (SELECT CAST(sum((p.x - q.x) * (p.x - q.x)) AS DOUBLE) AS tx, CAST(sum((p.y - q.y) * (p.y - q.y)) AS DOUBLE) AS ty FROM e JOIN c p ON p.vid = e.src JOIN c q ON q.vid = e.dst), l AS (SELECT sum(deg * x * x) - sum(deg * x) * sum(deg * x) / sum(deg) AS lx, sum(deg * y * y) - sum(deg * y) * sum(deg * y) / sum(deg) AS ly FROM c JOIN deg USING (vid)) SELECT round(tx / lx, 12) AS rq_x, round(ty / ly, 12) AS rq_y FROM t, l"),
    "residual_grid": _residual_sql(),
    "stress_grid": f"WITH RECURSIVE {_dense('event_grid')}, {_reach('b', '0')}, {_reach('c', '77')}, w AS (SELECT CAST(floor(sqrt(count(*))) AS BIGINT) AS w FROM events), p AS (SELECT vid // w AS x, vid % w AS y, b.dist AS d0, c.dist AS d1, 77 // w AS x1, 77 % w AS y1 FROM b JOIN c USING (vid), w), t AS (SELECT sqrt(x * x + y * y) AS e, d0 AS d FROM p WHERE d0 > 0 UNION ALL SELECT sqrt((x - x1) * (x - x1) + (y - y1) * (y - y1)), d1 FROM p WHERE d1 > 0) SELECT round(1 - sum(e / d) * sum(e / d) / (sum((e / d) * (e / d)) * count(*)), 9) AS stress, count(*) AS pairs FROM t",
    "partition_pixels": _mesh(_pixels_sql("SELECT vid, x, y FROM c", "SELECT src, dst FROM e") + " SELECT px, py, p.part = q.part AS inside, count(*) AS n FROM pix JOIN parts p ON p.vid = src JOIN parts q ON q.vid = dst GROUP BY 1, 2, 3"),
    "stream_window_degrees": f"SELECT time_bucket(INTERVAL '1 hour', ts) AS start, user_id AS vid, count(*) AS deg FROM events GROUP BY 1, 2 HAVING time_bucket(INTERVAL '1 hour', any_value(ts)) + INTERVAL 1 HOUR <= {_EVENTS_CLOSED}",
    "stream_sliding_degrees": f"SELECT start, vid, count(*) AS deg FROM (SELECT time_bucket(INTERVAL '1 hour', ts) - to_hours(CAST(k AS INTEGER)) AS start, user_id AS vid FROM events, range(2) t(k)) GROUP BY 1, 2 HAVING start + INTERVAL 2 HOURS <= {_EVENTS_CLOSED}",
    "stream_session_degrees": f"SELECT min(ts) AS start, user_id AS vid, count(*) AS deg FROM (SELECT *, sum(CASE WHEN gap IS NULL OR gap >= INTERVAL 30 MINUTES THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gap FROM events)) GROUP BY user_id, s HAVING max(ts) + INTERVAL 30 MINUTES <= {_EVENTS_CLOSED}",
    "stream_running_degrees": "SELECT user_id AS vid, count(*) AS deg FROM events GROUP BY 1",
}
