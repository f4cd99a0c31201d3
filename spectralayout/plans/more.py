"""Further registered queries: closed-form layouts, structure, quality and the experiments on parameters."""

from __future__ import annotations

import time
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import apps, layout, moments, packed, pivots, prep, quality, refine, structure, traverse, vectors
from ..sources import edgelists, fixtures
from .catalog import SCRAMBLED, _dense, _graph, _mesh, _mesh_parts, _reach, _three

# ---- layouts on two pivots, whose small problem has a closed form --------


def _two(run, digits):
    def query(spark, d):
        out = run(_graph(spark, d, "order_part"), 2, "given", given=[0, 1]).coords
        return out.select("vid", *[F.round(c, digits).alias(c) for c in ("x", "y")])

    return query


def pivot_mds_s2(spark, d):
    """With two pivots the centred distances have one axis."""
    out = layout.pivot_mds(_graph(spark, d, "order_part"), 2, "given", given=[0, 1]).coords
    return out.select("vid", F.round("x", 6).alias("x"))


# ---- structure ------------------------------------------------------------


def degree_histogram(spark, d):
    return structure.degree_histogram(_graph(spark, d, "order_part"))


def triangle_list(spark, d):
    return structure.triangles(_graph(spark, d, "trade"))


def k_core(spark, d):
    return structure.k_core(_graph(spark, d, "order_part"), 4)


def diameter(spark, d):
    return spark.createDataFrame([(n, structure.diameter_bound(_graph(spark, d, n))) for n in ("order_part", "event_grid", "geo_tree")], "graph string, bound long")


def shortest_path(spark, d):
    g = _graph(spark, d, "order_part")
    return spark.createDataFrame(list(enumerate(structure.shortest_path(g, 0, 1))), "step long, vid long")


def clusters(spark, d):
    return structure.low_diameter_clusters(_graph(spark, d, "event_grid"))


def contracted(spark, d):
    g, _, parts = _mesh_parts(spark, d)
    return structure.contract(g, parts).select("src", "dst", F.col("affinity").cast("long").alias("affinity"))


def partition_quality(spark, d):
    g, _, parts = _mesh_parts(spark, d)
    return quality.partition_quality(g, parts).select("part", "size", "volume", "cut", F.round("conductance", 9).alias("conductance"))


def matrix_round_trip(spark, d):
    """The order-part graph written as coordinate-matrix text and read back."""
    from ..storage import shared_folder

    e = prep.simple_edges(fixtures.order_part(spark, d)).select("src", "dst", "length")
    path = f"{shared_folder(spark)}/matrix-{time.time_ns()}"
    edgelists.write_matrix(e, path)
    return edgelists.read_matrix(spark, path)


# ---- quality ----------------------------------------------------------------


def layout_quality(spark, d):
    """Residuals and pivot stress of the layouts on the holed mesh, before and after refinement."""
    g = _graph(spark, d, "holed_grid")
    r, out = layout.spectral(g, 10), []
    better, _ = refine.lobpcg(g, r.coords, 5)
    for name, c in (("spectral", r.coords), ("pca", layout.pca_pivot(g, 10, found=(r.dist, r.pivots)).coords), ("pivot mds", layout.pivot_mds(g, 10, found=(r.dist, r.pivots)).coords), ("averaged", refine.centroid_rounds(g, r.coords, 3)), ("eigensolver", better), ("majorised", refine.stress_rounds(g, r.coords, r.dist, r.pivots, 5))):
        one = quality.residual(g, c).crossJoin(quality.pair_stress(g, c, r.dist, r.pivots))  # one row each
        out.append(spark.createDataFrame(one.select(F.lit(name).alias("variant"), "res_x", "res_y", "stress").toArrow()))  # a row; not one plan of all variants
    return reduce(DataFrame.unionByName, out)


def eigensolver_history(spark, d):
    """Projected eigenvalues of the mesh by round, from the layout and from a random start."""
    g, rows = _graph(spark, d, "event_grid"), []
    for name, start in (("layout", layout.spectral(g, 10).coords), ("random", refine.power_start(g))):
        rows += [(name, k, *v) for k, v in enumerate(refine.lobpcg(g, start, 5)[1])]
    return spark.createDataFrame(rows, "start string, round int, mu1 double, mu2 double")


def drawing_holes(spark, d):
    return quality.empty_discs(_holed_cells(spark, d), 10)


def _holed_cells(spark, d):
    w = fixtures.grid_width(spark, d)
    v = _graph(spark, d, "holed_grid").vertices
    return v.select("vid", F.floor(F.col("orig") / w).cast("double").alias("x"), (F.col("orig") % w).cast("double").alias("y"))


def cost_model(spark, d):
    g = _graph(spark, d, "order_part")
    levels = structure.diameter_bound(g)
    rows = [(s, *r) for s in (10, 30, 50) for r in quality.cost_model(g.n, g.m, s, levels)]
    return spark.createDataFrame(rows, "s int, phase string, work double, depth double, intensity double, extra double")


# ---- experiments on parameters ---------------------------------------------


def _timed(run) -> float:
    t = time.perf_counter()
    run()
    return time.perf_counter() - t


def pivot_seconds(spark, d):
    """Farthest-first pivots, one traversal after another, against uniform ones that share their rounds; thirty pivots."""
    rows = []
    for name in ("event_grid", "customer_part", "part_supplier", "geo_tree", "order_part"):
        g = _graph(spark, d, name)
        packed.pack(g) if packed.fits(g) else traverse.Csr.of(g) if traverse.local(g) else None  # neither side pays for the first read
        far = _timed(lambda g=g: pivots.distances(g, "farthest", 30))
        rnd = _timed(lambda g=g: pivots.distances(g, "uniform", 30))
        rows.append((name, far, rnd, far / rnd))
    return spark.createDataFrame(rows, "graph string, farthest double, uniform double, ratio double")


def orthogonalisation(spark, d):
    """Seconds, kept columns and loss of orthogonality of the modified, the classical and the twice-run classical form, beside the exact elimination."""
    rows = []
    for name in ("event_grid", "customer_part"):
        g = _graph(spark, d, name)
        if packed.fits(g) and packed.plain(g):
            found = packed.prefixes(g, (10, 30))
            rows += [(name, *r) for r in vectors.orthogonal_costs(g.n, found[-1][0]._columns[0], (10, 30), (("mgs", False), ("cgs", False), ("cgs", True)))]
            for s, (dist, _, _) in zip((10, 30), found, strict=True):
                m = moments.moments(g, dist)
                t = time.perf_counter()
                kept = moments.eliminate(m)[1]
                rows.append((name, s, "exact", time.perf_counter() - t, len(kept), 0.0))
            continue
        for s in (10, 30):
            dist, _ = pivots.distances(g, "farthest", s)
            table = dist.join(g.vertices.select("vid", "deg"), "vid").orderBy("vid").toArrow()  # a local-tier validation
            b = np.array(table.column("dist").to_pylist(), float)
            deg = table.column("deg").to_numpy().astype(float)
            for how, again in (("mgs", False), ("cgs", False), ("cgs", True)):
                t = time.perf_counter()
                q, kept = moments.gram_schmidt(b, deg, how=how, again=again)
                rows.append((name, s, how + " twice" * again, time.perf_counter() - t, len(kept), quality.orthogonality_loss(q, deg)))
            m = moments.moments(g, dist)
            t = time.perf_counter()
            kept = moments.eliminate(m)[1]
            rows.append((name, s, "exact", time.perf_counter() - t, len(kept), 0.0))
    return spark.createDataFrame(rows, "graph string, s int, method string, seconds double, kept int, loss double")


def weighted_seconds(spark, d):
    """Traversal with levels, with unit lengths and with the mesh's own lengths for several bucket widths."""
    g = _graph(spark, d, "event_grid")
    c = traverse.Csr.of(g)
    unit = traverse.Csr(c.at, c.to, np.ones_like(c.length), c.deg)
    rows = [("levels", None, _timed(lambda: c.bfs(0))), ("unit lengths", 1.0, _timed(lambda: unit.sssp(0, 1)))]
    rows += [("lengths", float(k), _timed(lambda k=k: c.sssp(0, k))) for k in (1, 4, 16, 64)]
    return spark.createDataFrame(rows, "form string, delta double, seconds double")


def order_seconds(spark, d):
    """The Laplacian product under the tables' order and under random ids, and with an explicit Laplacian."""
    rows = []
    for name, order in (("table order", "orig"), ("random ids", SCRAMBLED)):
        g = _graph(spark, d, "event_grid", order=order)
        if packed.fits(g):  # one shuffle a product would hide what the order of the ids costs
            gap, edges, matrix, *_ = packed.product_costs(g, pivots.uniform(g, 10))
            rows += [(name, gap, edges), (name + ", explicit matrix", gap, matrix)]
            continue
        dist, _ = pivots.distances(g, "uniform", 10)
        gap = prep.gaps(g.edges).agg(F.avg("gap")).first()[0]
        rows.append((name, float(gap), _timed(lambda g=g, dist=dist: moments.edge_gram(g.edges, dist).collect())))
        x = dist.select(F.col("vid").alias("j"), F.posexplode("dist").alias("k", "x"))
        rows.append((name + ", explicit matrix", float(gap), _timed(lambda g=g, x=x: moments.laplacian_entries(g.edges).join(x, "j").groupBy("i", "k").agg(F.sum(F.col("value") * F.col("x")).alias("p")).write.format("noop").mode("overwrite").save())))
    return spark.createDataFrame(rows, "form string, mean_gap double, seconds double")


def zoom_pixels(spark, d):
    inner, r = apps.zoom(_graph(spark, d, "holed_grid"), 0, 10, s=5)
    return apps.pixels(inner, r.coords, 64)


QUERIES = {
    "spectral_layout_s2": _two(layout.spectral, 9), "pca_layout_s2": _two(layout.pca_pivot, 6), "pivot_mds_s2": pivot_mds_s2, "degree_histogram": degree_histogram, "triangles": triangle_list, "k_core": k_core, "diameter_bound": diameter,
    "shortest_path": shortest_path, "low_diameter_clusters": clusters, "contracted": contracted, "partition_quality": partition_quality, "matrix_round_trip": matrix_round_trip, "layout_quality": layout_quality, "eigensolver_history": eigensolver_history,
    "drawing_holes": drawing_holes, "cost_model": cost_model, "pivot_seconds": pivot_seconds, "orthogonalisation": orthogonalisation, "weighted_seconds": weighted_seconds, "order_seconds": order_seconds, "zoom_pixels": zoom_pixels,
}

_SUMS = "CAST(sum(deg) AS DOUBLE) AS sd, CAST(sum(deg * d0) AS DOUBLE) AS s0, CAST(sum(deg * d1) AS DOUBLE) AS s1, CAST(sum(deg * d0 * d0) AS DOUBLE) AS s00, CAST(sum(deg * d0 * d1) AS DOUBLE) AS s01, CAST(sum(deg * d1 * d1) AS DOUBLE) AS s11"
_SIGN = "CASE WHEN abs(round({0}, 12)) >= abs(round({1}, 12)) THEN CASE WHEN round({0}, 12) < 0 THEN -1 ELSE 1 END ELSE CASE WHEN round({1}, 12) < 0 THEN -1 ELSE 1 END END"
_SPECTRAL = (
    _three() + f", t AS (SELECT {_SUMS} FROM d JOIN deg USING (vid)), w AS (SELECT CAST(sum((p.d0 - q.d0) * (p.d0 - q.d0)) AS DOUBLE) AS w00, CAST(sum((p.d0 - q.d0) * (p.d1 - q.d1)) AS DOUBLE) AS w01, CAST(sum((p.d1 - q.d1) * (p.d1 - q.d1)) AS DOUBLE) AS w11 FROM e JOIN d p ON e.src = p.vid JOIN d q ON e.dst = q.vid)"
    ", n AS (SELECT *, s00 - s0 * s0 / sd AS n0, (s01 - s0 * s1 / sd) / (s00 - s0 * s0 / sd) AS c FROM t, w), o AS (SELECT *, s11 - s1 * s1 / sd - c * c * n0 AS n1 FROM n)"
    ", z AS (SELECT *, w00 / n0 AS z0, (w01 - c * w00) / sqrt(n0 * n1) AS zc, (w11 - 2 * c * w01 + c * c * w00) / n1 AS z1 FROM o), l AS (SELECT *, (z0 + z1) / 2 - sqrt((z0 - z1) * (z0 - z1) / 4 + zc * zc) AS l0, (z0 + z1) / 2 + sqrt((z0 - z1) * (z0 - z1) / 4 + zc * zc) AS l1 FROM z)"
    ", y AS (SELECT *, zc / sqrt(zc * zc + (l0 - z0) * (l0 - z0)) AS a0, (l0 - z0) / sqrt(zc * zc + (l0 - z0) * (l0 - z0)) AS a1, zc / sqrt(zc * zc + (l1 - z0) * (l1 - z0)) AS b0, (l1 - z0) / sqrt(zc * zc + (l1 - z0) * (l1 - z0)) AS b1 FROM l)"
    ", k AS (SELECT *, a0 / sqrt(n0) - a1 * c / sqrt(n1) AS x0, a1 / sqrt(n1) AS x1, b0 / sqrt(n0) - b1 * c / sqrt(n1) AS y0, b1 / sqrt(n1) AS y1 FROM y), "
    f"f AS (SELECT *, {_SIGN.format('x0', 'x1')} AS fx, {_SIGN.format('y0', 'y1')} AS fy FROM k) SELECT vid, round(fx * (x0 * (d0 - s0 / sd) + x1 * (d1 - s1 / sd)), 9) AS x, round(fy * (y0 * (d0 - s0 / sd) + y1 * (d1 - s1 / sd)), 9) AS y FROM d, f"
)
_PCA = (
    _three() + ", t AS (SELECT avg(d0) AS m0, avg(d1) AS m1, sum(d0 * d0) - count(*) * avg(d0) * avg(d0) AS c00, sum(d0 * d1) - count(*) * avg(d0) * avg(d1) AS c01, sum(d1 * d1) - count(*) * avg(d1) * avg(d1) AS c11 FROM d)"
    ", l AS (SELECT *, (c00 + c11) / 2 + sqrt((c00 - c11) * (c00 - c11) / 4 + c01 * c01) AS l0, (c00 + c11) / 2 - sqrt((c00 - c11) * (c00 - c11) / 4 + c01 * c01) AS l1 FROM t)"
    ", y AS (SELECT *, c01 / sqrt(c01 * c01 + (l0 - c00) * (l0 - c00)) AS x0, (l0 - c00) / sqrt(c01 * c01 + (l0 - c00) * (l0 - c00)) AS x1, c01 / sqrt(c01 * c01 + (l1 - c00) * (l1 - c00)) AS y0, (l1 - c00) / sqrt(c01 * c01 + (l1 - c00) * (l1 - c00)) AS y1 FROM l), "
    f"f AS (SELECT *, {_SIGN.format('x0', 'x1')} AS fx, {_SIGN.format('y0', 'y1')} AS fy FROM y) SELECT vid, round(fx * (x0 * (d0 - m0) + x1 * (d1 - m1)), 6) AS x, round(fy * (y0 * (d0 - m0) + y1 * (d1 - m1)), 6) AS y FROM d, f"
)


def _extents() -> str:
    """Two sweeps on each of three graphs."""
    one = "(WITH RECURSIVE {dense}, {b0}, p AS MATERIALIZED (SELECT vid FROM b0 ORDER BY dist DESC, vid LIMIT 1), {b1} SELECT '{name}' AS graph, greatest((SELECT max(dist) FROM b0), (SELECT max(dist) FROM b1)) AS bound)"
    return " UNION ALL ".join(one.format(dense=_dense(n), b0=_reach("b0", "0"), b1=_reach("b1", "SELECT vid FROM p"), name=n) for n in ("order_part", "event_grid", "geo_tree"))


def _core(k: int, rounds: int = 40) -> str:
    """Peeling written out; the query is the same after the rounds that it needs."""
    out = f"WITH {_dense('order_part')}, e0 AS (SELECT src, dst FROM e)"
    for i in range(rounds):
        out += f", v{i} AS MATERIALIZED (SELECT v FROM (SELECT src AS v FROM e{i} UNION ALL SELECT dst FROM e{i}) GROUP BY v HAVING count(*) >= {k}), e{i + 1} AS MATERIALIZED (SELECT src, dst FROM e{i} WHERE src IN (SELECT v FROM v{i}) AND dst IN (SELECT v FROM v{i}))"
    return out + f" SELECT src, dst FROM e{rounds}"


_PATH = (
    f"WITH RECURSIVE {_dense('order_part')}, {_reach('b', '0')}, w(step, vid) AS (SELECT dist, vid FROM b WHERE vid = 1 UNION ALL SELECT w.step - 1, (SELECT min(a.dst) FROM a JOIN b ON b.vid = a.dst WHERE a.src = w.vid AND b.dist = w.step - 1) FROM w WHERE w.step > 0) SELECT CAST(step AS BIGINT) AS step, vid FROM w"
)

ORACLES = {
    "triangles": f"WITH {_dense('trade')} SELECT x.src AS a, x.dst AS b, y.dst AS c FROM e x JOIN e y ON x.dst = y.src JOIN e z ON z.src = x.src AND z.dst = y.dst",
    "k_core": _core(4), "diameter_bound": _extents(), "shortest_path": _PATH,
    "drawing_holes": f"WITH {_dense('holed_grid')}, w AS (SELECT CAST(floor(sqrt(count(*))) AS BIGINT) AS w FROM events), c AS (SELECT orig // w AS x, orig % w AS y FROM ids, w), b AS (SELECT min(x) AS lx, max(x) - min(x) AS wx, min(y) AS ly, max(y) - min(y) AS wy FROM c), u AS (SELECT DISTINCT least(floor((x - lx) / wx * 10), 9) AS cx, least(floor((y - ly) / wy * 10), 9) AS cy FROM c, b) SELECT i // 10 AS cx, i % 10 AS cy FROM range(100) t(i) WHERE (i // 10, i % 10) NOT IN (SELECT CAST(cx AS BIGINT), CAST(cy AS BIGINT) FROM u)",
    "spectral_layout_s2": _SPECTRAL,
    "pca_layout_s2": _PCA,
    "pivot_mds_s2": _three() + ", t AS (SELECT avg(d0 * d0) AS m0, avg(d1 * d1) AS m1 FROM d) SELECT vid, round((d0 * d0 - m0 - d1 * d1 + m1) * 0.5 * sqrt(0.5), 6) AS x FROM d, t",
    "degree_histogram": f"WITH {_dense('order_part')}, g AS (SELECT src, count(*) AS deg FROM a GROUP BY 1) SELECT deg, count(*) AS cnt FROM g GROUP BY 1",
    "contracted": _mesh("SELECT least(p.part, q.part) AS src, greatest(p.part, q.part) AS dst, count(*) AS affinity FROM e JOIN parts p ON e.src = p.vid JOIN parts q ON e.dst = q.vid WHERE p.part <> q.part GROUP BY 1, 2"),
    "partition_quality": _mesh(", s AS (SELECT part, count(*) AS size FROM parts GROUP BY 1), v AS (SELECT p.part, count(*) AS volume, CAST(sum(CASE WHEN p.part <> q.part THEN 1 ELSE 0 END) AS BIGINT) AS cut FROM a JOIN parts p ON a.src = p.vid JOIN parts q ON a.dst = q.vid GROUP BY 1) SELECT part, size, volume, cut, round(cut / least(volume, (SELECT count(*) FROM a) - volume), 9) AS conductance FROM s JOIN v USING (part)"),
    "matrix_round_trip": "SELECT least(src, dst) AS src, greatest(src, dst) AS dst, length FROM (SELECT l_orderkey AS src, l_partkey + (SELECT max(o_orderkey) + 1 FROM orders) AS dst, CAST(max(l_quantity) AS BIGINT) AS length FROM lineitem GROUP BY 1, 2)",
}
