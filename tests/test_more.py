import itertools

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from spectralayout.operators import layout, moments, prep, quality, refine, structure, traverse
from spectralayout.plans import more
from spectralayout.sources import edgelists, fixtures


@pytest.fixture(scope="module")
def mesh(spark, small):
    return prep.build(fixtures.holed_grid(spark, small), connected=True)


@pytest.fixture(scope="module")
def random_graph(spark):
    return prep.build(fixtures.urand(spark, 8))


@pytest.fixture(scope="module")
def drawn(mesh):
    return layout.spectral(mesh, 10)


@pytest.mark.parametrize("name", sorted(more.ORACLES))
def test_against_sql(spark, small, name):
    got = more.QUERIES[name](spark, small)
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "orders", "lineitem", "part", "supplier", "events", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    want = con.execute(more.ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    cols = sorted(got.columns)
    assert sorted(map(tuple, got.select(cols).collect())) == sorted(tuple(r) for r in want[cols].astype(object).itertuples(index=False))


def _near(g):
    near = {}
    for a, b in g.edges.select("src", "dst").collect():
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    return near


def test_triangles_and_core(random_graph):
    near = _near(random_graph)
    want = {t for a in near for t in (tuple(sorted((a, b, c))) for b, c in itertools.combinations(near[a], 2) if c in near[b])}
    assert sorted(map(tuple, structure.triangles(random_graph).collect())) == sorted(want)
    k = 12
    left = {v: set(x) for v, x in near.items()}
    while low := [v for v in left if len(left[v]) < k]:
        for v in low:
            for u in left.pop(v):
                left.get(u, set()).discard(v)
    assert {v for r in structure.k_core(random_graph, k).collect() for v in r} == set(left)


def test_paths_and_extent(spark, small, mesh):
    path = structure.shortest_path(mesh, 0, 40)
    near = _near(mesh)
    assert path[0] == 0 and path[-1] == 40 and all(b in near[a] for a, b in itertools.pairwise(path))
    assert len(path) - 1 == traverse.bfs(mesh, 0).where("vid = 40").first()["dist"]
    assert structure.diameter_bound(prep.build(fixtures.event_grid(spark, small), connected=True)) == 60


def test_clusters_are_connected_and_cover(mesh):
    part = dict(map(tuple, structure.low_diameter_clusters(mesh).collect()))
    assert sorted(part) == list(range(mesh.n))
    near = _near(mesh)
    for centre in set(part.values()):
        seen, todo = {centre}, [centre]
        while todo:
            for u in near[todo.pop()]:
                if part[u] == centre and u not in seen:
                    seen.add(u)
                    todo.append(u)
        assert part[centre] == centre and seen == {v for v, p in part.items() if p == centre}
    assert 1 < len(set(part.values())) < mesh.n


def test_eigensolver_reaches_the_exact_values(mesh, drawn):
    want, _ = refine.exact(mesh)
    coords, history = refine.lobpcg(mesh, drawn.coords, 12)
    assert all(b[0] <= a[0] + 1e-12 for a, b in itertools.pairwise(history))
    assert np.allclose(history[-1], want, rtol=2e-2)
    before, after = (quality.residual(mesh, c).first() for c in (drawn.coords, coords))
    assert after["res_x"] < before["res_x"] and after["res_y"] < before["res_y"]


def test_residual_of_exact_axes_is_zero(spark, mesh):
    _, v = refine.exact(mesh)
    c = spark.createDataFrame([(i, float(a), float(b)) for i, (a, b) in enumerate(v)], "vid long, x double, y double")
    r = quality.residual(mesh, c).first()
    assert r["res_x"] < 1e-6 and r["res_y"] < 1e-6


def test_stress_falls(mesh, drawn):
    done = refine.stress_rounds(mesh, drawn.coords, drawn.dist, drawn.pivots, 4)
    before, after = (quality.pair_stress(mesh, c, drawn.dist, drawn.pivots).first()["stress"] for c in (drawn.coords, done))
    assert 0 <= after < before


def test_procrustes(drawn):
    turned = drawn.coords.select("vid", (3 * F.col("y") + 1).alias("x"), (2 - 3 * F.col("x")).alias("y"))
    assert abs(quality.procrustes(drawn.coords, turned)) < 1e-9
    assert quality.procrustes(drawn.coords, drawn.coords.select("vid", F.rand(1).alias("x"), F.rand(2).alias("y"))) > 0.5


def test_orthogonality_and_cost():
    rng = np.random.default_rng(2)
    q, _ = moments.gram_schmidt(rng.integers(0, 9, (50, 4)).astype(float), np.ones(50))
    assert quality.orthogonality_loss(q, np.ones(50)) < 1e-12
    work = {s: {r[0]: r[1] for r in quality.cost_model(100, 400, s, 7)} for s in (10, 20)}
    assert work[20]["traversal"] == 2 * work[10]["traversal"] and work[20]["orthogonalisation"] == 4 * work[10]["orthogonalisation"]


def test_holes_show(spark, medium):
    holes = {tuple(r) for r in quality.empty_discs(more._holed_cells(spark, medium), 10).collect()}
    assert holes == {(a, b) for a in (2, 3, 6, 7) for b in (2, 3, 6, 7)}


def test_text_forms(spark, tmp_path):
    (tmp_path / "m.mtx").write_text("%%MatrixMarket matrix coordinate real symmetric\n% made by hand\n3 3 2\n2 1 0.5\n3 1 -7.9\n")
    assert sorted(map(tuple, edgelists.read_matrix(spark, str(tmp_path / "m.mtx")).collect())) == [(1, 0, 1), (2, 0, 7)]
    e = spark.createDataFrame([(0, 1), (1, 2)], "src long, dst long")
    edgelists.write_delimited(e, str(tmp_path / "tsv"))
    assert sorted(map(tuple, edgelists.read_delimited(spark, str(tmp_path / "tsv")).collect())) == [(0, 1), (1, 2)]
    edgelists.write_graphml(e, spark.createDataFrame([(0, 0.5, 1.0)], "vid long, x double, y double"), str(tmp_path / "g"))
    assert spark.read.text(str(tmp_path / "g")).where("value like '<edge%'").count() == 2


def test_sources_that_advance_together(spark, small):
    for name in ("holed_grid", "customer_part"):  # many levels, few levels
        g = prep.build(fixtures.FIXTURES[name](spark, small), connected=True)
        c, own = traverse.Csr.of(g), [5, 0, 77, 5, 100]
        assert np.array_equal(c.many_bfs(own), np.stack([c.bfs(v) for v in own], 1))
