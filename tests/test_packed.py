"""Graphs beyond the driver's tier, worked on in one task over packed arrays; the bounds are lowered so that small graphs are beyond them."""

import numpy as np
import pytest

from spectralayout.operators import baselines, layout, moments, packed, pivots, placed, prep, quality, refine, structure, traverse, vectors
from spectralayout.plans import catalog, experiments, more
from spectralayout.sources import fixtures


@pytest.fixture(scope="module")
def grid(spark, small):
    return prep.build(fixtures.event_grid(spark, small), connected=True)


@pytest.fixture
def beyond(monkeypatch):
    """As for a graph of more edges than the driver may hold."""
    monkeypatch.setattr(traverse, "LOCAL_EDGES", 100)
    monkeypatch.setattr(traverse, "DRIVER_EDGES", 100, raising=False)
    monkeypatch.setattr(traverse.Csr.of.__func__, "__defaults__", (100,))


def _rows(df):
    return sorted(map(tuple, df.collect()))


def test_levels_are_no_jobs(spark, grid, beyond):
    costs = quality.spark_cost(spark, lambda: traverse.bfs(grid, 0).collect())
    assert costs.count() < 40  # sixty levels took a job of several stages each
    w = 31
    want = [(v, v // w + v % w) for v in range(w * w)]
    assert _rows(traverse.bfs(grid, 0)) == want


def test_cover_radius_and_pivots_beyond_the_driver(spark, small, grid, beyond):
    costs = quality.spark_cost(spark, lambda: pivots.distances(grid, "farthest", 6))
    assert costs.count() < 40
    assert _rows(catalog.cover_radius(spark, small)) == [(1, 60), (2, 30), (3, 30), (4, 30), (5, 15), (6, 15)]


def test_cover_radius_of_uniform_pivots(spark, small, grid, monkeypatch):
    want = [pivots.radius(pivots.distances(grid, "uniform", s, tier="local")[0]).first()[0] for s in (5, 10)]
    monkeypatch.setattr(traverse, "LOCAL_EDGES", 100)
    monkeypatch.setattr(traverse, "DRIVER_EDGES", 100, raising=False)
    out = []
    assert quality.spark_cost(spark, lambda: out.extend(catalog.cover_radius_uniform(spark, small).collect())).count() < 60
    assert [r["radius"] for r in out] == want


@pytest.mark.parametrize("name", ["event_grid", "order_part", "event_path"])
def test_task_and_driver_agree(spark, small, name):
    g = prep.build(fixtures.FIXTURES[name](spark, small), connected=True)
    for how in ("farthest", "uniform"):
        (a, own), (b, other) = (pivots.distances(g, how, 4, tier=tier) for tier in ("local", "task"))
        assert own == other and _rows(a) == _rows(b)
        assert moments.moments(g, a) == moments.moments(g, b)


def test_long_columns_stay_exact():
    x = np.array([[6_000_000, 1], [5_999_999, 2]] * 3000, np.int64) * 20
    y = x * 7
    want = [[sum(int(p) * int(q) for p, q in zip(x[:, i], y[:, j], strict=True)) for j in range(2)] for i in range(2)]
    parts = list(packed._products(x, y))
    assert len(parts) > 1 and [[sum(int(p[i, j]) for p in parts) for j in range(2)] for i in range(2)] == want


@pytest.mark.parametrize("name", ["event_grid", "order_part"])
def test_arcs_examined_are_those_of_the_traversal(spark, small, name):
    g = prep.build(fixtures.FIXTURES[name](spark, small), connected=True)
    ways, want = ("top_down", "bottom_up", "auto"), []
    for way in ways:
        c = traverse.Csr.of(g)
        c.bfs(5, way)
        want.append(c.examined)
    assert packed.examined(g, 5, ways) == want


def test_edges_examined_beyond_the_driver(spark, small, beyond):
    got = {(r[0], r[1]): r[2] for r in catalog.edges_examined(spark, small).collect()}
    assert len(got) == 9 and got["event_grid", "top_down"] == 2 * 1860


def test_one_source_a_task_beyond_the_driver(spark, small, monkeypatch):
    g = catalog._graph(spark, small, "order_part")
    want = _rows(traverse.bfs_per_task(g, [0, 1, 6]))
    monkeypatch.setattr(traverse.bfs_per_task, "__defaults__", (100,))
    assert _rows(experiments.bfs_per_task(spark, small)) == want


def test_pivot_seconds_beyond_the_driver(spark, small, beyond):
    assert [r["graph"] for r in more.pivot_seconds(spark, small).collect()] == ["event_grid", "customer_part", "part_supplier", "geo_tree", "order_part"]


def test_refinement_rounds_beyond_the_driver(spark, small, beyond):
    got = {r[0]: r[1] for r in catalog.refinement_rounds(spark, small).collect()}
    assert 0 < got["layout"] < got["random"] < 20_000


def test_eigensolver_in_a_task(spark, grid, monkeypatch):
    r = layout.spectral(grid, 10)
    _, want = refine.lobpcg(grid, r.coords, 4)
    monkeypatch.setattr(traverse, "LOCAL_EDGES", 100)
    monkeypatch.setattr(traverse, "DRIVER_EDGES", 100, raising=False)
    out = []
    costs = quality.spark_cost(spark, lambda: out.extend(refine.lobpcg(grid, r.coords, 4)))
    assert np.allclose(out[1], want, rtol=1e-9) and costs.count() < 30  # not several joins a round
    coords = out[0]
    mu = refine.rayleigh(grid, coords).first()
    assert np.allclose(tuple(mu), want[-1], rtol=1e-9)


@pytest.mark.parametrize("name", ["kron_edges", "urand_edges"])
def test_generated_edges_come_from_a_table(spark, small, tmp_path, name):
    import duckdb

    spark.read.parquet(f"{small}/events.parquet").where("event_id < 300").write.parquet(str(tmp_path / "events.parquet"))
    con = duckdb.connect()
    for folder in (small, str(tmp_path)):
        con.execute(f"CREATE OR REPLACE VIEW events AS SELECT * FROM read_parquet('{folder}/events.parquet{'/*.parquet' if folder != small else ''}')")
        got = _rows(catalog.QUERIES[name](spark, folder))
        assert got == sorted(con.execute(catalog.ORACLES[name]).fetchall()) and 0 < len(got) <= (1000 if folder == small else 300)


def test_phases_share_their_traversals(spark, small, grid, beyond, monkeypatch):
    want = [pivots.distances(grid, "farthest", s) for s in (3, 5)]
    got = packed.prefixes(grid, (3, 5))
    assert [_rows(a) for a, _, _ in got] == [_rows(a) for a, _ in want] and [b for _, b, _ in got] == [b for _, b in want]
    assert 0 < got[0][2] < got[1][2] and moments.moments(grid, got[0][0]) == moments.moments(grid, want[0][0])
    calls, columns = [], packed.columns
    monkeypatch.setattr(packed, "columns", lambda g, sources=None, s=10, *a, **k: calls.append(s) or columns(g, sources, s, *a, **k))
    rows = catalog.phase_seconds(spark, small).collect()
    assert calls == [50] and len(rows) == 9 and all(r["seconds"] > 0 for r in rows)  # not 10, 30 and 50


def test_blocks_hold_as_many_arcs_each(spark, monkeypatch):
    """Ranges of equal numbers of ids put all arcs of the busy end into one block."""
    e = spark.range(6000).selectExpr("id % 2000 as src", "2000 + (id * 7 + id div 2000) % 50 as dst", "1 + id % 5 as length")
    g, most = prep.build(e, connected=True), []
    monkeypatch.setattr(traverse, "BLOCK_ARCS", 1500)
    monkeypatch.setattr(traverse, "STEP_ARCS", 100)
    kept = traverse.materialize

    def spy(df, name, *a, **k):
        out = kept(df, name, *a, **k)
        if name == "blocks":
            most.extend(len(r["b"]) // 4 for r in out.collect())
        return out

    monkeypatch.setattr(traverse, "materialize", spy)
    c = traverse.Csr.of(g)
    for weighted in (False, True):
        dist, _ = traverse.block_distances(g, [0, g.n - 1], weighted)
        want = np.stack([c.sssp(v, 2) if weighted else c.bfs(v) for v in (0, g.n - 1)], 1)
        assert _rows(dist) == [(v, d.tolist()) for v, d in enumerate(want)]
    assert sum(most) == 4 * g.m and max(most) < 3000 and len(most) > 8


def test_build_works_its_edges_out_once(spark):
    seen = spark.sparkContext.accumulator(0)

    def counted(batches):
        for batch in batches:
            seen.add(batch.num_rows)
            yield batch

    raw = spark.range(100).selectExpr("id as src", "id + 1 as dst").mapInArrow(counted, "src long, dst long")
    assert prep.build(raw, connected=True).m == 100 and seen.value == 100


@pytest.mark.parametrize("name", ["order_part", "event_grid", "event_path"])
def test_integer_keys_are_ranked_without_a_sort(spark, small, monkeypatch, name):
    raw, written, write = fixtures.FIXTURES[name](spark, small), [], prep.materialize
    want = prep.build(raw, connected=True)
    monkeypatch.setattr(packed, "LEAST_EDGES", 0)
    monkeypatch.setattr(prep, "materialize", lambda df, what, *a, **k: (written.append(what), write(df, what, *a, **k))[1])
    g = prep.build(raw, connected=True)
    assert "keys" not in written and "ids" not in written
    assert (g.n, g.m) == (want.n, want.m) and g.vertices.dtypes == want.vertices.dtypes
    assert _rows(g.vertices) == _rows(want.vertices) and _rows(g.edges) == _rows(want.edges.select(g.edges.columns))


def test_ranks_of_gapped_keys():
    used = np.unique(np.random.default_rng(1).integers(0, 1 << 17, 5000))
    mask = np.zeros(1 << 17, bool)
    mask[used] = True
    keys = prep.Keys.of(-7, np.packbits(mask))
    assert (keys.rank(used - 7) == np.arange(len(used))).all()
    for first, last in ((0, len(used)), (3, 4), (100, 1777), (len(used) - 1, len(used))):
        assert (keys.keys(first, last) == used[first:last] - 7).all()


@pytest.mark.parametrize("run", [layout.pca_pivot, layout.pivot_mds])
def test_axes_come_from_chunks(spark, grid, monkeypatch, run):
    want = run(grid, 5, tier="local")
    monkeypatch.setattr(layout, "gram", None)
    monkeypatch.setattr(layout, "project", None)
    out = run(grid, 5, tier="task")
    assert out.pivots == want.pivots and np.allclose(_rows(out.coords), _rows(want.coords), rtol=1e-12, atol=1e-9)


def test_product_costs_hold_the_same_products(spark, small, grid, beyond, monkeypatch):
    own = pivots.uniform(grid, 4)
    want = moments.moments(grid, pivots.distances(grid, "given", given=own)[0]).w
    gap, _, _, w, p = packed.product_costs(grid, own)
    assert w == want and p == want
    assert gap == pytest.approx(prep.gaps(grid.edges).selectExpr("avg(gap)").first()[0])
    monkeypatch.setattr(moments, "edge_gram", None)  # a join of the edges
    assert [r["form"] for r in more.order_seconds(spark, small).collect()] == ["table order", "table order, explicit matrix", "random ids", "random ids, explicit matrix"]


@pytest.mark.parametrize("start", [0, 480])
def test_sweeps_share_a_task(grid, beyond, monkeypatch, start):
    monkeypatch.setattr(structure, "bfs", None)  # a traversal each, which reads the graph anew
    assert packed.sweeps(grid, start, 2) == [60 if start == 0 else 30, 60]
    assert structure.diameter_bound(grid, start) == 60


def test_graphs_are_packed_from_their_pairs(spark, small, tmp_path, monkeypatch):
    """Neither the simple edges nor their lengths are worked out for levels; repeated lines and missing events change nothing."""
    li, events = spark.read.parquet(f"{small}/lineitem.parquet"), spark.read.parquet(f"{small}/events.parquet")
    li.unionByName(li.selectExpr("* except (l_quantity)", "l_quantity + 1 as l_quantity")).write.parquet(str(tmp_path / "lineitem.parquet"))
    events.where("event_id not in (17, 40)").write.parquet(str(tmp_path / "events.parquet"))
    for name in ("orders", "customer", "part", "supplier"):
        spark.read.parquet(f"{small}/{name}.parquet").write.parquet(str(tmp_path / f"{name}.parquet"))
    d, want = str(tmp_path), {}
    names = ("order_part", "event_grid", "holed_grid", "customer_part", "customer_supplier", "part_supplier", "trade")
    for name in names:
        want[name] = prep.build(fixtures.FIXTURES[name](spark, d), connected=True)
    monkeypatch.setattr(packed, "LEAST_EDGES", 0)
    written, write = [], prep.materialize
    monkeypatch.setattr(prep, "materialize", lambda df, what, *a, **k: (written.append(what), write(df, what, *a, **k))[1])
    got = {name: prep.build(fixtures.FIXTURES[name](spark, d), connected=True) for name in names}
    assert set(written) == {"pairs", "vertices"}
    for name, g in got.items():
        assert (g.n, g.m) == (want[name].n, want[name].m) and _rows(g.vertices.select("vid", "orig", "deg")) == _rows(want[name].vertices.select("vid", "orig", "deg"))
        assert _rows(g.edges) == _rows(want[name].edges.select(g.edges.columns))


def _same_forms(got, want, key):
    got, want = ({tuple(r[c] for c in key): r for r in rows} for rows in (got, want))
    assert got.keys() == want.keys()
    return [(got[k], want[k]) for k in want]


def test_vector_forms_in_a_task(spark, small, monkeypatch):
    want = experiments.vector_forms(spark, small).collect()
    monkeypatch.setattr(traverse, "DRIVER_EDGES", 100)
    monkeypatch.setattr(vectors, "SPAN_ARCS", 50)
    monkeypatch.setattr(moments, "orthogonalise", None)  # tables of columns, and joins of the edges with them
    monkeypatch.setattr(baselines, "orthogonalise", None)
    monkeypatch.setattr(baselines, "small_product", None)
    for got, own in _same_forms(experiments.vector_forms(spark, small).collect(), want, ("form",)):
        assert got["kept"] == own["kept"] and np.allclose((got["mu1"], got["mu2"]), (own["mu1"], own["mu2"]), rtol=1e-9)


def test_substeps_in_a_task(spark, small, beyond, monkeypatch):
    monkeypatch.setattr(baselines, "orthogonalise", None)
    rows = experiments.substep_seconds(spark, small).collect()
    assert len(rows) == 20 and {r["step"] for r in rows} == set(vectors.STEPS) and all(r["seconds"] > 0 for r in rows)


def test_orthogonalisation_in_a_task(spark, small, monkeypatch):
    want = more.orthogonalisation(spark, small).collect()
    monkeypatch.setattr(traverse, "DRIVER_EDGES", 100)
    monkeypatch.setattr(moments, "gram_schmidt", None)  # all columns on the driver
    monkeypatch.setattr(packed, "CHUNK", 100)
    monkeypatch.setattr(vectors, "CHUNK", 100)
    rows = _same_forms(more.orthogonalisation(spark, small).collect(), want, ("graph", "s", "method"))
    assert len(rows) == 16
    for got, own in rows:
        assert got["kept"] == own["kept"] and got["loss"] <= max(100 * own["loss"], 1e-12)


def test_triangles_without_wedges(spark, small, monkeypatch):
    want = _rows(structure.triangles(catalog._graph(spark, small, "trade")))
    monkeypatch.setattr(traverse, "DRIVER_EDGES", 100)
    monkeypatch.setattr(packed, "LEAST_EDGES", 0)
    monkeypatch.setattr(packed, "WEDGES", 50)
    monkeypatch.setattr(packed, "BLOCK", 64)
    monkeypatch.setattr(structure, "arcs", None)
    g = prep.build(fixtures.trade(spark, small), connected=True)
    found = structure.triangles(g)
    assert _rows(found) == want and len(want) > 1000
    assert "Join" not in found._jdf.queryExecution().toString()


def _no_edges(monkeypatch):
    """As for a graph of more edges than the driver may hold, whose edges may not be worked out as a table."""
    def edges(g):
        raise AssertionError("the edges are worked out")

    monkeypatch.setattr(catalog, "_built", {})
    monkeypatch.setattr(traverse, "DRIVER_EDGES", 100)
    monkeypatch.setattr(packed, "LEAST_EDGES", 0)
    monkeypatch.setattr(packed, "CHUNK", 100)
    monkeypatch.setattr(placed, "CHUNK", 100)
    monkeypatch.setattr(vectors, "SPAN_ARCS", 50)
    monkeypatch.setattr(prep.PackedGraph, "edges", property(edges))


@pytest.mark.parametrize("query", [catalog.spectral_quality, more.layout_quality])
def test_qualities_without_joins_of_the_edges(spark, small, monkeypatch, query):
    want = {r[0]: r[1:] for r in query(spark, small).collect()}
    _no_edges(monkeypatch)
    found = query(spark, small)
    assert "Join" not in found._jdf.queryExecution().executedPlan().toString()  # nor all variants' joins in one plan
    got = {r[0]: r[1:] for r in found.collect()}
    assert got.keys() == want.keys()
    for name in want:
        assert np.allclose(got[name], want[name], rtol=1e-7), name


def test_coordinates_of_other_columns_in_a_task(spark, grid, monkeypatch):
    """Stress against the pivots of another layout; coordinates of a plain table."""
    (a, own), (b, _) = (pivots.distances(grid, "uniform", 4, seed, tier="task") if seed else pivots.distances(grid, "farthest", 4, tier="task") for seed in (1, 0))
    drawn = layout.spectral(grid, 4, found=(b, own), tier="task").coords
    table = spark.createDataFrame(drawn.collect(), drawn.schema)
    want = [[quality.pair_stress(grid, table, a, own).first(), quality.residual(grid, table).first()], _rows(refine.stress_rounds(grid, table, a, own, 2)), _rows(refine.centroid_rounds(grid, table, 2))]
    monkeypatch.setattr(traverse, "DRIVER_EDGES", 100)
    for c in (drawn, table):
        assert np.allclose([*quality.pair_stress(grid, c, a, own).first(), *quality.residual(grid, c).first()], [*want[0][0], *want[0][1]], rtol=1e-9)
        better = refine.stress_rounds(grid, c, a, own, 2)
        assert np.allclose(_rows(better), want[1], rtol=1e-9, atol=1e-9)
        assert np.allclose(_rows(refine.centroid_rounds(grid, c, 2)), want[2], rtol=1e-9, atol=1e-9)
        assert np.allclose(refine.rayleigh(grid, better).first(), refine.rayleigh(grid, spark.createDataFrame(better.collect(), better.schema)).first(), rtol=1e-9)
