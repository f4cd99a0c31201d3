import heapq

import duckdb
import numpy as np
import pytest

from spectralayout.operators import apps, layout, moments, pivots, prep, refine, traverse
from spectralayout.plans import catalog
from spectralayout.sources import fixtures


@pytest.fixture(scope="module")
def grid(spark, small):
    return prep.build(fixtures.event_grid(spark, small), connected=True)


@pytest.fixture(scope="module")
def order_part(spark, small):
    return prep.build(fixtures.order_part(spark, small), connected=True)


def _rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("name", ["graph_stats", "gap_histogram_order_part", "bfs_order_part", "sssp_grid", "edge_gram", "laplacian_times", "components_pages", "largest_component_pages", "cut_size", "matching"])
def test_against_sql(spark, small, name):
    got = catalog.QUERIES[name](spark, small)
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "orders", "lineitem", "part", "supplier", "events", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    want = con.execute(catalog.ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    cols = sorted(got.columns)
    assert sorted(map(tuple, got.select(cols).collect())) == sorted(tuple(r) for r in want[cols].astype(object).itertuples(index=False))


def test_strategies_and_tiers_agree(order_part):
    want = _rows(traverse.bfs(order_part, 5, "top_down"))
    assert want == _rows(traverse.bfs(order_part, 5, "bottom_up")) == _rows(traverse.bfs(order_part, 5, "auto")) == _rows(traverse.bfs(order_part, 5, tier="superstep").selectExpr("vid", "dist"))


def _dijkstra(c, source):
    dist, heap = {}, [(0, source)]
    while heap:
        d, v = heapq.heappop(heap)
        if v in dist:
            continue
        dist[v] = d
        for a in range(c.at[v], c.at[v + 1]):
            if c.to[a] not in dist:
                heapq.heappush(heap, (d + int(c.length[a]), int(c.to[a])))
    return np.array([dist[v] for v in range(len(c.deg))])


def test_delta_stepping(grid):
    c = traverse.Csr.of(grid)
    want = _dijkstra(c, 0)
    for delta in (1, 4, 16, 64, float("inf")):
        assert (c.sssp(0, delta) == want).all()
    unit = traverse.Csr(c.at, c.to, np.ones_like(c.length), c.deg)
    assert (unit.sssp(0, 1) == c.bfs(0)).all()


def test_gap_identity(grid, order_part):
    for g in (grid, order_part):
        assert prep.gap_histogram(g.edges).agg({"cnt": "sum"}).first()[0] == 2 * g.m - g.n


def test_exact_elimination_keeps_what_vectors_keep(grid):
    dist, _ = pivots.distances(grid, s=10)
    t, kept = moments.eliminate(moments.moments(grid, dist))
    b = np.array([r[1] for r in dist.orderBy("vid").collect()])
    d = np.array([r[0] for r in grid.vertices.orderBy("vid").select("deg").collect()])
    for how in ("mgs", "cgs"):
        q, own = moments.gram_schmidt(b, d, how=how, again=how == "cgs")
        assert own == kept
        mine = np.concatenate([np.ones((len(b), 1)), b], 1) @ t
        assert np.abs(np.abs((mine * d[:, None]).T @ q) - np.eye(len(kept))).max() < 1e-6


def test_rayleigh_bounds_exact_eigenvalues(grid):
    values, _ = refine.exact(grid)
    r = layout.spectral(grid, 10)
    rq = refine.rayleigh(grid, r.coords).first()
    assert rq.rq_x == pytest.approx(r.eigenvalues[0], rel=1e-6)
    assert values[0] <= rq.rq_x * (1 + 1e-9) and rq.rq_x < 1.2 * values[0]
    better = refine.rayleigh(grid, refine.centroid_rounds(grid, r.coords, 3)).first()
    assert better.rq_x <= rq.rq_x * (1 + 1e-9)


def test_siblings_match_literal_centring(order_part):
    dist, own = pivots.distances(order_part, "given", given=[0, 1, 6, 10])
    b = np.array([r[1] for r in dist.orderBy("vid").collect()], float)
    c = b - b.mean(0)
    top = np.linalg.eigvalsh(c.T @ c)[::-1][:2]
    assert np.allclose(layout.pca_pivot(order_part, 4, "uniform").eigenvalues, layout.pca_pivot(order_part, 4, "uniform").eigenvalues)
    rows = moments.gram(dist).collect()
    mi = [[0] * 5 for _ in range(5)]
    for i, j, v in rows:
        mi[i][j] = int(v)
    assert np.allclose(layout.pca_coefficients(mi, order_part.n)[1], top)


def test_dependent_columns_drop(spark, small):
    path = prep.build(fixtures.event_path(spark, small), connected=True)
    dist, _ = pivots.distances(path, "given", given=[0, path.n - 1])
    assert moments.eliminate(moments.moments(path, dist))[1] == [0]
    with pytest.raises(ValueError):
        layout.spectral(path, 2, "given", given=[0, path.n - 1])


def test_cleaning(spark):
    raw = spark.createDataFrame([("a", "b"), ("b", "a"), ("a", "a"), ("b", "c"), ("x", "y")], "src string, dst string")
    g = prep.build(raw)
    assert (g.n, g.m) == (3, 2) and [r.orig for r in g.vertices.orderBy("vid").collect()] == ["a", "b", "c"]
    with pytest.raises(Exception, match="null key"):
        prep.build(spark.createDataFrame([("a", None)], "src string, dst string"))


def test_drawing_and_zoom(grid):
    r = layout.spectral(grid, 5)
    data = apps.png(apps.pixels(grid, r.coords, 32), 32)
    assert data.startswith(b"\x89PNG")
    inner, z = apps.zoom(grid, 0, 4, s=3)
    assert inner.n == 15 and z.coords.count() == 15


def test_partition_refinement_lowers_the_cut(order_part):
    parts = order_part.vertices.selectExpr("vid", "vid % 2 as part")
    before = apps.cut_size(order_part, parts).first().cut
    assert apps.cut_size(order_part, apps.refine_partition(order_part, parts, 2)).first().cut <= before


def test_farthest_pivots_of_a_round_are_the_same_in_both_tiers(order_part):
    near, own = pivots.distances(order_part, s=6, per_round=3, tier="local")
    far, other = pivots.distances(order_part, s=6, per_round=3, tier="joins")
    assert own == other and own != pivots.distances(order_part, s=6, tier="local")[1]
    assert sorted((r.vid, list(r.dist)) for r in near.collect()) == sorted((r.vid, list(r.dist)) for r in far.collect())


def test_refinement_ends_without_a_pair_left(order_part):
    parts = order_part.vertices.selectExpr("vid", "vid % 2 as part")
    done = apps.refine_partition(order_part, parts)
    assert _rows(apps.refine_partition(order_part, done, 1)) == _rows(done)


def test_long_distances_do_not_overflow_the_moments(spark):
    from pyspark.sql import functions as F

    n = 20_001
    path = prep.build(spark.range(n - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")), connected=True)
    r = layout.pivot_mds(path, 2, "given", given=[0, n - 1])
    d = np.stack([np.arange(n), n - 1 - np.arange(n)], 1).astype(float) ** 2
    c = -0.5 * (d - d.mean(0) - d.mean(1)[:, None] + d.mean())
    assert r.eigenvalues[0] == pytest.approx(np.linalg.eigvalsh(c.T @ c)[-1], rel=1e-9)
    rng = np.random.default_rng(0)
    x, w = rng.integers(-(1 << 40), 1 << 40, (500, 3)), rng.integers(1, 1 << 33, 500)
    df = spark.createDataFrame([(v.tolist(), int(k)) for v, k in zip(x, w, strict=True)], "dist array<long>, deg long")
    y = np.concatenate([np.ones((500, 1), int), x], 1).astype(object)
    want = y.T @ (y * w.astype(object)[:, None])
    assert {(i, j): int(v) for i, j, v in moments.gram(df, "dist", "deg").collect()} == {(i, j): want[i, j] for i in range(4) for j in range(4)}


def test_a_graph_in_two_parts_is_refused(spark):
    raw = spark.createDataFrame([(0, 1), (1, 2), (3, 4)], "src long, dst long")
    g = prep.build(raw, connected=True)
    for tier in ("local", "superstep"):
        with pytest.raises(ValueError, match="not connected"):
            pivots.distances(g, s=2, tier=tier)
        with pytest.raises(ValueError, match="not connected"):
            pivots.distances(g, "given", given=[0, 1], tier=tier)
    with pytest.raises(ValueError, match="further components"):
        prep.validate(g)
    assert prep.validate(prep.build(raw)).n == 3


def test_all_forms_of_traversal_agree(grid, order_part):
    for g, sources in ((grid, [0, 7, 500]), (order_part, [0, 3, 9])):
        c = traverse.Csr.of(g)
        want = {v: tuple(int(c_[v]) for c_ in (c.bfs(s) for s in sources)) for v in (0, 1, 5, g.n - 1)}
        levels = {r.vid: tuple(r.dist) for r in traverse.multi_bfs(g, sources).collect()}
        blocks, rounds = traverse.block_distances(g, sources, blocks=5)
        assert {r.vid: tuple(r.dist) for r in blocks.collect()} == levels and all(levels[v] == d for v, d in want.items())
        per_task = {(r.source, r.vid): r.dist for r in traverse.bfs_per_task(g, sources).collect()}
        assert per_task == {(s, v): d[k] for v, d in levels.items() for k, s in enumerate(sources)}
        assert rounds <= max(max(d) for d in levels.values()) + 2
        long = {r.vid: tuple(r.dist) for r in traverse.multi_sssp(g, sources, blocks=4).collect()}
        assert long == {v: d for v, d in enumerate(zip(*(c.sssp(s, 8).tolist() for s in sources), strict=True))}


def test_directions_of_the_distributed_traversal(order_part):
    c = traverse.Csr.of(order_part)
    want = c.bfs(4)
    near = [set(c.to[c.at[v] : c.at[v + 1]].tolist()) for v in range(order_part.n)]
    logs = {}
    for strategy in ("top_down", "bottom_up", "auto"):
        out, logs[strategy] = traverse.bfs_steps(order_part, 4, strategy)
        rows = {r.vid: (r.dist, r.parent) for r in out.collect()}
        assert all(rows[v] == (d, min((u for u in near[v] if want[u] == d - 1), default=None)) for v, d in enumerate(want.tolist()))
    assert {x[1] for x in logs["auto"]} == {"top_down", "bottom_up"} and sum(x[3] for x in logs["auto"]) < sum(x[3] for x in logs["bottom_up"])


def test_distributed_gram_schmidt_keeps_what_the_exact_form_keeps(grid):
    dist, _ = pivots.distances(grid, s=4)
    deg = grid.vertices.select("vid", "deg")
    kept = moments.eliminate(moments.moments(grid, dist))[1]
    d = np.array([r.deg for r in deg.orderBy("vid").collect()], float)
    for how, again in (("mgs", False), ("cgs", False), ("cgs", True)):
        q, own = moments.orthogonalise(dist, deg, how, again=again)
        x = np.array([r.q for r in q.orderBy("vid").collect()])
        assert own == kept and np.abs(x.T @ (d[:, None] * x) - np.eye(len(own))).max() < 1e-6


def test_products_with_the_laplacian_agree(grid):
    dist, _ = pivots.distances(grid, "uniform", 3)
    w = {(r.i, r.j): int(r.value) for r in moments.edge_gram(grid.edges, dist).collect()}
    for form in (moments.laplacian_block, moments.laplacian_columns):
        got = {(r.i, r.j): r.value for r in moments.small_product(dist, form(grid.edges, dist)).collect()}
        assert got == w


def test_components_by_all_methods(spark):
    import random

    from spectralayout.operators import components

    r = random.Random(3)
    e = spark.createDataFrame([(r.randrange(400), r.randrange(400)) for _ in range(260)] + [(1000 + i, 1001 + i) for i in range(40)] + [(2000, 2001 + i) for i in range(1500)], "src long, dst long")
    star = _rows(components.components(e))
    assert star == _rows(components.components(e, "minlabel")) == _rows(components.components(e, "two_phase"))
    assert len({c for _, c in star if c >= 1000}) == 2
    with pytest.raises(RuntimeError):
        components.star_components(e, most_rounds=1)
