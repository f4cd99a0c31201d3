"""Relational queries, further forms and streams against their SQL and small brute-force forms."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from spectralayout.operators import apps, baselines, layout, prep, quality
from spectralayout.plans import catalog, experiments, relational
from spectralayout.sources import fixtures
from spectralayout.streaming import edges as streams

ALL = relational.ORACLES | experiments.ORACLES
NAMES = sorted(relational.ORACLES) + ["bfs_parents", "traversal_steps", "block_path", "bfs_per_task", "small_product", "pivot_mds_path_s2", "spectral_blocks_s2", "vector_cgs_s2", "residual_grid", "partition_pixels", "stream_window_degrees", "stream_session_degrees", "stream_running_degrees"]


@pytest.mark.parametrize("name", NAMES)
def test_against_sql(spark, small, name):
    got = (relational.QUERIES | experiments.QUERIES)[name](spark, small)
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "orders", "lineitem", "part", "supplier", "events", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    want = con.execute(ALL[name])
    cols = [c[0] for c in want.description]
    assert sorted(got.columns) == sorted(cols)
    text = lambda r: tuple(f"{x:.9g}" if isinstance(x, float) else str(x) for x in r)
    assert sorted(map(text, got.select(cols).collect())) == sorted(map(text, want.fetchall()))


def test_generators(spark):
    assert prep.build(fixtures.path(spark, 9), connected=True).m == 8 and prep.build(fixtures.star(spark, 9), connected=True).m == 8
    assert prep.build(fixtures.complete(spark, 9), connected=True).m == 36 and prep.build(fixtures.grid(spark, 4, 3), connected=True).m == 17
    wide = fixtures.urand(spark, 27, degree=1).limit(200_000).agg(F.max("src"), F.count_distinct("src"), F.corr("src", "dst")).first()
    assert wide[0] > 0.99 * 2**27 and wide[1] > 199_000 and abs(wide[2]) < 0.02


def test_coupled_form_equals_the_decoupled_one(spark, small):
    g = prep.build(fixtures.event_grid(spark, small), connected=True)
    one, two = baselines.coupled_spectral(g, 4), layout.spectral(g, 4, metric="identity", weighted=True)
    assert one.pivots == two.pivots and np.allclose(one.eigenvalues, two.eigenvalues, rtol=1e-6)
    assert quality.principal_angle(g, one.coords, two.coords) < 1e-5 < quality.principal_angle(g, one.coords, layout.pca_pivot(g, 4).coords)


def test_every_layout_shows_the_four_holes(spark, medium):
    assert {r.holes for r in experiments.layout_holes(spark, medium).collect()} == {4}


def test_sectors_and_colours(spark, small):
    g, coords, parts = catalog._mesh_parts(spark, small)
    n = [r["count"] for r in apps.sphere_partition(coords, 5).groupBy("part").count().collect()]
    assert len(n) == 5 and max(n) - min(n) <= 1
    assert apps.colour_png(apps.class_pixels(g, coords, parts, 32), 32).startswith(b"\x89PNG")


def test_late_rows_and_refresh(spark, tmp_path):
    t = lambda h: f"2024-01-01 {h:02d}:00:00"
    for k, rows in enumerate(([(1, t(1), 1), (2, t(9), 1)], [(3, t(2), 1), (4, t(12), 2)], [(5, t(23), 2)])):
        df = spark.createDataFrame(rows, "event_id long, at string, user_id long").selectExpr("event_id", "timestamp(at) as ts", "user_id")
        df.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        query = streams.window_degrees(spark.readStream.schema(df.schema).parquet(str(tmp_path / "in"))).writeStream.format("noop").option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
        query.awaitTermination()
        assert streams.late_rows(query) == (k == 1)  # the event of two o'clock comes after the watermark passed eight
    edges = fixtures.grid(spark, 6, 6)
    edges.where("dst < 18").write.parquet(str(tmp_path / "edges"))
    draw = lambda e: layout.spectral(prep.build(e), 4).coords
    for part in (None, edges.where("dst >= 18")):
        if part is not None:
            part.write.mode("append").parquet(str(tmp_path / "edges"))
        stream = spark.readStream.schema(edges.schema).parquet(str(tmp_path / "edges"))
        streams.refresh_layout(stream, str(tmp_path / "out"), draw, str(tmp_path / "marks")).awaitTermination()
    rows = spark.read.parquet(str(tmp_path / "out" / "coords"))
    assert rows.groupBy("batch").count().orderBy("batch").collect()[-1]["count"] == 36
