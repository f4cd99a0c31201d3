import pytest
from pyspark.sql import functions as F

from spectralayout.operators import quality
from spectralayout.sources import edgelists


@pytest.fixture(scope="module")
def arcs(spark):
    return spark.range(1000).select((F.col("id") % 37).alias("src"), (F.col("id") % 41).alias("dst"))


def _collected(df):
    return lambda: df.collect()


def test_costs_tell_a_shuffle(spark, arcs):
    grouped = quality.spark_cost(spark, _collected(arcs.groupBy("src").count())).agg(F.sum("shuffle_write_bytes"), F.sum("tasks")).first()
    plain = quality.spark_cost(spark, _collected(arcs.where("src = 3"))).agg(F.sum("shuffle_write_bytes"), F.sum("tasks")).first()
    assert grouped[0] > 0 and plain[0] == 0 and grouped[1] > 0 and plain[1] > 0


def test_costs_of_nothing(spark):
    assert quality.spark_cost(spark, lambda: None).isEmpty()


def test_bucketed_table_needs_no_shuffle(spark, arcs, tmp_path):
    kept = edgelists.write_bucketed(arcs, "bucketed_arcs", str(tmp_path / "b"), 4)
    try:
        assert sorted(map(tuple, kept.collect())) == sorted(map(tuple, arcs.collect()))
        own = kept.groupBy("src").agg(F.count("*").alias("n"))
        assert "Exchange" not in own._jdf.queryExecution().executedPlan().toString()
        assert sorted(map(tuple, own.collect())) == sorted(map(tuple, arcs.groupBy("src").agg(F.count("*").alias("n")).collect()))
    finally:
        spark.sql("DROP TABLE bucketed_arcs")
