"""Joins whose left side may hold a large share of its rows under one key."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows below which a join is left to one task a key whatever its keys.
SMALL = 1000


def shuffle_partitions(spark) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def salted_join(left: DataFrame, right: DataFrame, key: str, spread: str, how: str = "inner", counts: DataFrame | None = None, parts: int | None = None) -> DataFrame:
    """``left`` joined with ``right`` on ``key``; no task gets more than about one ``parts``-th of ``left`` for one key.

    Keys with more than that share are cut into salts by a hash of ``spread`` and their rows of ``right`` are repeated
    for each salt. There are fewer than ``parts`` such keys, so the list of them is small whatever the data.
    ``counts`` (key, rows) may be given where it is known. Null keys match nothing.
    """
    spark = left.sparkSession
    parts = parts or 4 * shuffle_partitions(spark)
    counts = left.groupBy(key).agg(F.count("*").alias("rows")) if counts is None else counts.select(key, "rows")
    counts = counts.where(F.col(key).isNotNull())
    total, most = counts.agg(F.sum("rows"), F.max("rows")).first()
    if not total or total < SMALL or most * parts <= total:
        return left.join(right, key, how)
    hot = counts.where(F.col("rows") * parts > total).select(key, F.ceil(F.col("rows") * parts / total).cast("int").alias("__salts"))
    hot = spark.createDataFrame(hot.collect(), hot.schema)  # fewer than ``parts`` rows
    here = left.join(F.broadcast(hot), key, "left").withColumn("__salt", F.coalesce(F.pmod(F.xxhash64(spread), F.col("__salts")).cast("int"), F.lit(0))).drop("__salts")
    there = right.join(F.broadcast(hot), key, "left").withColumn("__salt", F.explode(F.sequence(F.lit(0), F.coalesce(F.col("__salts") - 1, F.lit(0))))).drop("__salts")
    return here.join(there, [key, "__salt"], how).drop("__salt")
