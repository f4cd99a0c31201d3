"""A bounded, reproducible sample of labelled texts for fitting a classifier on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def held_out(doc_id, modulus: int, remainder: int):
    """Whether crc32 of the id as text leaves ``remainder``; null ids are held out."""
    return F.coalesce(F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(modulus)) == remainder, F.lit(True))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, modulus: int, remainder: int, most: int) -> DataFrame:
    """(id, text, copy, y) of at most ``most`` labelled documents outside the held-out fold, chosen by a hash of the id.

    The bound is on rows of the labels table, so the broadcast side never grows
    with the corpus. ``copy`` tells texts of one id apart, so that a fit can put
    its rows in an order that no partitioning changes. Labels other than 0 and 1, nulls and ids with two different
    labels are left out.
    """
    own = labels.select(F.col("doc_id").cast("long").alias("id"), F.col(label).cast("int").alias("y")).where("id is not null and y in (0, 1)").where(~held_out("id", modulus, remainder))
    own = own.groupBy("id").agg(F.min("y").alias("y"), F.max("y").alias("z")).where("y = z").select("id", "y")
    chosen = own.orderBy(F.xxhash64("id", F.lit(11)), "id").limit(most)
    base = docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text"))
    return base.join(F.broadcast(chosen), "id").select("id", "text", F.xxhash64("text").alias("copy"), "y")
