"""Graphs as text: delimited edge lists, JSON lines and coordinate-matrix files, read and written by Spark's own readers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_delimited(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#", weighted: bool = False) -> DataFrame:
    """(src, dst[, length]) of an edge list; lines that begin with ``comment`` are skipped."""
    return spark.read.csv(path, sep=sep, comment=comment, schema="src long, dst long" + ", length long" * weighted)


def write_delimited(edges: DataFrame, path: str, sep: str = "\t") -> None:
    edges.write.csv(path, sep=sep, mode="overwrite")


def read_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("src long, dst long, length long").json(path)


def read_matrix(spark: SparkSession, path: str) -> DataFrame:
    """(src, dst, length) of coordinate-matrix text: ``%`` comments, one line of sizes, then 1-based entries.

    The line of sizes is the one without comment whose first two numbers bound
    all entries; it is marked by the writer's header and found in its own file.
    Entries without a value count as 1; values are rounded down to integers, at
    least 1.
    """
    lines = spark.read.text(path).select(F.trim("value").alias("line"), F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_block_start").alias("at"), F.monotonically_increasing_id().alias("k")).where("line <> ''")
    # sizes follow a file's comments; files without comments (parts of a written table) hold entries only
    heads = lines.where(F.col("line").startswith("%") & (F.col("at") == 0)).groupBy("file").agg(F.max("k").alias("last"))
    first = lines.where(~F.col("line").startswith("%")).join(heads, "file").where("k > last").groupBy("file").agg(F.min("k").alias("skip"))
    body = lines.where(~F.col("line").startswith("%")).join(F.broadcast(first), "file", "left").where(F.col("skip").isNull() | (F.col("k") != F.col("skip")))
    t = F.split("line", "\\s+")
    value = F.when(F.size(t) > 2, F.greatest(F.floor(F.abs(t[2].cast("double"))), F.lit(1))).otherwise(F.lit(1))
    return body.select((t[0].cast("long") - 1).alias("src"), (t[1].cast("long") - 1).alias("dst"), value.cast("long").alias("length"))


def write_matrix(edges: DataFrame, path: str) -> None:
    """Coordinate-matrix text in a folder: one file with the comment and the sizes, the others with entries."""
    r = edges.agg(F.max(F.greatest("src", "dst")), F.count("*")).first()
    size = (r[0] if r[0] is not None else -1) + 1
    edges.select(F.concat_ws(" ", F.col("src") + 1, F.col("dst") + 1, F.col("length")).alias("value")).write.mode("overwrite").text(path)
    head = "%%MatrixMarket matrix coordinate integer symmetric\n" + f"{size} {size} {r[1]}"
    edges.sparkSession.createDataFrame([(head,)], "value string").coalesce(1).write.mode("append").text(path)


def write_coords(coords: DataFrame, path: str, form: str = "parquet") -> None:
    """Coordinates as Parquet, CSV, JSON or ORC."""
    coords.write.mode("overwrite").format(form).save(path)


def write_bucketed(rows: DataFrame, table: str, path: str, buckets: int, by: str = "src") -> DataFrame:
    """Rows as a table dealt by ``by`` into sorted buckets: joins and aggregates on that column then need no shuffle.

    Rows are dealt before they are written, so that each bucket is one file. A column in which one value holds most
    rows makes one large file; its rows stay whole.
    """
    dealt = rows.repartition(buckets, by)
    dealt.write.bucketBy(buckets, by).sortBy(by).option("path", path).mode("overwrite").saveAsTable(table)
    return rows.sparkSession.table(table)


def write_graphml(edges: DataFrame, coords: DataFrame, path: str) -> None:
    """One XML element a line, nodes with their places and edges, to be framed by the reader's header and footer."""
    node = coords.select(F.format_string('<node id="n%d"><data key="x">%s</data><data key="y">%s</data></node>', "vid", F.col("x").cast("string"), F.col("y").cast("string")).alias("value"))
    edge = edges.select(F.format_string('<edge source="n%d" target="n%d"/>', "src", "dst").alias("value"))
    node.unionByName(edge).write.mode("overwrite").text(path)
