"""Graphs over the given tables: every function returns edges (src, dst[, length]) before cleaning."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _shift(df: DataFrame, column: str) -> int:
    """1 + the largest left key, so that right keys follow left ones."""
    return 1 + (df.agg(F.max(column)).first()[0] or 0)


def _paired(edges: DataFrame, pairs: DataFrame, rows: DataFrame, each: int = 1) -> DataFrame:
    """``edges`` with its pairs before they are made unique, at most ``each`` a row of ``rows``; ``prep.build`` packs them without a shuffle of the lengths."""
    edges._pairs = pairs, lambda: rows.count() * each
    return edges


def order_part(spark, sf_dir):
    li = _read(spark, sf_dir, "lineitem")
    up = _shift(_read(spark, sf_dir, "orders"), "o_orderkey")
    ends = F.col("l_orderkey").alias("src"), (F.col("l_partkey") + up).alias("dst")
    edges, clean = li.groupBy(*ends).agg(F.max("l_quantity").cast("long").alias("length")), li.where("l_quantity is null or l_quantity < 1").isEmpty()
    return _paired(edges, li.select(*ends), li) if clean else edges  # the lengths of pairs are not looked at


def customer_part(spark, sf_dir):
    up = _shift(_read(spark, sf_dir, "customer"), "c_custkey")
    own = _read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(_read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    pairs = own.select(F.col("o_custkey").alias("src"), (F.col("l_partkey") + up).alias("dst"))
    return _paired(pairs.distinct(), pairs, _read(spark, sf_dir, "lineitem"))


def customer_supplier(spark, sf_dir):
    up = _shift(_read(spark, sf_dir, "customer"), "c_custkey")
    own = _read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(_read(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    pairs = own.select(F.col("o_custkey").alias("src"), (F.col("l_suppkey") + up).alias("dst"))
    return _paired(pairs.distinct(), pairs, _read(spark, sf_dir, "lineitem"))


def part_supplier(spark, sf_dir):
    up = _shift(_read(spark, sf_dir, "part"), "p_partkey")
    li = _read(spark, sf_dir, "lineitem")
    pairs = li.select(F.col("l_partkey").alias("src"), (F.col("l_suppkey") + up).alias("dst"))
    return _paired(pairs.distinct(), pairs, li)


def grid_width(spark, sf_dir) -> int:
    return math.isqrt(_read(spark, sf_dir, "events").count())


def event_grid(spark, sf_dir):
    """A square mesh over event ids; an edge's length is 1 + the floor of its ends' difference in value."""
    w = grid_width(spark, sf_dir)
    v = _read(spark, sf_dir, "events").where(F.col("event_id") < w * w).select(F.col("event_id").alias("id"), "value")
    ends = v.select(F.col("id").alias("src"), F.col("value").alias("x"), F.explode(F.array(F.when((F.col("id") + 1) % w != 0, F.col("id") + 1), F.when(F.col("id") + w < w * w, F.col("id") + w))).alias("dst")).where("dst is not null")
    edges = ends.join(v.select(F.col("id").alias("dst"), F.col("value").alias("y")), "dst").select("src", "dst", (1 + F.floor(F.abs(F.col("x") - F.col("y")))).cast("long").alias("length"))
    bad = F.coalesce(F.col("length") <= 0, F.lit(True))
    return _paired(edges, edges.where(F.when(bad, F.raise_error("null key or length below 1").cast("boolean")).otherwise(F.lit(True))).select("src", "dst"), v, 2)


def holed_grid(spark, sf_dir):
    """The mesh without four square holes."""
    w = grid_width(spark, sf_dir)

    def solid(c):
        in_hole = [F.floor(10 * x / w).isin(2, 3, 6, 7) for x in (F.floor(F.col(c) / w), F.col(c) % w)]
        return ~(in_hole[0] & in_hole[1])

    whole = event_grid(spark, sf_dir)
    pairs, most = whole._pairs
    out = whole.where(solid("src") & solid("dst"))
    out._pairs = pairs.where(solid("src") & solid("dst")), most
    return out


def geo_tree(spark, sf_dir):
    """Root 0, then regions, nations, customers and orders, each joined to its parent."""
    nr, nn = _read(spark, sf_dir, "region").count(), _read(spark, sf_dir, "nation").count()
    cust = _read(spark, sf_dir, "customer")
    r0, n0 = 1, 1 + nr
    c0 = n0 + nn
    o0 = c0 + _shift(cust, "c_custkey")
    region = _read(spark, sf_dir, "region").select(F.lit(0).cast("long").alias("src"), (F.col("r_regionkey") + r0).cast("long").alias("dst"))
    nation = _read(spark, sf_dir, "nation").select((F.col("n_regionkey") + r0).cast("long"), (F.col("n_nationkey") + n0).cast("long"))
    customer = cust.select((F.col("c_nationkey") + n0).cast("long"), F.col("c_custkey") + c0)
    orders = _read(spark, sf_dir, "orders").select(F.col("o_custkey") + c0, F.col("o_orderkey") + o0)
    all_ = region.union(nation).union(customer).union(orders)
    return _paired(all_, all_, all_)


def event_path(spark, sf_dir):
    n = _read(spark, sf_dir, "events").count()
    return spark.range(max(0, n - 1)).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))


def user_chain(spark, sf_dir):
    """Consecutive events of each user; every user's first event hangs on hub -1."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return _read(spark, sf_dir, "events").select(F.coalesce(F.lag("event_id").over(w), F.lit(-1)).cast("long").alias("src"), F.col("event_id").alias("dst"))


def page_links(spark, sf_dir):
    """Pages, the terms they link to and their hosts, under string keys."""
    p = _read(spark, sf_dir, "pages")
    page = F.concat(F.lit("p:"), F.col("page_id").cast("string"))
    href = p.select(page.alias("src"), F.explode(F.expr(r"regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)")).alias("h")).select("src", F.concat(F.lit("t:"), "h").alias("dst"))
    host = p.select(page.alias("src"), F.concat(F.lit("h:"), F.lower(F.regexp_extract("url", "://([^/?#]*)", 1))).alias("dst"))
    return href.union(host).distinct()


def trade(spark, sf_dir):
    """Customers, parts and suppliers, joined where a line item brings two of them together: the fixture with triangles."""
    up = _shift(_read(spark, sf_dir, "customer"), "c_custkey")
    upper = up + _shift(_read(spark, sf_dir, "part"), "p_partkey")
    own = _read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(_read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    c, p, s = F.col("o_custkey"), F.col("l_partkey") + up, F.col("l_suppkey") + upper
    pairs = own.select(F.inline(F.array(*[F.struct(x.alias("src"), y.alias("dst")) for x, y in ((c, p), (c, s), (p, s))])))
    return _paired(pairs.distinct(), pairs, _read(spark, sf_dir, "lineitem"), 3)


_PRIME = 2147483647


def scrambled(x):
    """A number below 2**31 - 1 from an integer, by steps modulo that prime that stay within 64 bits and that SQL can repeat; squaring keeps two such numbers from being images of each other."""
    x = (x * 48271 + 11) % _PRIME
    for add in (1234567, 7654321):
        x = ((x * x + add) % _PRIME) * 16807 % _PRIME
    return x


def urand(spark: SparkSession, scale: int, degree: int = 8, seed: int = 1) -> DataFrame:
    """Uniform random arcs over 2**scale vertices, scale up to 30: both ends are scrambled apart."""
    return urand_arcs(spark.range((1 << scale) * degree).withColumn("seed", F.lit(seed)), scale)


def urand_arcs(rows: DataFrame, scale: int) -> DataFrame:
    """One such arc a row of (id, seed)."""
    if not 0 <= scale <= 30:
        raise ValueError("scale from 0 to 30")
    ends = [(scrambled((F.col("id") * 2 + k + F.col("seed") * 7919) % _PRIME) % (1 << scale)).alias(c) for k, c in enumerate(("src", "dst"))]
    return rows.select(*ends)


def event_seeds(spark, sf_dir):
    """(id, seed) of every event: its number and its user."""
    return _read(spark, sf_dir, "events").select(F.col("event_id").alias("id"), F.col("user_id").alias("seed"))


def path(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(max(0, n - 1)).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))


def star(spark: SparkSession, n: int) -> DataFrame:
    """Vertex 0 joined to all others."""
    return spark.range(1, max(1, n)).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"))


def grid(spark: SparkSession, width: int, height: int) -> DataFrame:
    v = spark.range(width * height)
    right, down = F.when((F.col("id") + 1) % width != 0, F.col("id") + 1), F.when(F.col("id") + width < width * height, F.col("id") + width)
    return v.select(F.col("id").alias("src"), F.explode(F.array(right, down)).alias("dst")).where("dst is not null")


def complete(spark: SparkSession, n: int) -> DataFrame:
    """All pairs, for tests: the second ends of a vertex come from a sequence."""
    return spark.range(max(0, n - 1)).select(F.col("id").alias("src"), F.explode(F.sequence(F.col("id") + 1, F.lit(n - 1).cast("long"))).alias("dst"))


def kron(spark: SparkSession, scale: int, degree: int = 8, seed: int = 1) -> DataFrame:
    """Kronecker arcs: each of ``scale`` levels picks a quadrant with weights 57, 19, 19 and 5 of 100."""
    return kron_arcs(spark.range((1 << scale) * degree).withColumn("seed", F.lit(seed)), scale)


def kron_arcs(rows: DataFrame, scale: int) -> DataFrame:
    """One such arc a row of (id, seed)."""
    start = F.struct(((F.col("id") * 69069 + F.col("seed") * 7919 + 1) % 2147483648).alias("x"), F.lit(0).cast("long").alias("src"), F.lit(0).cast("long").alias("dst"))

    def level(acc, _):
        x = (acc["x"] * 1103515245 + 12345) % 2147483648
        q = F.shiftright(x, 8) % 100
        return F.struct(x.alias("x"), (acc["src"] * 2 + (q >= 76).cast("long")).alias("src"), (acc["dst"] * 2 + (q.between(57, 75) | (q >= 95)).cast("long")).alias("dst"))

    out = F.aggregate(F.sequence(F.lit(1), F.lit(scale)), start, level) if scale else start  # a loop, where nested columns would double at each level
    return rows.select(out.alias("e")).select("e.src", "e.dst")


FIXTURES = {f.__name__: f for f in (order_part, customer_part, customer_supplier, part_supplier, event_grid, holed_grid, geo_tree, event_path, user_chain, page_links, trade)}
