"""Plain relational queries that users of a layout run beside it: filters, joins, windows, sets, text, time and arrays."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import prep
from ..sources import fixtures
from ..sources.fixtures import _read
from .catalog import _dense, _graph, _mesh, _mesh_parts, _simple


def degree_range(spark, d):
    """Vertices of middling degree; the filter runs on the aggregate."""
    return prep.degrees(prep.simple_edges(fixtures.order_part(spark, d))).where(F.col("deg").between(3, 10))


def viewport(spark, d):
    """What a window over the drawing shows: the vertices inside and how many edges stay inside."""
    g, coords, _ = _mesh_parts(spark, d)
    inside = coords.where(F.col("x").between(10, 19) & F.col("y").between(5, 14))
    ends = g.edges.join(inside.select(F.col("vid").alias("src")), "src", "left_semi").join(inside.select(F.col("vid").alias("dst")), "dst", "left_semi")
    own = prep.arcs(ends.select("src", "dst")).groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("inner"))
    return inside.join(own, "vid", "left").select("vid", F.coalesce("inner", F.lit(0)).cast("long").alias("inner"))


def common_neighbours(spark, d):
    """The intersection of two vertices' neighbours."""
    a = prep.arcs(_graph(spark, d, "customer_supplier").edges.select("src", "dst"))
    return a.where("src = 0").select(F.col("dst").alias("vid")).intersect(a.where("src = 1").select(F.col("dst").alias("vid")))


def two_hops(spark, d):
    """Vertices two steps from vertex 0, with the number of ways there."""
    a = prep.arcs(_graph(spark, d, "order_part").edges.select("src", "dst"))
    first = a.where("src = 0").select(F.col("dst").alias("mid"))
    return first.join(a.withColumnsRenamed({"src": "mid", "dst": "vid"}), "mid").where("vid <> 0").groupBy("vid").agg(F.count("*").alias("ways"))


def new_edges(spark, d):
    """Customer-part pairs of the later half of the time that the earlier half does not have."""
    o = _read(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    e = o.join(_read(spark, d, "lineitem").select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    late = F.col("o_orderdate") >= F.to_timestamp(F.lit("1998-07-01"))
    pair = [F.col("o_custkey").alias("src"), F.col("l_partkey").alias("dst")]
    return e.where(late).select(*pair).exceptAll(e.where(~late).select(*pair)).distinct().exceptAll(e.where(~late).select(*pair).distinct())


def tiles(spark, d):
    """Points joined with the boxes that hold them (a range join with a short list of boxes)."""
    _, coords, _ = _mesh_parts(spark, d)
    boxes = spark.createDataFrame([(k, 7.0 * k, 7.0 * k + 12.0) for k in range(5)], "tile long, lo double, hi double")
    return coords.join(F.broadcast(boxes), (F.col("x") >= F.col("lo")) & (F.col("x") < F.col("hi"))).groupBy("tile").agg(F.count("*").alias("n"))


def last_event_before_order(spark, d):
    """For every order the last earlier event of the customer of the same number: an as-of join as one window."""
    start = F.to_timestamp(F.lit("1995-01-01"))
    shifted = (F.to_timestamp(F.lit("2024-01-01")).cast("double") + F.datediff("o_orderdate", start) * 1000.0).cast("timestamp")
    o = _read(spark, d, "orders").select(F.col("o_custkey").alias("k"), shifted.alias("ts"), F.col("o_orderkey").alias("o"), F.lit(None).cast("long").alias("event_id"))
    e = _read(spark, d, "events").select(F.col("user_id").alias("k"), "ts", F.lit(None).cast("long").alias("o"), "event_id")
    w = Window.partitionBy("k").orderBy("ts", F.col("o").isNotNull(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    both = o.unionByName(e).withColumn("last", F.last("event_id", ignorenulls=True).over(w))
    return both.where("o is not null and last is not null").select(F.col("o").alias("o_orderkey"), F.col("last").alias("event_id"))


def degree_rollup(spark, d):
    """Orders a customer has, summed over region, nation and segment with all partial totals."""
    deg = _read(spark, d, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("deg"))
    c = _read(spark, d, "customer").join(_read(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(_read(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).join(deg, "c_custkey")
    return c.rollup("r_name", "n_name", "c_mktsegment").agg(F.sum("deg").alias("deg"), F.count("*").alias("n"))


def degree_ranks(spark, d):
    """Suppliers by degree: rank, dense rank, quartile and share of smaller ones, over a few vertices only."""
    g = _read(spark, d, "lineitem").select("l_suppkey", "l_partkey").distinct().groupBy(F.col("l_suppkey").alias("vid")).agg(F.count("*").alias("deg"))
    w = Window.orderBy(F.desc("deg"))
    return g.select("vid", "deg", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(Window.orderBy(F.desc("deg"), "vid")).alias("quarter"), F.round(F.percent_rank().over(w), 9).alias("share"))


def hubs(spark, d):
    """The twenty vertices of largest degree (a bounded heap in every task)."""
    return _graph(spark, d, "order_part").vertices.select("vid", "deg").orderBy(F.desc("deg"), "vid").limit(20)


def edges_by_month(spark, d):
    """Edges of the order graph by month, days since the first order, and the running sum."""
    o = _read(spark, d, "orders")
    first = o.agg(F.min("o_orderdate").alias("first"))
    e = o.join(_read(spark, d, "lineitem").select("l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count("*").alias("edges"))
    w = Window.orderBy("month").rowsBetween(Window.unboundedPreceding, 0)
    return e.join(F.broadcast(first)).select(F.date_format("month", "yyyy-MM").alias("month"), "edges", F.datediff("month", "first").alias("days"), F.sum("edges").over(w).alias("so_far"))


def event_props(spark, d):
    """A number out of each event's JSON, by event type."""
    e = _read(spark, d, "events").select("event_type", F.get_json_object("props", "$.k").cast("long").alias("k"))
    return e.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("k").alias("total"), F.min("k").alias("least"), F.max("k").alias("most"))


def morton(spark, d):
    """Z-order keys of the mesh's places, eight bits an axis: the order in which near vertices stay near."""
    _, coords, _ = _mesh_parts(spark, d)
    key = F.lit(0).cast("long")
    for bit in range(8):
        for at, axis in ((0, "x"), (1, "y")):
            key = key + F.shiftleft(F.shiftright(F.col(axis).cast("long"), bit) % 2, 2 * bit + at)
    return coords.select("vid", key.alias("key"), F.bit_count(key).alias("ones"))


def adjacency_lists(spark, d):
    """Sorted neighbour lists and what array functions say of them."""
    near = prep.arcs(_graph(spark, d, "customer_supplier").edges.select("src", "dst")).groupBy(F.col("src").alias("vid")).agg(F.array_sort(F.collect_list("dst")).alias("near"))
    gap = F.zip_with(F.slice("near", 2, F.size("near")), F.slice("near", 1, F.size("near") - 1), lambda a, b: a - b)
    return near.select("vid", F.size("near").cast("long").alias("deg"), F.array_min("near").alias("lo"), F.array_max("near").alias("hi"), F.exists("near", lambda x: x % 7 == 0).alias("seventh"), F.aggregate(gap, F.lit(0).cast("long"), lambda a, x: F.greatest(a, x)).alias("gap"))


def event_chain(spark, d):
    """Time to each user's next event and the least value so far."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    value = F.min("value").over(w.rowsBetween(Window.unboundedPreceding, 0))
    return _read(spark, d, "events").select("event_id", F.lead("event_id", 1, -1).over(w).alias("next"), value.alias("least"))


def recent_degrees(spark, d):
    """Events of the same user in the six hours up to each event: a window over a range of time."""
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-6 * 3600 * 1_000_000, 0)
    return _read(spark, d, "events").select("event_id", F.count("*").over(w).alias("recent"))


def moments_of_degrees(spark, d):
    """Covariance, correlation and exact percentiles of degree and spend."""
    c = _read(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("deg"), F.sum("o_totalprice").alias("spent"))
    return c.agg(F.round(F.covar_pop("deg", "spent"), 2).alias("cov"), F.round(F.corr("deg", "spent"), 9).alias("corr"), F.round(F.percentile("deg", F.lit(0.9)), 6).alias("p90"), F.count_distinct("deg").alias("kinds"))


def wide_distances(spark, d):
    """Degrees of event types by weekday, long to wide."""
    e = _read(spark, d, "events").select("event_type", F.weekday("ts").alias("day"))
    wide = e.groupBy("event_type").pivot("day", list(range(7))).agg(F.count(F.lit(1)))
    return wide.select("event_type", *[F.coalesce(F.col(str(k)), F.lit(0)).alias(f"d{k}") for k in range(7)])


QUERIES = {f.__name__: f for f in (degree_range, viewport, common_neighbours, two_hops, new_edges, tiles, last_event_before_order, degree_rollup, degree_ranks, hubs, edges_by_month, event_props, morton, adjacency_lists, event_chain, recent_degrees, moments_of_degrees, wide_distances)}


def _morton_sql() -> str:
    bits = " + ".join(f"((({axis} >> {bit}) % 2) << {2 * bit + at})" for bit in range(8) for at, axis in ((0, "x"), (1, "y")))
    return _mesh(f"SELECT vid, CAST({bits} AS BIGINT) AS key, bit_count(CAST({bits} AS BIGINT)) AS ones FROM c")


ORACLES = {
    "degree_range": f"WITH {_simple('order_part')}, g AS (SELECT src AS vid, count(*) AS deg FROM a GROUP BY 1) SELECT * FROM g WHERE deg >= 3 AND deg <= 10",
    "viewport": _mesh(", i AS (SELECT vid FROM c WHERE x >= 10 AND x <= 19 AND y >= 5 AND y <= 14) SELECT i.vid, (SELECT count(*) FROM a WHERE a.src = i.vid AND a.dst IN (SELECT vid FROM i)) AS \"inner\" FROM i"),
    "common_neighbours": f"WITH {_dense('customer_supplier')} SELECT dst AS vid FROM a WHERE src = 0 INTERSECT SELECT dst FROM a WHERE src = 1",
    "two_hops": f"WITH {_dense('order_part')} SELECT b.dst AS vid, count(*) AS ways FROM a JOIN a b ON a.dst = b.src WHERE a.src = 0 AND b.dst <> 0 GROUP BY 1",
    "new_edges": "WITH e AS (SELECT o_custkey AS src, l_partkey AS dst, o_orderdate >= TIMESTAMP '1998-07-01' AS late FROM orders JOIN lineitem ON o_orderkey = l_orderkey) SELECT DISTINCT src, dst FROM e WHERE late EXCEPT SELECT src, dst FROM e WHERE NOT late",
    "tiles": _mesh(", t AS (SELECT range AS tile, 7.0 * range AS lo, 7.0 * range + 12 AS hi FROM range(5)) SELECT tile, count(*) AS n FROM c JOIN t ON x >= lo AND x < hi GROUP BY 1"),
    "last_event_before_order": "WITH o AS (SELECT o_orderkey, o_custkey AS k, TIMESTAMP '2024-01-01' + to_seconds(1000 * date_diff('day', TIMESTAMP '1995-01-01', o_orderdate)) AS ts FROM orders) SELECT o_orderkey, e.event_id FROM o ASOF JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events GROUP BY 1, 2) e ON o.k = e.user_id AND o.ts >= e.ts",
    "degree_rollup": "WITH g AS (SELECT o_custkey, count(*) AS deg FROM orders GROUP BY 1) SELECT r_name, n_name, c_mktsegment, CAST(sum(deg) AS BIGINT) AS deg, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN g ON o_custkey = c_custkey GROUP BY ROLLUP (r_name, n_name, c_mktsegment)",
    "degree_ranks": "WITH g AS (SELECT l_suppkey AS vid, count(DISTINCT l_partkey) AS deg FROM lineitem GROUP BY 1) SELECT vid, deg, CAST(rank() OVER w AS INTEGER) AS rank, CAST(dense_rank() OVER w AS INTEGER) AS dense, CAST(ntile(4) OVER (ORDER BY deg DESC, vid) AS INTEGER) AS quarter, round(percent_rank() OVER w, 9) AS share FROM g WINDOW w AS (ORDER BY deg DESC)",
    "hubs": f"WITH {_dense('order_part')} SELECT src AS vid, count(*) AS deg FROM a GROUP BY 1 ORDER BY deg DESC, vid LIMIT 20",
    "edges_by_month": "WITH e AS (SELECT date_trunc('month', o_orderdate) AS m, count(*) AS edges FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1) SELECT strftime(m, '%Y-%m') AS month, edges, CAST(date_diff('day', (SELECT min(o_orderdate) FROM orders), m) AS INTEGER) AS days, CAST(sum(edges) OVER (ORDER BY m) AS BIGINT) AS so_far FROM e",
    "event_props": "SELECT event_type, count(*) AS n, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS total, min(CAST(json_extract(props, '$.k') AS BIGINT)) AS least, max(CAST(json_extract(props, '$.k') AS BIGINT)) AS most FROM events GROUP BY 1",
    "morton": _morton_sql(),
    "adjacency_lists": f"WITH {_dense('customer_supplier')}, g AS (SELECT src, dst, dst - lag(dst) OVER (PARTITION BY src ORDER BY dst) AS gap FROM a) SELECT src AS vid, count(*) AS deg, min(dst) AS lo, max(dst) AS hi, bool_or(dst % 7 = 0) AS seventh, coalesce(max(gap), 0) AS gap FROM g GROUP BY 1",
    "event_chain": "SELECT event_id, lead(event_id, 1, -1) OVER w AS next, min(value) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS least FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "recent_degrees": "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 6 HOURS PRECEDING AND CURRENT ROW) AS recent FROM events",
    "moments_of_degrees": "WITH c AS (SELECT count(*) AS deg, sum(o_totalprice) AS spent FROM orders GROUP BY o_custkey) SELECT round(covar_pop(deg, spent), 2) AS cov, round(corr(deg, spent), 9) AS corr, round(quantile_cont(deg, 0.9), 6) AS p90, count(DISTINCT deg) AS kinds FROM c",
    "wide_distances": "SELECT event_type, " + ", ".join(f"count(*) FILTER (WHERE isodow(ts) = {k + 1}) AS d{k}" for k in range(7)) + " FROM events GROUP BY 1",
}


def register_views(spark, d) -> dict[str, DataFrame]:
    """Temporary views ``mesh_coords`` and ``mesh_edges`` for SQL users."""
    g, coords, parts = _mesh_parts(spark, d)
    out = {"mesh_coords": coords.join(parts, "vid"), "mesh_edges": g.edges}
    for name, df in out.items():
        df.createOrReplaceTempView(name)
    return out
