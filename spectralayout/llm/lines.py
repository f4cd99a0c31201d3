"""Line dedup by site-relative frequency.

A line is boilerplate of a host when it stands on at least ``ratio`` of the
host's pages, and on two pages: a line that nothing repeats is no boilerplate
however few pages a host has. Pages of one host with equal texts count as one
page, so that a copied page's own lines are not taken for boilerplate (with
``copies_once`` off every page counts); equality goes by 64-bit hashes. Counting
goes over 64-bit line hashes first (pre-aggregated per task, so a hot host or
line costs nothing extra), then exactly over the text of the lines that the
hashes propose.

Defined results: lines compare after trimming spaces; blank lines are never
counted or dropped; a line repeated within one page counts that page once; null
texts stay null with no lines; pages without a host form one group of their
own; repeated rows are pages of their own; extra columns pass through; an empty
table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..skew import salted_join
from ..storage import materialize

#: The share from which a line is dropped. Boilerplate is what a template puts on some tenth of a host's pages. Counted on a
#: host of n pages such a share has a deviation of 0.3 / sqrt(n), so a bar at that share is met or missed by chance; half of it lies
#: 3.7 deviations below on 500 pages and 1.7 on 100.
RATIO = 0.05
#: Pages that make a line a repeated one.
REPEATED = 2
#: Bytes of boilerplate lines that may be broadcast; beyond that salted joins.
BROADCAST_BYTES = 32 << 20


def _lines(text):
    return F.transform(F.split(text, "\n"), lambda x: F.trim(x))


def boilerplate(docs: DataFrame, host: str = "source", text: str = "text", ratio: float = RATIO, copies_once: bool = True) -> DataFrame:
    """(host, line, pages, host_pages) of every boilerplate line."""
    pages = docs.select(F.col(host).alias("host"), F.col(text).alias("text"), *([F.xxhash64(text).alias("copy")] if copies_once else []))
    copy = ["copy"] * copies_once

    def once(rows):
        return rows.distinct() if copies_once else rows

    def enough(n, of):
        return (n >= REPEATED) & (n / of >= ratio)  # a quotient is exact where the share is reached

    total = once(pages.select("host", *copy)).groupBy("host").agg(F.count("*").alias("host_pages"))
    own = F.array_distinct(F.filter(_lines(F.col("text")), lambda x: x != ""))
    hashed = once(pages.select("host", *copy, F.explode(F.transform(own, lambda x: F.xxhash64(x))).alias("h")))
    many = hashed.groupBy("host", "h").agg(F.count("*").alias("pages")).where(F.col("pages") >= REPEATED)
    likely = many.join(total, many.host.eqNullSafe(total.host)).where(enough(F.col("pages"), F.col("host_pages"))).select(many.host, "h", "host_pages")
    likely = materialize(likely, "likely-lines")
    texts = pages.select("host", *copy, F.explode(own).alias("line")).withColumn("h", F.xxhash64("line"))
    both = F.xxhash64(F.coalesce(F.concat(F.lit("s"), "host"), F.lit("n")), "h").alias("both")
    r, texts = likely.select(F.col("host").alias("lhost"), F.col("h").alias("lh"), "host_pages", both), texts.withColumn("both", both)
    same = F.col("h").eqNullSafe(F.col("lh")) & F.col("host").eqNullSafe(F.col("lhost"))
    hit = (texts.join(F.broadcast(r), "both") if likely.count() * 32 <= BROADCAST_BYTES else salted_join(texts, r, "both", "line")).where(same)
    exact = once(hit.select("host", "line", "host_pages", *copy)).groupBy("host", "line", "host_pages").agg(F.count("*").alias("pages"))
    return materialize(exact.where(enough(F.col("pages"), F.col("host_pages"))).select("host", "line", "pages", "host_pages"), "boilerplate")


def drop_boilerplate(docs: DataFrame, host: str = "source", text: str = "text", ratio: float = RATIO, counts: bool = False, copies_once: bool = True) -> DataFrame:
    """The pages with their boilerplate lines dropped; with ``counts`` also ``n_lines`` and ``n_dropped``.

    A host has at most (mean distinct lines of its pages) / ratio such lines, so
    the list that meets each page is short.
    """
    found = boilerplate(docs, host, text, ratio, copies_once)
    size = found.agg(F.sum(F.octet_length("line") + 24)).first()[0] or 0
    named = F.coalesce(F.concat(F.lit("s"), host), F.lit("n"))
    bad = found.withColumnRenamed("host", "__h").groupBy(F.coalesce(F.concat(F.lit("s"), "__h"), F.lit("n")).alias("__host")).agg(F.collect_list("line").alias("__bad"))
    docs = docs.withColumn("__host", named)
    out = docs.join(F.broadcast(bad), "__host", "left") if size <= BROADCAST_BYTES else salted_join(docs, bad, "__host", text, "left")
    parts = F.split(F.col(text), "\n")
    kept = F.filter(parts, lambda x: (F.trim(x) == "") | ~F.array_contains("__bad", F.trim(x)))
    new = F.when(F.col("__bad").isNull(), F.col(text)).otherwise(F.array_join(kept, "\n"))
    if counts:
        out = out.withColumn("n_lines", F.when(F.col(text).isNull(), 0).otherwise(F.size(parts)).cast("long"))
        out = out.withColumn("n_dropped", F.when(F.col(text).isNull() | F.col("__bad").isNull(), 0).otherwise(F.size(parts) - F.size(kept)).cast("long"))
    return out.withColumn(text, new).drop("__host", "__bad")
