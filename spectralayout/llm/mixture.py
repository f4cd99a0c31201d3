"""Mixing sources to target weights by weighted sampling without replacement.

Every document has an exponential key, its rate the document's quality weight
(Efraimidis and Spirakis), and a source takes its documents in key order until
its token budget is spent. A budget above the source's size first takes whole
epochs of all its documents; the fraction that remains is sampled, and its last
document is cut at the budget.

Prefix sums are three-level, so that a source with a third of all documents
needs no task of its own: sizes are summed per source and key bucket, then per
key within the one bucket of a source where the budget ends, and only that key's
rows are cut. Buckets are equal steps of the key's logarithm: whatever the
weights, a step of 1/1024 octave holds at most about 1/4000 of a source's keys.

Documents are read once: what the sums need is written with the kept columns.
Targets are worked out on the driver for up to ``DRIVER_SOURCES`` sources and by
rounds over a table of sources beyond; both give the same targets.

Defined results: size counts words between ASCII white space, null texts have
none; a null source is a source, last in order; null, zero, negative and NaN
weights count as the least weight; rows of equal id and text share a key, and
where the budget ends within such rows each takes an equal share, rounded down;
sources whose texts are all empty get target 0; kept columns named like a column
of the result are replaced by it; an empty table gives an empty result.
"""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..skew import salted_join
from ..storage import materialize
from .rules import RuleEnsemble, score_quality
from .textkernel import SPACED, carried, count_words, slices, trimmed, utf8

#: Sources whose targets the driver works out, and rows of their plans that are broadcast.
DRIVER_SOURCES = 1_000_000
MOST_EPOCHS = 3
#: Steps of a key bucket in an octave of the key.
STEPS = 1024
LEAST_WEIGHT = 0.01
SEED = 20_240_517
RESULT = ("mix_size", "mix_source_size", "mix_target", "mix_taken")


def _sized(keep: list[str], text: str):
    def run(batches):
        for batch in batches:
            for part in slices(batch, text):
                n = count_words(*utf8(part.column(part.schema.get_field_index(text))), SPACED)
                yield pa.RecordBatch.from_arrays([*[part.column(part.schema.get_field_index(c)) for c in keep], pa.array(n, pa.int64())], names=[*keep, "__size"])

    return run


def with_sizes(df: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    """``keep`` columns and ``__size``, the words of each text."""
    base, own = carried(df, keep, text)
    return base.mapInArrow(trimmed(_sized(keep, own)), T.StructType([T.StructField(c, base.schema[c].dataType) for c in keep] + [T.StructField("__size", T.LongType())]))


def source_targets(sizes: list[tuple[str | None, int]], most: float = MOST_EPOCHS) -> dict[str | None, float]:
    """Token targets: weights 1, 2, 3, repeating in code-point order (null last), sharing all sizes, none above ``most`` times its source."""
    order = sorted((s for s, _ in sizes if s is not None), key=lambda s: [ord(c) for c in s]) + [None] * any(s is None for s, _ in sizes)
    size = dict(sizes)
    weight = {s: 1 + i % 3 for i, s in enumerate(order)}
    target, open_, left = {}, list(order), sum(size.values())
    while open_:
        total = sum(weight[s] for s in open_)
        over = [s for s in open_ if left * weight[s] > most * size[s] * total]
        if not over:
            target |= {s: left * weight[s] / total for s in open_}
            break
        for s in over:
            target[s] = float(most * size[s])
        left -= sum(most * size[s] for s in over)
        open_ = [s for s in open_ if s not in target]
    return target


def _targets_by_rounds(sizes: DataFrame, most: int) -> DataFrame:
    """(source, size, target) of any number of sources: a range sort for their order, then rounds of two sums."""
    spark = sizes.sparkSession
    dealt = materialize(sizes.where("source is not null").repartitionByRange("source").withColumn("part", F.spark_partition_id()), "mix-order")
    counts = sorted((r[0], r[1]) for r in dealt.groupBy("part").count().collect())  # a row for each partition
    before = spark.createDataFrame([(p, sum(c for _, c in counts[:i])) for i, (p, _) in enumerate(counts)], "part int, before long")
    place = F.col("before") + F.row_number().over(Window.partitionBy("part").orderBy("source")) - 1
    named = dealt.join(F.broadcast(before), "part").select("source", "size", place.alias("place"))
    last = sizes.where("source is null").select("source", "size", F.lit(sum(c for _, c in counts)).cast("long").alias("place"))
    state = named.unionByName(last).select("source", "size", (1 + F.col("place") % 3).alias("weight"), F.lit(None).cast("double").alias("target"))
    while True:
        state = materialize(state, "mix-targets")
        fixed = F.col("target").isNotNull()
        total, share = state.agg(F.sum("size") - F.coalesce(F.sum(F.when(fixed, F.col("size") * most)), F.lit(0)), F.coalesce(F.sum(F.when(~fixed, F.col("weight"))), F.lit(0))).first()
        if not share:
            return state.select("source", "size", "target")
        over = ~fixed & (F.lit(total).cast("decimal(38,0)") * F.col("weight") > F.col("size").cast("decimal(38,0)") * (most * share))
        if state.where(over).isEmpty():
            return state.select("source", "size", F.coalesce("target", F.lit(total).cast("double") * F.col("weight") / F.lit(share)).alias("target"))
        state = state.withColumn("target", F.when(over, (F.col("size") * most).cast("double")).otherwise(F.col("target")))


def sampling_key(doc_id: Column, copy: Column, weight: Column, seed: int = SEED) -> Column:
    """An exponential key: minus the logarithm of a uniform number that id and text fix, over the weight."""
    u = (F.shiftrightunsigned(F.xxhash64(doc_id, copy, F.lit(seed)), 11) + 0.5) / F.lit(2.0**53)
    fine = F.when(F.isnan(weight), F.lit(LEAST_WEIGHT)).otherwise(F.greatest(F.coalesce(weight, F.lit(LEAST_WEIGHT)), F.lit(LEAST_WEIGHT)))
    return -F.log(u) / fine


def mix_sources(docs: DataFrame, source: str = "source", text: str = "text", doc_id: str = "doc_id", keep: list[str] | None = None, weight: str | None = None, size: str | None = None, seed: int = SEED, steps: int = STEPS, driver_sources: int = DRIVER_SOURCES) -> DataFrame:
    """The documents (columns ``keep``, all by default) with ``mix_size``, ``mix_source_size``, ``mix_target`` and ``mix_taken``.

    ``weight`` names a column of quality weights (all equal without one), ``size`` one of word counts (counted here
    without one).
    """
    spark = docs.sparkSession
    keep = [c for c in (docs.columns if keep is None else keep) if c.lower() not in RESULT]
    own = {"__source": F.concat(F.lit("s"), F.col(source).cast("string")), "__id": F.col(doc_id).cast("long"), "__copy": F.xxhash64(F.col(text).cast("string")), "__weight": F.col(weight).cast("double") if weight else F.lit(1.0)}
    base = docs.withColumns({k: F.coalesce(v, F.lit("n")) if k == "__source" else v for k, v in own.items()})
    need = [*keep, "__source", "__id", "__copy", "__weight"]
    base = with_sizes(base, need, text) if size is None else base.select(*need, F.coalesce(F.col(size).cast("long"), F.lit(0)).alias("__size"))
    key = sampling_key(F.col("__id"), F.col("__copy"), F.col("__weight"), seed)
    rows = base.withColumn("__key", key).withColumn("__bucket", F.floor(F.log2("__key") * steps).cast("int"))
    rows = materialize(rows.select(*keep, "__source", "__size", "__key", "__bucket"), "mix-rows")

    sums = materialize(rows.groupBy("__source", "__bucket").agg(F.sum("__size").alias("size"), F.count("*").alias("rows")), "mix-sums")
    totals = sums.groupBy("__source").agg(F.sum("size").alias("size"), F.sum("rows").alias("rows"))
    named = totals.select(F.when(F.col("__source").startswith("s"), F.substring("__source", 2, 1 << 30)).alias("source"), "size")
    count = named.count()
    if count <= driver_sources:
        sizes = {r[0]: r[1] for r in named.collect()}
        targets = spark.createDataFrame([(s, sizes[s], float(t)) for s, t in source_targets(list(sizes.items())).items()], "source string, size long, target double")
    else:
        targets = _targets_by_rounds(materialize(named, "mix-sizes"), MOST_EPOCHS)
    whole = F.when(F.col("size") > 0, F.least(F.lit(MOST_EPOCHS), F.floor(F.col("target") / F.col("size")))).otherwise(0).cast("long")
    plan = targets.select(F.coalesce(F.concat(F.lit("s"), "source"), F.lit("n")).alias("__source"), F.col("size").alias("mix_source_size"), F.col("target").alias("mix_target"), whole.alias("__epochs"))
    plan = plan.withColumn("__rest", F.greatest(F.lit(0), F.least(F.col("mix_source_size"), F.floor(F.col("mix_target") - F.col("__epochs") * F.col("mix_source_size")))).cast("long"))
    plan = materialize(plan, "mix-plan")

    def running(order):
        return F.coalesce(F.sum("size").over(Window.partitionBy("__source").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))

    ends = sums.withColumn("before", running("__bucket")).join(plan.select("__source", "__rest"), "__source").where("before < __rest and before + size >= __rest")
    ends = materialize(ends.select("__source", F.col("__bucket").alias("__end"), "before", "__rest"), "mix-ends")  # at most one row a source

    def of_sources(left, right):
        """A source may hold any share of the rows."""
        return left.join(F.broadcast(right), "__source") if count <= DRIVER_SOURCES else salted_join(left, right, "__source", "__key", counts=totals)

    keys = of_sources(rows.select("__source", "__bucket", "__key", "__size"), ends).where("__bucket = __end").groupBy("__source", "__key", "before", "__rest").agg(F.sum("__size").alias("size"))
    cut = keys.withColumn("prior", F.col("before") + running("__key")).where("prior < __rest and prior + size >= __rest")
    cut = cut.select("__source", F.col("__key").alias("__cut"), (F.col("__rest") - F.col("prior")).alias("__open"), F.col("size").alias("__tied"))
    plan = materialize(plan.join(cut, "__source", "left"), "mix-cuts")
    part = F.when(F.col("__key") < F.col("__cut"), F.col("__size")).when(F.col("__key") == F.col("__cut"), F.expr("(__open * __size) div __tied")).otherwise(F.lit(0))
    return of_sources(rows, plan).select(*keep, F.col("__size").alias("mix_size"), "mix_source_size", "mix_target", (F.col("__epochs") * F.col("__size") + part).alias("mix_taken"))


def mix_scored(docs: DataFrame, model: RuleEnsemble, keep: list[str], source: str = "source", text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """``mix_sources`` by the score of a quality ensemble, which counts the words too: one pass over the texts.

    ``docs`` may have no columns named like those of the result or beginning with two underscores.
    """
    own = docs.select(*keep, F.col(source).alias("__of"), F.col(doc_id).alias("__doc"), F.xxhash64(F.col(text).cast("string")).alias("__same"), *([] if text in keep else [F.col(text).alias("__body")]))
    body = text if text in keep else "__body"
    scored = score_quality(own, model, [*keep, "__of", "__doc", "__same"], body, words=True)
    return mix_sources(scored, "__of", "__same", "__doc", keep, "quality_score", "n_words")
