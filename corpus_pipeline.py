"""A training corpus in five stages; each works on all that its predecessor kept.

The first four return the columns of ``documents``; the last adds what the mix
takes of each document (``mix_taken`` words, repeats counted) and leaves out
documents of which it takes nothing.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spectralayout.llm.lines import drop_boilerplate
from spectralayout.llm.mixture import RESULT, mix_scored
from spectralayout.llm.rules import fit_quality, score_quality
from spectralayout.llm.setjoin import near_duplicate_components
from spectralayout.llm.winnow import find_overlaps
from spectralayout.storage import materialize, release, temporary


COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _apart(docs: DataFrame) -> DataFrame:
    """``docs`` with columns beyond those of ``documents`` under names that no operator uses, in the same order."""
    return docs.toDF(*[c if c in COLUMNS else f"extra__{i}" for i, c in enumerate(docs.columns)])


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that the rule ensemble scores under one half.

    Null and empty texts are scored like any other; every row is judged alone, so repeated rows go or stay together;
    without labels all documents get the base rate's score; an empty table gives an empty one; extra columns stay.
    """
    own = _apart(docs)
    model = fit_quality(own, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return score_quality(own, model, own.columns).where("quality_score >= 0.5").select(*own.columns).toDF(*docs.columns)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops lines that a twentieth of their source's pages carry, copies of a page counted once; ``n_chars`` follows the text.

    Null texts stay null; rows without a source are a source of their own; an empty table gives an empty one; extra
    columns stay.
    """
    own = _apart(docs)
    out = drop_boilerplate(own)
    return out.withColumn("n_chars", F.length("text").cast(own.schema["n_chars"].dataType)).select(*own.columns).toDF(*docs.columns)


def jaccard_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each near-duplicate component: the least id, then the least key of id and text.

    Components are of rows, named by a 64-bit key of id and text, so that a null
    or repeated id neither loses nor keeps a row. Rows without id take part and
    come last in the choice: one stays where no row of its component has an id.
    Texts without words are no duplicates of each other. Rows of equal id and
    text are one document, of which the least in the other columns stays. An
    empty table gives an empty one; extra columns stay.
    """
    names, docs = docs.columns, _apart(docs)
    text = F.col("text").cast("string")
    keyed = docs.withColumn("__key", F.xxhash64(F.col("doc_id").cast("string"), text, F.col("doc_id").isNull()))
    comps = near_duplicate_components(keyed.select(F.col("__key").alias("doc_id"), "text")).groupBy(F.col("doc_id").alias("__key")).agg(F.min("component_id").alias("component"), F.count("*").alias("rows"))
    comps = materialize(comps, "row-components")
    ids = keyed.select("__key", "doc_id").distinct()
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "__key")).alias("first")
    kept = comps.join(ids, "__key").groupBy("component").agg(first).select("first.__key")
    other = materialize(comps.join(kept, "__key", "left_anti").select("__key"), "dropped-keys")
    again = materialize(comps.where("rows > 1").join(kept, "__key", "left_semi").select("__key"), "repeated-keys")
    out = keyed.join(_listed(other.unionByName(again)), "__key", "left_anti").select(*docs.columns).toDF(*names)
    if again.isEmpty():
        return out
    row = F.min(F.struct(*docs.columns)).alias("row")
    return out.unionByName(keyed.join(_listed(again), "__key", "left_semi").groupBy("__key").agg(row).select("row.*").toDF(*names))


#: Keys of 8 bytes that a stage may broadcast, so that texts need not be shuffled to be filtered.
BROADCAST_KEYS = 4_000_000


def _listed(keys: DataFrame) -> DataFrame:
    return F.broadcast(keys) if keys.count() <= BROADCAST_KEYS else keys


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that hold a window of a benchmark item.

    Null and wordless texts hold none; every row is judged alone; without a benchmark all stay; extra columns stay.
    """
    own = _apart(docs)
    found = find_overlaps(own, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), own.columns)
    return found.where(F.size("hit_runs") == 0).select(*own.columns).toDF(*docs.columns)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes words of each source up to its target, documents of a high quality score first.

    The score is the first stage's ensemble, fitted on the same rows again. Documents without words are never taken;
    rows without a source are a source; an empty table gives an empty one; extra columns stay, but for those named like
    the four that the stage adds.
    """
    model = fit_quality(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    own = _apart(docs)
    out = mix_scored(own, model, own.columns).where("mix_taken > 0")
    stay = [(a, b) for a, b in zip(own.columns, docs.columns, strict=True) if b.lower() not in RESULT]
    return out.select(*[F.col(a).alias(b) for a, b in stay], *RESULT)


STAGES = [("quality", quality), ("line_dedup", line_dedup), ("jaccard_dedup", jaccard_dedup), ("decontaminate", decontaminate), ("mix", mix)]

#: Neither the trained classifier nor the sampling keys can be expressed in SQL; ``tests/llm/test_pipeline.py`` holds each stage against a brute-force form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        with temporary(spark):  # what a stage writes on its way goes once its result is written
            docs, last = materialize(stage(spark, docs, sf_dir), f"stage-{name}", stays=True), docs
        release(last)
    return STAGES[-1][1](spark, docs, sf_dir)
