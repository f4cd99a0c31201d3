"""The registered queries themselves: against their SQL, on empty tables, and with columns of clashing names."""

import hashlib
from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

from spectralayout.llm import cascade, factorization, lines, mixture, onebit, queries, rules, secrets, setjoin, winnow
from tests.llm.test_pipeline import COLUMNS, mixed_rows

TABLES = ("documents", "embeddings", "pages", "benchmark", "labels")


def value(x):
    return "NULL" if x is None or x != x else f"{x:.9g}" if isinstance(x, float) else str(x)


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_query_against_its_sql(spark, small, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    got, want = queries.QUERIES[name](spark, small), con.execute(queries.ORACLES[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    assert Counter(tuple(map(value, r)) for r in got.select(cols).collect()) == Counter(tuple(map(value, r)) for r in want[cols].astype(object).itertuples(index=False))


@pytest.fixture(scope="module")
def hollow(spark, small, tmp_path_factory):
    folder = f"file://{tmp_path_factory.mktemp('hollow')}"
    for t in TABLES:
        spark.read.parquet(f"{small}/{t}.parquet").limit(0).write.parquet(f"{folder}/{t}.parquet")
    return folder


@pytest.mark.parametrize("name", sorted(queries.QUERIES))
def test_query_on_empty_tables(spark, hollow, name):
    assert queries.QUERIES[name](spark, hollow).collect() == []


@pytest.mark.parametrize("name", [n for n in sorted(queries.QUERIES) if n.startswith(("op1_", "op3_", "op4_", "op5_", "op6_", "op8_", "op10_"))])
def test_query_covers_every_row(spark, name, small, tmp_path):
    """Null and repeated ids, null, empty and very long texts: one row comes back for each row."""
    folder = f"file://{tmp_path}"
    rows = mixed_rows() + [(77, "long " * 400_000, "en", "a", 0), (78, "x" * 1_000_000, None, None, None)]
    spark.createDataFrame(rows, COLUMNS).repartition(3).write.parquet(f"{folder}/documents.parquet")
    for t in ("labels", "benchmark"):
        spark.read.parquet(f"{small}/{t}.parquet").write.parquet(f"{folder}/{t}.parquet")
    got = queries.QUERIES[name](spark, folder).collect()
    assert Counter(r.doc_id for r in got) == Counter(r[0] for r in rows)


def test_equal_rows_get_equal_judgements(spark, small):
    docs, labels, bench = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels", "benchmark"))
    twice = docs.where("doc_id < 60").unionByName(docs.where("doc_id < 60"))
    for out in (
        rules.score_quality(twice, rules.fit_quality(docs, labels), ["doc_id"]), factorization.score_toxicity(twice, factorization.fit_toxicity(docs, labels), ["doc_id"]), winnow.find_overlaps(twice, bench, ["doc_id"]),
        secrets.scan(twice), lines.drop_boilerplate(twice), setjoin.near_duplicate_components(twice),
    ):
        n = Counter(str(r) for r in out.collect())
        assert set(n.values()) <= {2, 4, 6} and sum(n.values()) == 120


def test_clashing_names_are_replaced_or_kept(spark, small):
    docs, labels, bench = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels", "benchmark"))
    odd = docs.limit(20)
    for c in ("quality_score", "toxic_score", "n_words", "items", "hit_runs", "mix_size", "mix_taken", "sig", "token", "host", "spans", "__text", "path"):
        odd = odd.withColumn(c, F.lit("own"))
    for out, replaced in (
        (rules.score_quality(odd, rules.fit_quality(docs, labels), odd.columns), ["quality_score"]), (factorization.score_toxicity(odd, factorization.fit_toxicity(docs, labels), odd.columns), ["toxic_score"]),
        (winnow.find_overlaps(odd, bench, odd.columns), ["n_words", "items", "hit_runs"]), (mixture.mix_sources(odd), list(mixture.RESULT)), (lines.drop_boilerplate(odd), []),
    ):
        assert len(set(out.columns)) == len(out.columns) and set(out.columns) >= set(odd.columns)
        assert out.count() == 20 and out.where(" or ".join(f"`{c}` <> 'own'" for c in set(odd.columns) - {*docs.columns, *replaced})).isEmpty()
    assert secrets.scan(odd).count() == setjoin.near_duplicate_components(odd).count() == 20


def test_stages_keep_extra_columns(spark, small):
    import corpus_pipeline

    docs = spark.read.parquet(f"{small}/documents.parquet")
    for c in ("quality_score", "n_words", "items", "hit_runs", "mix_size", "__key", "__host", "component", "rows"):
        docs = docs.withColumn(c, F.concat(F.lit("own "), F.col("doc_id").cast("string")))
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, small)
        own = [c for c in docs.columns[5:] if name != "mix" or c not in mixture.RESULT]
        assert set(out.columns) == set(docs.columns) | set(mixture.RESULT if name == "mix" else ())
        assert out.count() > 0 and out.where(" or ".join(f"`{c}` <> concat('own ', doc_id)" for c in own)).isEmpty()


def test_nearest_ties_at_the_last_rank(spark):
    rows = [(i, [1.0, 0.0]) for i in range(12)] + [(20, [0.0, 1.0]), (20, [1.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = [(r.query_id, r["rank"], r.vec_id) for r in onebit.nearest(df, df.where("vec_id in (3, 20)")).collect()]
    assert sorted(x for x in got if x[0] == 3) == [(3, k + 1, v) for k, v in enumerate([0, 1, 2, 4, 5])]


def test_cascade_of_repeated_urls(spark):
    df = spark.createDataFrame([("h", "/a")] * 500 + [("h", "/b"), (None, None)], "host string, path string")
    c = cascade.BloomCascade.fit(df, ["host", "path"], df.path == "/a")
    assert Counter((r.path, r.listed) for r in c.contains(df, ["host", "path"], ["path"]).collect()) == {("/a", True): 500, ("/b", False): 1, (None, False): 1}


def test_digest_of_hidden_text(spark, small):
    """A line's digest is that of what is left of the text."""
    out = {r.doc_id: r for r in queries.op3_line_dedup(spark, small).collect()}
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{small}/documents.parquet").collect()}
    same = [i for i, r in out.items() if not r.n_dropped]
    assert same and all(out[i].text_sha256 == hashlib.sha256(texts[i].encode()).hexdigest() for i in same)
