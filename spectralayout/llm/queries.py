"""The registered queries of the training-data operators, and SQL for those that SQL can express."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import shared_folder
from .cascade import BloomCascade, Rule, host_of, matching_rule, path_of
from .factorization import fit_toxicity, score_toxicity
from .labelled import held_out
from .lines import RATIO, REPEATED, boilerplate, drop_boilerplate
from .mixture import mix_scored, mix_sources
from .onebit import nearest
from .rollup import VERSIONS, TokenRollup, signed_totals
from .rules import fit_quality, score_quality
from .secrets import joined, scan
from .setjoin import near_duplicate_components
from .winnow import find_overlaps, hit_words

URL_RULES = [Rule("com", "/en/", "block"), Rule("example.com", "/en/7", "allow"), Rule("net", "/de/", "allow"), Rule("example.net", "/de/8", "block"), Rule("org", "/es/", "block")]


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's quality score from the sparse rule ensemble."""
    docs = _table(spark, sf_dir, "documents")
    model = fit_quality(docs, _table(spark, sf_dir, "labels"))
    scored = score_quality(docs, model, ["doc_id"])
    return scored.select("doc_id", held_out("doc_id", 3, 1).alias("held_out"), F.col("quality_score").alias("score"), (F.col("quality_score") >= 0.5).cast("int").alias("predicted"))


def op2_onebit_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five nearest of every vector whose id is divisible by 50, among all others."""
    vectors = _table(spark, sf_dir, "embeddings")
    return nearest(vectors, vectors.where("vec_id % 50 = 0"), k=5)


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document without its source's boilerplate lines: counts and the digest of the text that is left."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    out = drop_boilerplate(docs, counts=True)
    return out.select("doc_id", "source", "n_lines", "n_dropped", F.sha2(F.col("text").cast("binary"), 256).alias("text_sha256"))


def op4_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's shingle set size and near-duplicate component."""
    return near_duplicate_components(_table(spark, sf_dir, "documents"))


def op5_toxicity_fm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's toxicity score from the factorization machine."""
    docs = _table(spark, sf_dir, "documents")
    model = fit_toxicity(docs, _table(spark, sf_dir, "labels"))
    scored = score_toxicity(docs, model, ["doc_id"])
    return scored.select("doc_id", held_out("doc_id", 5, 0).alias("held_out"), F.col("toxic_score").alias("score"), (F.col("toxic_score") >= 0.5).cast("int").alias("predicted"))


def op6_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's words inside benchmark windows, and the items they come from."""
    found = find_overlaps(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"), ["doc_id"])
    n = hit_words("hit_runs")
    return found.select("doc_id", "n_words", n.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"), (n > 0).alias("contaminated"))


def op7_url_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page's host, path, rule and verdict; the cascade holds the blocked keys over all the table's keys."""
    pages = _table(spark, sf_dir, "pages").select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    rule = matching_rule(F.col("host"), F.col("path"), URL_RULES)
    pages = pages.withColumn("rule", rule)
    blocked = F.col("rule").isin([r.text for r in URL_RULES if r.verdict == "block"])
    cascade = BloomCascade.fit(pages, ["host", "path"], blocked)
    judged = cascade.contains(pages, ["host", "path"], ["page_id", "host", "path", "rule"])
    return judged.select("page_id", "host", "path", "rule", F.when(F.col("listed"), "block").otherwise("allow").alias("verdict"))


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's secrets: counts of the base kinds, the digest of their spans and all spans."""
    found = scan(_table(spark, sf_dir, "documents"))

    def count(kind):
        return F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    base = F.filter("spans", lambda s: s["kind"].isin("assign", "access", "hex"))
    return found.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(joined(base).cast("binary"), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))


def _rollup(spark: SparkSession, sf_dir: str, versions: tuple[str, ...]) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("source", "lang", "text")
    rollup = TokenRollup(spark, f"{shared_folder(spark)}/rollup-{uuid.uuid4().hex}")
    load = signed_totals(docs.withColumn("sign", F.lit(1)), versions)
    rollup.commit("load", load)
    rollup.commit("load", load)
    short = F.coalesce(F.size(F.split(F.trim(F.regexp_replace("text", r"[\x09-\x0D ]+", " ")), " ")) < 3, F.lit(True))
    revised = docs.where(F.col("text").contains("  ") & ~short)
    changes = revised.withColumn("sign", F.lit(-1)).unionByName(revised.withColumn("text", F.regexp_replace("text", " +", " ")).withColumn("sign", F.lit(1)))
    rollup.commit("revised", signed_totals(changes, versions))
    rollup.commit("withdrawn", signed_totals(docs.where(short).withColumn("sign", F.lit(-1)), versions))
    return rollup.totals()


def op9_token_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token totals after loading all documents, a replay of that batch, revisions and withdrawals.

    Revised are texts with runs of spaces, which become one space; withdrawn are
    texts of fewer than three words.
    """
    return _rollup(spark, sf_dir, VERSIONS)


def token_rollup_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same batches counted in words alone, which SQL can count too."""
    return _rollup(spark, sf_dir, ("words-1",))


def secret_base_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The secret scan's base kinds, which SQL can find too."""
    return op8_secret_scan(spark, sf_dir).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256")


def page_host_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Boilerplate of the hosts of ``pages``: the texts between tags that stand on a twentieth of a host's pages."""
    pages = _table(spark, sf_dir, "pages").select(host_of(F.col("url")).alias("host"), F.regexp_replace("html", "<[^>]*>", "\n").alias("text"))
    return boilerplate(pages, "host")


def op10_source_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's part in the mix, sampled by the quality ensemble's score."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    model = fit_quality(docs, _table(spark, sf_dir, "labels"))
    mixed = mix_scored(docs, model, ["doc_id"])
    return mixed.select("doc_id", F.col("mix_size").alias("size"), F.col("mix_source_size").alias("source_size"), F.col("mix_target").alias("target"), F.col("mix_taken").alias("taken"))


def mixture_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each source's size and target in the mix."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    return mix_sources(docs, keep=["source"]).groupBy("source").agg(F.max("mix_source_size").alias("source_size"), F.round(F.max("mix_target"), 6).alias("target"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_quality_rules, op2_onebit_neighbours, op3_line_dedup, op4_ngram_jaccard, op5_toxicity_fm, op6_decontamination, op7_url_cascade, op8_secret_scan, op9_token_rollup, op10_source_mixture, pipeline, token_rollup_words, secret_base_spans, page_host_lines, mixture_targets)}

_ASCII_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

_OP2 = """
WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
           WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
u AS (SELECT vec_id, e, sqrt(list_reduce(list_transform(e, lambda x: x * x), lambda x, y: x + y)) AS norm FROM v),
p AS (SELECT q.vec_id AS query_id, c.vec_id, list_reduce(list_transform(list_zip(q.e, c.e), lambda z: z[1] * z[2]), lambda x, y: x + y) / (q.norm * c.norm) AS score
      FROM u q JOIN u c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0),
r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM p)
SELECT * FROM r WHERE rank <= 5
"""

_OP3 = f"""
WITH pages AS (SELECT doc_id, source, text, string_split(text, chr(10)) AS parts FROM documents),
lines AS (SELECT doc_id, source, text, unnest(parts) AS line, generate_subscripts(parts, 1) AS pos FROM pages),
total AS (SELECT source, count(*) AS host_pages FROM (SELECT DISTINCT source, text FROM documents) GROUP BY source),
bad AS (SELECT l.source, l.line FROM (SELECT source, trim(line, ' ') AS line, count(DISTINCT text) AS n FROM lines WHERE trim(line, ' ') <> '' GROUP BY 1, 2) l
        JOIN total t ON l.source IS NOT DISTINCT FROM t.source WHERE n >= {REPEATED} AND n / host_pages >= {RATIO}),
told AS (SELECT l.*, b.line IS NOT NULL AS dropped FROM lines l LEFT JOIN bad b ON l.source IS NOT DISTINCT FROM b.source AND trim(l.line, ' ') = b.line)
SELECT p.doc_id, p.source, CAST(CASE WHEN p.text IS NULL THEN 0 ELSE count(t.pos) END AS BIGINT) AS n_lines, CAST(coalesce(sum(CASE WHEN t.dropped THEN 1 ELSE 0 END), 0) AS BIGINT) AS n_dropped,
  sha256(CASE WHEN p.text IS NULL THEN NULL ELSE coalesce(string_agg(t.line, chr(10) ORDER BY t.pos) FILTER (WHERE NOT t.dropped), '') END) AS text_sha256
FROM pages p LEFT JOIN told t USING (doc_id) GROUP BY p.doc_id, p.source, p.text
"""

_PAGE_HOSTS = f"""
WITH p AS (SELECT DISTINCT coalesce(translate(regexp_extract(url, '^(?s:.*?)://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host, regexp_replace(html, '<[^>]*>', chr(10), 'g') AS text FROM pages),
total AS (SELECT host, count(*) AS host_pages FROM p GROUP BY 1),
lines AS (SELECT host, text, trim(unnest(string_split(text, chr(10))), ' ') AS line FROM p)
SELECT host, line, count(DISTINCT text) AS pages, host_pages FROM lines JOIN total USING (host) WHERE line <> '' GROUP BY host, line, host_pages HAVING count(DISTINCT text) >= {REPEATED} AND count(DISTINCT text) / host_pages >= {RATIO}
"""

_WORDS = "len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))"

#: Replays change nothing, revisions no words; withdrawn texts (fewer than three words) leave no trace.
_ROLLUP_WORDS = f"SELECT source, lang, 'words-1' AS tokenizer, count(*) AS docs, CAST(sum({_WORDS}) AS BIGINT) AS tokens FROM documents WHERE {_WORDS} >= 3 GROUP BY source, lang"

#: Places of matches: the lengths of all that precedes them, between and within matches.
_KINDS = {
    "assign": (r"""(?:(?i:password|passwd|secret|token|api_?key)["'']?\x20*[:=]\x20*["'']?[A-Za-z0-9+/_.=-]+)""", r"""length(regexp_extract(m, '(?i:password|passwd|secret|token|api_?key)["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)', 1)) >= 6"""),
    "access": ("AKIA[A-Z0-9]+", "length(m) >= 20"),
    "hex": ("[0-9a-f]+", "length(m) >= 24"),
}


def _spans_sql() -> str:
    parts = []
    for place, (kind, (pattern, fits)) in enumerate(_KINDS.items()):
        parts.append(
            f"SELECT doc_id, '{kind}' AS kind, {place} AS place, start, start + length(m) AS stop FROM (SELECT doc_id, m, CAST(coalesce(list_sum(list_transform(gap[1:i], lambda x: length(x))), 0) + coalesce(list_sum(list_transform(ms[1:i - 1], lambda x: length(x))), 0) AS BIGINT) AS start "
            f"FROM (SELECT doc_id, gap, ms, unnest(ms) AS m, generate_subscripts(ms, 1) AS i FROM (SELECT doc_id, regexp_split_to_array(text, '{pattern}') AS gap, regexp_extract_all(text, '{pattern}') AS ms FROM documents WHERE text IS NOT NULL))) WHERE {fits}"
        )
    return f"""
WITH s AS ({" UNION ALL ".join(parts)}),
j AS (SELECT doc_id, {", ".join(f"count(*) FILTER (WHERE kind = '{k}') AS n_{k}" for k in _KINDS)}, string_agg(kind || ':' || start || ':' || stop, ',' ORDER BY start, place) AS spans FROM s GROUP BY doc_id)
SELECT d.doc_id, {", ".join(f"coalesce(n_{k}, 0) AS n_{k}" for k in _KINDS)}, sha256(coalesce(spans, '')) AS base_sha256 FROM documents d LEFT JOIN j USING (doc_id)
"""


#: Shares by weight with a ceiling: in order of ceiling over weight, the sources before the first whose ceiling is above the common level stop at theirs.
_TARGETS = f"""
WITH s AS (SELECT source, CAST(sum({_WORDS}) AS BIGINT) AS size FROM documents GROUP BY source),
w AS (SELECT *, 1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 AS weight FROM s),
c AS (SELECT *, 3 * size / weight AS ratio, sum(size) OVER () AS total, coalesce(sum(3 * size) OVER o, 0) AS under, sum(weight) OVER () - coalesce(sum(weight) OVER o, 0) AS open FROM w WINDOW o AS (ORDER BY 3 * size / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
l AS (SELECT arg_min((total - under) / open, ratio) AS level FROM c WHERE (total - under) / open <= ratio)
SELECT source, size AS source_size, round(CASE WHEN level IS NULL OR ratio < level THEN 3.0 * size ELSE weight * level END, 6) AS target FROM c, l
"""

_OP6 = rf"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce({_ASCII_LOWER.format("text")}, ''), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all(coalesce({_ASCII_LOWER.format("text")}, ''), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bw AS (SELECT item, least(len(w), 10) AS k, unnest(list_transform(range(1, len(w) - least(len(w), 10) + 2), lambda i: array_to_string(w[i:i + least(len(w), 10) - 1], ' '))) AS g FROM b WHERE len(w) > 0),
ks AS (SELECT DISTINCT k FROM bw),
dw AS (SELECT doc_id, k, unnest(list_transform(range(1, len(w) - k + 2), lambda i: struct_pack(i := i, g := array_to_string(w[i:i + k - 1], ' ')))) AS x FROM d, ks WHERE len(w) >= k),
hit AS (SELECT dw.doc_id, dw.k, dw.x.i AS i, bw.item FROM dw JOIN bw ON dw.k = bw.k AND dw.x.g = bw.g),
cover AS (SELECT doc_id, count(DISTINCT pos) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS pos FROM hit) GROUP BY doc_id),
named AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN cover USING (doc_id) LEFT JOIN named USING (doc_id)
"""

_OP7 = r"""
WITH p AS (SELECT page_id, coalesce(translate(regexp_extract(url, '^(?s:.*?)://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
  coalesce(regexp_extract(url, '^(?s:.*?)://[^/?#]*([^?#]*)', 1), '') AS path FROM pages),
r AS (SELECT * FROM (VALUES ('com', '/en/', 'block'), ('example.com', '/en/7', 'allow'), ('net', '/de/', 'allow'), ('example.net', '/de/8', 'block'), ('org', '/es/', 'block')) t(h, start, verdict)),
m AS (SELECT page_id, h || start AS rule, verdict, row_number() OVER (PARTITION BY page_id ORDER BY len(h || start) DESC, h || start DESC) AS k
  FROM p JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, start))
SELECT p.page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM p LEFT JOIN m ON p.page_id = m.page_id AND k = 1
"""

#: Brute force over inverted shingle lists; fits the smaller scales.
_OP4 = rf"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(coalesce({_ASCII_LOWER.format("text")}, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS g FROM d),
n AS (SELECT doc_id, CAST(len(g) AS BIGINT) AS n_shingles FROM s),
x AS (SELECT doc_id, unnest(g) AS g FROM s),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM x a JOIN x b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS (SELECT a, b FROM pairs JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * c >= 80 * (na.n_shingles + nb.n_shingles - c)),
two AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach(a, b) AS (SELECT doc_id, doc_id FROM documents UNION SELECT reach.a, two.b FROM reach JOIN two ON reach.b = two.a)
SELECT n.doc_id, n.n_shingles, min(reach.b) AS component_id FROM n JOIN reach ON n.doc_id = reach.a GROUP BY 1, 2
"""

ORACLES = {"op2_onebit_neighbours": _OP2, "op3_line_dedup": _OP3, "op4_ngram_jaccard": _OP4, "op6_decontamination": _OP6, "op7_url_cascade": _OP7, "token_rollup_words": _ROLLUP_WORDS, "secret_base_spans": _spans_sql(), "page_host_lines": _PAGE_HOSTS, "mixture_targets": _TARGETS}
