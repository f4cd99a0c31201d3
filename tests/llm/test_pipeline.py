from collections import Counter

from pyspark.sql import functions as F


def test_stages(spark, small):
    import corpus_pipeline

    docs = spark.read.parquet(f"{small}/documents.parquet")
    names = set(docs.columns)
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, small)
        ids = out.select("doc_id").distinct()
        assert ids.join(docs, "doc_id", "left_anti").isEmpty() and out.count() == ids.count() > 0
        if k < 4:
            assert set(out.columns) == names
            docs = out
    assert out.where(F.col("mix_taken") <= 0).isEmpty()


def mixed_rows():
    """Rows with null and repeated ids, copies, near copies and texts without words."""
    base = [f"w{i}" for i in range(60)]
    near = [*base[:30], "other", *base[31:]]
    lone = [" ".join(f"{c}{i}" for i in range(40)) for c in "pqrstu"]
    rows = [(5, " ".join(base)), (5, " ".join(base)), (9, " ".join(near)), (None, " ".join(base))]  # one component
    rows += [(7, lone[0]), (7, lone[1]), (7, lone[1] + " more"), (8, lone[0])]  # one id, two components
    rows += [(None, lone[2]), (None, lone[2]), (None, lone[3]), (3, lone[4]), (None, lone[5] + " end"), (4, lone[5])]
    rows += [(1, None), (2, ""), (None, None), (None, " "), (2, "")]
    return [(i, t, "en", "ab"[k % 2], len(t or "")) for k, (i, t) in enumerate(rows)]


COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def test_jaccard_stage_keeps_one_row_of_each_component(spark):
    import corpus_pipeline
    from tests.llm.test_operators import brute_components

    rows = mixed_rows()
    own = sorted({(r[0] is None, r[0] or 0, r[1] is not None, r[1] or "") for r in rows})
    comps = brute_components([t if there else None for _, _, there, t in own])
    groups = {}
    for k, (none, i, there, t) in enumerate(own):
        groups.setdefault(comps[k][1], []).append((None if none else i, t if there else None))
    got = [(r.doc_id, r.text) for r in corpus_pipeline.jaccard_dedup(spark, spark.createDataFrame(rows, COLUMNS), "").collect()]
    for group in groups.values():
        ids = [i for i, _ in group if i is not None]
        stay = [x for x in got if x in group]
        assert len(stay) == 1 and stay[0][0] == (min(ids) if ids else None)
    assert len(got) == len(groups)


def test_the_other_stages_against_brute_force(spark, small):
    import corpus_pipeline
    from spectralayout.llm import rules
    from tests.llm.test_operators import brute_boilerplate, brute_hits

    item = spark.read.parquet(f"{small}/benchmark.parquet").where("text is not null").orderBy("item_id").first()
    rows = mixed_rows() + [(None, f"a b c {item.text} d", "en", "a", 0), (5, f"e {item.text}", "en", "b", 0), *[(k % 2 or None, f"menu\nown {k}", "en", "a", 0) for k in range(6)]]
    docs = spark.createDataFrame(rows, COLUMNS)
    out = lambda stage: Counter((r.doc_id, r.text, r.source) for r in stage(spark, docs, small).collect())
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    assert out(corpus_pipeline.decontaminate) == Counter((i, t, s) for i, t, _, s, _ in rows if not brute_hits(t, items)[1])
    bad = brute_boilerplate([(s, t) for _, t, _, s, _ in rows])
    assert ("a", "menu") in bad
    clean = lambda s, t: t if t is None else "\n".join(x for x in t.split("\n") if (s, x.strip(" ")) not in bad)
    assert out(corpus_pipeline.line_dedup) == Counter((i, clean(s, t), s) for i, t, _, s, _ in rows)
    model = rules.fit_quality(docs, spark.read.parquet(f"{small}/labels.parquet"))
    good = lambda t: [r.quality_score >= 0.5 for r in rules.score_quality(spark.createDataFrame([(t,)], "text string"), model, ["text"]).collect()][0]
    fine = {t: good(t) for t in {r[1] for r in rows}}
    assert out(corpus_pipeline.quality) == Counter((i, t, s) for i, t, _, s, _ in rows if fine[t])
    # the mix: words of each source up to its target, every row on its own
    taken = corpus_pipeline.mix(spark, docs, small).collect()
    size = lambda t: len((t or "").split())
    total = {s: sum(size(t) for _, t, _, x, _ in rows if x == s) for s in "ab"}
    for s, weight in (("a", 1), ("b", 2)):
        target = {x.mix_target for x in taken if x.source == s}
        assert len(target) == 1 and abs(sum(x.mix_taken for x in taken if x.source == s) - min(target)) <= 1
        assert abs(min(target) - sum(total.values()) * weight / 3) < 1e-6 and min(target) <= 3 * total[s]
    assert not Counter((x.doc_id, x.text, x.source) for x in taken) - Counter((i, t, s) for i, t, _, s, _ in rows if size(t))
