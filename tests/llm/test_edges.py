"""Nulls, empty and long texts, ties, repeated rows, empty tables, clashing extra columns: every operator, every stage."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from hueweave.llm import decontaminate, embedding_dedup, html_extract, minhash_dedup, mixing, quality, token_orc, toxicity, url_filter, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = " ".join(f"word{i % 977}" for i in range(120_000))


def odd_documents(spark):
    base = " ".join(f"t{i}" for i in range(60))
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, " \n\t ", "en", "a", 3), (None, base, None, "a", 5), (None, None, None, None, None), (4, base, "en", "a", 9),
            (5, base, "en", "b", 9), (5, base, "en", "b", 9), (6, base.upper(), "en", None, 9), (7, "two words", "en", "b", 9), (8, "TWO\twords", "en", "b", 9), (9, LONG, "en", "a", 9),
            (10, LONG + " end", "en", "a", 9), (11, "ünï cödé 漢字 😀 \x00 <|endoftext|>", "de", "c", 1)]
    return spark.createDataFrame(rows, DOCS)


def with_extras(df):
    """Columns whose names the operators use themselves."""
    for c in ("score", "src", "hash", "row", "copy", "copies", "component", "component_id", "id", "key", "d1", "_gone", "_toxicity", "rank", "label", "size", "whole", "part", "tie"):
        df = df.withColumn(c, F.lit("x"))
    return df


def labels(spark):
    return spark.createDataFrame([(4, 1, 0), (5, 0, 1), (7, 1, 1), (8, 0, 0), (None, 1, 1), (9, None, None), (4, 1, 1), (11, 1, 0)], "doc_id long, quality int, toxic int")


@pytest.fixture(params=["odd", "extras", "empty"])
def docs(request, spark):
    d = odd_documents(spark)
    return {"odd": d, "extras": with_extras(d), "empty": d.limit(0)}[request.param]


def test_classifiers(spark, docs):
    n = docs.count()
    for module in (toxicity, quality):
        got = module.score(spark, docs, module.train(docs, labels(spark))).collect()
        assert len(got) == n and all(0 <= r.score <= 1 for r in got)
    kept = toxicity.clean(spark, docs, labels(spark))
    assert kept.columns == docs.columns and kept.count() <= n
    assert toxicity.clean(spark, docs, labels(spark).limit(0)).count() == n


def test_minhash(spark, docs):
    got = minhash_dedup.near_duplicates(spark, docs).collect()
    assert len(got) == docs.count()
    if got:
        by = {}
        for r in got:
            by.setdefault(r.doc_id, []).append((r.n_shingles, r.component_id, r.kept))
        assert by[1] == [(0, 1, True)] and by[2] == [(0, 2, True)] and by[3] == [(0, 3, True)]
        assert by[4] == [(56, 4, True)] and by[5] == [(56, 4, False)] * 2 and by[6] == [(56, 4, False)]
        assert by[7] == [(1, 7, True)] and by[8] == [(1, 7, False)]
        assert by[9][0][1] == 9 and by[10][0][1:] == (9, False)
        assert sorted(by[None]) == [(0, None, True), (56, None, True)]
    left = minhash_dedup.unique(spark, docs)
    assert left.columns == docs.columns and left.count() == sum(r.kept for r in got)


def test_decontamination(spark, docs):
    bench = spark.createDataFrame([(1, " ".join(f"t{i}" for i in range(10, 40))), (2, None), (3, ""), (None, "two words"), (5, "two words")], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontaminate.matches(spark, docs, bench).collect()}
    assert got == (set() if not docs.count() else {(None, 1), (4, 1), (5, 1), (6, 1), (7, None), (7, 5), (8, None), (8, 5)})
    left = decontaminate.clean(spark, docs, bench)
    assert left.columns == docs.columns
    assert left.count() == (0 if not docs.count() else 7)
    assert decontaminate.matches(spark, docs, bench.limit(0)).count() == 0
    assert decontaminate.clean(spark, docs, bench.limit(0)).count() == docs.count()


def test_mixing(spark, docs):
    got = mixing.mix_plan(spark, docs).collect()
    assert len(got) == docs.count() and all(0 <= r.taken <= 2 * r.size for r in got)
    mixed = mixing.mix(spark, docs)
    assert mixed.columns == docs.columns and mixed.count() == sum(r.copies for r in got)


def test_tokens(spark, docs):
    got = token_orc.token_table(spark, docs).orderBy("start").collect()
    assert len(got) == docs.count()
    at = 0
    for r in got:
        assert r.start == at and r.n_tokens >= 1
        at += r.n_tokens
    ids = [r.doc_id for r in got]
    assert ids == sorted(ids, key=lambda x: (x is not None, x or 0))


def odd_pages(spark):
    rows = [(1, None, None), (2, "http://h/a", ""), (3, "http://h/b", "<p>" + "x " * 100), (4, "nonsense", "<p>" + "x " * 100), (4, "nonsense", "<p>" + "x " * 100), (None, "http://h/c", "<p>" + "x " * 100),
            (5, "http://h/d", "<article><p>" + LONG + "</article>"), (6, "http://h/e", "<<<>&&& &#x110000; &bogus; </p></div><p"), (None, None, None)]
    return spark.createDataFrame(rows, "page_id long, url string, html string")


@pytest.mark.parametrize("kind", ["odd", "extras", "empty"])
def test_pages(spark, kind):
    pages = odd_pages(spark)
    pages = {"odd": pages, "extras": pages.select("*", *[F.lit("x").alias(c) for c in ("host", "rank", "turn", "wrapper", "digest", "first_id", "n_bytes", "text", "record_type", "lists", "pattern", "salt")]),
             "empty": pages.limit(0)}[kind]
    n = pages.count()
    texts = html_extract.extract(spark, pages).collect()
    assert len(texts) == n and all(r.text is not None and r.n_chars == len(r.text) for r in texts)
    if n:
        assert {r.page_id: r.text for r in texts}[5] == LONG
    records = warc.read_archives(spark, warc.write_archives(spark, pages)).collect()
    assert len(records) == n
    if n:
        kinds = {}
        for r in records:
            kinds.setdefault(r.page_id, []).append((r.record_type, r.refers_to))
        assert kinds[3] == [("response", None)] and kinds[4] == [("revisit", 3)] * 2 and ("revisit", 3) in kinds[None]
    judged = url_filter.judge(spark, pages.withColumn("fetched_on", url_filter.fetch_date(F.col("page_id"))), url_filter.default_entries(spark))
    assert judged.count() == n and judged.where("blocked").count() == 0
    assert url_filter.judge(spark, pages.withColumn("fetched_on", F.current_date()), url_filter.default_entries(spark).limit(0)).count() == n


@pytest.mark.parametrize("empty", [False, True])
def test_vectors(spark, empty):
    e = [1.0, 2.0, 3.0]
    rows = [(1, e, 0), (2, [2.0, 4.0, 6.0], 0), (2, [2.0, 4.0, 6.0], 0), (3, None, 0), (4, [0.0, 0.0, 0.0], 0), (5, [1.0, None, 3.0], 0), (6, [float("nan"), 1.0, 1.0], 0), (7, [float("inf"), 1.0, 1.0], 0),
            (8, [], 0), (9, [1.0, 2.0], 0), (None, e, 0), (10, [3.0, -2.0, 0.5], None), (11, [1e300, 2e300, 3e300], 0), (12, [1e-310, 2e-310, 3e-310], 0)]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").withColumn("vector", F.lit(1)).withColumn("h1", F.lit(2)).withColumn("id", F.lit(3))
    got = embedding_dedup.near_duplicates(spark, v.limit(0) if empty else v).collect()
    if empty:
        assert got == []
        return
    by = {}
    for r in got:
        by.setdefault(r.vec_id, []).append((r.n_links, r.component_id, r.kept))
    assert by[1] == [(4, 1, True)] and by[2] == [(4, 1, False)] * 2 and by[11] == [(4, 1, False)] and by[12] == [(4, 1, False)]
    assert all(by[i] == [(0, i, True)] for i in (3, 4, 5, 6, 7, 8, 9, 10)) and by[None] == [(0, None, True)]


def test_pipeline_stages(spark, tmp_path):
    d = f"file://{tmp_path}/tables"
    odd_documents(spark).write.parquet(f"{d}/documents.parquet")
    labels(spark).write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, "ünï cödé 漢字 😀 endoftext")], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    for make in (lambda x: x, with_extras, lambda x: x.limit(0)):
        docs = make(spark.read.parquet(f"{d}/documents.parquet"))
        for n, (name, stage) in enumerate(corpus_pipeline.STAGES):
            out = stage(spark, docs, d)
            if n < len(corpus_pipeline.STAGES) - 1:
                assert out.columns == docs.columns, name
            path = f"file://{tmp_path}/{name}"
            out.write.mode("overwrite").parquet(path)
            docs = spark.read.parquet(path)
        assert docs.columns == ["doc_id", "start", "n_tokens", "ids_crc32"]


def test_pipeline_on_tables(spark):
    sf = "/root/testdata/sf0.001"
    out = corpus_pipeline.run(spark, sf).orderBy("start").collect()
    assert [name for name, _ in corpus_pipeline.STAGES] == ["toxicity", "minhash_dedup", "decontamination", "mixing", "token_orc"]
    ids = [r.doc_id for r in out]
    assert ids == sorted(ids) and len(out) > 100
    gone = {r.doc_id for r in decontaminate.query(spark, sf).collect()}
    assert not gone & set(ids)
    kept = {r.doc_id for r in minhash_dedup.query(spark, sf).where("kept").collect()}
    assert len(set(ids) - kept) < 0.02 * len(set(ids)) + 5  # a removed document can let its copy stay


@pytest.mark.parametrize("centre", [0, 5000, 9999])
def test_components_with_hubs(spark, centre):
    """Stars beyond HUB_LINKS, whose minima are shipped, beside chains and single links."""
    from hueweave.llm.components import HUB_LINKS, components
    from hueweave.llm.scratch import Workspace
    from plain_versions import exact_components

    star = [(centre, i) for i in range(1, 2 * HUB_LINKS + 500) if i != centre]
    other = [(20_000 + i, 20_001 + i) for i in range(40)] + [(30_000, 30_001), (30_001, 30_000), (7, 7), (1, None), (3, 20_040)]
    links = spark.createDataFrame(star + other, "a long, b long")
    got = {r.node: r.component for r in components(Workspace(spark, "hubs"), links, "c").collect()}
    pairs = [(a, b) for a, b in star + other if b is not None and a != b]
    want = exact_components({i for p in pairs for i in p}, pairs)
    assert got == want


def test_hot_keys_meet_their_partners(spark):
    """Captures and pages of one hot key, and of none, after salting."""
    pages = [(i, "http://spam-farm.example.org/x" if i % 3 else None, "y" * 300 if i % 2 else "") for i in range(200)]
    frame = spark.createDataFrame(pages, "page_id long, url string, html string")
    dated = frame.selectExpr("page_id", "url", "DATE '2024-06-01' AS fetched_on")
    judged = url_filter.judge(spark, dated, url_filter.default_entries(spark)).collect()
    assert len(judged) == 200 and all(r.blocked == bool(r.page_id % 3) for r in judged)
    back = {r.page_id: (r.record_type, r.refers_to) for r in warc.read_archives(spark, warc.write_archives(spark, frame)).collect()}
    assert back == {i: ("revisit", 1) if i % 2 and i > 1 else ("response", None) for i in range(200)}
