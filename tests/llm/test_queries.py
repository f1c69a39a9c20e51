import os

import duckdb
import pandas as pd
import pytest

import corpus_pipeline
from grove.llm import near_dedup, packing, pii, quality_classifier
from grove.llm.queries import ORACLE_SQL, QUERIES

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test data")


def rows(df):
    cols = sorted(df.columns)
    show = lambda v: "~" if pd.isna(v) else f"{float(v):.9g}" if isinstance(v, (int, float)) or hasattr(v, "dtype") else str(v)
    return cols, sorted(tuple(show(v) for v in r) for r in df[cols].itertuples(index=False, name=None))


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_query_equals_its_sql(spark, name):
    c = duckdb.connect()
    for t in ("documents", "pages", "benchmark", "labels"):
        c.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    assert rows(QUERIES[name](spark, SF).toPandas()) == rows(c.sql(ORACLE_SQL[name]).df())


def test_held_out_languages(spark):
    truth = pd.read_parquet(f"{SF}/documents.parquet")
    got = QUERIES["op5_language_id"](spark, SF).toPandas().merge(truth, on="doc_id")
    held = got[got.held_out & got.lang.notna()]
    assert (held.lang_pred == held.lang).mean() > 0.95


def test_labelled_quality(spark):
    labels = pd.read_parquet(f"{SF}/labels.parquet")
    got = QUERIES["op10_quality_classifier"](spark, SF).toPandas().merge(labels, on="doc_id")
    clean = got[(got.quality == 1) & (got.toxic == 0)]
    assert clean.kept.mean() > 0.97


def test_pipeline_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, seen = docs.columns, docs.count()
    for i, (name, stage) in enumerate(corpus_pipeline.STAGES):
        before = docs
        stage(spark, docs, SF).write.parquet(str(tmp_path / str(i)))
        docs = spark.read.parquet(str(tmp_path / str(i)))
        now = docs.count()
        assert 0 < now <= seen, name
        if i < len(corpus_pipeline.STAGES) - 1:
            assert docs.columns == columns
        if name == "near_dedup":
            texts = {r.doc_id: r.text for r in before.collect()}
            classes = dict(near_dedup.near_classes(before).collect())
            assert {r.doc_id for r in docs.collect()} == {min(k for k in texts if classes[k] == c) for c in set(classes.values())}
        seen = now
    assert docs.select("bucket", "batch", "slot").distinct().count() == seen


def test_every_near_link_is_found_on_the_given_documents(spark):
    """Recall against all pairs of the 1,000 documents of sf0.01: equal classes, so 1.0."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    texts = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect() if r.text is not None}
    ids = sorted(texts)
    sets = [near_dedup.shingles(texts[i]) for i in ids]
    bound = near_dedup._bounds(sets)
    links = [(ids[a], ids[b]) for a in range(len(ids)) for b in (bound[a, a + 1 :] >= 0.79).nonzero()[0] + a + 1 if near_dedup.similarity(sets[a], sets[b]) >= 0.8 or texts[ids[a]] == texts[ids[b]]]
    got = dict(near_dedup.near_classes(docs).collect())
    assert len(links) > 100 and all(got[a] == got[b] for a, b in links)
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in links:
        a, b = sorted((find(a), find(b)))
        root[b] = a
    assert {i: got[i] for i in ids} == {i: find(i) for i in ids}


DOC = "doc_id long, text string, lang string, source string, n_chars long"


def test_pipeline_stages_take_odd_tables(spark):
    """Empty tables, nulls in every column, repeated rows and columns with clashing names pass every stage."""
    text = " ".join(f"word{i}" for i in range(80))
    rows = [(None, None, None, None, None), (1, text, "en", "s", 9), (1, text, "en", "s", 9), (2, None, "en", "s", None), (3, "", None, None, 0), (None, text + " more", "en", "s", 1), (4, "mail a.b@c.de now", "en", "s", 3)]
    odd = spark.createDataFrame(rows, DOC)
    clash = odd.selectExpr("*", "1 AS host", "2 AS path", "3 AS bucket", "4 AS id", "5 AS score", "6 AS item_id", "7 AS rank", "8 AS class_id")
    for docs in (odd, clash, odd.limit(0)):
        for i, (name, stage) in enumerate(corpus_pipeline.STAGES):
            out = stage(spark, docs, SF)
            found = sorted((r.doc_id for r in out.select("doc_id").collect()), key=str)
            want = [] if docs.isEmpty() else [1, 2, 3, 4, None, None] if name == "near_dedup" else [1, 1, 2, 3, 4, None, None]
            assert found == sorted(want, key=str), name
            if i < len(corpus_pipeline.STAGES) - 1:
                assert out.columns == docs.columns


def test_pipeline_run_equals_its_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:3]:
        docs = stage(spark, docs, SF)
    docs = docs.toPandas()
    got = corpus_pipeline.run(spark, SF).toPandas()
    field = pii.default_field()
    texts = [t if isinstance(t, str) else None for t in docs.text]
    clean = [t if t is None else pii.redact(t, every) for t, (_, every) in zip(texts, pii.find_spans(texts, field), strict=True)]
    again = spark.createDataFrame([(int(i), t) for i, t in zip(docs.doc_id, clean, strict=True)], "doc_id long, text string")
    assert rows(got) == rows(packing.pack(again).toPandas())
    assert quality_classifier.REJECT_ABOVE > 0.5
