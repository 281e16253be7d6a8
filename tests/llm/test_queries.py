"""Queries with SQL against DuckDB, and the pipeline stage by stage."""

import collections

import duckdb
import pytest

import corpus_pipeline
from strsim.llm import toxicity
from strsim.llm.queries import ORACLES, QUERIES

from .test_operators import brute_components


def rows(cursor_columns, data):
    order = sorted(range(len(cursor_columns)), key=lambda i: cursor_columns[i])
    norm = lambda v: round(v, 6) if isinstance(v, float) else v
    return sorted((tuple(norm(r[i]) for i in order) for r in data), key=repr)


@pytest.mark.parametrize("name", ORACLES)
def test_sql(spark, sf01, name):
    c = duckdb.connect()
    for t in ("documents", "conversations", "labels"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf01}/{t}.parquet')")
    cur = c.execute(ORACLES[name])
    want = rows([d[0] for d in cur.description], cur.fetchall())
    df = QUERIES[name](spark, sf01)
    assert rows(df.columns, df.collect()) == want


@pytest.mark.parametrize("folder", ["odd", "empty"])
def test_pipeline_on_odd_tables(spark, request, folder):
    path = request.getfixturevalue(folder)
    docs = spark.read.parquet(f"{path}/documents.parquet")
    for name, step in corpus_pipeline.STAGES:
        docs = corpus_pipeline.stage(step(spark, docs, path))
        if name != "bpe":
            assert docs.columns == list(corpus_pipeline.COLUMNS)
    assert (docs.count() > 0) == (folder == "odd")


def test_near_duplicates_keep_texts_that_share_an_id(spark):
    a, b = "one two three four five six seven", "quite another text with other words in it"
    rows = [(1, a, "en", "s", 1), (3, a, "en", "s", 1), (3, b, "en", "s", 1), (None, a, "en", "s", 1), (None, b, "en", "s", 1), (7, None, "en", "s", 0), (8, b[1:], "en", "s", 1), (8, b[1:], "en", "s", 1), (9, "", "en", "s", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    got = sorted(((r.doc_id, r.text) for r in corpus_pipeline.distinct(spark, docs, "").collect()), key=repr)
    assert got == sorted([(1, a), (3, b), (7, None), (8, b[1:]), (9, "")], key=repr)


def test_pipeline_stages(spark, sf01):
    docs = spark.read.parquet(f"{sf01}/documents.parquet").select(*corpus_pipeline.COLUMNS)
    steps = dict(corpus_pipeline.STAGES)
    kept = corpus_pipeline.stage(steps["near_duplicates"](spark, docs, sf01))
    want = brute = {i: c for i, (_, c) in brute_components([(r.doc_id, r.text) for r in docs.select("doc_id", "text").limit(250).collect()]).items()}
    some = spark.createDataFrame([r for r in docs.collect() if r.doc_id in brute], docs.schema)
    assert {r.doc_id for r in steps["near_duplicates"](spark, some, sf01).collect()} == {i for i, c in want.items() if i == c}
    # 51 toxic documents in four languages are few to learn from; what is learned must spare the clean ones
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf01}/labels.parquet").collect()}
    left = {r.doc_id for r in steps["toxicity"](spark, docs, sf01).collect()}
    assert sum(i in left for i, t in labels.items() if t == 0) >= 0.99 * sum(t == 0 for t in labels.values())
    scored = {r.doc_id: r.predicted for r in QUERIES["op4_toxicity"](spark, sf01).collect()}
    assert left == {i for i, p in scored.items() if not p}
    assert steps["language_id"](spark, docs, sf01).count() == docs.count()
    mix = collections.Counter(r.doc_id for r in steps["mixing"](spark, kept, sf01).collect())
    assert max(mix.values()) <= 3


def test_toxicity_without_labels(spark, empty, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{empty}/labels.parquet").select("doc_id", "toxic")
    assert toxicity.measured(docs, toxicity.fit(docs, labels)).where("score > 0.01").count() == 0
