"""Passes over strings in numpy: cuts, early termination and plans against plain definitions."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from strsim import surround, workloads as w  # noqa: F401  surround registers its queries with workloads
from strsim.functions import text
from strsim.operators import scan, search

ODD = ["", "a", "ab", "aaaaaa", "ß", "😀x😀", "marlowe co", None, "# #", "é́"]


@pytest.mark.parametrize("n, pad", [(1, None), (2, "#"), (3, "#"), (3, None)])
def test_cuts_equal_the_columns(spark, n, pad):
    df = spark.createDataFrame(list(enumerate(ODD)), "sid long, s string")
    want = {(r.sid, t) for r in df.select("sid", text.token_set(text.ngrams(F.col("s"), n, pad)).alias("t")).collect() for t in r.t or []}
    rows, place, codes = scan.cut(ODD, n, pad)
    assert set(zip(rows.tolist(), (scan.decode(codes, n)[p] for p in place))) == want and len(rows) == len(want)
    assert scan.encode(scan.decode(codes, n)).tolist() == codes.tolist()
    counts = {r.t: r.df for r in scan.frequencies(df, n, pad).collect()}
    assert counts.pop(None) == len(ODD) and counts == {t: sum(x == t for _, x in want) for _, t in want}


@pytest.mark.parametrize("seed", range(40))
def test_early_stops_equal_brute_force(seed):
    rng = np.random.default_rng(seed)
    m, lq = int(rng.integers(1, 3000)), 3.0
    lens = np.sort(rng.choice([rng.uniform(1, 9, m), rng.integers(1, 4, m).astype(float)]))
    mass = rng.uniform(0.1, 4, int(rng.integers(1, 9)))
    lists = [np.flatnonzero(rng.random(m) < rng.choice([0.001, 0.1, 0.9])) for _ in mass]
    score = sum((np.bincount(x, minlength=m) * y for x, y in zip(lists, mass)), np.zeros(m)) / (lq * lens)
    for ta in (True, False):
        at, got, reads, _ = scan.early_stop_lists(lists, mass, lens, lq, 0.4, None, ta)
        assert at.tolist() == np.flatnonzero(score >= 0.4 - 1e-9).tolist() and got == pytest.approx(score[at]) and reads <= sum(map(len, lists))
        at, got, _, _ = scan.early_stop_lists(lists, mass, lens, lq, None, 5, ta)
        held = np.flatnonzero(score > 0)
        best = held[np.lexsort([held, -np.round(score[held], 9)])[:5]]
        assert at[np.lexsort([at, -np.round(got, 9)])[:5]].tolist() == best.tolist()


def test_blocks_find_the_same(spark):
    rng = random.Random(1)
    names = ["".join(rng.choice("abcd") for _ in range(rng.randrange(1, 7))) for _ in range(600)]
    ix = search.make_index(spark.createDataFrame(list(enumerate(names)), "sid long, s string"))
    q = spark.createDataFrame([(i, names[i * 7]) for i in range(20)] + [(99, "zzzz")], "qid long, q string")
    want = {(r.qid, r.sid): round(r.score, 6) for r in search.search(q, ix, 0.6, "merge").collect()}
    top = {(r.qid, r.sid) for r in search.search_topk(q, ix, 3, "merge").collect()}
    table = search.asked([search.query_vectors(q, ix)], ix)
    methods = [(a, b) for a in (True, False) for b in (True, False)]
    for size in (1, 50, 10_000):
        rows = scan.early_stops(ix.coll, table, methods, 0.6, None, size).collect()
        for m in range(4):
            assert {(r.qid, r.sid): round(r.score, 6) for r in rows if r.method == m and r.sid is not None} == want
        assert all(r.reads <= r.available for r in rows)
    for kind in ("ta", "nra"):
        assert {(r.qid, r.sid) for r in search.search_topk(q, ix, 3, kind).collect()} == top


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("name, passes", [("topk_nra", 1), ("topk_ta", 1), ("search_nra", 1), ("search_nra_window", 1), ("entries_read_early_stop", 1)])
def test_no_list_entry_is_shuffled(spark, sf, name, passes):
    p = plan(w.QUERIES[name](spark, sf))
    assert p.count("MapInArrow") == passes and "FlatMapGroupsInPandas" not in p


def test_copies_are_scored_once_and_answered_all(spark, sf):
    texts = ["red bolt", "red bolts", "blue ring", "red bolt", "big blue ring", "red bolt", "blue ring"]
    ix = search.make_index(spark.createDataFrame(list(enumerate(texts)), "sid long, s string"))
    q = spark.createDataFrame([(10, "red bolt"), (11, "red bolt"), (12, "blue ring"), (13, "xyz")], "qid long, q string")
    want = {(r.qid, r.sid): round(r.score, 6) for r in search.search(q, ix, 0.6, "merge").collect()}
    assert len(want) > 7 and {(r.qid, r.sid): round(r.score, 6) for r in search.search(q, ix, 0.6, "copies").collect()} == want
    counts = {r.sid: r.n_answers for r in search.answers_by_string(q, ix, 0.6).collect()}
    assert counts == {s: sum(x == s for _, x in want) for _, s in want}
    assert len(search.text_pairs(q, ix, 0.6).collect()) < len(want) / 2
    for name in ("cascade_listings", "listing_sales"):  # no string meets a query by its tokens
        assert "Generate explode" not in plan(w.QUERIES[name](spark, sf)), name


@pytest.mark.parametrize("name", ["accuracy_by_bound", "accuracy_by_rho", "accuracy_by_tau", "accuracy_pivot", "lazy_search_adaptive", "lazy_search_verified"])
def test_stale_answers_and_their_accuracy_take_one_pass(spark, sf, name):
    assert plan(w.QUERIES[name](spark, sf)).count("MapInArrow") == 1
