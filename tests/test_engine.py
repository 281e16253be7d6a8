"""Tokens, indexes, search methods, updates, the store and streams on small collections."""

import math
import random
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from strsim import workloads as w
from strsim.functions import collections as coll
from strsim.functions import surface, text
from strsim.operators import measures, search, updates
from strsim.sources import datasource
from strsim.sources.store import STRATEGIES, IndexStore
from strsim.streaming import maintain, windows


def strings(spark, *values):
    return spark.createDataFrame([(i, v) for i, v in enumerate(values, 1)], "sid long, s string")


def log_of(spark, *rows):
    return spark.createDataFrame([(i, *r) for i, r in enumerate(rows, 1)], "seq long, op string, sid long, old_s string, new_s string")


def py_index(items, n=3):
    grams = {i: {("##" + s + "##")[k : k + n] for k in range(len(s) + 2)} for i, s in items.items()}
    df = {}
    for g in grams.values():
        for t in g:
            df[t] = df.get(t, 0) + 1
    return grams, df, {t: math.log2(1 + len(items) / d) for t, d in df.items()}


def py_search(items, queries, tau, idf=None):
    grams, _, own = py_index(items)
    idf = idf or own
    out = {}
    for qid, q in queries.items():
        qt = {("##" + q + "##")[k : k + 3] for k in range(len(q) + 2)}
        f = lambda t: idf.get(t, math.log2(1 + len(items)))
        lq = math.sqrt(sum(f(t) ** 2 for t in qt))
        for sid, g in grams.items():
            x = sum(f(t) ** 2 for t in qt & g) / (lq * math.sqrt(sum(f(t) ** 2 for t in g)))
            if x >= tau - 1e-9:
                out[qid, sid] = x
    return out


NAMES = ["marlowe", "marlow", "harlow", "barlow", "marston", "marlowe & sons", "m", "", "straße", "ñandú", "marlowe"]


def test_tokens(spark):
    df = spark.createDataFrame([("walnuts", "wal-nuts")], "a string, b string")
    a, b = text.pos_ngrams(F.col("a")), text.pos_ngrams(F.col("b"))
    r = df.select(F.size(a), F.size(b), *[text.pos_overlap(a, b, k) for k in (99, 0, 1)]).first()
    assert tuple(r) == (5, 6, 3, 1, 3)
    s = strings(spark, "ß", "ab", "aaaa")
    got = {r.sid: r.t for r in s.select("sid", text.ngrams(F.col("s"), 3).alias("t")).collect()}
    assert got[1] == ["##ß", "#ß#", "ß##"] and len(got[2]) == 4 and len(got[3]) == 6
    assert s.select(F.size(text.ngrams(F.col("s"), 3, None)).alias("n")).collect()[0].n == 0
    assert s.where("sid = 1").select(text.normalize(F.lit("  A-B,  C "), strip="special").alias("x")).first().x == "ab c"
    stem = spark.createDataFrame([("cats dogs",)], "s string").select(text.normalize(F.col("s"), stem=surface.strip_plural()).alias("x"))
    assert stem.first().x == "cat dog"


def test_methods_agree_with_brute_force(spark):
    items = {i: s for i, s in enumerate(NAMES, 1) if s}
    queries = {101: "marlowe", 102: "zzz", 103: "marlow co", 104: "m"}
    ix = search.make_index(spark.createDataFrame(list(items.items()), "sid long, s string"))
    q = spark.createDataFrame(list(queries.items()), "qid long, q string")
    for tau in (0.3, 0.7, 1.0):
        want = py_search(items, queries, tau)
        for m in ("merge", "window", "ta", "nra", "ta+window", "nra+window"):
            got = {(r.qid, r.sid): r.score for r in search.search(q, ix, tau, m).collect()}
            assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k]) for k in want), (tau, m)
    top = py_search(items, queries, 1e-6)
    for m in ("merge", "ta"):
        got = {(r.qid, r.sid) for r in search.search_topk(q, ix, 2, m).collect()}
        assert got == {(a, s) for a in queries for s in sorted((s for x, s in top if x == a), key=lambda s: (-round(top[a, s], 9), s))[:2]}
    assert {(r.qid, r.sid) for r in search.exact_match(q, ix).collect()} == {(101, 1), (101, 11), (104, 7)}
    with pytest.raises(ValueError):
        search.search(q, ix, 0.5, "other")


def test_unseen_tokens(spark):
    ix = search.make_index(strings(spark, "abc", "abd"))
    q = spark.createDataFrame([(1, "abz")], "qid long, q string")
    a, b = (search.query_vectors(q, ix, u).agg(F.first("lq")).first()[0] for u in ("as_df1", "ignore"))
    assert a > b


def random_feed(rng, items, n):
    live, rows = dict(items), []
    for _ in range(n):
        op = rng.choice(["insert", "delete", "modify", "modify"])
        if op == "insert":
            sid = rng.randrange(1000, 1100)
            if sid in live:
                continue
            new = "".join(rng.choice("abcd ") for _ in range(rng.randrange(1, 9))).strip() or "a"
            rows.append((op, sid, None, new))
            live[sid] = new
        elif live:
            sid = rng.choice(sorted(live))
            old = live[sid]
            if op == "delete":
                rows.append((op, sid, old, None))
                del live[sid]
            else:
                new = old[1:] + rng.choice("abcdx")
                rows.append((op, sid, old, new))
                live[sid] = new
    return rows, live


def fixed(spark, ix):
    """An index whose tables are literals."""
    keep = lambda df: spark.createDataFrame(df.collect(), df.schema)
    return replace(ix, coll=keep(ix.coll), tokens=keep(ix.tokens), idf=keep(ix.idf))


@pytest.mark.parametrize("seed", [1, 2])
def test_propagation_loses_no_answer(spark, seed):
    rng = random.Random(seed)
    items = {i: "".join(rng.choice("abcd ") for _ in range(rng.randrange(2, 9))).strip() or "b" for i in range(1, 41)}
    rows, live = random_feed(rng, items, 30)
    ix = search.make_index(spark.createDataFrame(list(items.items()), "sid long, s string"))
    log = log_of(spark, *rows)
    queries = {i: s for i, s in list(live.items())[:6]}
    q = spark.createDataFrame(list(queries.items()), "qid long, q string")
    grams, df, exact = py_index(live)
    ix = fixed(spark, ix)
    for rho in (1.0, 1.05, 1.3):
        after = fixed(spark, updates.propagate(ix, log, rho).index)
        sigma = updates.sigma(after.idf)
        assert {r.sid: r.s for r in after.coll.collect()} == live and after.n == len(live)
        idf = {r.t: r for r in after.idf.collect()}
        assert {t: r.df for t, r in idf.items()} == df
        assert all(max(r.idf / exact[t], exact[t] / r.idf) <= rho + 1e-9 for t, r in idf.items())
        for tau in (0.6, 1.0):
            want = py_search(live, queries, tau)
            found = None
            for bound in ("adaptive", "tight", "loose"):
                rows_ = search.search_lazy(q, after, tau, rho, bound, sigma).collect()
                got = {(r.qid, r.sid) for r in rows_}
                assert want.keys() <= got and {(r.qid, r.sid) for r in rows_ if r.certain} <= want.keys()
                assert found is None or found <= got
                found = got
            checked = search.verify(search.search_lazy(q, after, tau, rho), q, after, tau)
            assert {(r.qid, r.sid): pytest.approx(r.score) for r in checked.collect()} == want


def test_netting(spark):
    log = log_of(spark, ("delete", 1, "a", None), ("insert", 1, None, "b"), ("insert", 2, None, "x"), ("delete", 2, "x", None), ("modify", 3, "s", "s"), ("modify", 4, "p", "q"), ("modify", 4, "q", "r"))
    assert {tuple(r) for r in updates.net_effect(log).collect()} == {(1, "a", "b"), (4, "p", "r")}
    ix = search.make_index(strings(spark, "a", "zz", "s", "p"))
    assert updates.propagate(ix, log.limit(0), 1.1).counters().first().n_ops == 0
    bad = log_of(spark, ("insert", 1, None, "b"), ("delete", 9, "n", None), ("modify", 2, "zz", "yy"), ("delete", 2, "zz", None))
    assert [r.seq for r in updates.invalid_updates(bad, ix.coll).orderBy("seq").collect()] == [1, 2, 4]


def test_last_holder_of_a_token_goes(spark):
    ix = search.make_index(strings(spark, "abc", "xyz"))
    p = updates.propagate(ix, log_of(spark, ("delete", 2, "xyz", None)), 1.5)
    assert {r.t for r in p.index.idf.collect()} == {"##a", "#ab", "abc", "bc#", "c##"}


def test_batches_equal_steps(spark, sf):
    p = coll.phrases(spark, sf)
    log, ix = coll.feed(p), w.base_index(spark, sf)
    total = log.count()
    got = [tuple(r) for r in updates.propagate_batches(ix, log, 3, 1.03).orderBy("batch_id").collect()]
    for b, row in enumerate(got):
        part = updates.batches_of(log, total, 3).where(F.col("batch") == b).drop("batch")
        step = updates.propagate(ix, part, 1.03)
        assert row == (b, part.count(), *step.counters().first())
        at = f"/tmp/strsim-test-{spark.sparkContext.applicationId}-{b}"
        step.index.idf.select("t", "df", "idf").write.mode("overwrite").parquet(at + "i")
        step.index.coll.write.mode("overwrite").parquet(at + "c")
        c = spark.read.parquet(at + "c")
        ix = search.Index(c, c.select("sid", F.explode(F.array_distinct(w.TRI(F.col("s")))).alias("t")), spark.read.parquet(at + "i"), step.index.n, w.TRI)


def test_accuracy_of_empty_answers(spark):
    q = spark.createDataFrame([(1,), (2,)], "qid long")
    none = spark.createDataFrame([], "qid long, sid long, score double")
    one = spark.createDataFrame([(1, 1, 0.5)], "qid long, sid long, score double")
    assert tuple(measures.accuracy(none, one, q).first()) == (0.5, 1.0, 0.0, 0.5)
    assert tuple(measures.accuracy(one, one, q).first()) == (1.0, 1.0, 0.0, 0.5)


def test_flips_equal_brute_force(spark):
    import random

    rng = random.Random(4)
    rows = [(t, i, float(rng.randrange(6)), float(rng.randrange(6))) for t in "xyz" for i in range(40 if t != "z" else 1)]
    a = spark.createDataFrame([(t, i, x) for t, i, x, _ in rows], "t string, sid long, len double")
    b = spark.createDataFrame([(t, i, y) for t, i, _, y in rows], "t string, sid long, len double")
    want = {t: sum(p[2] < q[2] and p[3] > q[3] for p in rows for q in rows if p[0] == q[0] == t) for t in "xyz"}
    assert {r.t: r.flips for r in measures.order_changes(a, b).collect()} == {t: n for t, n in want.items() if n}


def test_logs_are_checked(spark):
    good = spark.createDataFrame([(1, "insert", 2, None, "x")], "seq int, op string, sid long, old_s string, new_s string")
    assert updates.update_log(good.withColumn("more", F.lit(1))).columns == ["seq", "op", "sid", "old_s", "new_s"]
    with pytest.raises(ValueError, match="sid"):
        updates.update_log(good.withColumn("sid", F.lit("2")))


def test_joins_of_whole_collections_equal_brute_force(spark):
    import random

    rng = random.Random(8)
    names = ["brand#1 " + "".join(rng.choice("abc") for _ in range(rng.randrange(1, 7))) for _ in range(60)]
    df = spark.createDataFrame(list(enumerate(names)), "sid long, s string")
    ix = search.make_index(df)
    q = df.select(F.col("sid").alias("qid"), F.col("s").alias("q"))
    for tau in (0.5, 0.8, 1.0):
        want = {(r.qid, r.sid, round(r.score, 9)) for r in search.search(q, ix, tau, "merge").collect()}
        assert {(r.a, r.b, round(r.score, 9)) for r in search.sim_join(df, ix, tau).collect()} == want
        assert {(r.qid, r.sid, round(r.score, 9)) for r in search.search(q, ix, tau, "window").collect()} == want


def test_order_changes(spark):
    a = spark.createDataFrame([("t", 1, 1.0), ("t", 2, 2.0), ("t", 3, 3.0)], "t string, sid long, len double")
    b = spark.createDataFrame([("t", 1, 3.5), ("t", 2, 2.0), ("t", 3, 3.0)], "t string, sid long, len double")
    assert [tuple(r) for r in measures.order_changes(a, b).collect()] == [("t", 2)]


def test_edit_filter_is_exact(spark):
    rng = random.Random(3)
    words = ["".join(rng.choice("abc") for _ in range(rng.randrange(3, 9))) for _ in range(25)]
    df = strings(spark, *words)
    pairs = df.select(F.col("sid").alias("a"), F.col("s").alias("a_s")).crossJoin(df.select(F.col("sid").alias("b"), F.col("s").alias("b_s")))
    got = {(r.a, r.b) for r in text.edit_filter(pairs, 2, 1).collect()}
    assert got == {(r.a, r.b) for r in pairs.where(F.levenshtein("a_s", "b_s") <= 1).collect()}


@pytest.fixture(scope="module")
def stores(spark, sf, tmp_path_factory):
    out, ix = {}, w.base_index(spark, sf)
    for s in STRATEGIES:
        out[s] = IndexStore(spark, str(tmp_path_factory.mktemp(s)))
        out[s].create(ix, 1.03, 4, s)
    return out


def test_strategies_store_the_same(stores):
    first = stores["global_sort"].entries()
    for s in stores.values():
        assert s.entries().exceptAll(first).isEmpty() and first.exceptAll(s.entries()).isEmpty()
        assert set(s.timings) == {"strings", "idfs", "entries"}


def test_store_over_batches(spark, sf, stores):
    store, log = stores["global_sort"], coll.feed(coll.phrases(spark, sf))
    half = log.count() // 2
    store.apply(log.where(F.col("seq") <= half), epoch=0)
    m = store.apply(log.where(F.col("seq") > half), epoch=1)
    assert m["segments"] == [0, 1, 2] and m["epochs"] == [0, 1] and m["sigma"] <= 1.03 + 1e-9
    assert store.check() == {"missing": 0, "extra": 0, "frequencies": 0, "out_of_band": 0}
    q = w.sample_queries(spark, sf, 6)
    want = {(r.qid, r.sid) for r in search.search(q, w.exact_after(spark, sf), 0.7).collect()}
    got = {(r.qid, r.sid) for r in store.search(q, 0.7).collect()}
    assert want <= got
    assert store.compact() is False and store.compact(force=True)
    assert store.manifest()["segments"] == [3] and not any(store.check().values())
    assert {(r.qid, r.sid) for r in store.search(q, 0.7).collect()} == got


def test_l0_store_has_no_cascade_and_ranks_by_current_idfs(spark, sf, tmp_path):
    log = coll.feed(coll.phrases(spark, sf))
    store = IndexStore(spark, str(tmp_path))
    store.create(w.base_index(spark, sf, "l0"), 1.03, 4)
    store.apply(log)
    assert not any(store.check().values())
    changed = spark.read.parquet(f"{store.path}/gone/1").select("sid")
    assert changed.exceptAll(updates.net_effect(log).select("sid")).isEmpty()
    q = w.sample_queries(spark, sf, 5)
    wanted = q.select("qid", F.lit(4).alias("k"))
    want = search.answers_k(q, replace(w.exact_after(spark, sf), norm="l0"), wanted)
    key = lambda df: {(r.qid, r.sid, r["rank"], round(r.score, 6)) for r in df.collect()}
    assert key(store.best(q, wanted)) == key(want)
    with pytest.raises(ValueError):
        store.search(q, 0.7)


def test_entries_with_strings_and_rebuild(spark, sf, tmp_path, monkeypatch):
    log = coll.feed(coll.phrases(spark, sf))
    store = IndexStore(spark, str(tmp_path))
    store.create(w.base_index(spark, sf), 1.05, 4, "group_then_sort", payload="string")
    store.apply(log)
    q = w.sample_queries(spark, sf, 6)
    found = store.search(q, 0.7)
    got = {(r.qid, r.sid, r.s, round(r.score, 9)) for r in found.collect()}
    assert got and found.select("sid", "s").exceptAll(found.select("sid", "s").join(store.strings().select("sid", "s"), ["sid", "s"])).isEmpty()
    monkeypatch.setattr("strsim.sources.store.FOLDED_QUERIES", 2)  # a batch too large to fold gives the same
    assert {(r.qid, r.sid, r.s, round(r.score, 9)) for r in store.search(q, 0.7).collect()} == got
    assert store.maybe_rebuild() is False
    store.rebuild()
    m = store.manifest()
    assert m["segments"] == [2] and m["sigma"] == 1.0 and not any(store.check().values())
    want = {(r.qid, r.sid) for r in search.search(q, w.exact_after(spark, sf), 0.7).collect()}
    assert {(r.qid, r.sid) for r in store.search(q, 0.7).where(F.col("score") >= 0.7 - 1e-9).collect()} == want


def test_a_batch_reads_only_what_it_touches(spark, sf, tmp_path, monkeypatch):
    """A batch is applied alike when all buckets are gone but those of moved tokens and of the strings that hold them."""
    import shutil

    from strsim.sources import store as st

    monkeypatch.setattr(st, "BUCKET_STRINGS", 100)
    ix, log = w.base_index(spark, sf), coll.feed(coll.phrases(spark, sf)).where("seq <= 12")
    whole, bare = (IndexStore(spark, str(tmp_path / x)) for x in ("whole", "bare"))
    for s in (whole, bare):
        s.create(ix, 1.03, 512)
    m = whole.apply(log)
    assert m["last"]["moved"] and not any(whole.check().values())
    lists = spark.read.parquet(f"{whole.path}/entries").where("segment = 0").join(spark.read.parquet(f"{whole.path}/idf/generation=2").where("moved").select("t"), "t", "left_semi")
    needed = {r.bucket for r in lists.select("bucket").distinct().collect()}
    ids = spark.read.parquet(f"{whole.path}/gone/1").select(st.string_bucket(F.col("sid"), m["string_buckets"]).alias("b")).distinct()
    homes = {r.b for r in ids.collect()}
    gone = 0
    for part, keep in (("entries/segment=0", needed), ("strings/segment=0", homes)):
        for folder in (tmp_path / "bare" / part).iterdir():
            if "=" in folder.name and int(folder.name.split("=")[1]) not in keep:
                shutil.rmtree(folder)
                gone += 1
    assert gone > 300 and len(homes) < m["string_buckets"]
    bare.apply(log)
    for part in ("entries/segment=1", "strings/segment=1", "idf/generation=2", "gone/1"):
        a, b = (spark.read.parquet(f"{s.path}/{part}") for s in (whole, bare))
        assert a.count() == b.count() and a.exceptAll(b.select(a.columns)).isEmpty()


def test_scan_is_pruned(spark, stores):
    plan = stores["sid_sorted"].entries(["the", "##a"], 2.0, 9.0)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "bucket" in plan and "GreaterThanOrEqual(len,2.0)" in plan and "In(t," in plan


def test_window_search_broadcasts_the_batch(spark, sf):
    plan = search.search(w.sample_queries(spark, sf, 5), w.base_index(spark, sf), 0.7)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_data_source(spark, stores):
    datasource.register(spark)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    store = stores["sid_sorted"]
    got = spark.read.format("strsim_index").load(f"{store.path}/entries/segment=0").where("t = 'the' and len >= 3.0")
    assert got.count() == store.entries(["the"], 3.0, 1e9).count() > 0


def test_stream_of_updates(spark, sf, tmp_path):
    p = coll.phrases(spark, sf)
    log = coll.feed(p).withColumn("ts", F.timestamp_seconds(F.col("seq") * 60)).select("seq", "ts", "op", "sid", "old_s", "new_s")
    for k in range(2):
        log.where(F.col("seq") % 2 == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    store = IndexStore(spark, str(tmp_path / "store"))
    store.create(w.base_index(spark, sf), 1.05, 2)
    for _ in range(2):  # a second start finds nothing new
        q = maintain.run(maintain.update_stream(spark, str(tmp_path / "in")), store, str(tmp_path / "cp"), {"availableNow": True})
        q.awaitTermination()
    m = store.manifest()
    assert m["epochs"] == [0, 1] and not any(store.check().values())
    want = updates.apply_strings(coll.base(p), updates.net_effect(coll.feed(p)))
    assert store.strings().select("sid", "s").exceptAll(want).isEmpty() and m["n"] == want.count()


def test_deviation_monitor(spark, tmp_path):
    log_of(spark, *[("insert", i, None, "abc") for i in range(1, 9)]).withColumn("ts", F.current_timestamp()).select("seq", "ts", "op", "sid", "old_s", "new_s").coalesce(1).write.parquet(str(tmp_path / "in"))
    known = spark.createDataFrame([("abc", 2), ("#ab", 100)], "t string, df long")
    changes = maintain.token_changes(maintain.update_stream(spark, str(tmp_path / "in")), w.TRI, known)
    q = maintain.deviation_monitor(changes, 1000.0, 1.05).writeStream.format("memory").queryName("strsim_dev").outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r.t: r.df for r in spark.table("strsim_dev").collect()}
    assert got["abc"] == 10 and "#ab" not in got and got["bc#"] == 8


def test_streamed_windows_equal_batches(spark, sf, tmp_path):
    e = spark.read.parquet(f"{sf}/events.parquet")
    for k in range(3):
        e.where(F.col("event_id") % 3 == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "ev"))
    stream = windows.event_stream(spark, str(tmp_path / "ev"), e.schema)
    for name, f in (("tumbling", windows.tumbling), ("sliding", windows.sliding)):
        q = f(stream, late="40 days").writeStream.format("memory").queryName(f"strsim_{name}").outputMode("complete").trigger(availableNow=True).start()
        q.awaitTermination()
        keep = lambda df: {(str(r[0]), r[-2] if name == "tumbling" else r[1], r[-1] if name == "tumbling" else round(r[2], 4)) for r in df.collect()}
        assert keep(spark.table(f"strsim_{name}")) == keep(f(e))
    once = windows.deduplicated(stream.withColumnRenamed("event_id", "seq"), late="40 days").writeStream.format("memory").queryName("strsim_once").trigger(availableNow=True).start()
    once.awaitTermination()
    assert spark.table("strsim_once").count() == e.count()
    on_time, late = windows.split_late(e, "2024-01-15 00:00:00")
    assert on_time.count() + late.count() == e.count() and late.count() > 0


def test_sql_surface(spark):
    surface.register(spark)
    r = spark.sql("SELECT round(tau_tight(0.9D, 1.1D), 6), round(tau_adaptive(0.9D, 1.02D, 1.1D), 6), ngrams('ab', 3), length_ok(10D, 9D, 0.8D)").first()
    assert tuple(r) == (0.860084, 0.87865, ["##a", "#ab", "ab#", "b##"], True)
    assert spark.sql("SELECT round(l2_length(x), 4) FROM VALUES (3D), (4D) AS v(x)").first()[0] == 5.0
