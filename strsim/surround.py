"""Registered queries of the surrounding relational operators, on the tables and on the feed."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .functions import collections as coll
from .functions import surface, text
from .oracles import sql
from .operators import search, stats
from .streaming import windows
from .workloads import TRI, query, r6, rounded

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def t(spark, d, name):
    return coll.table(spark, d, name)


@query("scan_counts", " UNION ALL ".join(f"SELECT '{x}' AS tab, count(*) AS n FROM {x}" for x in TABLES))
def scan_counts(spark, d):
    out = None
    for x in TABLES:
        df = t(spark, d, x).agg(F.lit(x).alias("tab"), F.count(F.lit(1)).alias("n"))
        out = df if out is None else out.unionByName(df)
    return out


@query("event_props", "SELECT event_type, count(*) AS n, sum(json_extract(props, '$.k')::BIGINT)::BIGINT AS k_sum, max(json_extract(props, '$.k')::BIGINT) AS k_max FROM events GROUP BY event_type")
def event_props(spark, d):
    k = F.get_json_object("props", "$.k").cast("long")
    return t(spark, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(k).alias("k_sum"), F.max(k).alias("k_max"))


query("prefix_filter_like", sql("SELECT sid, s FROM phrases WHERE s LIKE 'the %' AND regexp_matches(s, '^the [a-m]')", "phrases"))(
    lambda s, d: coll.phrases(s, d).where(F.col("s").like("the %") & F.col("s").rlike("^the [a-m]"))
)
query("distinct_tokens", sql("SELECT count(DISTINCT t) AS n FROM g3", "g3"))(lambda s, d: text.explode_tokens(coll.phrases(s, d), TRI(F.col("s"))).agg(F.count_distinct("t").alias("n")))
query("approx_distinct_tokens")(lambda s, d: text.explode_tokens(coll.phrases(s, d), TRI(F.col("s"))).agg(F.approx_count_distinct("t", 0.01).alias("n")))


@query("url_parts", r"""SELECT page_id AS sid, lower(url) AS s, regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_extract(url, '^https?://[^/]+([^?#]*)', 1) AS path,
    regexp_extract(html, '<html lang="([a-z]+)"', 1) AS lang FROM pages""")
def url_parts(spark, d):
    return t(spark, d, "pages").select(
        F.col("page_id").alias("sid"), F.lower("url").alias("s"), F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("lang")
    )


query("page_titles", "SELECT page_id AS sid, lower(trim(regexp_extract(html, '<title>([^<]*)</title>', 1))) AS s FROM pages WHERE trim(regexp_extract(html, '<title>([^<]*)</title>', 1)) <> ''")(coll.titles)

# -- the feed by time: update i arrives with event i --

_TIMED = "SELECT f.*, e.ts, e.event_type, e.user_id FROM feed f JOIN events e ON e.event_id = f.seq"


def timed_feed(spark, d):
    e = t(spark, d, "events").select(F.col("event_id").alias("seq"), "ts", "event_type", "user_id")
    return coll.feed(coll.phrases(spark, d)).join(e, "seq")


query("updates_per_day", sql(f"SELECT date_trunc('day', ts)::DATE AS day, op, count(*) AS n FROM ({_TIMED}) GROUP BY 1, 2", "feed"))(
    lambda s, d: timed_feed(s, d).groupBy(F.to_date(F.date_trunc("day", "ts")).alias("day"), "op").agg(F.count(F.lit(1)).alias("n"))
)
query("updates_per_5min", "SELECT time_bucket(INTERVAL 5 MINUTES, ts)::TIMESTAMP AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")(lambda s, d: windows.tumbling(t(s, d, "events")))
query("updates_sliding", """SELECT b + k * INTERVAL 15 MINUTES AS start, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT value, time_bucket(INTERVAL 15 MINUTES, ts) - INTERVAL 45 MINUTES AS b FROM events), (SELECT unnest([0, 1, 2, 3]) AS k) GROUP BY 1""")(
    lambda s, d: windows.sliding(t(s, d, "events")).withColumn("total", F.round("total", 4))
)
query("user_sessions", """SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTES AS "end", count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM (
    SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, k""")(lambda s, d: windows.sessions(t(s, d, "events")))
query("interval_updates", "SELECT a.event_id AS l_id, b.event_id AS r_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts <= a.ts AND b.ts > a.ts - INTERVAL 5 MINUTES AND a.event_id <> b.event_id")(
    lambda s, d: windows.interval_join(t(s, d, "events"), t(s, d, "events"))
)
query("asof_last_update", """SELECT event_id, (SELECT max_by(b.event_id, b.ts) FROM events b WHERE b.event_type = 'purchase' AND b.user_id = a.user_id AND b.ts <= a.ts) AS last_id FROM events a WHERE event_type = 'click'""")(
    lambda s, d: windows.asof(t(s, d, "events").where("event_type = 'click'"), t(s, d, "events").where("event_type = 'purchase'"))
)


@query("events_range_1h", "SELECT event_id, count(*) OVER w AS n, round(sum(value) OVER w, 4) AS total FROM events WINDOW w AS (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW)")
def events_range_1h(spark, d):
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    return t(spark, d, "events").select("event_id", F.count(F.lit(1)).over(w).alias("n"), F.round(F.sum("value").over(w), 4).alias("total"))


@query("daily_diff_updates", sql(f"""SELECT sid, old_s, new_s FROM (SELECT coalesce(a.sid, b.sid) AS sid, a.s AS old_s, b.s AS new_s FROM base a FULL JOIN (
    SELECT sid, s FROM base WHERE sid NOT IN (SELECT sid FROM ({_TIMED}) WHERE ts < TIMESTAMP '2024-01-02') UNION ALL SELECT sid, new_s FROM ({_TIMED}) WHERE ts < TIMESTAMP '2024-01-02' AND new_s IS NOT NULL) b ON a.sid = b.sid)
    WHERE old_s IS DISTINCT FROM new_s""", "base", "feed"))
def daily_diff_updates(spark, d):
    from .operators import updates

    before = coll.base(coll.phrases(spark, d))
    day = timed_feed(spark, d).where("ts < timestamp '2024-01-02'").select("seq", "op", "sid", "old_s", "new_s")
    after = updates.apply_strings(before, updates.net_effect(day))
    gone, come = before.exceptAll(after), after.exceptAll(before)
    return gone.withColumnRenamed("s", "old_s").join(come.withColumnRenamed("s", "new_s"), "sid", "full_outer").select("sid", "old_s", "new_s")


@query("updates_by_day_net", sql(f"SELECT ts::DATE AS day, sid, arg_min_null(old_s, seq) AS old_s, arg_max_null(new_s, seq) AS new_s FROM ({_TIMED}) GROUP BY 1, 2 HAVING arg_min_null(old_s, seq) IS DISTINCT FROM arg_max_null(new_s, seq)", "feed"))
def updates_by_day_net(spark, d):
    """What each of the days changes, string by string."""
    days = timed_feed(spark, d).groupBy(F.to_date("ts").alias("day"), "sid").agg(F.min_by(F.struct("old_s"), "seq")["old_s"].alias("old_s"), F.max_by(F.struct("new_s"), "seq")["new_s"].alias("new_s"))
    return days.where(~F.col("old_s").eqNullSafe(F.col("new_s")))


# joins by hint: the same answers by each strategy
for _hint in ("broadcast", "shuffle_hash", "merge", "shuffle_replicate_nl"):
    query(f"join_{_hint}", "SELECT n_name, count(*) AS suppliers, round(sum(s_acctbal), 2) AS balance FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")(
        lambda s, d, h=_hint: t(s, d, "supplier").join(t(s, d, "nation").hint(h), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("suppliers"), F.round(F.sum("s_acctbal"), 2).alias("balance"))
    )


@query("ranks_in_lists", sql("""SELECT t, sid, rank() OVER w AS r, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, first_value(sid) OVER w2 AS first_sid, nth_value(sid, 2) OVER w2 AS second_sid, lead(sid) OVER w2 AS next_sid
    FROM (SELECT t, sid, round(len, 6) AS len FROM gl JOIN l_gl USING (sid) WHERE sid % 50 = 0) WINDOW w AS (PARTITION BY t ORDER BY len), w2 AS (PARTITION BY t ORDER BY len, sid ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""", "gl", "l_gl"))
def ranks_in_lists(spark, d):
    """Ranking and analytic windows over the list entries of the query set (ids divisible by 50)."""
    ix = search.make_index(coll.listings(spark, d), TRI)
    p = ix.tokens.join(ix.lengths, "sid").where("sid % 50 = 0").select("t", "sid", F.round("len", 6).alias("len"))
    w, w2 = Window.partitionBy("t").orderBy("len"), Window.partitionBy("t").orderBy("len", "sid")
    whole = w2.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return p.select("t", "sid", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), r6(F.percent_rank().over(w)).alias("pr"), F.first_value("sid").over(whole).alias("first_sid"), F.nth_value("sid", 2).over(whole).alias("second_sid"), F.lead("sid").over(w2).alias("next_sid"))


query("length_stats", sql("SELECT round(stddev_samp(length(s)), 6) AS sd, round(corr(length(s), len), 6) AS r, round(avg(len), 6) AS mean FROM listings JOIN l_gl USING (sid)", "listings", "l_gl"))(
    lambda s, d: (lambda ix: ix.coll.withColumn("chars", F.length("s").cast("double")).join(ix.lengths, "sid").agg(r6(F.stddev("chars")).alias("sd"), r6(F.corr("chars", "len")).alias("r"), r6(F.avg("len")).alias("mean")))(search.make_index(coll.listings(s, d), TRI))
)
query("profile_unpivot", sql("SELECT name, n FROM (SELECT count(*) AS strings, sum(length(s))::BIGINT AS chars, count(DISTINCT s) AS distinct_strings FROM listings) UNPIVOT (n FOR name IN (strings, chars, distinct_strings))", "listings"))(
    lambda s, d: coll.listings(s, d).agg(F.count(F.lit(1)).alias("strings"), F.sum(F.length("s")).alias("chars"), F.count_distinct("s").alias("distinct_strings")).unpivot([], ["strings", "chars", "distinct_strings"], "name", "n")
)


# -- grouping, windows, arrays --

query("updates_rollup", sql("SELECT op, (seq - 1) // 100 AS batch, count(*) AS n, grouping_id(op, (seq - 1) // 100) AS g FROM feed GROUP BY ROLLUP (op, (seq - 1) // 100)", "feed"))(
    lambda s, d: coll.feed(coll.phrases(s, d)).withColumn("batch", F.expr("(seq - 1) div 100")).rollup("op", "batch").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("g"))
)
query("docs_cube", "SELECT lang, source, count(*) AS n, grouping_id(lang, source) AS g FROM documents GROUP BY CUBE (lang, source)")(
    lambda s, d: t(s, d, "documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("g"))
)


@query("answers_grouping_sets", sql("SELECT length(s) AS chars, left(s, 1) AS initial, count(*) AS n FROM listings GROUP BY GROUPING SETS ((length(s)), (left(s, 1)), ())", "listings"))
def answers_grouping_sets(spark, d):
    coll.listings(spark, d).selectExpr("length(s) as chars", "left(s, 1) as initial").createOrReplaceTempView("strsim_gs")
    return spark.sql("SELECT chars, initial, count(*) AS n FROM strsim_gs GROUP BY GROUPING SETS ((chars), (initial), ())")


query("length_percentiles", sql("SELECT quantile_cont(length(s), 0.25)::DOUBLE AS p25, quantile_cont(length(s), 0.5)::DOUBLE AS p50, quantile_cont(length(s), 0.9)::DOUBLE AS p90 FROM phrases", "phrases"))(
    lambda s, d: coll.phrases(s, d).agg(*[F.percentile(F.length("s"), p).alias(f"p{round(p * 100)}") for p in (0.25, 0.5, 0.9)])
)
query("length_tercile", sql("SELECT third, count(*) AS n, min(length(s)) AS low, max(length(s)) AS high FROM (SELECT s, ntile(3) OVER (ORDER BY length(s), sid) AS third FROM listings) GROUP BY third", "listings"))(
    # listings only: a total order of a large collection would go through one task; percentiles do for those
    lambda s, d: coll.listings(s, d).withColumn("third", F.ntile(3).over(Window.orderBy(F.length("s"), "sid")).cast("long")).groupBy("third").agg(F.count(F.lit(1)).alias("n"), F.min(F.length("s")).cast("long").alias("low"), F.max(F.length("s")).cast("long").alias("high"))
)


@query("list_gaps", sql("SELECT t, round(max(gap), 6) AS widest, count(*) AS n FROM (SELECT t, len - lag(len) OVER (PARTITION BY t ORDER BY len, sid) AS gap FROM gl JOIN l_gl USING (sid)) GROUP BY t", "gl", "l_gl"))
def list_gaps(spark, d):
    ix = search.make_index(coll.listings(spark, d), TRI)
    gap = F.col("len") - F.lag("len").over(Window.partitionBy("t").orderBy("len", "sid"))
    return stats.postings(ix.tokens, ix.idf).withColumn("gap", gap).groupBy("t").agg(r6(F.max("gap")).alias("widest"), F.count(F.lit(1)).alias("n"))


@query("postings_lists", sql("""SELECT t, sum(n)::BIGINT AS n, md5(string_agg(digest, ',' ORDER BY block, part)) AS order_md5 FROM (
    SELECT t, floor(round(len, 9) * 4)::BIGINT AS block, sid // 1000 AS part, count(*) AS n, md5(string_agg(sid::VARCHAR, ',' ORDER BY round(len, 9), sid)) AS digest FROM gl JOIN l_gl USING (sid) GROUP BY 1, 2, 3) GROUP BY t""", "gl", "l_gl"))
def postings_lists(spark, d):
    """Whole lists as arrays, in blocks of like lengths and near ids: no array grows with the list."""
    ix = search.make_index(coll.listings(spark, d), TRI)
    p = ix.tokens.join(ix.lengths, "sid").withColumn("len", F.round("len", 9))
    lists = p.groupBy("t", F.floor(F.col("len") * 4).alias("block"), F.expr("sid div 1000").alias("part")).agg(F.array_sort(F.collect_list(F.struct("len", "sid"))).alias("l"))
    digest = F.md5(F.array_join(F.transform("l", lambda e: e["sid"].cast("string")), ","))
    blocks = lists.select("t", "block", "part", F.size("l").alias("n"), digest.alias("digest")).groupBy("t").agg(F.sum("n").alias("n"), F.array_sort(F.collect_list(F.struct("block", "part", "digest"))).alias("b"))
    return blocks.select("t", "n", F.md5(F.array_join(F.col("b.digest"), ",")).alias("order_md5"))


query("jaccard_pairs", sql("""SELECT a.sid AS a, b.sid AS b, round(count(*) / (any_value(na.n) + any_value(nb.n) - count(*)), 6) AS jaccard FROM (""" + "SELECT DISTINCT sid, unnest(list_transform(range(1, length(s) + 3), lambda k: substring('##' || s || '##', k, 3))) AS t FROM bheads" + """) a
    JOIN (SELECT DISTINCT sid, unnest(list_transform(range(1, length(s) + 3), lambda k: substring('##' || s || '##', k, 3))) AS t FROM bheads) b ON a.t = b.t AND a.sid < b.sid
    JOIN (SELECT sid, count(DISTINCT t)::DOUBLE AS n FROM (SELECT sid, unnest(list_transform(range(1, length(s) + 3), lambda k: substring('##' || s || '##', k, 3))) AS t FROM bheads) GROUP BY sid) na ON na.sid = a.sid
    JOIN (SELECT sid, count(DISTINCT t)::DOUBLE AS n FROM (SELECT sid, unnest(list_transform(range(1, length(s) + 3), lambda k: substring('##' || s || '##', k, 3))) AS t FROM bheads) GROUP BY sid) nb ON nb.sid = b.sid GROUP BY 1, 2""", "bheads"))(
    lambda s, d: _jaccard(s, d)
)


def _jaccard(spark, d):
    g = stats.token_arrays(coll.benchmark_heads(spark, d), TRI)
    e = g.select("sid", F.explode("tokens").alias("t"))
    pairs = e.alias("x").join(e.alias("y"), (F.col("x.t") == F.col("y.t")) & (F.col("x.sid") < F.col("y.sid"))).select(F.col("x.sid").alias("a"), F.col("y.sid").alias("b")).distinct()
    met = pairs.join(g.select(F.col("sid").alias("a"), F.col("tokens").alias("p")), "a").join(g.select(F.col("sid").alias("b"), F.col("tokens").alias("q")), "b")
    return met.select("a", "b", r6(F.size(F.array_intersect("p", "q")) / F.size(F.array_union("p", "q"))).alias("jaccard"))


@query("listing_sales", sql("""SELECT a.sid, a.n_answers, round(coalesce(sum(l_extendedprice * (1 - l_discount)), 0), 2) AS revenue, count(DISTINCT n_name) AS nations FROM (SELECT sid, count(*) AS n_answers FROM scl WHERE score >= 0.8 - 1e-9 GROUP BY sid) a
    LEFT JOIN lineitem ON l_partkey = a.sid LEFT JOIN supplier ON s_suppkey = l_suppkey LEFT JOIN nation ON n_nationkey = s_nationkey GROUP BY a.sid, a.n_answers""", "scl"))
def listing_sales(spark, d):
    from .workloads import listing_queries

    found = search.answers_by_string(listing_queries(spark, d), search.make_index(coll.listings(spark, d), TRI), 0.8)
    li = t(spark, d, "lineitem").select("l_partkey", "l_suppkey", "l_extendedprice", "l_discount")
    star = found.join(li, found["sid"] == li["l_partkey"], "left").join(t(spark, d, "supplier"), F.col("s_suppkey") == F.col("l_suppkey"), "left").join(t(spark, d, "nation"), F.col("n_nationkey") == F.col("s_nationkey"), "left")
    revenue = F.coalesce(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), F.lit(0.0))
    return star.groupBy("sid", "n_answers").agg(F.round(revenue, 2).alias("revenue"), F.count_distinct("n_name").alias("nations"))


query("shared_tokens_two_docs", sql("SELECT t FROM gh WHERE sid = 1 INTERSECT SELECT t FROM gh WHERE sid IN (2, 3)", "gh"))(
    lambda s, d: (lambda g: g.where("sid = 1").select("t").intersect(g.where("sid in (2, 3)").select("t")))(text.explode_tokens(coll.heads(s, d), TRI(F.col("s"))))
)
query("query_sample", sql("SELECT qid, q FROM queries", "queries"))(lambda s, d: _sample(s, d))


def _sample(spark, d):
    from .workloads import sample_queries

    return sample_queries(spark, d)


@query("embedding_labels", "SELECT label, count(*) AS n, round(avg(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))), 4) AS mass FROM embeddings GROUP BY label")
def embedding_labels(spark, d):
    mass = F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    return t(spark, d, "embeddings").groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(mass), 4).alias("mass"))


@query("udtf_tokenize", sql("SELECT sid, substring('##' || s || '##', k, 3) AS t, k AS pos FROM (SELECT sid, s, unnest(range(1, length(s) + 3)) AS k FROM bheads)", "bheads"))
def udtf_tokenize(spark, d):
    coll.benchmark_heads(spark, d).createOrReplaceTempView("strsim_bheads")
    return surface.lateral_tokens(spark, "strsim_bheads")


@query("sql_thresholds", "SELECT tau, round(tau / power(1.05, 4), 6) AS loose, round(tau / (tau + power(1.05, 4) * (1 - tau)), 6) AS tight FROM (SELECT unnest([0.5, 0.7, 0.9]::DOUBLE[]) AS tau)")
def sql_thresholds(spark, d):
    surface.register(spark)
    return spark.sql("SELECT tau, round(tau_loose(tau, 1.05D), 6) AS loose, round(tau_tight(tau, 1.05D), 6) AS tight FROM VALUES (0.5D), (0.7D), (0.9D) AS v(tau)")


@query("stream_updates_memory", "SELECT time_bucket(INTERVAL 5 MINUTES, ts)::TIMESTAMP AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_updates_memory(spark, d):
    """Five-minute counts of the event stream, run to its end into a memory table."""
    import uuid

    name = f"strsim_{uuid.uuid4().hex}"
    path = f"{d}/events.parquet"
    schema = spark.read.parquet(path).schema
    # a single file cannot be a stream's folder, so the glob of its name is
    stream = windows.event_stream(spark, path + "*", schema)
    q = windows.tumbling(stream, late="10 minutes").writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name).withColumn("start", F.col("start").cast("timestamp_ntz"))
