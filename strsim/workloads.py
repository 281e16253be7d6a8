"""Registered queries: the methods on collections derived from the given tables, each with its SQL where SQL can say it."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as o
from .functions import bounds, text
from .functions import collections as coll
from .operators import measures, scan, search, stats, updates
from .oracles import sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
TRI = text.gram_tokenizer(3)


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def r6(c: Column | str) -> Column:
    return F.round(F.col(c) if isinstance(c, str) else c, 6)


def rounded(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: r6(c) for c in cols})


# -- shared inputs --


def base_index(spark, d, norm="l2", form="log1p") -> search.Index:
    return search.make_index(coll.base(coll.phrases(spark, d)), TRI, norm, form)


def inserted(spark, d) -> DataFrame:
    return coll.fed_phrases(spark, d, 0).where(f"sid div {coll.PIECES} % 73 = 0")


def feed(spark, d) -> DataFrame:
    return coll.feed(coll.fed_phrases(spark, d))


def held_feed(spark, d) -> DataFrame:
    """The feed as literal rows, up to the bound of broadcast updates: what reads it often cuts its texts once."""
    return scan.local(feed(spark, d), updates.BROADCAST_UPDATES)


def sample_queries(spark, d, k=o.QUERIES, where="true") -> DataFrame:
    return coll.query_sample(inserted(spark, d).where(where), k)


def after_feed(spark, d, rho, relax="both") -> updates.Propagation:
    return updates.propagate(base_index(spark, d), held_feed(spark, d), rho, relax)


def exact_after(spark, d) -> search.Index:
    p = coll.phrases(spark, d)
    return search.make_index(updates.apply_strings(coll.base(p), updates.net_effect(feed(spark, d))), TRI)


# -- collections and tokens --

query("phrases_collection", sql("SELECT sid, s FROM phrases", "phrases"))(coll.phrases)
query("listings_collection", sql("SELECT sid, s FROM listings", "listings"))(coll.listings)


@query("collection_profile", sql("""SELECT count(*) AS strings, (SELECT count(*) FROM wp) AS words, (SELECT count(DISTINCT t) FROM wp) AS distinct_words,
    (SELECT count(DISTINCT t) FROM g2) AS grams2, (SELECT count(DISTINCT t) FROM g3) AS grams3, (SELECT count(DISTINCT t) FROM g4) AS grams4,
    (SELECT count(*) FROM g3) AS rows3, round(avg(length(s)), 6) AS mean_chars FROM phrases""", "phrases", "wp", "g2", "g3", "g4"))
def collection_profile(spark, d):
    p = coll.phrases(spark, d)
    out = p.agg(F.count(F.lit(1)).alias("strings"), r6(F.avg(F.length("s"))).alias("mean_chars"))
    w = text.explode_tokens(p, text.words(F.col("s")))
    out = out.crossJoin(w.agg(F.count(F.lit(1)).alias("words"), F.count_distinct("t").alias("distinct_words")))
    for n in (2, 3, 4):
        g = text.explode_tokens(p, text.ngrams(F.col("s"), n))
        aggs = [F.count_distinct("t").alias(f"grams{n}")] + ([F.count(F.lit(1)).alias("rows3")] if n == 3 else [])
        out = out.crossJoin(g.agg(*aggs))  # one row each
    return out


@query("normalise_variants", sql(r"""SELECT sid, nullif(trim(regexp_replace(lower(text), '\s+', ' ', 'g')), '') AS s_case,
    nullif(trim(regexp_replace(regexp_replace(lower(text), '[-.,;:!?''#&/()_*$%@]+', '', 'g'), '\s+', ' ', 'g')), '') AS s_nospecial,
    nullif(regexp_replace(lower(text), '\s+', '', 'g'), '') AS s_nospace FROM (SELECT item_id AS sid, text FROM benchmark)"""))
def normalise_variants(spark, d):
    df = coll.table(spark, d, "benchmark").select(F.col("item_id").alias("sid"), "text")
    return df.select("sid", text.normalize(F.col("text")).alias("s_case"), text.normalize(F.col("text"), strip="special").alias("s_nospecial"), text.normalize(F.col("text"), strip="space").alias("s_nospace"))


def _profile_sql(g: str) -> str:
    return sql(f"SELECT t, count(*) AS df, round(min(idf / len), 6) AS w_min, round(max(idf / len), 6) AS w_max, round(min(len), 6) AS l2_min, round(max(len), 6) AS l2_max FROM {g} JOIN i_{g} USING (t) JOIN l_{g} USING (sid) GROUP BY t", f"l_{g}")


def _profile(collection, tokenize):
    def f(spark, d):
        ix = search.make_index(collection(spark, d), tokenize)
        return rounded(measures.list_profile(stats.postings(ix.tokens, ix.idf)), "w_min", "w_max", "l2_min", "l2_max")

    return f


for _n in (2, 3, 4):
    query(f"build_postings_n{_n}", _profile_sql(f"g{_n}"))(_profile(coll.phrases, text.gram_tokenizer(_n)))
query("word_postings", _profile_sql("wp"))(_profile(coll.phrases, text.word_tokenizer()))
query("listing_postings_n3", _profile_sql("gl"))(_profile(coll.listings, TRI))


@query("list_profile_n3", sql("SELECT count(*) AS lists, max(df) AS longest, round(avg(df), 6) AS mean_df, count(*) FILTER (df = 1) AS singletons FROM i_g3", "i_g3"))
def list_profile_n3(spark, d):
    ix = search.make_index(coll.phrases(spark, d), TRI)
    return ix.idf.agg(F.count(F.lit(1)).alias("lists"), F.max("df").alias("longest"), r6(F.avg("df")).alias("mean_df"), F.count_if(F.col("df") == 1).alias("singletons"))


query("ngrams_unpadded", sql("SELECT sid, t FROM (" + o.grams("bheads", 3, pad="") + ")", "bheads"))(
    lambda spark, d: text.explode_tokens(coll.benchmark_heads(spark, d), text.ngrams(F.col("s"), 3, None))
)


@query("ngrams_per_word", sql("""SELECT DISTINCT sid, unnest(list_transform(range(1, length(w) + 3), lambda k: substring('##' || w || '##', k, 3))) AS t FROM (
    SELECT sid, unnest(list_filter(regexp_split_to_array(s, '[\\s,;:.]+'), lambda x: x <> '')) AS w FROM heads)""", "heads"))
def ngrams_per_word(spark, d):
    return text.explode_tokens(coll.heads(spark, d), text.ngrams(F.col("s"), 3, per_word=True))


@query("positional_grams", sql("SELECT sid, substring(s, k, 3) AS t, k AS pos FROM (SELECT sid, s, unnest(range(1, length(s) - 1)) AS k FROM bheads)", "bheads"))
def positional_grams(spark, d):
    df = coll.benchmark_heads(spark, d)
    return df.select("sid", F.explode(text.pos_ngrams(F.col("s"))).alias("g")).select("sid", "g.t", F.col("g.pos").cast("long").alias("pos"))


@query("positional_overlap", sql("""SELECT a.sid AS a, b.sid AS b, count(DISTINCT a.k) AS shared, count(DISTINCT a.k) FILTER (a.k = b.k) AS same_pos, count(DISTINCT a.k) FILTER (abs(a.k - b.k) <= 1) AS within_1
    FROM p a JOIN p b ON a.t = b.t AND a.sid < b.sid GROUP BY 1, 2""".replace("FROM p a JOIN p b", "FROM (SELECT sid, substring(s, k, 3) AS t, k FROM (SELECT sid, s, unnest(range(1, length(s) - 1)) AS k FROM bheads)) a JOIN (SELECT sid, substring(s, k, 3) AS t, k FROM (SELECT sid, s, unnest(range(1, length(s) - 1)) AS k FROM bheads)) b"), "bheads"))
def positional_overlap(spark, d):
    g = coll.benchmark_heads(spark, d).select("sid", text.pos_ngrams(F.col("s")).alias("g"))
    t = g.select("sid", F.explode("g.t").alias("t")).distinct()
    pairs = t.alias("x").join(t.alias("y"), (F.col("x.t") == F.col("y.t")) & (F.col("x.sid") < F.col("y.sid"))).select(F.col("x.sid").alias("a"), F.col("y.sid").alias("b")).distinct()
    met = pairs.join(g.select(F.col("sid").alias("a"), F.col("g").alias("ga")), "a").join(g.select(F.col("sid").alias("b"), F.col("g").alias("gb")), "b")
    at = lambda k: text.pos_overlap(F.col("ga"), F.col("gb"), k).cast("long")
    return met.select("a", "b", at(1_000_000).alias("shared"), at(0).alias("same_pos"), at(1).alias("within_1"))


@query("token_bag_repeats", sql("""SELECT count(*) AS strings, count(*) FILTER (n > m) AS repeating FROM (SELECT sid, length(s) + 2 AS n FROM phrases) JOIN (SELECT sid, count(*) AS m FROM g3 GROUP BY sid) USING (sid)""", "g3"))
def token_bag_repeats(spark, d):
    bag = text.token_bag(coll.phrases(spark, d), TRI(F.col("s")))
    return bag.groupBy("sid").agg(F.max("tf").alias("m")).agg(F.count(F.lit(1)).alias("strings"), F.count_if(F.col("m") > 1).alias("repeating"))


# -- frequencies, idfs, lengths --

query("doc_freq_n3", sql("SELECT t, df FROM i_g3", "i_g3"))(lambda s, d: search.make_index(coll.phrases(s, d), TRI).idf.select("t", "df"))
query("idf_table", sql("SELECT t, df, round(idf, 6) AS idf FROM i_g3", "i_g3"))(lambda s, d: rounded(search.make_index(coll.phrases(s, d), TRI).idf, "idf"))
query("idf_okapi_table", sql("SELECT t, df, round(idf, 6) AS idf FROM io_gb", "io_gb"))(lambda s, d: rounded(base_index(s, d, form="okapi").idf, "idf"))


@query("idf_sql", sql("SELECT t, df, round(idf, 6) AS idf FROM i_gl", "i_gl"))
def idf_sql(spark, d):
    coll.listings(spark, d).createOrReplaceTempView("strsim_listings")
    return spark.sql("""
        WITH g AS (SELECT DISTINCT sid, t FROM (SELECT sid, explode(transform(sequence(1, length(s) + 2), i -> substring(concat('##', s, '##'), i, 3))) AS t FROM strsim_listings)),
             f AS (SELECT t, count(*) AS df FROM g GROUP BY t)
        SELECT t, df, round(log2(1 + (SELECT count(*) FROM strsim_listings) / df), 6) AS idf FROM f""")


for _norm, _col in (("l0", "l0"), ("l1", "l1"), ("l2", "len")):
    query(f"lengths_{_norm}", sql(f"SELECT sid, round({_col}, 6) AS len FROM l_g3", "l_g3"))(
        lambda s, d, norm=_norm: (lambda ix: rounded(stats.lengths(ix.tokens, ix.idf, norm), "len"))(search.make_index(coll.phrases(s, d), TRI))
    )

_RANKED = "SELECT t, sid, round(idf / len, 6) AS w, row_number() OVER (PARTITION BY t ORDER BY round(idf / len, 9) DESC, sid) AS rank_in_list FROM gl JOIN i_gl USING (t) JOIN l_gl USING (sid)"


def _ranked(spark, d):
    ix = search.make_index(coll.listings(spark, d), TRI)
    p = stats.postings(ix.tokens, ix.idf).withColumn("w", F.col("idf") / F.col("len"))
    order = Window.partitionBy("t").orderBy(F.desc(F.round("w", 9)), "sid")
    return rounded(p.select("t", "sid", "w", F.row_number().over(order).cast("long").alias("rank_in_list")), "w")


query("partial_weights", sql("SELECT t, sid, w FROM (" + _RANKED + ")", "l_gl"))(lambda s, d: _ranked(s, d).select("t", "sid", "w"))
query("list_order", sql("SELECT * FROM (" + _RANKED + ") WHERE rank_in_list <= 5", "l_gl"))(lambda s, d: _ranked(s, d).where("rank_in_list <= 5"))


@query("heaviest_tokens", sql("SELECT t, df, round(idf, 6) AS idf FROM i_g3 ORDER BY df DESC, t LIMIT 20", "i_g3"))
def heaviest_tokens(spark, d):
    return rounded(search.make_index(coll.phrases(spark, d), TRI).idf.orderBy(F.desc("df"), "t").limit(20), "idf")


@query("df_bands", sql("SELECT t, df, round(n / (power(2, idf * 1.05) - 1), 6) AS df_lo, round(n / (power(2, idf / 1.05) - 1), 6) AS df_hi FROM i_gl, (SELECT count(*)::DOUBLE AS n FROM listings)", "i_gl"))
def df_bands(spark, d):
    ix = search.make_index(coll.listings(spark, d), TRI)
    lo, hi = bounds.df_band(F.col("idf"), float(ix.n), 1.05)
    return ix.idf.select("t", "df", r6(lo).alias("df_lo"), r6(hi).alias("df_hi"))


_TAUS, _RHOS = (0.5, 0.6, 0.7, 0.8, 0.9), (1.01, 1.03, 1.05, 1.1)
_A, _B = "(lam * lam * rho * rho)", "power(lam, 4)"


@query("threshold_table", f"""SELECT tau, rho, lam, round(tau / power(rho, 4), 6) AS loose, round(tau / (tau + power(rho, 4) * (1 - tau)), 6) AS tight,
    round(power(rho, 4) * tau / (1 - tau + power(rho, 4) * tau), 6) AS certain,
    round(CASE WHEN {_B} > 1 AND (1 - 1 / {_A}) * tau * tau <= 1 - 1 / {_B} THEN tau / (power(lam, 3) * rho - tau * sqrt(({_A} - 1) * ({_B} - 1)))
          ELSE tau / sqrt(tau * tau + {_A} * (1 - tau * tau)) END, 6) AS adaptive
    FROM (SELECT tau::DOUBLE AS tau, rho::DOUBLE AS rho, (1 + share * (rho - 1))::DOUBLE AS lam FROM (SELECT unnest([{', '.join(map(str, _TAUS))}]::DOUBLE[]) AS tau), (SELECT unnest([{', '.join(map(str, _RHOS))}]::DOUBLE[]) AS rho), (SELECT unnest([0.0, 0.25, 0.5, 1.0]::DOUBLE[]) AS share))""")
def threshold_table(spark, d):
    df = spark.createDataFrame([(t, p, 1 + s * (p - 1)) for t in _TAUS for p in _RHOS for s in (0.0, 0.25, 0.5, 1.0)], "tau double, rho double, lam double")
    t, p, lam = F.col("tau"), F.col("rho"), F.col("lam")
    return df.select("tau", "rho", "lam", r6(bounds.tau_loose(t, p)).alias("loose"), r6(bounds.tau_tight(t, p)).alias("tight"), r6(bounds.tau_certain(t, p)).alias("certain"), r6(bounds.tau_adaptive(t, lam, p)).alias("adaptive"))


# -- search --

_ANSWERS = "SELECT qid, sid, round(score, 6) AS score FROM {} WHERE score >= {} - 1e-9"


def _search(tau, method="window", norm="l2", form="log1p", where="true"):
    return lambda s, d: rounded(search.search(sample_queries(s, d, where=where), base_index(s, d, norm, form), tau, method), "score")


for _t in (0.6, 0.7, 0.8, 0.9):
    query(f"search_l2_tau0{round(_t * 10)}", sql(_ANSWERS.format("sc", _t), "sc"))(_search(_t))
query("search_exact_tau1", sql("SELECT qid, sid, round(score, 6) AS score FROM sc WHERE score >= 1 - 1e-9", "sc"))(_search(1.0))
query("search_exact_sets", sql("SELECT qid, sid FROM sc WHERE score >= 1 - 1e-9", "sc"))(lambda s, d: search.exact_match(sample_queries(s, d), base_index(s, d)))
for _m in ("merge", "window", "ta", "nra", "ta+window", "nra+window"):
    query("search_" + _m.replace("+", "_"), sql(_ANSWERS.format("sc", 0.7), "sc"))(_search(0.7, _m))
query("search_okapi", sql(_ANSWERS.format("sco", 0.7), "sco"))(_search(0.7, form="okapi"))
for _q, _w in (("short", "length(s) <= 10"), ("mid", "length(s) between 11 and 17"), ("long", "length(s) >= 18")):
    query(f"search_l2_len_{_q}", sql(_ANSWERS.format(f"sc_{_q}", 0.7), f"sc_{_q}"))(_search(0.7, where=_w))
query("search_l1", sql("""SELECT qid, sid, round(score, 6) AS score FROM (SELECT qid, sid, x / sqrt(v_l.l1 * l_gb.l1) AS score FROM (SELECT qid, sid, sum(idf) AS x FROM v JOIN gb USING (t) GROUP BY qid, sid)
    JOIN v_l USING (qid) JOIN l_gb USING (sid)) WHERE score >= 0.7 - 1e-9""", "v_l", "l_gb"))(_search(0.7, norm="l1"))


@query("search_l0_topk", sql("""SELECT qid, sid, round(score, 6) AS score, rank FROM (SELECT qid, sid, score, row_number() OVER (PARTITION BY qid ORDER BY round(score, 9) DESC, sid) AS rank FROM (
    SELECT qid, sid, x / (v_l.l0 * l_gb.l0) AS score FROM (SELECT qid, sid, sum(idf * idf) AS x FROM v JOIN gb USING (t) GROUP BY qid, sid) JOIN v_l USING (qid) JOIN l_gb USING (sid)))
    JOIN (SELECT qid, count(*) AS k FROM sc WHERE score >= 0.7 - 1e-9 GROUP BY qid) USING (qid) WHERE rank <= k""", "sc", "v_l", "l_gb"))
def search_l0_topk(spark, d):
    q, ix = sample_queries(spark, d), base_index(spark, d)
    wanted = search.search(q, ix, 0.7).groupBy("qid").agg(F.count(F.lit(1)).alias("k"))
    return rounded(search.answers_k(q, replace(ix, norm="l0"), wanted).withColumn("rank", F.col("rank").cast("long")), "score")


_TOP = "SELECT qid, sid, round(score, 6) AS score, rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(score, 9) DESC, sid) AS rank FROM {}) WHERE rank <= {}"


def _topk(method):
    return lambda s, d: rounded(search.search_topk(sample_queries(s, d), base_index(s, d), 5, method).withColumn("rank", F.col("rank").cast("long")), "score")


query("topk_answers", sql(_TOP.format("sc", 5), "sc"))(_topk("merge"))
query("topk_ta", sql(_TOP.format("sc", 5), "sc"))(_topk("ta"))
query("topk_nra", sql(_TOP.format("sc", 5), "sc"))(_topk("nra"))


@query("length_window_filter", sql("SELECT qid, count(*) FILTER (len BETWEEN 0.7 * lq * (1 - 1e-9) AND lq / 0.7 * (1 + 1e-9)) AS n_in_window, count(*) AS n_total FROM v_l, l_gb GROUP BY qid", "v_l", "l_gb"))
def length_window_filter(spark, d):
    ix = base_index(spark, d)
    lq = search.query_vectors(sample_queries(spark, d), ix).select("qid", "lq").distinct()
    low, high = bounds.length_window(0.7, F.col("lq"))
    # lengths are counted by band and value first, so that a query meets bands and not strings
    counts = ix.lengths.groupBy("len").agg(F.count(F.lit(1)).alias("c")).withColumn("band", F.floor(F.log("len") / math.log(search.BAND)))
    spans = lq.withColumn("band", F.explode(F.sequence(F.floor(F.log(low) / math.log(search.BAND)), F.floor(F.log(high) / math.log(search.BAND)))))
    met = counts.join(F.broadcast(spans), "band").where(F.col("len").between(low, high))
    found = lq.select("qid").join(met.groupBy("qid").agg(F.sum("c").alias("n")), "qid", "left")
    return found.select("qid", F.coalesce("n", F.lit(0)).alias("n_in_window"), F.lit(ix.n).cast("long").alias("n_total"))


@query("entries_read", sql("""SELECT 'merge' AS method, qid, count(*) AS touched, count(*) AS available FROM v JOIN gb USING (t) GROUP BY qid UNION ALL
    SELECT 'window', qid, count(*) FILTER (len BETWEEN 0.7 * lq * (1 - 1e-9) AND lq / 0.7 * (1 + 1e-9)), count(*) FROM v JOIN gb USING (t) JOIN l_gb USING (sid) JOIN v_l USING (qid) GROUP BY qid""", "v_l", "l_gb"))
def entries_read(spark, d):
    q, ix = sample_queries(spark, d), base_index(spark, d)
    return search.entries_read(q, ix, 0.7, "merge").unionByName(search.entries_read(q, ix, 0.7, "window"))


@query("entries_read_early_stop")
def entries_read_early_stop(spark, d):
    return search.entries_read_early(sample_queries(spark, d), base_index(spark, d), 0.7, ["ta", "nra", "ta+window", "nra+window"])


def listing_queries(spark, d):
    """Listings with an id divisible by 50, without their fourth character."""
    df = coll.listings(spark, d).where("sid % 50 = 0")
    return df.select(F.col("sid").alias("qid"), F.concat(F.substring("s", 1, 3), F.expr("substring(s, 5)")).alias("q"))


@query("cascade_listings", sql("""SELECT qid, sid, 1 AS stage, round(score, 6) AS score FROM scl WHERE score >= 0.9 - 1e-9 UNION ALL
    SELECT qid, sid, 2, round(score, 6) FROM scl WHERE score >= 0.7 - 1e-9 AND score < 0.9 - 1e-9 AND qid NOT IN (SELECT qid FROM scl WHERE score >= 0.9 - 1e-9 GROUP BY qid HAVING count(*) >= 3)""", "scl"))
def cascade_listings(spark, d):
    ix = search.make_index(coll.listings(spark, d), TRI)
    return rounded(search.cascade(listing_queries(spark, d), [lambda q: search.search(q, ix, 0.9, "copies"), lambda q: search.search(q, ix, 0.7, "copies")], 3), "score")


o.cte("prefix_q", "SELECT qid * 1000 + m AS qid, substring(q, 1, m) AS q FROM (SELECT qid, q, unnest(range(3, greatest(length(q), 3) + 1)) AS m FROM heads_q)", "heads_q")
o.vectors("vp", "prefix_q", "i_gh", "heads")
o.scores("scp", "vp", "gh", "l_gh")


@query("complete_prefixes", sql("SELECT qid, q, sid, score, rank FROM (" + _TOP.format("scp", 3) + ") JOIN prefix_q USING (qid)", "scp", "prefix_q"))
def complete_prefixes(spark, d):
    h = coll.heads(spark, d)
    q = h.where("sid % 50 = 0").select(F.col("sid").alias("qid"), F.col("s").alias("q"))
    return rounded(search.complete(q, search.make_index(h, TRI), 3).withColumn("rank", F.col("rank").cast("long")), "score")


@query("edit_pairs", sql("SELECT qid, sid, levenshtein(q, s) AS distance FROM listing_q, (SELECT DISTINCT s, min(sid) AS sid FROM listings GROUP BY s) WHERE levenshtein(q, s) <= 2", "listing_q"))
def edit_pairs(spark, d):
    names = coll.listings(spark, d).groupBy("s").agg(F.min("sid").alias("sid"))
    q = listing_queries(spark, d)
    # the strings that share a gram with a query; edits of up to two places leave some in strings this long
    g = lambda df, key, c: df.select(key, F.explode(text.token_set(text.ngrams(F.col(c), 3, None))).alias("t"))
    near = g(names, "sid", "s").join(F.broadcast(g(q, "qid", "q")), "t").select("qid", "sid").distinct()
    pairs = near.join(names, "sid").join(F.broadcast(q), "qid")
    return text.edit_filter(pairs, 3, 2, "q", "s").select("qid", "sid", F.col("distance").cast("long").alias("distance"))


o.cte("lb_q", "SELECT sid AS qid, s AS q FROM bheads", "bheads")
o.vectors("vb", "lb_q", "i_gh", "heads")
o.scores("scb", "vb", "gh", "l_gh")
query("linkage_join", sql("SELECT qid AS a, sid AS b, round(score, 6) AS score FROM scb WHERE score >= 0.5 - 1e-9", "scb"))(
    lambda s, d: rounded(search.sim_join(coll.benchmark_heads(s, d), search.make_index(coll.heads(s, d), TRI), 0.5), "score")
)
o.cte("dl", "SELECT min(sid) AS sid, s FROM listings GROUP BY s", "listings")
o.cte("gdl", o.grams("dl", 3), "dl")
o.cte("i_gdl", o.idf_of("gdl", "dl"), "gdl", "dl")
o.cte("l_gdl", "SELECT sid, sqrt(sum(idf * idf)) AS len FROM gdl JOIN i_gdl USING (t) GROUP BY sid", "gdl", "i_gdl")


@query("dedup_listings", sql("""SELECT a.sid AS a, b.sid AS b, round(x / (la.len * lb.len), 6) AS score FROM (SELECT p.sid AS pa, q.sid AS pb, sum(idf * idf) AS x FROM gdl p JOIN gdl q ON p.t = q.t AND p.sid < q.sid JOIN i_gdl i ON i.t = p.t GROUP BY 1, 2)
    JOIN dl a ON a.sid = pa JOIN dl b ON b.sid = pb JOIN l_gdl la ON la.sid = pa JOIN l_gdl lb ON lb.sid = pb WHERE x / (la.len * lb.len) >= 0.75 - 1e-9""", "dl", "gdl", "i_gdl", "l_gdl"))
def dedup_listings(spark, d):
    df = coll.listings(spark, d).groupBy("s").agg(F.min("sid").alias("sid")).select("sid", "s")
    return rounded(search.sim_join(df, search.make_index(df, TRI), 0.75).where("a < b"), "score")


@query("brute_pairs_heads", sql(_ANSWERS.format("sch", 0.5).replace("qid, sid", "qid AS a, sid AS b"), "sch"))
def brute_pairs_heads(spark, d):
    h = coll.heads(spark, d)
    ix = search.make_index(h, TRI)
    q = h.where("sid % 50 = 0").select(F.col("sid").alias("qid"), F.col("s").alias("q"))
    sets = lambda v, key: v.groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct("t", "idf"))).alias(f"m_{key}"))
    left = sets(search.query_vectors(q, ix), "qid")
    right = sets(ix.tokens.join(ix.idf, "t"), "sid")
    mass = lambda m: F.aggregate(F.map_values(m), F.lit(0.0), lambda s, x: s + x * x)
    pairs = right.crossJoin(F.broadcast(left))  # the exhaustive baseline: every string against the query set
    shared = F.aggregate(F.array_intersect(F.map_keys("m_qid"), F.map_keys("m_sid")), F.lit(0.0), lambda s, t: s + F.element_at("m_sid", t) * F.element_at("m_sid", t))
    scored = pairs.select(F.col("qid").alias("a"), F.col("sid").alias("b"), (shared / F.sqrt(mass("m_qid") * mass("m_sid"))).alias("score"))
    return rounded(scored.where(F.col("score") >= 0.5 - bounds.EPS), "score")


@query("mass_split", sql("SELECT qid, sid, round(x, 6) AS x, round(len * len - x, 6) AS y, round(lq * lq - x, 6) AS z FROM (SELECT qid, sid, sum(idf * idf) AS x FROM v JOIN gb USING (t) GROUP BY qid, sid) JOIN v_l USING (qid) JOIN l_gb USING (sid) JOIN (SELECT qid, sid FROM sc WHERE score >= 0.7 - 1e-9) USING (qid, sid)", "v_l", "sc"))
def mass_split(spark, d):
    q, ix = sample_queries(spark, d), base_index(spark, d)
    return rounded(search.mass_split(search.search(q, ix, 0.7), q, ix), "x", "y", "z")


@query("query_vectors", sql("SELECT qid, count(*) AS tokens, round(max(idf), 6) AS heaviest, round(sum(idf * idf), 6) AS mass FROM v GROUP BY qid", "v"))
def query_vectors(spark, d):
    v = search.query_vectors(sample_queries(spark, d), base_index(spark, d))
    m = v.groupBy("qid").agg(F.map_from_entries(F.collect_list(F.struct("t", "idf"))).alias("m"))
    squares = F.map_values(F.transform_values("m", lambda t, x: x * x))
    return m.select("qid", F.size("m").cast("long").alias("tokens"), r6(F.array_max(F.map_values("m"))).alias("heaviest"), r6(F.aggregate(squares, F.lit(0.0), lambda s, x: s + x)).alias("mass"))


# -- updates --

_FEED = "SELECT seq, op, sid, old_s, new_s FROM feed"
query("update_feed", sql(_FEED, "feed"))(lambda s, d: feed(s, d))
# a second round of updates on the same ids, so that netting has something to do
o.cte("feed2", "SELECT * FROM feed UNION ALL SELECT seq + 1000000, 'modify', sid, new_s, new_s || ' x' FROM feed WHERE op = 'insert' AND sid % 3 = 0 UNION ALL SELECT seq + 2000000, 'insert', sid, NULL, old_s FROM feed WHERE op = 'delete' AND sid % 2 = 0", "feed")


def feed_twice(spark, d):
    f = feed(spark, d)
    again = f.where("op = 'insert' and sid % 3 = 0").selectExpr("seq + 1000000 as seq", "'modify' as op", "sid", "new_s as old_s", "concat(new_s, ' x') as new_s")
    back = f.where("op = 'delete' and sid % 2 = 0").selectExpr("seq + 2000000 as seq", "'insert' as op", "sid", "cast(null as string) as old_s", "old_s as new_s")
    return f.unionByName(again).unionByName(back)


query("net_effect", sql("SELECT * FROM (SELECT sid, arg_min_null(old_s, seq) AS old_s, arg_max_null(new_s, seq) AS new_s FROM feed2 GROUP BY sid) WHERE old_s IS DISTINCT FROM new_s", "feed2"))(
    lambda s, d: updates.net_effect(feed_twice(s, d))
)
query("expand_modifications", sql("SELECT seq, 'delete' AS op, sid, old_s AS s FROM feed WHERE old_s IS NOT NULL UNION ALL SELECT seq, 'insert', sid, new_s FROM feed WHERE new_s IS NOT NULL", "feed"))(
    lambda s, d: updates.expand_modifications(feed(s, d))
)
query("invalid_updates", sql("SELECT seq, op, sid, old_s, new_s FROM feed WHERE op = 'delete'", "feed"))(
    # deletions asked for twice: the second ones are refused
    lambda s, d: updates.invalid_updates((lambda f: f.unionByName(f.where("op = 'delete'").withColumn("seq", F.col("seq") + 5000000)))(feed(s, d)), coll.base(coll.phrases(s, d))).withColumn("seq", F.col("seq") - 5000000)
)


def _signed(spark, d):
    return updates.signed_tokens(updates.net_effect(feed(spark, d)), TRI)


query("journal_counts", sql("SELECT t, count(*) FILTER (sign > 0) AS n_plus, count(*) FILTER (sign < 0) AS n_minus FROM (SELECT t, 1 AS sign FROM new_t UNION ALL SELECT t, -1 FROM old_t) GROUP BY t", "new_t", "old_t"))(
    lambda s, d: updates.journal_counts(_signed(s, d))
)
query("df_merge", sql("SELECT t, df_old, df_new FROM merged", "merged"))(lambda s, d: updates.merge_df(base_index(s, d).idf, _signed(s, d)).select("t", "df_old", "df_new"))
query("new_tokens", sql("SELECT t, df_new FROM merged WHERE df_old = 0", "merged"))(lambda s, d: updates.merge_df(base_index(s, d).idf, _signed(s, d)).where("df_old = 0 and df_new > 0").select("t", "df_new"))
query("vanished_tokens", sql("SELECT t, df_old FROM merged WHERE df_new = 0", "merged"))(lambda s, d: updates.merge_df(base_index(s, d).idf, _signed(s, d)).where("df_new = 0").select("t", "df_old"))
query("running_n", sql("SELECT seq, (SELECT count(*) FROM base) + sum(CASE op WHEN 'insert' THEN 1 WHEN 'delete' THEN -1 ELSE 0 END) OVER (ORDER BY seq)::BIGINT AS n FROM feed", "feed", "base"))(
    lambda s, d: updates.running_size(feed(s, d), coll.base(coll.phrases(s, d)).count())
)
query(
    "new_token_idf_at_arrival",
    sql("""SELECT t, seq, round(log2(1 + n), 6) AS idf FROM (SELECT t, min(seq) AS seq FROM new_t JOIN feed USING (sid) WHERE t NOT IN (SELECT t FROM i_gb) GROUP BY t)
    JOIN (SELECT seq, (SELECT count(*) FROM base) + sum(CASE op WHEN 'insert' THEN 1 WHEN 'delete' THEN -1 ELSE 0 END) OVER (ORDER BY seq) AS n FROM feed) USING (seq)""", "new_t", "feed", "i_gb", "base"),
)(lambda s, d: rounded(updates.new_token_idf_at_arrival(feed(s, d), base_index(s, d)), "idf"))

# -- lazy propagation --

_RHO_SET = (1.01, 1.02, 1.03, 1.04, 1.05)


def _moved_by_rho(index: search.Index, log: DataFrame) -> DataFrame:
    """(rho, n_moved): one pass over the tokens for all bands."""
    net = updates.net_effect(log)
    delta = net.agg(F.count_if(F.col("new_s").isNotNull()) - F.count_if(F.col("old_s").isNotNull())).first()[0]
    held = updates.judged(updates.merge_df(index.idf, updates.signed_tokens(net, index.tokenize)), index.n + int(delta), 1e9)
    dev = F.when(~F.col("new"), bounds.deviation(F.col("idf_old"), F.col("idf_now")))
    counts = held.agg(*[F.count_if(dev > r + 1e-12).alias(str(i)) for i, r in enumerate(_RHO_SET)])
    rows = F.array(*[F.struct(F.lit(r).alias("rho"), F.col(str(i)).alias("n_moved")) for i, r in enumerate(_RHO_SET)])
    return counts.select(F.explode(rows).alias("x")).select("x.*")


query("out_of_band_by_rho", sql(" UNION ALL ".join(f"SELECT {r}::DOUBLE AS rho, count(*) AS n_moved FROM z{round(r * 100)} WHERE moved" for r in _RHO_SET), *[f"z{round(r * 100)}" for r in _RHO_SET]))(
    lambda s, d: _moved_by_rho(base_index(s, d), feed(s, d))
)


def listing_feed(spark, d) -> tuple[DataFrame, DataFrame]:
    """(base, log) of listings: one in 73 inserted, spelling changes of some."""
    df = coll.listings(spark, d).join(coll.table(spark, d, "part").select(F.col("p_partkey").alias("sid"), "p_size"), "sid")
    op = F.when(F.col("sid") % 73 == 0, "insert").when((F.col("sid") % 73 == 2) & (F.col("p_size") % 12 == 0), "modify")
    df = df.withColumn("op", op)
    cut = F.concat(F.substring("s", 1, 3), F.expr("substring(s, 5)"))
    log = df.where("op is not null").select(F.col("sid").alias("seq"), "op", "sid", F.when(F.col("op") == "modify", F.col("s")).alias("old_s"), F.when(F.col("op") == "insert", F.col("s")).otherwise(cut).alias("new_s"))
    return df.where("op is null or op != 'insert'").select("sid", "s"), log


o.cte("lop", "SELECT sid, s, CASE WHEN sid % 73 = 0 THEN 'insert' WHEN sid % 73 = 2 AND p_size % 12 = 0 THEN 'modify' END AS op FROM listings JOIN part ON p_partkey = sid", "listings")
o.cte("lbase", "SELECT sid, s FROM lop WHERE op IS DISTINCT FROM 'insert'", "lop")
o.cte("lafter", "SELECT sid, CASE WHEN op = 'modify' THEN substring(s, 1, 3) || substring(s, 5) ELSE s END AS s FROM lop", "lop")
for _c in ("lbase", "lafter"):
    o.cte(f"g_{_c}", o.grams(_c, 3), _c)
    o.cte(f"i_{_c}", o.idf_of(f"g_{_c}", _c), f"g_{_c}", _c)
query("listing_out_of_band_by_rho", sql(" UNION ALL ".join(f"SELECT {r}::DOUBLE AS rho, count(*) FILTER (greatest(b.idf / a.idf, a.idf / b.idf) > {r} + 1e-12) AS n_moved FROM i_lbase b JOIN i_lafter a USING (t)" for r in _RHO_SET), "i_lbase", "i_lafter"))(
    lambda s, d: (lambda bl: _moved_by_rho(search.make_index(bl[0], TRI), bl[1]))(listing_feed(s, d))
)
query("affected_ids", sql("SELECT sid FROM z103_aff", "z103_aff"))(lambda s, d: after_feed(s, d, 1.03).affected)
query("affected_lists", sql("SELECT t, count(*) AS rewritten FROM ga WHERE sid IN (SELECT sid FROM z103_aff) GROUP BY t", "ga", "z103_aff"))(
    lambda s, d: after_feed(s, d, 1.03).rewritten.groupBy("t").agg(F.count(F.lit(1)).alias("rewritten"))
)


def _stats_sql(tag: str) -> str:
    return sql(f"""SELECT (SELECT count(*) FROM new_t) + (SELECT count(*) FROM old_t) AS n_ops, (SELECT count(*) FROM {tag} WHERE moved) AS n_moved, (SELECT count(*) FROM {tag}_aff) AS n_ids,
    (SELECT count(DISTINCT t) FROM ga WHERE sid IN (SELECT sid FROM {tag}_aff)) AS n_lists, (SELECT count(*) FROM ga WHERE sid IN (SELECT sid FROM {tag}_aff)) AS n_idf_updates""", "new_t", "old_t", f"{tag}_aff", "ga")


for _r in (1.03, 1.04):
    query(f"propagation_stats_rho{round(_r * 100) - 100}", _stats_sql(f"z{round(_r * 100)}"))(lambda s, d, r=_r: after_feed(s, d, r).counters())
query("full_propagation_stats", _stats_sql("z100"))(lambda s, d: after_feed(s, d, 1.0).counters())


def _batches(slices):
    return lambda s, d: updates.propagate_batches(base_index(s, d), feed(s, d), slices, 1.03).withColumn("batch_id", F.col("batch_id").cast("long"))


query("propagate_batch_all", _stats_sql("z103").replace("SELECT (SELECT count(*) FROM new_t)", "SELECT 0::BIGINT AS batch_id, (SELECT count(*) FROM feed) AS n_updates, (SELECT count(*) FROM new_t)", 1))(_batches(1))


def _batches_sql(slices: int, rho: float = 1.03) -> str:
    """Batch after batch by recursion: every token's frequency and idf, then the strings in force that hold a moved token."""
    k = f"fb{slices}"
    o.cte(k, f"SELECT *, ((seq - 1) * {slices} // (SELECT count(*) FROM feed))::INT AS batch FROM feed", "feed")
    gram = lambda c, sign: f"SELECT DISTINCT batch, sid, unnest(list_transform(range(1, length({c}) + 3), lambda k: substring('##' || {c} || '##', k, 3))) AS t, {sign} AS sign FROM {k} WHERE {c} IS NOT NULL"
    o.cte(f"{k}_s", f"{gram('old_s', -1)} UNION ALL {gram('new_s', 1)}", k)
    o.cte(f"{k}_d", f"SELECT batch, t, sum(sign)::BIGINT AS d FROM {k}_s GROUP BY batch, t", f"{k}_s")
    o.cte(f"{k}_n", f"SELECT b AS batch, (SELECT count(*) FROM base) + (SELECT coalesce(sum(CASE op WHEN 'insert' THEN 1 WHEN 'delete' THEN -1 ELSE 0 END), 0) FROM {k} WHERE batch <= b) AS n FROM (SELECT unnest(range(0, {slices}))::INT AS b)", k, "base")
    o.cte(
        f"{k}_r(batch, t, df, idf, moved)",
        f"""SELECT -1, coalesce(i.t, x.t), coalesce(i.df, 0), i.idf, false FROM i_gb i FULL JOIN (SELECT DISTINCT t FROM {k}_d) x ON x.t = i.t UNION ALL
        SELECT batch, t, df, CASE WHEN df > 0 THEN CASE WHEN idf IS NULL OR dev > {rho} + 1e-12 THEN now ELSE idf END END, coalesce(df > 0 AND dev > {rho} + 1e-12, false) FROM (
        SELECT *, greatest(now / idf, idf / now) AS dev FROM (SELECT r.batch + 1 AS batch, r.t, r.df + coalesce(c.d, 0) AS df, r.idf, CASE WHEN r.df + coalesce(c.d, 0) > 0 THEN log2(1 + m.n / (r.df + coalesce(c.d, 0))) END AS now
        FROM {k}_r r JOIN {k}_n m ON m.batch = r.batch + 1 LEFT JOIN {k}_d c ON c.batch = r.batch + 1 AND c.t = r.t))""",
        "i_gb", f"{k}_d", f"{k}_n",
    )
    o.cte(f"{k}_m", f"SELECT batch, t FROM {k}_r WHERE moved", f"{k}_r(batch, t, df, idf, moved)")
    o.cte(f"{k}_l", f"SELECT sid, t, -1 AS since, (SELECT min(batch) FROM {k} f WHERE f.sid = gb.sid) AS until FROM gb UNION ALL SELECT sid, t, batch, NULL FROM {k}_s WHERE sign > 0", "gb", f"{k}_s", k)
    force = "since <= batch AND (until IS NULL OR batch < until)"
    o.cte(f"{k}_a", f"SELECT DISTINCT batch, sid FROM {k}_l JOIN {k}_m USING (t) WHERE {force}", f"{k}_l", f"{k}_m")
    o.cte(f"{k}_w", f"SELECT batch, count(DISTINCT sid) AS n_ids, count(DISTINCT t) AS n_lists, count(*) AS n_idf_updates FROM {k}_l JOIN {k}_a USING (sid) WHERE {force} GROUP BY batch", f"{k}_l", f"{k}_a")
    return sql(
        f"""SELECT batch::BIGINT AS batch_id, n_updates, coalesce(n_ops, 0) AS n_ops, coalesce(n_moved, 0) AS n_moved, coalesce(n_ids, 0) AS n_ids, coalesce(n_lists, 0) AS n_lists, coalesce(n_idf_updates, 0) AS n_idf_updates
        FROM (SELECT batch, count(*) AS n_updates FROM {k} GROUP BY batch) LEFT JOIN (SELECT batch, count(*) AS n_ops FROM {k}_s GROUP BY batch) USING (batch)
        LEFT JOIN (SELECT batch, count(*) AS n_moved FROM {k}_m GROUP BY batch) USING (batch) LEFT JOIN {k}_w USING (batch)""",
        k, f"{k}_s", f"{k}_m", f"{k}_w", recursive=True,
    )


query("propagate_batch_mid", _batches_sql(4))(_batches(4))
query("propagate_batch_small", _batches_sql(34))(_batches(34))


query("lazy_idf_after_batch", sql("SELECT t, df, round(idf, 6) AS idf_p FROM z103", "z103"))(lambda s, d: after_feed(s, d, 1.03).index.idf.select("t", "df", r6("idf").alias("idf_p")))


def _posts(rho):
    def f(spark, d):
        ix = after_feed(spark, d, rho).index
        p = stats.postings(ix.tokens, ix.idf)
        return p.groupBy("t").agg(F.count(F.lit(1)).alias("n"), r6(F.sum(F.col("idf") / F.col("len"))).alias("w_sum"))

    return f


query("lazy_postings_after_batch", sql("SELECT t, count(*) AS n, round(sum(idf / len), 6) AS w_sum FROM ga JOIN z103 USING (t) JOIN z103_len USING (sid) GROUP BY t", "z103_len"))(_posts(1.03))
query("full_propagation_postings", sql("SELECT t, count(*) AS n, round(sum(idf / len), 6) AS w_sum FROM ga JOIN i_ga USING (t) JOIN l_ga USING (sid) GROUP BY t", "l_ga"))(_posts(1.0))
query("relax_n_moved", sql("SELECT count(*) FILTER (greatest(log2(1 + nb / df_new) / idf_a, idf_a / log2(1 + nb / df_new)) > 1.001 + 1e-12 AND idf_b IS NOT NULL) AS n_moved FROM merged, (SELECT count(*)::DOUBLE AS nb FROM base) WHERE df_new > 0", "merged", "base"))(
    lambda s, d: after_feed(s, d, 1.001, "n").index.idf.agg(F.count_if("moved").alias("n_moved"))
)
query("relax_df_moved", sql("SELECT count(*) FILTER (greatest(log2(1 + na / df_old) / idf_a, idf_a / log2(1 + na / df_old)) > 1.03 + 1e-12) AS n_moved FROM merged, (SELECT count(*)::DOUBLE AS na FROM after_coll) WHERE df_new > 0 AND df_old > 0", "merged", "after_coll"))(
    lambda s, d: after_feed(s, d, 1.03, "df").index.idf.agg(F.count_if("moved").alias("n_moved"))
)
o.cte("zn", "SELECT t, df_new AS df, idf_a AS now, log2(1 + nb / df_new) AS held, idf_b FROM merged, (SELECT count(*)::DOUBLE AS nb FROM base) WHERE df_new > 0", "merged", "base")
o.cte("zd", "SELECT t, df_new AS df, idf_a AS now, log2(1 + na / greatest(df_old, 1)) AS held, idf_b FROM merged, (SELECT count(*)::DOUBLE AS na FROM after_coll) WHERE df_new > 0", "merged", "after_coll")
for _z, _r in (("zn", 1.001), ("zd", 1.03)):
    o.cte(f"{_z}_idf", f"SELECT t, df, idf_b, greatest(held / now, now / held) > {_r} + 1e-12 AND idf_b IS NOT NULL AS moved, CASE WHEN idf_b IS NULL OR greatest(held / now, now / held) > {_r} + 1e-12 THEN now ELSE held END AS idf FROM {_z}", _z)
    o.cte(f"{_z}_aff", f"SELECT DISTINCT sid FROM ga WHERE t IN (SELECT t FROM {_z}_idf WHERE idf_b IS NOT NULL AND abs(idf - idf_b) > 1e-12)", "ga", f"{_z}_idf")
query("relax_n_stats", _stats_sql("zn").replace("FROM zn WHERE", "FROM zn_idf WHERE"))(lambda s, d: after_feed(s, d, 1.001, "n").counters())
query("relax_df_stats", _stats_sql("zd").replace("FROM zd WHERE", "FROM zd_idf WHERE"))(lambda s, d: after_feed(s, d, 1.03, "df").counters())
o.cte("arrived", "SELECT t, log2(1 + n) AS idf_r FROM (SELECT t, min(seq) AS seq FROM new_t JOIN feed USING (sid) WHERE t NOT IN (SELECT t FROM i_gb) GROUP BY t) JOIN (SELECT seq, (SELECT count(*) FROM base) + sum(CASE op WHEN 'insert' THEN 1 WHEN 'delete' THEN -1 ELSE 0 END) OVER (ORDER BY seq) AS n FROM feed) USING (seq)", "new_t", "feed", "i_gb", "base")
query("lazy_idf_new_at_arrival", sql("SELECT t, df_new AS df, round(CASE WHEN greatest(h / idf_a, idf_a / h) > 1.03 + 1e-12 THEN idf_a ELSE h END, 6) AS idf_p FROM (SELECT t, df_new, idf_a, coalesce(idf_b, idf_r) AS h FROM merged LEFT JOIN arrived USING (t) WHERE df_new > 0)", "merged", "arrived"))(
    lambda s, d: updates.propagate(base_index(s, d), feed(s, d), 1.03, new_idf="at_arrival").index.idf.select("t", "df", r6("idf").alias("idf_p"))
)
query("update_share", sql("SELECT (SELECT count(*) FROM feed) AS n_updates, (SELECT count(*) FROM base) AS n_strings, round((SELECT count(*) FROM feed)::DOUBLE / (SELECT count(*) FROM base), 6) AS share", "feed", "base"))(
    lambda s, d: feed(s, d).agg(F.count(F.lit(1)).alias("n_updates")).crossJoin(coll.base(coll.phrases(s, d)).agg(F.count(F.lit(1)).alias("n_strings"))).withColumn("share", r6(F.col("n_updates") / F.col("n_strings")))  # one row each
)
query("sigma_after_batch", sql("SELECT round(max(greatest(idf / idf_now, idf_now / idf)), 6) AS sigma FROM z103", "z103"))(
    lambda s, d: after_feed(s, d, 1.03).index.idf.agg(r6(F.max(bounds.deviation(F.col("idf"), F.col("idf_now")))).alias("sigma"))
)
query("n_drift_band", sql("SELECT round(m * (power(1 + n / m, 1 / 1.05) - 1), 4) AS n_low, round(m * (power(1 + n / m, 1.05) - 1), 4) AS n_high FROM (SELECT max(df)::DOUBLE AS m FROM i_gb), (SELECT count(*)::DOUBLE AS n FROM base)", "i_gb", "base"))(
    lambda s, d: (lambda ix: ix.idf.agg(F.max("df").cast("double").alias("m")).select(F.round(F.col("m") * (F.pow(1 + ix.n / F.col("m"), F.lit(1 / 1.05)) - 1), 4).alias("n_low"), F.round(F.col("m") * (F.pow(1 + ix.n / F.col("m"), F.lit(1.05)) - 1), 4).alias("n_high")))(base_index(s, d))
)

# -- what one operation reaches --


def _cascade(op: str):
    def f(spark, d):
        p = coll.phrases(spark, d)
        log = coll.feed(p).where(F.col("op") == op)
        one = log.join(log.agg(F.min("sid").alias("m")), F.col("sid") == F.col("m"), "left_semi")
        return _cascade_counts(base_index(spark, d), one)

    return f


def _cascade_counts(ix: search.Index, one: DataFrame) -> DataFrame:
    """(effect, n) of a one-row log: lists touched, tokens that come or go, strings and lists that a changed frequency reaches."""
    signed = updates.signed_tokens(updates.net_effect(one), ix.tokenize)
    change = signed.groupBy("t").agg(F.sum("sign").alias("d")).where("d != 0")
    known = ix.idf.select("t", "df")
    met = change.join(known, "t", "left").withColumn("df", F.coalesce("df", F.lit(0)))
    reached = ix.tokens.join(change.select("t"), "t", "left_semi").select("sid").distinct()
    others = ix.tokens.join(reached, "sid", "left_semi").select("t").distinct().join(change.select("t"), "t", "left_anti")
    rows = [("touched_lists", signed.select("t").distinct()), ("new_tokens", met.where("df = 0")), ("vanished_tokens", met.where("df + d = 0")), ("reached_strings", reached), ("lists_reached_only_by_length", others)]
    out = None
    for name, df in rows:
        part = df.agg(F.lit(name).alias("effect"), F.count(F.lit(1)).alias("n"))
        out = part if out is None else out.unionByName(part)
    return out


def _cascade_sql(op: str) -> str:
    one = f"(SELECT min(sid) FROM feed WHERE op = '{op}')"
    c = f"(SELECT t, sum(sign) AS d FROM (SELECT t, 1 AS sign FROM new_t WHERE sid = {one} UNION ALL SELECT t, -1 FROM old_t WHERE sid = {one}) GROUP BY t HAVING sum(sign) <> 0)"
    r = f"(SELECT DISTINCT sid FROM gb WHERE t IN (SELECT t FROM {c}))"
    return sql(f"""SELECT 'touched_lists' AS effect, count(*) AS n FROM (SELECT t FROM new_t WHERE sid = {one} UNION SELECT t FROM old_t WHERE sid = {one})
    UNION ALL SELECT 'new_tokens', count(*) FROM {c} LEFT JOIN i_gb USING (t) WHERE df IS NULL
    UNION ALL SELECT 'vanished_tokens', count(*) FROM {c} LEFT JOIN i_gb USING (t) WHERE coalesce(df, 0) + d = 0
    UNION ALL SELECT 'reached_strings', count(*) FROM {r}
    UNION ALL SELECT 'lists_reached_only_by_length', count(DISTINCT t) FROM gb WHERE sid IN {r} AND t NOT IN (SELECT t FROM {c})""", "feed", "new_t", "old_t", "gb", "i_gb")


for _op in ("insert", "delete", "modify"):
    query(f"{_op}_cascade", _cascade_sql(_op))(_cascade(_op))

for _c in ("lbase", "lafter"):
    o.cte(f"len_{_c}", f"SELECT sid, sqrt(sum(idf * idf)) AS len FROM g_{_c} JOIN i_{_c} USING (t) GROUP BY sid", f"g_{_c}", f"i_{_c}")
    o.cte(f"p_{_c}", f"SELECT t, sid, len FROM g_{_c} JOIN len_{_c} USING (sid)", f"len_{_c}")
query("order_changes", sql("SELECT l.t, count(*) AS flips FROM (SELECT t, round(a.len, 9) AS a, round(b.len, 9) AS b FROM p_lbase a JOIN p_lafter b USING (t, sid)) l JOIN (SELECT t, round(a.len, 9) AS a, round(b.len, 9) AS b FROM p_lbase a JOIN p_lafter b USING (t, sid)) r ON l.t = r.t AND l.a < r.a AND l.b > r.b GROUP BY l.t", "p_lbase", "p_lafter"))(
    lambda s, d: _order_changes(s, d)
)


def _order_changes(spark, d):
    base, log = listing_feed(spark, d)
    before = search.make_index(base, TRI)
    after = search.make_index(updates.apply_strings(base, updates.net_effect(log)), TRI)
    lists = lambda ix: ix.tokens.join(ix.lengths, "sid")
    return measures.order_changes(lists(before), lists(after))


# -- stale search and its accuracy --


def _lazy(bound, rho=1.05, tau=0.7, verified=False):
    def f(spark, d):
        q, ix = scan.local(sample_queries(spark, d)), after_feed(spark, d, rho).index
        found = search.search_lazy(q, ix, tau, rho, bound, updates.sigma(ix.idf) if bound == "adaptive" else None, strings=verified)
        return rounded(search.verify(found, q, ix, tau) if verified else found.drop("certain"), "score")

    return f


_LAM = "(SELECT qid, max(coalesce(greatest(z.idf / idf_now, idf_now / z.idf), 1.0)) AS lam FROM z105_v JOIN z105 z USING (t) GROUP BY qid)"
_SIG = "(SELECT max(greatest(idf / idf_now, idf_now / idf)) AS sig FROM z105)"
_AA, _BB = "(lam * lam * sig * sig)", "power(lam, 4)"
_ADAPT = f"(CASE WHEN {_BB} > 1 AND (1 - 1 / {_AA}) * 0.49 <= 1 - 1 / {_BB} THEN 0.7 / (power(lam, 3) * sig - 0.7 * sqrt(({_AA} - 1) * ({_BB} - 1))) ELSE 0.7 / sqrt(0.49 + {_AA} * 0.51) END)"
query("lazy_search_loose", sql(_ANSWERS.format("z105_sc", "(0.7 / power(1.05, 4))"), "z105_sc"))(_lazy("loose"))
query("lazy_search_tight", sql(_ANSWERS.format("z105_sc", o.tight(0.7, 1.05)), "z105_sc"))(_lazy("tight"))
query("lazy_search_adaptive", sql(f"SELECT qid, sid, round(score, 6) AS score FROM z105_sc LEFT JOIN {_LAM} USING (qid), {_SIG} WHERE score >= {_ADAPT} - 1e-9".replace("LEFT JOIN", "JOIN"), "z105_sc"))(_lazy("adaptive"))
query("lazy_search_verified", sql(_ANSWERS.format("sca", 0.7), "sca"))(_lazy("tight", verified=True))


def _accuracies(spark, d, variants) -> DataFrame:
    """Measures for variants (rho, tau, bound): all found and true answers come from one pass over the strings after the feed."""
    q, base, log = scan.local(sample_queries(spark, d)), base_index(spark, d), held_feed(spark, d)
    after = {rho: updates.propagate(base, log, rho).index for rho in dict.fromkeys(v[0] for v in variants)}
    stale, now = list(after.values()), replace(next(iter(after.values())), idf=next(iter(after.values())).idf.select("t", "df", F.col("idf_now").alias("idf")))
    vectors = {rho: scan.local(search.query_vectors(q, ix)) for rho, ix in after.items()}
    exact, cuts = len(stale), []
    for i, (rho, tau, bound) in enumerate(variants):
        ix, ask = after[rho], list(after).index(rho)
        cut = search.reduced_tau(vectors[rho], tau, rho, bound, updates.sigma(ix.idf) if bound == "adaptive" else None).select("qid", "tau").distinct()
        cuts += [(a, qid, i, float(t)) for qid, x in cut.collect() for a, t in ((ask, x), (exact, tau))]  # two rows a query
    cuts = scan.local(spark.createDataFrame(cuts, "ask int, qid long, variant int, cut double"))
    sides = [*vectors.values(), search.query_vectors(q, now)]
    least = cuts.groupBy("ask", "qid").agg(F.min("cut").alias("tau"))
    table = search.asked([v.join(least.where(F.col("ask") == a), "qid") for a, v in enumerate(sides)], now, [*[x.idf for x in stale], now.idf])
    if table is not None:
        found = scan.thresholds(now.coll, table)
    else:
        parts = [search.within_window(v.join(least.where(F.col("ask") == a), "qid"), x, True).withColumn("ask", F.lit(a)) for a, (v, x) in enumerate(zip(sides, [*stale, now]))]
        found = _union(parts)
    met = found.select("ask", "qid", "sid", "score").join(F.broadcast(cuts), ["ask", "qid"]).where(F.col("score") >= F.col("cut") - bounds.EPS)
    score = lambda side: F.max(F.when(side, F.col("score")))
    met = met.groupBy("variant", "qid", "sid").agg(score(F.col("ask") != exact).alias("f"), score(F.col("ask") == exact).alias("x"))
    names = spark.createDataFrame([(i, float(r), float(t), b) for i, (r, t, b) in enumerate(variants)], "variant int, rho double, tau double, bound string")
    out = measures.accuracies(met, cuts.where(F.col("ask") == exact).select("variant", "qid"), "variant").join(F.broadcast(names), "variant")
    return rounded(out, "recall", "precision", "are", "mean_true").select("rho", "tau", "bound", "recall", "precision", "are", "mean_true")


def _union(parts):
    out = None
    for p in parts:
        out = p if out is None else out.unionByName(p)
    return out


def _acc_sql(rho, tau, bound, found) -> str:
    a = o.accuracy(found, f"SELECT qid, sid, score FROM sca WHERE score >= {tau} - 1e-9")
    return f"SELECT {rho}::DOUBLE AS rho, {tau}::DOUBLE AS tau, '{bound}' AS bound, round(recall, 6) AS recall, round(precision, 6) AS precision, round(are, 6) AS are, round(mean_true, 6) AS mean_true FROM ({a})"


def _found(tag, cut) -> str:
    return f"SELECT qid, sid, score FROM {tag}_sc WHERE score >= {cut} - 1e-9"


_BY_RHO = " UNION ALL ".join(_acc_sql(r, 0.7, "tight", _found(f"z{round(r * 100)}", o.tight(0.7, r))) for r in (1.03, 1.04, 1.05))
_ACCURACY_TAUS = (0.5, 0.6, 0.7, 0.8)
_BY_TAU = " UNION ALL ".join(_acc_sql(1.05, t, "tight", _found("z105", o.tight(t, 1.05))) for t in _ACCURACY_TAUS)
query("accuracy_by_rho", sql(_BY_RHO, "sca", "z103_sc", "z104_sc", "z105_sc"))(lambda s, d: _accuracies(s, d, [(r, 0.7, "tight") for r in (1.03, 1.04, 1.05)]))
query("accuracy_by_tau", sql(_BY_TAU, "sca", "z105_sc"))(lambda s, d: _accuracies(s, d, [(1.05, t, "tight") for t in _ACCURACY_TAUS]))
query("accuracy_by_bound", sql(
    _acc_sql(1.05, 0.7, "loose", _found("z105", "(0.7 / power(1.05, 4))")) + " UNION ALL " + _acc_sql(1.05, 0.7, "tight", _found("z105", o.tight(0.7, 1.05)))
    + " UNION ALL " + _acc_sql(1.05, 0.7, "adaptive", f"SELECT qid, sid, score FROM z105_sc JOIN {_LAM} USING (qid), {_SIG} WHERE score >= {_ADAPT} - 1e-9"), "sca", "z105_sc",
))(lambda s, d: _accuracies(s, d, [(1.05, 0.7, b) for b in ("loose", "tight", "adaptive")]))
query("accuracy_pivot", sql("SELECT max(precision) FILTER (tau = 0.5) AS \"tau_0.5\", max(precision) FILTER (tau = 0.6) AS \"tau_0.6\", max(precision) FILTER (tau = 0.7) AS \"tau_0.7\", max(precision) FILTER (tau = 0.8) AS \"tau_0.8\" FROM (" + _BY_TAU + ")", "sca", "z105_sc"))(
    lambda s, d: QUERIES["accuracy_by_tau"](s, d).groupBy().pivot("tau", list(_ACCURACY_TAUS)).agg(F.max("precision")).toDF(*[f"tau_{t}" for t in _ACCURACY_TAUS])
)


def _baseline_recall(spark, d, ix):
    q = sample_queries(spark, d)
    found, true = search.search(q, ix, 0.7), search.search(q, exact_after(spark, d), 0.7)
    return rounded(measures.accuracy(found, true, q), "recall", "precision").select("recall", "precision")


query("blocked_updates_recall", sql("SELECT round(recall, 6) AS recall, round(precision, 6) AS precision FROM (" + o.accuracy("SELECT qid, sid, score FROM sc WHERE score >= 0.7 - 1e-9", "SELECT qid, sid, score FROM sca WHERE score >= 0.7 - 1e-9") + ")", "sc", "sca"))(
    lambda s, d: _baseline_recall(s, d, base_index(s, d))
)
o.cte("paid", "SELECT t FROM (SELECT t, sum(df_new) OVER (ORDER BY dev DESC, t ROWS UNBOUNDED PRECEDING) AS spent FROM (SELECT t, df_new, round(greatest(idf_a / idf_b, idf_b / idf_a), 9) AS dev, greatest(idf_a / idf_b, idf_b / idf_a) AS exact FROM merged WHERE df_new > 0 AND idf_b IS NOT NULL) WHERE exact > 1 + 1e-12) WHERE spent <= 500", "merged")
o.cte("zs", "SELECT m.t, df_new AS df, CASE WHEN idf_b IS NULL OR p.t IS NOT NULL THEN idf_a ELSE idf_b END AS idf FROM merged m LEFT JOIN paid p ON p.t = m.t WHERE df_new > 0", "merged", "paid")
o.cte("zs_len", "SELECT sid, sqrt(sum(idf * idf)) AS len FROM ga JOIN zs USING (t) GROUP BY sid", "ga", "zs")
o.vectors("zs_v", "queries", "zs", "after_coll")
o.scores("zs_sc", "zs_v", "ga", "zs_len")
query("staged_updates_recall", sql("SELECT round(recall, 6) AS recall, round(precision, 6) AS precision FROM (" + o.accuracy("SELECT qid, sid, score FROM zs_sc WHERE score >= 0.7 - 1e-9", "SELECT qid, sid, score FROM sca WHERE score >= 0.7 - 1e-9") + ")", "zs_sc", "sca"))(lambda s, d: _baseline_recall(s, d, updates.staged(base_index(s, d), feed(s, d), 500)))


def _scaled(share: int):
    """Counters on the documents with doc_id % 3 < share, the feed being the full one's inserts and the others among these ids."""

    def f(spark, d):
        p = coll.phrases(spark, d)
        base = coll.base(p).where((F.expr("sid div 100000") % 3) < share)
        log = coll.feed(p).where((F.col("op") == "insert") | ((F.expr("sid div 100000") % 3) < 1))
        return updates.propagate(search.make_index(base, TRI), log, 1.04).counters()

    return f


for _share, _name in ((1, "third"), (2, "two_thirds"), (3, "full")):
    o.cte(f"sb{_share}", f"SELECT sid, s FROM base WHERE sid // 100000 % 3 < {_share}", "base")
    o.cte(f"sf{_share}", "SELECT * FROM feed WHERE op = 'insert' OR sid // 100000 % 3 < 1", "feed")
    o.cte(f"sa{_share}", f"SELECT sid, s FROM sb{_share} WHERE sid NOT IN (SELECT sid FROM sf{_share}) UNION ALL SELECT sid, new_s FROM sf{_share} WHERE new_s IS NOT NULL", f"sb{_share}", f"sf{_share}")
    for _x in ("sb", "sa"):
        o.cte(f"g{_x}{_share}", o.grams(f"{_x}{_share}", 3), f"{_x}{_share}")
        o.cte(f"i{_x}{_share}", o.idf_of(f"g{_x}{_share}", f"{_x}{_share}"), f"g{_x}{_share}", f"{_x}{_share}")
    o.cte(f"mv{_share}", f"SELECT t FROM isb{_share} b JOIN isa{_share} a USING (t) WHERE greatest(a.idf / b.idf, b.idf / a.idf) > 1.04 + 1e-12", f"isb{_share}", f"isa{_share}")
    o.cte(f"af{_share}", f"SELECT DISTINCT sid FROM gsa{_share} WHERE t IN (SELECT t FROM mv{_share})", f"gsa{_share}", f"mv{_share}")
    query(f"scaleup_stats_{_name}", sql(f"""SELECT (SELECT count(*) FROM new_t WHERE sid IN (SELECT sid FROM sf{_share})) + (SELECT count(*) FROM old_t WHERE sid IN (SELECT sid FROM sf{_share})) AS n_ops, (SELECT count(*) FROM mv{_share}) AS n_moved,
        (SELECT count(*) FROM af{_share}) AS n_ids, (SELECT count(DISTINCT t) FROM gsa{_share} WHERE sid IN (SELECT sid FROM af{_share})) AS n_lists, (SELECT count(*) FROM gsa{_share} WHERE sid IN (SELECT sid FROM af{_share})) AS n_idf_updates""", "new_t", "old_t", f"af{_share}"))(_scaled(_share))


_CERTAIN = "(power(1.05, 4) * 0.7 / (1 - 0.7 + power(1.05, 4) * 0.7))"


@query("lazy_search_flagship", sql(f"SELECT qid, sid, round(score, 6) AS score, score >= {_CERTAIN} AS certain FROM z105_sc WHERE score >= {o.tight(0.7, 1.05)} - 1e-9", "z105_sc"))
def flagship(spark: SparkSession, d: str) -> DataFrame:
    """(qid, sid, score, certain): lazy search after the feed is propagated as one batch."""
    rho, tau = 1.05, 0.7
    ix = after_feed(spark, d, rho).index
    return rounded(search.search_lazy(sample_queries(spark, d), ix, tau, rho, "tight"), "score")
