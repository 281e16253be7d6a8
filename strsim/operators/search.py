"""Answering batches of queries: exhaustive, windowed, early-terminating, top-k, stale, cascaded; and joins of collections."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import bounds
from ..functions.text import Tokenizer, gram_tokenizer, token_set
from ..plans.shipping import ship
from . import scan, stats

#: Queries up to which a batch's vectors are broadcast; beyond, they are joined by shuffling on the token.
BROADCAST_QUERIES = 10_000
#: Pairs of texts up to which they are held as literal rows, so that plans that use them twice do not score twice.
LOCAL_PAIRS = 200_000
#: Width of a length band, as a ratio.
BAND = 1.1


@dataclass(frozen=True)
class Index:
    """A searchable collection: its token sets, idfs and the norm its lengths use.

    idf is (t, df, idf) and may hold stale values next to the current ones in idf_now.
    """

    coll: DataFrame
    tokens: DataFrame
    idf: DataFrame
    n: int
    tokenize: Tokenizer
    norm: str = "l2"
    form: str = "log1p"

    @property
    def lengths(self) -> DataFrame:
        return stats.lengths(self.tokens, self.idf, self.norm)

    @property
    def unseen(self) -> Column:
        return stats.IDF_FORMS[self.form](F.lit(self.n), F.lit(1))


def make_index(coll: DataFrame, tokenize: Tokenizer | None = None, norm: str = "l2", form: str = "log1p") -> Index:
    tokenize = tokenize or gram_tokenizer(3)
    tokens = coll.select("sid", F.explode(token_set(tokenize(F.col("s")))).alias("t"))
    counts = scan.bounded(scan.frequencies(coll, *tokenize.cut), scan.TOKENS) if getattr(tokenize, "cut", None) else None
    if counts is not None:  # frequencies and size by one pass
        n = int(counts.loc[counts["t"].isna(), "df"].sum())
        rows = pa.Table.from_pandas(counts[counts["t"].notna()], pa.schema([("t", pa.string()), ("df", pa.int64())]), preserve_index=False)
        return Index(coll, tokens, coll.sparkSession.createDataFrame(rows).withColumn("idf", stats.IDF_FORMS[form](F.lit(n), F.col("df"))), n, tokenize, norm, form)
    n = coll.count()
    return Index(coll, tokens, stats.idf_table(tokens, n, form), n, tokenize, norm, form)


def query_vectors(queries: DataFrame, index: Index, unseen: str = "as_df1") -> DataFrame:
    """(qid, t, idf, lq): the queries' tokens. Tokens the index lacks count as if one string held them, or not at all."""
    if unseen not in ("as_df1", "ignore"):
        raise ValueError("unseen must be as_df1 or ignore")
    cut = queries.select("qid", F.explode(token_set(index.tokenize(F.col("q")))).alias("t"))
    met = cut.join(index.idf.drop("df"), "t", "left" if unseen == "as_df1" else "inner").withColumn("idf", F.coalesce("idf", index.unseen))
    own = Window.partitionBy("qid")
    lq = {"l2": F.sqrt(F.sum(F.col("idf") * F.col("idf")).over(own)), "l1": F.sum("idf").over(own), "l0": F.count(F.lit(1)).over(own).cast("double")}[index.norm]
    return met.withColumn("lq", lq)


def _score(norm: str) -> Column:
    idf2 = F.sum(F.col("idf") * F.col("idf"))
    lq, ls = F.first("lq"), F.first("len")
    return F.sum("idf") / F.sqrt(lq * ls) if norm == "l1" else idf2 / (lq * ls)


def candidates(vectors: DataFrame, index: Index, tau: Column | float | None, small: bool = True) -> DataFrame:
    """The list entries inside the length window for tau (a number or a column of vectors), or all, with their strings' lengths.

    This is what reading whole lists means; :func:`within_window` answers thresholds without the lengths of all strings.
    """
    keep = ["qid", "t", "idf", "lq"] + (["tau"] if isinstance(tau, Column) else [])
    side = vectors.select(*keep)
    hits = index.tokens.join(F.broadcast(side) if small else side, "t").join(index.lengths, "sid")
    if tau is None or index.norm == "l0":
        return hits
    low, high = bounds.length_window(F.col("tau") if isinstance(tau, Column) else tau, F.col("lq"), index.norm)
    return hits.where((F.col("len") >= low) & (F.col("len") <= high))


def within_window(vectors: DataFrame, index: Index, small: bool) -> DataFrame:
    """(qid, sid, score, tau) of the pairs that reach the column tau of vectors, under L2 or L1.

    A string is at least as long as what it shares with the query, so the shared mass alone drops nearly all pairs before any
    length is known; lengths are then taken of the strings that are left, and the window of lengths is applied.
    """
    side = vectors.select("qid", "t", "idf", "lq", "tau")
    mass = F.sum("idf") if index.norm == "l1" else F.sum(F.col("idf") * F.col("idf"))
    met = index.tokens.join(F.broadcast(side) if small else side, "t").groupBy("qid", "sid").agg(mass.alias("x"), F.first("lq").alias("lq"), F.first("tau").alias("tau"))
    least = F.col("tau") * F.col("tau") * (F.col("lq") if index.norm == "l1" else F.col("lq") * F.col("lq"))
    met = met.where(F.col("x") >= least * (1 - 1e-6))
    lens = stats.lengths(index.tokens.join(met.select("sid").distinct(), "sid", "left_semi"), index.idf, index.norm)
    low, high = bounds.length_window(F.col("tau"), F.col("lq"), index.norm)
    met = met.join(lens, "sid").where((F.col("len") >= low) & (F.col("len") <= high))
    score = F.col("x") / (F.sqrt(F.col("lq") * F.col("len")) if index.norm == "l1" else F.col("lq") * F.col("len"))
    return met.select("qid", "sid", score.alias("score"), "tau").where(F.col("score") >= F.col("tau") - bounds.EPS)


def asked(vectors: list[DataFrame], index: Index, idfs: list[DataFrame] | None = None) -> scan.Table | None:
    """What one pass over index's strings needs to answer batches of vectors, each by the idfs (t, idf) beside it (index's own); None
    where the tokens are not grams of whole strings, a norm is not L2 or L1, or a table is over its bound."""
    cut = getattr(index.tokenize, "cut", None)
    if cut is None or index.norm not in ("l2", "l1"):
        return None
    held = {}
    asks = []
    for v, idf in zip(vectors, idfs or [index.idf] * len(vectors)):
        if id(idf) not in held:
            held[id(idf)] = scan.bounded(idf.select("t", "idf"), scan.TOKENS)
        mine = scan.bounded(v.select(*[c for c in ("qid", "t", "idf", "lq", "tau") if c in v.columns]), scan.VECTORS)
        if held[id(idf)] is None or mine is None:
            return None
        asks.append(scan.Ask(mine, held[id(idf)]))
    return scan.Table(asks, *cut, index.norm)


def _small(queries: DataFrame) -> bool:
    return queries.limit(BROADCAST_QUERIES + 1).count() <= BROADCAST_QUERIES


def text_pairs(queries: DataFrame, index: Index, tau: float) -> DataFrame | None:
    """(q, s, score) of the distinct texts that reach tau: each pair of texts is scored once, however many copies it has. None where
    one pass cannot do it."""
    asking = queries.groupBy("q").agg(F.min("qid").alias("qid"))
    table = asked([query_vectors(asking, index).withColumn("tau", F.lit(float(tau)))], index)
    if table is None:
        return None
    texts = index.coll.groupBy("s").agg(F.min("sid").alias("sid")).repartition(max(8, queries.sparkSession.sparkContext.defaultParallelism), "s")
    found = scan.local(scan.thresholds(texts, table).select("qid", "sid", "score"), LOCAL_PAIRS)
    return found.join(asking, "qid").join(texts, "sid").select("q", "s", "score")


def answers_by_string(queries: DataFrame, index: Index, tau: float) -> DataFrame:
    """(sid, n_answers) of the strings that answer a query: pairs are counted by text, not listed, where one pass can do it."""
    pairs = text_pairs(queries, index, tau)
    if pairs is None:
        return search(queries, index, tau).groupBy("sid").agg(F.count(F.lit(1)).alias("n_answers"))
    copies = queries.groupBy("q").agg(F.count(F.lit(1)).alias("copies"))
    return pairs.join(copies, "q").groupBy("s").agg(F.sum("copies").alias("n_answers")).join(index.coll, "s").select("sid", "n_answers")


def search(queries: DataFrame, index: Index, tau: float, method: str = "window", unseen: str = "as_df1") -> DataFrame:
    """(qid, sid, score) with score >= tau, by one of: merge (whole lists), window, ta, nra, ta+window, nra+window; or copies, which
    scores texts that repeat once, and is window where it cannot."""
    if method == "copies":
        pairs = text_pairs(queries, index, tau) if unseen == "as_df1" else None
        if pairs is not None:
            return pairs.join(queries, "q").join(index.coll, "s").select("qid", "sid", "score")
        method = "window"
    vectors = query_vectors(queries, index, unseen)
    if method == "window" and index.norm != "l0":
        return within_window(vectors.withColumn("tau", F.lit(float(tau))), index, _small(queries)).drop("tau")
    if method in ("merge", "brute", "window"):
        hits = candidates(vectors, index, None, _small(queries))
        return hits.groupBy("qid", "sid").agg(_score(index.norm).alias("score")).where(F.col("score") >= tau - bounds.EPS)
    kind, _, windowed = method.partition("+")
    if kind not in ("ta", "nra") or index.norm != "l2":
        raise ValueError(f"unknown method {method} for norm {index.norm}")
    return early_stop(vectors, index, kind, tau, None, bool(windowed)).where("sid is not null").select("qid", "sid", "score")


def search_topk(queries: DataFrame, index: Index, k: int, method: str = "merge", unseen: str = "as_df1") -> DataFrame:
    """(qid, sid, score, rank): each query's k best; ties go to the lesser sid."""
    vectors = query_vectors(queries, index, unseen)
    if method in ("ta", "nra"):
        scored = early_stop(vectors, index, method, None, k, False).where("sid is not null").select("qid", "sid", "score")
    else:
        scored = candidates(vectors, index, None, _small(queries)).groupBy("qid", "sid").agg(_score(index.norm).alias("score"))
    best = Window.partitionBy("qid").orderBy(F.desc(F.round("score", 9)), "sid")
    return scored.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)


def answers_k(queries: DataFrame, index: Index, wanted: DataFrame) -> DataFrame:
    """(qid, sid, score, rank): as many best answers by index's norm as wanted (qid, k) says for each query."""
    scored = candidates(query_vectors(queries, index), index, None, _small(queries)).groupBy("qid", "sid").agg(_score(index.norm).alias("score"))
    best = Window.partitionBy("qid").orderBy(F.desc(F.round("score", 9)), "sid")
    return scored.withColumn("rank", F.row_number().over(best)).join(wanted, "qid").where(F.col("rank") <= F.col("k")).drop("k")


# -- early termination --


def early_stop(vectors: DataFrame, index: Index, kind: str, tau: float | None, k: int | None, windowed: bool) -> DataFrame:
    """(qid, sid, score, reads, looks, available): one row an answer, or one with a null sid; a query's reads are the sum over its rows.

    kind ta looks every new string up in the other lists, nra never does. Each task reads the lists of its own blocks of strings; the
    k best are those of every block, of which callers take the k best.
    """
    table = asked([vectors], index)
    if table is not None:
        return scan.early_stops(index.coll, table, [(kind == "ta", windowed)], tau, k).drop("method")
    ship(vectors.sparkSession)
    hits = candidates(vectors, index, tau if windowed else None, _small(vectors.select("qid").distinct()))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        strings = pdf[["len", "sid"]].drop_duplicates("sid").sort_values(["len", "sid"])
        sids, lens = strings["sid"].to_numpy(), strings["len"].to_numpy()
        pdf = pdf.assign(rank=pdf["sid"].map(pd.Series(np.arange(len(sids)), index=sids))).sort_values("rank")
        lists = [(g["rank"].to_numpy(), float(g["idf"].iloc[0]) ** 2) for _, g in pdf.groupby("t", sort=False)]
        at, score, reads, looks = scan.early_stop_lists([x for x, _ in lists], np.array([m for _, m in lists]), lens, float(pdf["lq"].iloc[0]), tau, k, kind == "ta")
        rows = list(zip(sids[at].tolist(), score.tolist())) or [(None, None)]
        out = pd.DataFrame([(int(pdf["qid"].iloc[0]), s, x, 0 if i else reads, 0 if i else looks, 0 if i else len(pdf)) for i, (s, x) in enumerate(rows)], columns=["qid", "sid", "score", "reads", "looks", "available"])
        return out.astype({"sid": "Int64"})

    return hits.groupBy("qid").applyInPandas(run, "qid long, sid long, score double, reads long, looks long, available long")


def entries_read(queries: DataFrame, index: Index, tau: float, method: str) -> DataFrame:
    """(method, qid, touched, available): list entries that a method reads, of those in the query's lists."""
    vectors = query_vectors(queries, index)
    small = _small(queries)
    whole = candidates(vectors, index, None, small).groupBy("qid").agg(F.count(F.lit(1)).alias("available"))
    if method == "merge":
        touched = whole.withColumnRenamed("available", "touched")
    elif method == "window":
        touched = candidates(vectors, index, tau, small).groupBy("qid").agg(F.count(F.lit(1)).alias("touched"))
    else:
        kind, _, windowed = method.partition("+")
        touched = early_stop(vectors, index, kind, tau, None, bool(windowed)).groupBy("qid").agg(F.sum("reads").alias("touched"))
    return whole.join(touched, "qid", "left").select(F.lit(method).alias("method"), "qid", F.coalesce("touched", F.lit(0)).alias("touched"), "available")


def entries_read_early(queries: DataFrame, index: Index, tau: float, methods: list[str]) -> DataFrame:
    """entries_read of several early-stopping methods (ta, nra, ta+window, nra+window), in one pass over the strings where that can be."""
    table = asked([query_vectors(queries, index)], index)
    if table is None:
        return reduce(DataFrame.unionByName, [entries_read(queries, index, tau, m) for m in methods])
    found = scan.early_stops(index.coll, table, [(m.startswith("ta"), m.endswith("+window")) for m in methods], tau, None)
    counts = found.groupBy("method", "qid").agg(F.sum("reads").alias("touched"), F.sum("available").alias("available"))
    return counts.select(F.element_at(F.array(*map(F.lit, methods)), F.col("method") + 1).alias("method"), "qid", "touched", "available")


# -- stale indexes --


def reduced_tau(vectors: DataFrame, tau: float, rho: float, bound: str, sigma: float | None = None) -> DataFrame:
    """vectors with column tau, the threshold for stale scores. adaptive needs idf_now in vectors, and sigma."""
    if bound == "loose":
        return vectors.withColumn("tau", F.lit(bounds.tau_loose(tau, rho)))
    if bound == "tight":
        return vectors.withColumn("tau", F.lit(bounds.tau_tight(tau, rho)))
    if bound == "none":
        return vectors.withColumn("tau", F.lit(tau))
    lam = F.max(F.coalesce(bounds.deviation(F.col("idf"), F.col("idf_now")), F.lit(1.0))).over(Window.partitionBy("qid"))
    return vectors.withColumn("tau", bounds.tau_adaptive(F.lit(tau), lam, F.lit(float(sigma))))


def search_lazy(queries: DataFrame, index: Index, tau: float, rho: float, bound: str = "tight", sigma: float | None = None, unseen: str = "as_df1", strings: bool = False) -> DataFrame:
    """(qid, sid, score, certain) by stale weights, with s for strings: no answer at tau is missed, as long as idfs are within rho."""
    vectors = reduced_tau(query_vectors(queries, index, unseen), tau, rho, bound, sigma)
    table = asked([vectors], index)
    if table is not None:
        found = scan.thresholds(index.coll, table)
    else:
        found = within_window(vectors, index, _small(queries))
        found = found.join(index.coll, "sid") if strings else found
    return found.select("qid", "sid", "score", (F.col("score") >= bounds.tau_certain(tau, rho)).alias("certain"), *["s"] * strings)


def verify(found: DataFrame, queries: DataFrame, index: Index, tau: float) -> DataFrame:
    """(qid, sid, score): the found pairs scored anew with current idfs (idf_now of the index), at least tau.

    Only the found strings' tokens are read; found may bring its strings as s.
    """
    now = replace(index, idf=index.idf.select("t", "df", F.col("idf_now").alias("idf")))
    vectors = query_vectors(queries, now).select("qid", "t", F.col("idf").alias("q_idf"), "lq")
    pairs = found.select("qid", "sid", "s") if "s" in found.columns else found.select("qid", "sid").join(index.coll, "sid")
    own = pairs.select("qid", "sid", F.explode(token_set(index.tokenize(F.col("s")))).alias("t")).join(now.idf.select("t", "idf"), "t")
    met = own.join(vectors, ["qid", "t"], "left").groupBy("qid", "sid")
    scored = met.agg(F.sum(F.col("q_idf") * F.col("q_idf")).alias("x"), F.max("lq").alias("lq"), F.sqrt(F.sum(F.col("idf") * F.col("idf"))).alias("len"))
    return scored.select("qid", "sid", (F.col("x") / (F.col("lq") * F.col("len"))).alias("score")).where(F.col("score") >= tau - bounds.EPS)


# -- combinations --

Plan = Callable[[DataFrame], DataFrame]


def cascade(queries: DataFrame, plans: list[Plan], min_answers: int) -> DataFrame:
    """(qid, sid, stage, score): later plans run only for queries that earlier ones left short of answers.

    A pair keeps its first stage.
    """
    found: DataFrame | None = None
    for k, plan in enumerate(plans, 1):
        if found is None:
            found = plan(queries).select("qid", "sid", F.lit(k).alias("stage"), "score")
            continue
        done = found.groupBy("qid").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") >= min_answers)
        more = plan(queries.join(done, "qid", "left_anti")).select("qid", "sid", F.lit(k).alias("stage"), "score")
        found = found.unionByName(more.join(found, ["qid", "sid"], "left_anti"))
    return found


def complete(texts: DataFrame, index: Index, k: int, least: int = 3) -> DataFrame:
    """(qid, q, sid, score, rank): the k best for every prefix of texts (qid, q) from `least` characters on; qid is qid * 1000 + length."""
    cut = F.explode(F.sequence(F.lit(least), F.greatest(F.length("q"), F.lit(least)))).alias("m")
    prefixes = texts.select("qid", "q", cut).select((F.col("qid") * 1000 + F.col("m")).alias("qid"), F.substr("q", F.lit(1), F.col("m")).alias("q"))
    return search_topk(prefixes, index, k).join(prefixes, "qid").select("qid", "q", "sid", "score", "rank")


def prefixes(vectors: DataFrame, key: str, tau: float) -> DataFrame:
    """(key, t): a string's heaviest tokens, without which what is left of it cannot score tau; vectors has (key, t, idf).

    The order is by falling idf and then by token, the same for all strings, so two strings that reach tau share a token of both prefixes.
    """
    order = Window.partitionBy(key).orderBy(F.desc("idf"), F.desc("t"))
    square = F.col("idf") * F.col("idf")
    df = vectors.withColumns({"before": F.coalesce(F.sum(square).over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)), "whole": F.sum(square).over(Window.partitionBy(key))})
    return df.where((F.col("whole") - F.col("before")) >= tau * tau * F.col("whole") * (1 - 1e-9)).select(key, "t")


def sim_join(left: DataFrame, index: Index, tau: float) -> DataFrame:
    """(a, b, score): strings of left (sid, s) with those of an L2 index. Queries may be many: nothing is broadcast by rule.

    Pairs are made of strings that share a token of both prefixes, so tokens that all strings hold make none.
    """
    vectors = query_vectors(left.select(F.col("sid").alias("qid"), F.col("s").alias("q")), index)
    right = index.tokens.join(index.idf.select("t", "idf"), "t")
    near = prefixes(vectors.select("qid", "t", "idf"), "qid", tau).join(prefixes(right, "sid", tau), "t").select("qid", "sid").distinct()
    lens = index.lengths
    low, high = bounds.length_window(tau, F.col("lq"))
    near = near.join(vectors.select("qid", "lq").distinct(), "qid").join(lens, "sid").where((F.col("len") >= low) & (F.col("len") <= high))
    shared = near.join(vectors.groupBy("qid").agg(F.collect_list(F.struct("t", "idf")).alias("v")), "qid").join(index.tokens.groupBy("sid").agg(F.collect_list("t").alias("w")), "sid")
    mass = F.aggregate(F.filter("v", lambda e: F.array_contains("w", e["t"])), F.lit(0.0), lambda x, e: x + e["idf"] * e["idf"])
    scored = shared.select(F.col("qid").alias("a"), F.col("sid").alias("b"), (mass / (F.col("lq") * F.col("len"))).alias("score"))
    return scored.where(F.col("score") >= tau - bounds.EPS)


def exact_match(queries: DataFrame, index: Index) -> DataFrame:
    """(qid, sid): equal token sets, by a hash of the sorted set and then the sets themselves."""
    key = lambda c: F.array_sort(token_set(index.tokenize(c)))
    left = queries.select("qid", key(F.col("q")).alias("qt")).withColumn("h", F.xxhash64("qt"))
    right = index.coll.select("sid", key(F.col("s")).alias("st")).withColumn("h", F.xxhash64("st"))
    return left.join(right, "h").where(F.col("qt") == F.col("st")).select("qid", "sid")


def mass_split(pairs: DataFrame, queries: DataFrame, index: Index) -> DataFrame:
    """(qid, sid, x, y, z): idf^2 mass that the pair shares, that only the string and only the query has."""
    vectors = query_vectors(queries, index)
    shared = pairs.select("qid", "sid").join(vectors, "qid").join(index.tokens, ["sid", "t"])
    x = shared.groupBy("qid", "sid").agg(F.sum(F.col("idf") * F.col("idf")).alias("x"), F.first("lq").alias("lq"))
    out = x.join(stats.lengths(index.tokens.join(pairs.select("sid").distinct(), "sid", "left_semi"), index.idf), "sid")
    return out.select("qid", "sid", "x", (F.col("len") * F.col("len") - F.col("x")).alias("y"), (F.col("lq") * F.col("lq") - F.col("x")).alias("z"))
