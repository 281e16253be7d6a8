"""Cost and accuracy measures."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.shipping import ship


def accuracy(found: DataFrame, true: DataFrame, queries: DataFrame) -> DataFrame:
    """One row (recall, precision, are, mean_true) of answers (qid, sid, score) against the true ones.

    Averages over queries; a query without answers has precision 1, one without true answers recall 1.
    """
    met = found.select("qid", "sid", F.col("score").alias("f")).join(true.select("qid", "sid", F.col("score").alias("x")), ["qid", "sid"], "full_outer")
    return accuracies(met, queries)


def accuracies(met: DataFrame, queries: DataFrame, *by: str) -> DataFrame:
    """accuracy of pairs met (by, qid, sid, f, x), f the found and x the true score or null, for each by of queries (by, qid)."""
    hit = F.col("f").isNotNull() & F.col("x").isNotNull()
    per = met.groupBy(*by, "qid").agg(
        F.count_if(hit).alias("hits"), F.count("f").alias("found"), F.count("x").alias("true"), F.sum(F.when(hit, F.abs(F.col("f") - F.col("x")) / F.col("x"))).alias("err")
    )
    per = queries.select(*by, "qid").join(per, [*by, "qid"], "left").fillna(0, ["hits", "found", "true", "err"])
    return per.groupBy(*by).agg(
        F.avg(F.coalesce(F.try_divide("hits", "true"), F.lit(1.0))).alias("recall"),
        F.avg(F.coalesce(F.try_divide("hits", "found"), F.lit(1.0))).alias("precision"),
        F.coalesce(F.try_divide(F.sum("err"), F.sum("hits")), F.lit(0.0)).alias("are"),
        F.avg("true").alias("mean_true"),
    )


def list_profile(posts: DataFrame) -> DataFrame:
    """(t, df, w_min, w_max, l2_min, l2_max) of postings (t, sid, idf, len): one row a list."""
    w = F.col("idf") / F.col("len")
    return posts.groupBy("t").agg(F.count(F.lit(1)).alias("df"), F.min(w).alias("w_min"), F.max(w).alias("w_max"), F.min("len").alias("l2_min"), F.max("len").alias("l2_max"))


def _inversions(pdf: pd.DataFrame) -> int:
    """Pairs of cells (a, b, c) with a rising and b falling, c counting each cell's strings: by a merge sort in numpy, bit by bit of the ranks."""
    pdf = pdf.sort_values(["a", "b"])  # equal a: b ascends, so such pairs are no inversions
    rank = np.unique(pdf["b"].to_numpy(), return_inverse=True)[1].astype(np.int64)
    weight, total = pdf["c"].to_numpy(), 0
    for bit in range(int(rank.max()).bit_length()):
        # cells that agree above the bit: each with a one before one with a zero is turned
        order = np.argsort(rank >> (bit + 1), kind="stable")
        r, w = rank[order], weight[order]
        ones = np.where(r >> bit & 1, w, 0)
        before = np.cumsum(ones) - ones
        group = r >> (bit + 1)
        start = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
        before = before - np.repeat(before[start], np.diff(np.append(start, len(r))))
        total += int((before * np.where(r >> bit & 1, 0, w)).sum())
    return total


def order_changes(before: DataFrame, after: DataFrame) -> DataFrame:
    """(t, flips): pairs of strings in a list whose order by length turned; both are (t, sid, len). Lists without a flip are left out.

    Lists are compared on strings that both hold. Strings of equal old and equal new length (to 9 digits) are one cell, counted
    before the shuffle; a list's cells, fewer than its strings, meet in one task, which sorts them.
    """
    ship(before.sparkSession)
    both = before.select("t", "sid", F.round("len", 9).alias("a")).join(after.select("t", "sid", F.round("len", 9).alias("b")), ["t", "sid"])
    cells = both.groupBy("t", "a", "b").agg(F.count(F.lit(1)).alias("c"))
    return cells.groupBy("t").applyInPandas(lambda key, pdf: pd.DataFrame({"t": [key[0]], "flips": [_inversions(pdf)]}), "t string, flips long").where("flips > 0")
