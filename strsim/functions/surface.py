"""SQL surface: functions with SQL bodies (which the planner inlines), a tokenising table function, a length aggregate."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from ..plans.shipping import ship

SQL_FUNCTIONS = {
    "idf_log1p(n DOUBLE, df DOUBLE) RETURNS DOUBLE": "log2(1 + n / df)",
    "idf_okapi(n DOUBLE, df DOUBLE) RETURNS DOUBLE": "greatest(log2((n - df + 0.5) / (df + 0.5)), 0.001)",
    "tau_loose(tau DOUBLE, rho DOUBLE) RETURNS DOUBLE": "tau / power(rho, 4)",
    "tau_tight(tau DOUBLE, rho DOUBLE) RETURNS DOUBLE": "tau / (tau + power(rho, 4) * (1 - tau))",
    "tau_certain(tau DOUBLE, rho DOUBLE) RETURNS DOUBLE": "power(rho, 4) * tau / (1 - tau + power(rho, 4) * tau)",
    "tau_adaptive(tau DOUBLE, lam DOUBLE, sig DOUBLE) RETURNS DOUBLE": (
        "CASE WHEN lam > 1 AND (1 - 1 / (lam * lam * sig * sig)) * tau * tau <= 1 - 1 / power(lam, 4) "
        "THEN tau / (power(lam, 3) * sig - tau * sqrt((lam * lam * sig * sig - 1) * (power(lam, 4) - 1))) "
        "ELSE tau / sqrt(tau * tau + lam * lam * sig * sig * (1 - tau * tau)) END"
    ),
    "length_ok(lq DOUBLE, ls DOUBLE, tau DOUBLE) RETURNS BOOLEAN": "ls BETWEEN tau * lq AND lq / tau",
    "ngrams(s STRING, n INT) RETURNS ARRAY<STRING>": "transform(sequence(1, length(s) + n - 1), i -> substring(concat(repeat('#', n - 1), s, repeat('#', n - 1)), i, n))",
}


@udtf(returnType="t string, pos int")
class Tokenize:
    """tokenize(s, n): padded n-grams with their offsets, to be joined laterally."""

    def eval(self, s: str, n: int) -> Iterator[tuple[str, int]]:
        if s is None:
            return
        p = "#" * (n - 1) + s + "#" * (n - 1)
        for i in range(len(p) - n + 1):
            yield p[i : i + n], i + 1


def l2_length():
    """The root of the sum of squares, as an aggregate; the built-in form is faster. Needs a running session."""
    return pandas_udf(_l2_length, "double")


def _l2_length(idf: pd.Series) -> float:
    return float((idf * idf).sum() ** 0.5)


def strip_plural():
    """An example of the stemming hook: final s of longer words goes. Needs a running session."""
    return pandas_udf(_strip_plural, "string")


def _strip_plural(s: pd.Series) -> pd.Series:
    return s.str.replace(r"(\w{3,}?)s\b", r"\1", regex=True)


def register(spark: SparkSession) -> None:
    """Make the functions known to this session's SQL."""
    ship(spark)
    for head, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udtf.register("tokenize", Tokenize)
    spark.udf.register("l2_length", l2_length())


def lateral_tokens(spark: SparkSession, view: str, n: int = 3):
    """(sid, t, pos) of a view (sid, s) by the table function."""
    register(spark)
    return spark.sql(f"SELECT v.sid, g.t, g.pos FROM {view} v, LATERAL tokenize(v.s, {int(n)}) g").withColumn("pos", F.col("pos").cast("long"))
