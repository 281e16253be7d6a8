"""Document frequencies, idfs and lengths."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

IDF_FLOOR = 1e-3


def doc_freq(tokens: DataFrame) -> DataFrame:
    """(t, df) of (sid, t)."""
    return tokens.groupBy("t").agg(F.count(F.lit(1)).alias("df"))


def collection_size(coll: DataFrame) -> int:
    return coll.count()


def idf_log1p(n: Column, df: Column) -> Column:
    return F.log2(1 + n / df)


def idf_okapi(n: Column, df: Column, floor: float = IDF_FLOOR) -> Column:
    return F.greatest(F.log2((n - df + 0.5) / (df + 0.5)), F.lit(floor))


IDF_FORMS = {"log1p": idf_log1p, "okapi": idf_okapi}


def idf_table(tokens: DataFrame, n: DataFrame | int, form: str = "log1p") -> DataFrame:
    """(t, df, idf). n is the collection's size, as a number or as the one-row table (n)."""
    df = doc_freq(tokens)
    if isinstance(n, int):
        return df.withColumn("idf", IDF_FORMS[form](F.lit(n), F.col("df")))
    return df.crossJoin(F.broadcast(n)).withColumn("idf", IDF_FORMS[form](F.col("n"), F.col("df"))).drop("n")  # one row


def size_row(coll: DataFrame) -> DataFrame:
    return coll.agg(F.count(F.lit(1)).alias("n"))


def lengths(tokens: DataFrame, idf: DataFrame, norm: str = "l2") -> DataFrame:
    """(sid, len) by the named norm."""
    if norm == "l0":
        return tokens.groupBy("sid").agg(F.count(F.lit(1)).cast("double").alias("len"))
    total = F.sum(F.col("idf") * F.col("idf")) if norm == "l2" else F.sum("idf")
    out = tokens.join(idf.select("t", "idf"), "t").groupBy("sid").agg(total.alias("len"))
    return out.withColumn("len", F.sqrt("len")) if norm == "l2" else out


def postings(tokens: DataFrame, idf: DataFrame, norm: str = "l2") -> DataFrame:
    """(t, sid, idf, len): the lists' entries; their weight is idf / len."""
    return tokens.join(lengths(tokens, idf, norm), "sid").join(idf.select("t", "idf"), "t").select("t", "sid", "idf", "len")


def token_arrays(coll: DataFrame, tokenize) -> DataFrame:
    """(sid, tokens): one row a string, for layouts that keep the set with the string."""
    return coll.select("sid", F.array_distinct(tokenize(F.col("s"))).alias("tokens"))
