"""Bounded samples of labelled rows, and folds by id."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .staging import stage


def in_fold(n: int, r: int, id_col: str = "doc_id") -> Column:
    """crc32 of the id as text leaves r on division by n; false for rows without an id."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % n == r, F.lit(False))


#: Bytes of text that a sample brings to the driver at most; what is beyond is left out, the last by the hash of the id.
SAMPLE_BYTES = 256 << 20


def _bounded(met: DataFrame, rows: int, id_col: str) -> DataFrame:
    """At most `rows` rows and SAMPLE_BYTES of text of met, the first by the hashes of id and text. Rows that repeat both are one.

    Where an id has many texts met may be large, so it is staged; the driver sees hashes and sizes of `rows` of them.
    """
    met = stage(met.dropDuplicates([id_col, "text"]).withColumns({"_k": F.xxhash64(id_col), "_h": F.xxhash64("text")}))
    marks, total = [], 0
    for r in met.select("_k", "_h", F.octet_length(F.coalesce("text", F.lit(""))).alias("b")).orderBy("_k", "_h").limit(rows).collect():
        total += r.b
        if total > SAMPLE_BYTES and marks:
            break
        marks.append((r._k, r._h))
    marks = met.sparkSession.createDataFrame(marks, "_k long, _h long").distinct()
    return met.join(F.broadcast(marks), ["_k", "_h"]).drop("_k", "_h")


def sampled(docs: DataFrame, rows: int, id_col: str = "doc_id") -> DataFrame:
    """At most `rows` rows of docs (id, text and further columns), the first by a hash of the id, and at most SAMPLE_BYTES of text."""
    ids = docs.select(id_col).orderBy(F.xxhash64(id_col), id_col).limit(rows).distinct().withColumnRenamed(id_col, "_id")
    met = docs.join(F.broadcast(ids), docs[id_col].eqNullSafe(F.col("_id"))).drop("_id")
    return _bounded(met, rows, id_col)


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, rows: int, id_col: str = "doc_id") -> DataFrame:
    """(id, text, label): at most `rows` labelled documents, the first by a hash of the id, and at most SAMPLE_BYTES of text.

    Only ids are sorted; their number is the bound, so they may be broadcast.
    """
    known = labels.where(F.col(label).isNotNull()).groupBy(id_col).agg(F.max(label).cast("int").alias("_label"))
    ids = known.orderBy(F.xxhash64(id_col), id_col).limit(rows)
    met = docs.select(id_col, F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(ids), id_col)
    return _bounded(met, rows, id_col).select(id_col, "text", F.col("_label").alias("label"))
