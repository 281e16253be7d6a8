"""Short strings derived from the given tables: DataFrames (sid, s)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Pieces a document may have.
PIECES = 100_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def first_words(c: Column, n: int) -> Column:
    return F.lower(F.array_join(F.slice(F.filter(F.split(c, r"\s+"), lambda w: w != ""), 1, n), " "))


def phrases(spark: SparkSession, sf_dir: str, docs: Column | None = None) -> DataFrame:
    """The first three words of each piece of a document; sid = doc_id * PIECES + place. docs restricts the documents."""
    source = table(spark, sf_dir, "documents")
    pieces = (source if docs is None else source.where(docs)).select("doc_id", F.posexplode(F.split("text", r"[.\n|]+", -1)).alias("i", "piece"))
    return pieces.select((F.col("doc_id") * PIECES + F.col("i") + 1).alias("sid"), first_words(F.col("piece"), 3).alias("s")).where("s != ''")


def heads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("sid"), first_words(F.col("text"), 2).alias("s")).where("s != ''")


def listings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("sid"), F.lower(F.concat_ws(" ", "p_brand", "p_name", "p_type")).alias("s"))


def part_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("sid"), F.lower("p_name").alias("s"))


def urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("sid"), F.lower("url").alias("s"))


def titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    title = F.trim(F.regexp_extract("html", r"<title>([^<]*)</title>", 1))
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("sid"), F.lower(title).alias("s")).where("s != ''")


def cust_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("sid"), F.lower("c_name").alias("s"))


def benchmark_heads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("sid"), first_words(F.col("text"), 3).alias("s")).where("s != ''")


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "conversations")
    return df.select((F.col("conv_id") * 1000 + F.col("turn")).alias("sid"), first_words(F.col("text"), 3).alias("s")).where("s != ''")


# -- the update feed on phrases --



def base(coll: DataFrame) -> DataFrame:
    """What is there before the feed: all but the documents that it inserts."""
    return coll.where((F.expr(f"sid div {PIECES}") % 73) != 0)


def feed(coll: DataFrame) -> DataFrame:
    """(seq, op, sid, old_s, new_s): insertions, deletions and spelling changes of phrases.

    seq is the place in the order of sid, counted without gathering the feed in one task.
    """
    doc, piece = F.expr(f"sid div {PIECES}"), F.col("sid") % PIECES
    dropped = F.concat(F.substring("s", 1, 3), F.expr("substring(s, 5)"))
    op = F.when(doc % 73 == 0, "insert").when((doc % 73 == 1) & (piece % 12 == 0), "delete").when((doc % 73 == 2) & (piece % 12 == 0) & (F.length("s") >= 5), "modify")
    df = coll.select("sid", "s", op.alias("op")).where("op is not null")
    df = df.select(
        "op", "sid", F.when(F.col("op") != "insert", F.col("s")).alias("old_s"), F.when(F.col("op") == "insert", F.col("s")).when(F.col("op") == "modify", dropped).alias("new_s")
    )
    return numbered(df)


def fed_phrases(spark: SparkSession, sf_dir: str, most: int = 2) -> DataFrame:
    """Phrases of the documents that the feed may touch (most 0: insert): feed() of these is feed() of all phrases, and the other texts are not cut.

    A sid's document is doc_id where the document has fewer pieces than PIECES, so long texts, and ids below zero, stay in.
    """
    return phrases(spark, sf_dir, ((F.col("doc_id") % 73) <= most) | (F.length("text") >= PIECES - 1) | (F.col("doc_id") < 0))


def numbered(df: DataFrame, order: str = "sid", name: str = "seq") -> DataFrame:
    """df with its 1-based rank by order: counts by document first, then ranks inside each document."""
    part = F.expr(f"{order} div {PIECES}")
    counts = df.groupBy(part.alias("_p")).agg(F.count(F.lit(1)).alias("_c"))
    blocks = counts.withColumn("_b", F.expr("_p div 4096"))
    in_block = Window.partitionBy("_b").orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    starts = blocks.groupBy("_b").agg(F.sum("_c").alias("_bc"))
    # one row in 4096 documents with updates
    starts = starts.select("_b", F.coalesce(F.sum("_bc").over(Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_start"))
    offsets = blocks.withColumn("_in", F.coalesce(F.sum("_c").over(in_block), F.lit(0))).join(starts, "_b").select("_p", (F.col("_start") + F.col("_in")).alias("_before"))
    rank = F.row_number().over(Window.partitionBy("_p").orderBy(order))
    out = df.withColumn("_p", part).join(offsets, "_p").withColumn(name, (F.col("_before") + rank).cast("long"))
    return out.drop("_p", "_before").select(name, *df.columns)


def query_sample(inserted: DataFrame, k: int) -> DataFrame:
    """(qid, q): k of the strings, the first by the md5 of their sid."""
    return inserted.orderBy(F.md5(F.col("sid").cast("string")), "sid").limit(k).select(F.col("sid").alias("qid"), F.col("s").alias("q"))
