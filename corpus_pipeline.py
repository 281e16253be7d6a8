"""From documents to a mixed, encoded training corpus, stage by stage.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept. All but the last
return the columns of documents. run() writes each stage's rows to the cluster's shared folder and
reads them back for the next.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strsim.llm import bpe, langid, mixing, setjoin, toxicity
from strsim.llm.sampling import in_fold
from strsim.llm.staging import drop, stage

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: Documents whose language is less sure than this are rejected.
MIN_LANGUAGE_SCORE = 0.02
#: Ids and text hashes of removed documents (16 bytes each) up to which they are broadcast; beyond, they are joined by shuffling.
BROADCAST_ROWS = 2_000_000


def identified(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Language ID: documents without a recognisable language go."""
    given = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = langid.fit(given.where(~in_fold(5, 0)).select("doc_id", "text", "lang"))
    found = langid.identify(docs, model, keep=COLUMNS)
    return found.where((F.col("lang_pred") != langid.UND) & (F.col("score") >= MIN_LANGUAGE_SCORE)).select(*COLUMNS)


def harmless(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Toxicity: documents scored 0.5 or more go."""
    given = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    lexicon = toxicity.fit(given, labels.where(~in_fold(5, 0)))
    return toxicity.measured(docs, lexicon, keep=COLUMNS).where("score < 0.5").select(*COLUMNS)


def distinct(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """N-gram Jaccard join: of each group of near duplicates the document with the least id stays.

    A document is an id with its text: rows that repeat both are one, and rows that share only the id are told apart. Documents
    without a word are groups of their own; a document without an id stays only where its group has none with one.
    """
    found = stage(setjoin.similarity_components(docs.select(F.col("doc_id").alias("id"), "text")))
    gone = stage(found.where(~F.col("stays")).select(F.col("id").alias("_id"), F.col("key").alias("_key")).distinct())
    again = stage(found.where("stays").groupBy(F.col("id").alias("_id"), F.col("key").alias("_key")).count().where("count > 1").select("_id", "_key"))
    drop(found)
    met = lambda t: docs["doc_id"].eqNullSafe(t["_id"]) & (F.xxhash64(docs["text"]) == t["_key"])
    small = lambda t: F.broadcast(t) if t.count() <= BROADCAST_ROWS else t
    kept = docs.join(small(gone), met(gone), "left_anti").select(*COLUMNS)
    if again.isEmpty():
        return kept
    again = small(again)
    repeated = kept["doc_id"].eqNullSafe(again["_id"]) & (F.xxhash64(kept["text"]) == again["_key"])
    return kept.join(again, repeated, "left_anti").unionByName(kept.join(again, repeated, "left_semi").dropDuplicates(["doc_id", "text"]))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Mixing: every document as often as its source's target asks."""
    return mixing.mix_documents(docs).select(*COLUMNS)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Byte-pair encoding: the token ids of every document of the mix."""
    out = bpe.encode_column(docs, bpe.load(bpe.tokenizer_path()), keep=("doc_id", "lang", "source"))
    return out.select("doc_id", "lang", "source", F.size("ids").cast("long").alias("n_tokens"), "ids", F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [
    ("language_id", identified),
    ("toxicity", harmless),
    ("near_duplicates", distinct),
    ("mixing", mixed),
    ("bpe", encoded),
]

#: Trained classifiers, an exact join of shingle sets and a tokenizer are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(*COLUMNS)
    for _, step in STAGES:
        before, docs = docs, stage(step(spark, docs, sf_dir))
        drop(before)
    return docs
