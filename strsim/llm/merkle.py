"""Merkle fingerprints of documents: a hash tree over sections and paragraphs, in SQL functions only.

A text is cut without loss into sections (before a blank line or a heading that starts with ``#``)
and each section into paragraphs (after each line feed). A section node is the SHA-256 of its
paragraph nodes, the root that of the section nodes, each level with its own prefix. So equal roots mean equal texts, and comparing two trees from the root down finds the
sections and paragraphs that an edit touched (:func:`differing`).

Below the paragraphs lie leaves: a paragraph is cut without loss into pieces of a few words, behind words that end in
certain letters or marks (so that a piece stays the same wherever it stands, whatever was put in before it) or after LEAF_CHARS
characters. A leaf node is a 64-bit hash of its piece, a paragraph node the SHA-256 of its leaf nodes and its text. The same
rule holds at all lengths. :func:`likeness` is 1 for equal roots, else the larger of two shares: paragraph nodes equal at their place over the
paragraphs of the longer tree, and twice the shared distinct leaf nodes over the distinct leaf nodes of both.

Nulls: a null text is empty, and the empty text has a tree of one empty paragraph. Rows without an id are kept; they have no place
in the order, and the document after them is empty. Repeated ids are ordered by text; rows that repeat both are told apart by
nothing and stand in any order. Very long texts are handled whole, in one row. An empty table gives an empty result. Further
columns are carried; a column with the name of one that is made here is replaced.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SECTION = r"(?=\n[ \t]*\n)|(?<=\n)(?=#)"
PARAGRAPH = r"(?<=\n)"
#: Behind a word that ends in one of these, a leaf ends.
LEAF_END = r"(?<=[aeount.,;:!?аеиоναος]\s)"
LEAF_CHARS = 48

#: Ids that share these high bits lie in one bucket of consecutive documents.
BUCKET_BITS = 8
#: Bits of a bucket number that one step of the search for the bucket before handles in a task.
LEVEL_BITS = 16
#: Rows of the table of bucket heads up to which it is broadcast (16 bytes each); beyond, it is joined by shuffling.
BROADCAST_ROWS = 2_000_000


_hex = lambda s: hashlib.sha256(s.encode()).hexdigest()
#: The root of the empty text: one section of one paragraph without a leaf.
EMPTY_ROOT = _hex("r:" + _hex("s:" + _hex("p::")))


def _node(level: str, parts: Column) -> Column:
    return F.sha2(F.concat(F.lit(level), F.array_join(parts, "")), 256)


def _leaves(paragraph: Column) -> Column:
    pieces = F.filter(F.split(paragraph, LEAF_END, -1), lambda x: x != "")
    long_ = lambda x: F.regexp_extract_all(x, F.lit(f"(?s).{{1,{LEAF_CHARS}}}"), F.lit(0))
    pieces = F.flatten(F.transform(pieces, lambda x: F.when(F.length(x) <= LEAF_CHARS, F.array(x)).otherwise(long_(x))))
    return F.transform(pieces, lambda x: F.xxhash64(x))


def tree(text: Column) -> Column:
    """array<struct<hash, paragraphs: array<struct<hash, leaves: array<long>>>>>."""
    children = lambda p: F.struct(p.alias("p"), _leaves(p).alias("leaves"))
    own = lambda c: F.sha2(F.concat(F.lit("p:"), F.array_join(F.transform(c["leaves"], lambda x: x.cast("string")), ","), F.lit(":"), c["p"]), 256)
    paragraph = lambda c: F.struct(own(c).alias("hash"), c["leaves"].alias("leaves"))
    paragraphs = lambda s: F.transform(F.transform(F.split(s, PARAGRAPH, -1), children), paragraph)
    section = lambda ps: F.struct(_node("s:", ps["hash"]).alias("hash"), ps.alias("paragraphs"))
    return F.transform(F.transform(F.split(text, SECTION, -1), paragraphs), section)


def root(sections: Column) -> Column:
    return _node("r:", sections["hash"])


def likeness(a: Column, b: Column) -> Column:
    """Of two structs (root, paragraphs, leaves)."""
    total = F.size(a["leaves"]) + F.size(b["leaves"])
    shared = 2.0 * F.size(F.array_intersect(a["leaves"], b["leaves"])) / F.greatest(total, F.lit(1))
    same = F.size(F.filter(F.zip_with(a["paragraphs"], b["paragraphs"], lambda x, y: x == y), lambda e: F.coalesce(e, F.lit(False))))
    placed = same / F.greatest(F.size(a["paragraphs"]), F.size(b["paragraphs"]))
    return F.when(a["root"] == b["root"], 1.0).otherwise(F.greatest(shared, placed))


def summary(sections: Column) -> Column:
    """What :func:`likeness` compares: struct<root, paragraphs: their nodes in order, leaves: the distinct ones>."""
    paragraphs = F.flatten(F.transform(sections, lambda s: s["paragraphs"]["hash"]))
    leaves = F.array_distinct(F.flatten(F.flatten(F.transform(sections, lambda s: s["paragraphs"]["leaves"]))))
    return F.struct(root(sections).alias("root"), paragraphs.alias("paragraphs"), leaves.alias("leaves"))


def differing(a: Column, b: Column) -> Column:
    """array<struct<section, paragraphs>>: where two trees part, by position (0-based).

    Only sections whose nodes differ are opened; a section that one side lacks differs in every paragraph.
    """
    pairs = F.filter(
        F.transform(F.arrays_zip(a.alias("a"), b.alias("b")), lambda z, i: F.struct(i.alias("section"), z["a"].alias("a"), z["b"].alias("b"))),
        lambda z: ~z["a"]["hash"].eqNullSafe(z["b"]["hash"]),
    )
    opened = lambda z: F.filter(
        F.transform(
            F.arrays_zip(z["a"]["paragraphs"]["hash"].alias("p"), z["b"]["paragraphs"]["hash"].alias("q")),
            lambda y, i: F.when(~y["p"].eqNullSafe(y["q"]), i),
        ),
        lambda i: i.isNotNull(),
    )
    whole = lambda z: F.sequence(F.lit(0), F.size(F.coalesce(z["a"]["paragraphs"], z["b"]["paragraphs"])) - 1)
    both = lambda z: z["a"].isNotNull() & z["b"].isNotNull()
    return F.transform(pairs, lambda z: F.struct(z["section"].alias("section"), F.when(both(z), opened(z)).otherwise(whole(z)).alias("paragraphs")))


def fingerprint(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with columns sections (the tree), root and leaves (the distinct ones)."""
    df = docs.withColumn("sections", tree(F.coalesce(docs[text], F.lit(""))))
    return df.withColumns({"root": root(F.col("sections")), "leaves": summary(F.col("sections"))["leaves"]})


def _before(keys: DataFrame, low: int, high: int) -> DataFrame:
    """(key, prev): for each distinct key the next smaller one, null for the least.

    Keys are split by their high bits; what a group's first key lacks, the groups one level up
    give. No task sees more than 2**LEVEL_BITS keys, however many there are and however they lie.
    """
    if (high - low) >> LEVEL_BITS == 0:
        return keys.select("key", F.lag("key").over(Window.partitionBy(F.lit(0)).orderBy("key")).alias("prev"))
    group = F.shiftright("key", LEVEL_BITS)
    within = Window.partitionBy("group").orderBy("key")
    own = keys.withColumn("group", group).select("key", "group", F.lag("key").over(within).alias("own"))
    groups = keys.groupBy(group.alias("group")).agg(F.max("key").alias("most"))
    up = _before(groups.select(F.col("group").alias("key")), low >> LEVEL_BITS, high >> LEVEL_BITS)
    up = up.join(groups.withColumnRenamed("group", "prev"), "prev").select(F.col("key").alias("group"), "most")
    firsts = own.where(F.col("own").isNull()).join(up, "group", "left").select("key", F.col("most").alias("prev"))
    return own.where(F.col("own").isNotNull()).select("key", F.col("own").alias("prev")).unionByName(firsts)


def with_next(docs: DataFrame, id_col: str = "doc_id", derive: tuple[Callable[[Column], Column], ...] = ()) -> DataFrame:
    """docs(id, text), null texts empty, with next_text: the text of the following document by id, after the last the first's.

    derive, functions applied to the text's column one after the other, are computed once for each document and come back as
    derived and next_derived (null where no document follows). Texts are shuffled once, by bucket of ids. The first document of each bucket is also
    sent to the bucket before it; which one that is comes from the ids alone.
    """

    def with_derived(df: DataFrame, text: str) -> DataFrame:
        # a column a step: what a step uses several times is not computed again
        df = df.withColumn("derived", F.col(text))
        for f in derive:
            df = df.withColumn("derived", f(F.col("derived")))
        return df

    ids = docs.select(F.col(id_col).cast("long").alias("id"))
    low, high = ids.agg(F.min("id"), F.max("id")).first()
    docs = docs.drop("next_text", "derived", "next_derived").withColumn("text", F.coalesce("text", F.lit("")))
    out = with_derived(docs.where(F.col(id_col).isNull()), "text").withColumn("next_text", F.lit(""))
    out = out.withColumn("next_derived", F.when(F.lit(False), F.col("derived")))
    if low is None:
        return out
    placed = docs.where(F.col(id_col).isNotNull()).select(F.struct(*docs.columns).alias("row"), F.col(id_col).cast("long").alias("id"))
    heads = ids.where("id is not null").groupBy(F.shiftright("id", BUCKET_BITS).alias("key")).agg(F.min("id").alias("head"))
    before = _before(heads.select("key"), low >> BUCKET_BITS, high >> BUCKET_BITS)
    sent = heads.join(before, "key").select("head", F.coalesce("prev", F.lit(high >> BUCKET_BITS)).alias("bucket"))
    if (high - low) >> BUCKET_BITS < BROADCAST_ROWS:
        sent = F.broadcast(sent)
    own = placed.select("row", "id", F.shiftright("id", BUCKET_BITS).alias("bucket"), F.lit(0).alias("extra"))
    extra = placed.join(sent, F.col("id") == F.col("head")).select("row", "id", "bucket", F.lit(1).alias("extra"))
    # what is derived comes behind the shuffle, so that it is not shuffled itself
    met = with_derived(own.unionByName(extra).repartition("bucket").withColumn("t", F.col("row.text")), "t")
    order = Window.partitionBy("bucket").orderBy("extra", "id", "t")
    met = met.withColumns({"next_text": F.lead("t").over(order), "next_derived": F.lead("derived").over(order)}).where("extra = 0")
    return met.select("row.*", "derived", F.coalesce("next_text", F.lit("")).alias("next_text"), "next_derived").unionByName(out)


def op3_merkle(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    whole = lambda t: F.struct(t.alias("tree"), summary(t).alias("summary"))
    df = with_next(docs, derive=(tree, whole)).withColumn("n_chars", F.length("text").cast("long"))
    half = F.shiftright("n_chars", 1).cast("int")
    df = df.withColumn("edited", F.concat(F.substr("text", F.lit(1), F.col("n_chars").cast("int") - half), F.substr("next_text", F.lit(1), half)))
    df = df.withColumn("edited_tree", tree(F.col("edited"))).withColumn("edited_summary", summary(F.col("edited_tree")))
    own, after = F.col("derived.summary"), F.col("next_derived.summary")
    return df.select(
        "doc_id",
        "n_chars",
        F.sha2("edited", 256).alias("edited_sha256"),
        own["root"].alias("fingerprint"),
        F.col("edited_summary.root").alias("edited_fingerprint"),
        likeness(own, F.col("edited_summary")).alias("near_edited"),
        F.coalesce(likeness(own, after), F.when(own["root"] == EMPTY_ROOT, 1.0).otherwise(0.0)).alias("near_next"),
        F.size(differing(F.col("derived.tree"), F.col("edited_tree"))).cast("long").alias("sections_touched"),
    )
