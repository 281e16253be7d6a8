"""Mixing sources to target weights: capped water-filling and a seeded draw of repetitions.

Every source gets a share of all words in proportion to its weight, but never more than
``max_epochs`` times its own words; what a capped source leaves over is shared by weight among
the others until no source is above its cap. A document is then taken whole ``floor(target /
source_size)`` times, and the remaining fraction of an epoch is filled with whole documents in
the order of a seeded hash of id and text until the quota of words is met, so the words taken miss the target by
at most half of one document a source. Rows that repeat id and text are documents of their own: of such equals as many
are drawn as the quota holds.

Nulls: a null text has size 0, a null source is a source of its own that sorts last, a null id is like any other. Documents
without words are taken 0 words. Ties in the hash are equals. An empty table gives an empty result. Very long texts are
counted whole. Extra columns are carried by :func:`mix_documents`, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .staging import drop, stage

WEIGHT_CYCLE = (5, 2, 1)
MAX_EPOCHS = 3
SEED = 17
WORD = r"[^\x20\x09-\x0D]+"
#: Hex digits of the hash that number the buckets of a source: only one bucket of each is ordered row by row.
BUCKET_DIGITS = 3
#: Rows (of some 100 bytes) up to which the plan of the sources and the edge (one document in 4096) are broadcast; beyond, they are joined by shuffling.
BROADCAST_ROWS = 200_000
#: Sources up to which the driver fills; beyond, it is done in DataFrames.
DRIVER_SOURCES = 100_000
PLAN = "source string, source_size long, target double, whole int, quota double"


def _small(df: DataFrame) -> DataFrame:
    """df with a broadcast hint if it is counted to be small. df is a staged table."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


def water_fill(sizes: list[int], weights: list[int], max_epochs: int = MAX_EPOCHS) -> list[tuple[int, int]]:
    """Targets as exact fractions (numerator, denominator), in the order of the sources."""
    rest, weight = sum(sizes), sum(weights)
    open_ = list(range(len(sizes)))
    out: list[tuple[int, int]] = [(0, 1)] * len(sizes)
    while open_:
        over = [i for i in open_ if rest * weights[i] > max_epochs * sizes[i] * weight]
        if not over:
            break
        for i in over:
            out[i] = (max_epochs * sizes[i], 1)
        rest -= sum(max_epochs * sizes[i] for i in over)
        weight -= sum(weights[i] for i in over)
        full = set(over)
        open_ = [i for i in open_ if i not in full]
    for i in open_:
        out[i] = (rest * weights[i], weight)
    return out


def plan_sources(sizes: DataFrame, cycle=WEIGHT_CYCLE, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """One row a source: its size, target, whole epochs and the words of the fractional one.

    sizes is a staged table (source, source_size), one row a source; at most DRIVER_SOURCES of them reach the driver.
    """
    spark = sizes.sparkSession
    rows = sizes.limit(DRIVER_SOURCES + 1).collect()
    if len(rows) > DRIVER_SOURCES:
        return plan_many_sources(sizes, cycle, max_epochs)
    rows = sorted(((r[0], int(r[1])) for r in rows), key=lambda r: (r[0] is None, r[0] or ""))
    weights = [cycle[i % len(cycle)] for i in range(len(rows))]
    plan = []
    for (source, size), (num, den) in zip(rows, water_fill([s for _, s in rows], weights, max_epochs), strict=True):
        whole = num // (den * size) if size else 0
        plan.append((source, size, num / den, int(whole), (num - whole * size * den) / den))
    return spark.createDataFrame(plan, PLAN)


def plan_many_sources(sizes: DataFrame, cycle=WEIGHT_CYCLE, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """As :func:`plan_sources`, for sources too many for the driver: ranked by a distributed sort, filled round by round."""
    mono = F.monotonically_increasing_id()
    ranked = stage(sizes.orderBy(F.col("source").isNull(), "source").select("source", F.col("source_size").cast("decimal(38,0)").alias("s"), F.shiftright(mono, 33).alias("part"), mono.bitwiseAND(F.lit((1 << 33) - 1)).alias("place")))
    before, offsets = 0, []
    for part, count in sorted(tuple(r) for r in ranked.groupBy("part").count().collect()):  # one row a partition of the sort
        offsets.append((part, before))
        before += count
    weights = F.element_at(F.array(*[F.lit(w) for w in cycle]), (F.pmod(F.col("place") + F.col("before"), F.lit(len(cycle))) + 1).cast("int"))
    ranked = ranked.join(F.broadcast(sizes.sparkSession.createDataFrame(offsets, "part long, before long")), "part").withColumn("w", weights.cast("decimal(38,0)"))
    ranked = stage(ranked.select("source", "s", "w"))
    first = ranked.agg(F.sum("s"), F.sum("w")).first()
    total, all_weights = int(first[0] or 0), int(first[1] or 0)
    rest, weight = total, all_weights
    number = lambda x: F.lit(str(x)).cast("decimal(38,0)")
    while True:
        # what is over at this level; the rest can only grow, so nothing that was over comes back
        over = F.col("w") * number(rest) > F.col("s") * number(max_epochs) * number(weight)
        taken = ranked.where(over).agg(F.sum("s"), F.sum("w")).first()
        to = total - max_epochs * int(taken[0] or 0), all_weights - int(taken[1] or 0)
        if to == (rest, weight):
            break
        rest, weight = to
    s, w = F.col("s").cast("double"), F.col("w").cast("double")
    target = F.when(over, max_epochs * s).otherwise(w * float(rest) / float(max(weight, 1)))
    out = ranked.select("source", F.col("s").cast("long").alias("source_size"), target.alias("target"))
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size") + 1e-12)).otherwise(0).cast("int")
    return out.withColumn("whole", whole).withColumn("quota", F.greatest(F.col("target") - F.col("whole") * F.col("source_size"), F.lit(0.0)))


def sampling_key(id_col: Column, text: Column, seed: int) -> Column:
    """Equal only for rows that repeat id and text."""
    return F.md5(F.concat_ws(":", F.coalesce(id_col.cast("string"), F.lit("")), F.md5(F.coalesce(text, F.lit(""))), F.lit(str(seed))))


def schedule(sized: DataFrame, max_epochs: int = MAX_EPOCHS) -> tuple[DataFrame, DataFrame]:
    """(plan, edge) of staged rows (id, source, size, key), both staged.

    plan has one row a source (p_source, source_size, target, whole, quota, b): documents in buckets
    below b are in its fractional epoch. edge has the keys in bucket b (e_source, e_key, drawn, equals): of so many equals so many are in it too.
    """
    sources = stage(sized.groupBy("source").agg(F.sum("size").alias("source_size")))
    plan = stage(plan_sources(sources, max_epochs=max_epochs).withColumnRenamed("source", "p_source"))
    bucket = F.substring("key", 1, BUCKET_DIGITS)
    before = Window.partitionBy("b_source").orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    marks = (
        sized.groupBy(F.col("source").alias("b_source"), bucket.alias("b"))
        .agg(F.sum("size").alias("bucket_size"))
        .withColumn("words_before", F.coalesce(F.sum("bucket_size").over(before), F.lit(0)))
        .join(_small(plan).select("p_source", "quota"), F.col("b_source").eqNullSafe(F.col("p_source")))
        .where((F.col("words_before") <= F.col("quota")) & (F.col("quota") < F.col("words_before") + F.col("bucket_size")))
        .select("b_source", "b", "words_before")
    )
    drawn_up = stage(plan.join(marks, F.col("p_source").eqNullSafe(F.col("b_source")), "left").drop("b_source"))
    drop(sources, plan)
    plan = drawn_up
    running = Window.partitionBy("e_source").orderBy("e_key").rowsBetween(Window.unboundedPreceding, -1)
    keys = sized.where("size > 0").join(_small(plan), F.col("source").eqNullSafe(F.col("p_source"))).where(bucket == F.col("b"))
    # equals are one row here, however many they are
    keys = keys.groupBy(F.col("source").alias("e_source"), F.col("key").alias("e_key"), "size", "quota", "words_before").agg(F.count(F.lit(1)).alias("equals"))
    cum = F.coalesce(F.sum(F.col("size") * F.col("equals")).over(running), F.lit(0)) + F.col("words_before")
    fits = F.floor((F.col("quota") - cum - F.col("size") / 2) / F.col("size")) + 1
    drawn = F.when(F.col("quota") > 0, F.least(F.greatest(fits, F.lit(0)), F.col("equals"))).otherwise(0).cast("long")
    return plan, stage(keys.withColumn("drawn", drawn).select("e_source", "e_key", "drawn", "equals"))


def with_epochs(df: DataFrame, plan: DataFrame, edge: DataFrame, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """df (source, key, ...) with source_size, target and epochs. No row of df is shuffled while plan and edge are small, but for
    the equals (one group a source) of which some are drawn and some not."""
    bucket = F.substring("key", 1, BUCKET_DIGITS)
    some = F.col("drawn") < F.col("equals")
    split = not edge.where((F.col("drawn") > 0) & some).isEmpty()
    met = df.join(_small(plan), F.col("source").eqNullSafe(F.col("p_source")))
    met = met.join(_small(edge), F.col("source").eqNullSafe(F.col("e_source")) & (F.col("key") == F.col("e_key")), "left")
    inside = (F.col("quota") > 0) & (F.col("b").isNull() | (bucket < F.col("b")))
    first = met.withColumn("extra", F.coalesce((F.col("drawn") > 0).cast("int"), inside.cast("int")))
    if split:
        torn = F.coalesce((F.col("drawn") > 0) & some, F.lit(False))
        rank = F.row_number().over(Window.partitionBy("e_source", "e_key").orderBy("key"))
        first = first.where(~torn).unionByName(met.where(torn).withColumn("extra", (rank <= F.col("drawn")).cast("int")))
    out = first.withColumn("epochs", F.least(F.col("whole") + F.col("extra"), F.lit(max_epochs)))
    return out.drop("p_source", "whole", "quota", "b", "words_before", "e_source", "e_key", "drawn", "equals", "extra")


def sizes(docs: DataFrame, id_col: str = "doc_id", seed: int = SEED) -> DataFrame:
    return stage(docs.select(F.col(id_col).alias("id"), "source", word_count(F.col("text")).alias("size"), sampling_key(F.col(id_col), F.col("text"), seed).alias("key")))


def draw(docs: DataFrame, id_col: str = "doc_id", seed: int = SEED) -> DataFrame:
    """(id, source, size, key, source_size, target, epochs): how often the mix takes each document."""
    sized = sizes(docs, id_col, seed)
    return with_epochs(sized, *schedule(sized))


def mix_documents(docs: DataFrame, id_col: str = "doc_id", seed: int = SEED) -> DataFrame:
    """The mix itself: every document as many times as it is drawn, with the columns of docs."""
    sized = sizes(docs, id_col, seed)
    plan, edge = schedule(sized)
    drop(sized)
    row = F.struct(*docs.columns).alias("row")
    out = with_epochs(docs.select(row, docs["source"].alias("source"), sampling_key(docs[id_col], docs["text"], seed).alias("key")), plan, edge)
    copies = F.explode(F.array_repeat(F.lit(0), F.col("epochs"))).alias("copy")
    return out.where("epochs > 0").select("row", copies).select("row.*")


def op7_mixing(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text")
    return draw(docs).select(F.col("id").alias("doc_id"), "size", "source_size", "target", (F.col("size") * F.col("epochs")).alias("taken"))


OP7_SQL = f"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size,
         md5(coalesce(doc_id::VARCHAR, '') || ':' || md5(coalesce(text, '')) || ':{SEED}') AS k
  FROM documents),
s AS (SELECT source, sum(size)::HUGEINT AS sz FROM d GROUP BY source),
w AS (SELECT source, sz, CASE (row_number() OVER (ORDER BY source COLLATE "binary" NULLS LAST) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w FROM s),
o AS (
  SELECT *, (SELECT sum(sz) FROM s) - {MAX_EPOCHS} * coalesce(sum(sz) OVER (ORDER BY sz::DOUBLE / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS rest,
         sum(w) OVER (ORDER BY sz::DOUBLE / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS wrest
  FROM w),
c AS (SELECT *, rest * w > {MAX_EPOCHS} * sz * wrest AS capped FROM o),
t AS (
  SELECT source, sz,
         CASE WHEN capped THEN ({MAX_EPOCHS} * sz)::DOUBLE
              ELSE ((SELECT sum(sz) FROM s) - {MAX_EPOCHS} * (SELECT coalesce(sum(sz), 0) FROM c WHERE capped)) * w
                   / (SELECT sum(w) FROM c WHERE NOT capped)::DOUBLE END AS target
  FROM c),
p AS (
  SELECT doc_id, size, sz::BIGINT AS source_size, target, CASE WHEN sz > 0 THEN floor(target / sz) ELSE 0 END AS whole,
         coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY k, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS cum
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
       (size * (whole + CASE WHEN target - whole * source_size > 0 AND cum + size / 2 <= target - whole * source_size THEN 1 ELSE 0 END))::BIGINT AS taken
FROM p"""
