"""Similarity join of documents by the Jaccard coefficient of their word shingles.

1. Every text becomes its set of shingles (64-bit hashes). Equal sets are one class; all that follows is
   between classes, so copies are never expanded. A class is known by a 64-bit digest; a second one tells
   apart sets that share it by chance, which then get numbers of their own.
2. PartEnum signatures (:func:`~strsim.llm.shingles.signatures`): linked classes always share one.
   They are shuffled by value and read as sorted runs. Signatures that a sample shows to be very common are
   dealt by value and class instead, so that none is gathered in one task.
3. A run of up to ``COLD_RUN`` classes gives its pairs. A longer one (a passage that many share, or a
   large group of near copies) is dealt in blocks; inside a block all pairs are tested by numpy on
   parity sketches, whose distance never exceeds that of the sets, and only each class's nearest
   possible partners leave.
4. Pairs that sizes and sketches allow are verified on the whole texts; verified links are contracted
   to components.
5. Long runs that hold several components are gone through once more: what is not in a run's largest
   component is compared with all of the run, and every possible pair between different components is verified.
   So no link is lost, while pairs within a component, which are most of the pairs of a
   group of near copies, are never made, and the work grows with the run times what its largest component lacks.

Nulls: a null text is empty and links with nothing. Repeated rows are copies of each other; rows that share an id but
not the text are documents of their own. Rows without an id are kept and never give a component its number while a
row with an id is in it. Very long texts are sets like others, in a block of their own. Ties: the least id names a
component. An empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.shipping import ship
from .blocks import blocks, tidy
from .components import components
from .shingles import digests, intersection, matrix, shingle_sets, signatures, sketches
from .staging import drop, stage

PERCENT = 80
COLD_RUN = 8
#: Classes of a long run that one task compares with as many others.
BLOCK_CLASSES = 1024
#: Rows (of 24 bytes at most) up to which a table of classes is broadcast; beyond, it is joined by shuffling.
BROADCAST_ROWS = 1_000_000
#: One distinct text in so many shows which signatures are common: those that SAMPLED_RUN of them hold. It decides how a run is dealt, not what is found.
SAMPLE_SHARE, SAMPLED_RUN = 64, 8
#: Portions in which the classes of a common signature are shuffled.
PORTIONS = 1024
#: Sets that may share their class's digest by chance (some 70 are expected among 5e10 texts).
CLASH_ROWS = 100_000
SECOND_SALT = 0x8BB84B93962EACC9

Renamed = dict[tuple[int, int], int]


def _small(df: DataFrame) -> DataFrame:
    """df with a broadcast hint if it is counted to be small. df is a staged table."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def class_ids(cuts: np.ndarray, h: np.ndarray, renamed: Renamed) -> np.ndarray:
    d = digests(cuts, h).view(np.int64)
    if renamed:
        check = digests(cuts, h, SECOND_SALT).view(np.int64)
        for i in np.flatnonzero(np.isin(d, [k[0] for k in renamed])):
            d[i] = renamed.get((int(d[i]), int(check[i])), d[i])
    return d


def class_table(docs: DataFrame) -> DataFrame:
    """(id, key, n, cls, second, sketch) of docs (id, text): a hash of the text, set size, class (null for the empty set), its second digest, parity sketch."""
    ship(docs.sparkSession)

    @tidy
    def run(batches):
        for b in blocks(batches):
            cuts, h = shingle_sets(b)
            n = np.diff(cuts)
            two = [pa.array(digests(cuts, h, *salt).view(np.int64), mask=n == 0) for salt in ((), (SECOND_SALT,))]
            cols = [b.rows.column(0), b.rows.column(1), pa.array(n, pa.int64()), *two, pa.array(sketches(cuts, h), pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, names=["id", "key", "n", "cls", "second", "sketch"])

    kind = docs.schema["id"].dataType.simpleString()
    return docs.select("id", F.xxhash64("text").alias("key"), "text").mapInArrow(run, f"id {kind}, key long, n long, cls long, second long, sketch binary")


def told_apart(rows: DataFrame) -> tuple[DataFrame, Renamed]:
    """rows in which classes with one digest but different second ones have numbers of their own, and which these are. rows is a staged table."""
    clash = rows.where("cls is not null").groupBy("cls").agg(F.min("second").alias("least"), F.max("second").alias("most")).where("least != most").limit(CLASH_ROWS).select("cls", "least")
    clash = clash.sparkSession.createDataFrame(clash.collect(), clash.schema)  # at most CLASH_ROWS
    strays = rows.join(F.broadcast(clash), "cls").where("second != least").select("cls", "second").distinct().limit(CLASH_ROWS + 1).collect()
    if len(strays) > CLASH_ROWS:
        raise ValueError("more sets share digests than chance explains")
    if not strays:
        return rows, {}
    new = rows.sparkSession.createDataFrame([(*r,) for r in strays], "cls long, second long").withColumn("new", F.xxhash64("cls", "second"))
    renamed = {(r.cls, r.second): r.new for r in new.collect()}
    out = rows.join(F.broadcast(new), ["cls", "second"], "left")
    return out.select("id", "key", "n", F.coalesce("new", "cls").alias("cls"), "sketch"), renamed


def signature_rows(docs: DataFrame, percent: int, renamed: Renamed | None = None) -> DataFrame:
    """(sig, cls), each once a batch."""
    ship(docs.sparkSession)
    renamed = renamed or {}

    @tidy
    def run(batches):
        for b in blocks(batches, limit=2 << 20):
            cuts, h = shingle_sets(b)
            d = class_ids(cuts, h, renamed)
            _, once = np.unique(d, return_index=True)
            row, sig = signatures(cuts, h, percent)
            keep = np.zeros(b.n, dtype=bool)
            keep[once] = True
            keep = keep[row]
            yield pa.RecordBatch.from_arrays([pa.array(sig[keep].view(np.int64)), pa.array(d[row[keep]])], names=["sig", "cls"])

    return docs.select("text").mapInArrow(run, "sig long, cls long")


def common_signatures(docs: DataFrame, percent: int) -> DataFrame:
    """(sig): the most common signatures, at most BROADCAST_ROWS, as a sample of the texts shows them."""
    sample = docs.where(F.pmod(F.xxhash64("text"), F.lit(SAMPLE_SHARE)) == 0)
    counts = signature_rows(sample, percent).groupBy("sig").count().where(F.col("count") >= SAMPLED_RUN)
    return counts.orderBy(F.desc("count"), "sig").limit(BROADCAST_ROWS).select("sig")


def _runs(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[list[np.ndarray]]:
    """Columns of sorted batches, cut so that no run of equal keys (the first columns) is torn."""
    kept: list[list[np.ndarray]] = []
    for b in batches:
        if not b.num_rows:
            continue
        cols = [c.to_numpy(zero_copy_only=False) for c in b.columns]
        same = np.ones(b.num_rows, dtype=bool)
        for c in cols[:keys]:
            same &= c == c[-1]
        tail = b.num_rows - int(np.argmin(same[::-1])) if not same.all() else 0
        if tail == 0 and kept and all(k[-1] == c[0] for k, c in zip(kept[-1][:keys], cols[:keys], strict=True)):
            kept.append(cols)
            continue
        if tail == 0:
            if kept:
                yield [np.concatenate(x) for x in zip(*kept, strict=True)]
            kept = [cols]
            continue
        kept.append([c[:tail] for c in cols])
        yield [np.concatenate(x) for x in zip(*kept, strict=True)]
        kept = [[c[tail:] for c in cols]]
    if kept:
        yield [np.concatenate(x) for x in zip(*kept, strict=True)]


def _starts(*cols: np.ndarray) -> np.ndarray:
    new = np.ones(len(cols[0]), dtype=bool)
    new[1:] = False
    for c in cols:
        new[1:] |= c[1:] != c[:-1]
    return np.flatnonzero(new)


def candidates(sigs: DataFrame, common: DataFrame) -> DataFrame:
    """(hot, x, y): pairs of classes (x, y) from short runs, or rows (signature x, class y) of long ones.

    common (sig) is a staged table of bounded size.
    """

    @tidy
    def run(batches):
        for sig, cls, known in _runs(batches, 1):
            once = np.ones(len(sig), dtype=bool)
            once[1:] = (sig[1:] != sig[:-1]) | (cls[1:] != cls[:-1])
            sig, cls, known = sig[once], cls[once], known[once].astype(bool)
            at = _starts(sig)
            size = np.diff(np.append(at, len(sig)))
            long_ = np.repeat(size > COLD_RUN, size) | known
            out: list[np.ndarray] = []
            for gap in range(1, COLD_RUN):
                # within a run, each class with the one `gap` places on
                i = np.flatnonzero(np.repeat(size > gap, size) & ~long_)
                i = i[i + gap < len(sig)]
                i = i[sig[i] == sig[i + gap]]
                out.append(np.stack([cls[i], cls[i + gap]], axis=1))
            pairs = np.unique(np.concatenate(out), axis=0)
            hot = np.concatenate([np.zeros(len(pairs), dtype=bool), np.ones(int(long_.sum()), dtype=bool)])
            yield pa.RecordBatch.from_arrays([pa.array(hot), pa.array(np.concatenate([pairs[:, 0], sig[long_]])), pa.array(np.concatenate([pairs[:, 1], cls[long_]]))], names=["hot", "x", "y"])

    marked = sigs.join(F.broadcast(common.withColumn("known", F.lit(True))), "sig", "left").select("sig", "cls", F.coalesce("known", F.lit(False)).alias("known"))
    portion = F.when(F.col("known"), F.pmod("cls", F.lit(PORTIONS))).otherwise(0)
    return marked.repartition("sig", portion).sortWithinPartitions("sig", "cls").mapInArrow(run, "hot boolean, x long, y long")


def _block(parts: Column | str) -> Column:
    """In which block of its run a class lies: for each signature another one."""
    return F.pmod(F.xxhash64("cls", "sig"), F.col(parts) if isinstance(parts, str) else parts).cast("int")


def dealt_runs(runs: DataFrame, sizes: DataFrame) -> DataFrame:
    """(sig, left, right, side, cls): each class of the long runs once, in its block."""
    return runs.join(sizes, "sig").select("sig", _block("parts").alias("left"), F.lit(0).alias("right"), F.lit(False).alias("side"), "cls")


def dealt_across(runs: DataFrame, sizes: DataFrame, labels: DataFrame) -> DataFrame:
    """(sig, left, right, side, cls, label): what is not in a run's largest component against all of the run, in pairs of blocks.

    Runs within one component are left out. runs, sizes and labels are staged tables.
    """
    own = F.coalesce("label", "cls").alias("label")
    marked = runs.join(_small(labels), runs["cls"] == labels["node"], "left").select("sig", "cls", own)
    tally = marked.groupBy("sig", "label").count().groupBy("sig")
    tally = tally.agg(F.max_by("label", F.struct("count", "label")).alias("main"), F.sum("count").alias("total"), F.max("count").alias("most")).where("total > most")
    tally = stage(tally.select("sig", "main", F.ceil((F.col("total") - F.col("most")) / BLOCK_CLASSES).cast("int").alias("minor")).join(sizes, "sig"))
    met = marked.join(_small(tally), "sig")
    whole = met.withColumn("right", F.explode(F.sequence(F.lit(0), F.col("minor") - 1))).select("sig", _block("parts").alias("left"), "right", F.lit(False).alias("side"), "cls", "label")
    rest = met.where("label != main").withColumn("left", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).select("sig", "left", _block("minor").alias("right"), F.lit(True).alias("side"), "cls", "label")
    return whole.unionByName(rest)


def possible(n: np.ndarray, sketch: np.ndarray, i: np.ndarray, j: np.ndarray, percent: int) -> np.ndarray:
    """Distances of sketches (rows i against rows j), -1 where sizes or sketches forbid a link."""
    width = np.fromiter(map(len, sketch), dtype=np.int64, count=len(sketch))
    out = np.full((len(i), len(j)), -1, dtype=np.int32)
    for wi in np.unique(width[i]):
        for wj in np.unique(width[j]):
            if max(wi, wj) > 2 * min(wi, wj):
                continue  # so far apart in size that nothing links
            x, y = np.flatnonzero(width[i] == wi), np.flatnonzero(width[j] == wj)
            a, b = matrix(sketch[i[x]], min(wi, wj)), matrix(sketch[j[y]], min(wi, wj))
            d = np.zeros((len(x), len(y)), dtype=np.int32)
            for k in range(a.shape[1]):
                d += np.bitwise_count(a[:, k][:, None] ^ b[:, k][None, :])
            p, q = n[i[x]][:, None], n[j[y]][None, :]
            ok = (np.minimum(p, q) * 100 >= np.maximum(p, q) * percent) & (d * (100 + percent) <= (p + q) * (100 - percent))
            out[np.ix_(x, y)] = np.where(ok, d, -1)
    return out


def compared(rows: DataFrame, percent: int, across: bool) -> DataFrame:
    """(a, b) from dealt runs: each class's nearest possible partners in its block, or all across components of one side with the other.

    rows has (sig, left, right, side, cls, n, sketch), and label if across.
    """

    def pairs(cls, n, sketch, side, label) -> Iterator[np.ndarray]:
        i_all = np.flatnonzero(~side)
        j_all = np.flatnonzero(side) if across else i_all
        for s in range(0, len(i_all), 256):
            i = i_all[s : s + 256]
            d = possible(n, sketch, i, j_all, percent)
            d[cls[i][:, None] == cls[j_all][None, :]] = -1
            if across:
                d[label[i][:, None] == label[j_all][None, :]] = -1
                x, y = np.nonzero(d >= 0)
            else:
                far = np.where(d < 0, np.iinfo(np.int32).max, d)
                near = far.argmin(axis=1)
                keep = far[np.arange(len(i)), near] < np.iinfo(np.int32).max
                x, y = np.flatnonzero(keep), near[keep]
                # and the nearest of those before it, so that one group does not fall into pairs
                far[i[:, None] <= j_all[None, :]] = np.iinfo(np.int32).max
                near = far.argmin(axis=1)
                keep = far[np.arange(len(i)), near] < np.iinfo(np.int32).max
                x, y = np.append(x, np.flatnonzero(keep)), np.append(y, near[keep])
            if len(x):
                a, b = cls[i[x]], cls[j_all[y]]
                yield np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1)

    @tidy
    def run(batches):
        for cols in _runs(batches, 3):
            sig, left, right, side, cls, n, sketch = cols[:7]
            label = cols[7] if across else None
            at = np.append(_starts(sig, left, right), len(sig))
            found = [p for s, e in zip(at[:-1], at[1:], strict=True) for p in pairs(cls[s:e], n[s:e], sketch[s:e], side[s:e].astype(bool), label[s:e] if across else None)]
            if found:
                p = np.unique(np.concatenate(found), axis=0)
                yield pa.RecordBatch.from_arrays([pa.array(p[:, 0]), pa.array(p[:, 1])], names=["a", "b"])

    cols = ["sig", "left", "right", "side", "cls", "n", "sketch"] + ["label"] * across
    return rows.select(*cols).repartition("sig", "left", "right").sortWithinPartitions("sig", "left", "right", "cls").mapInArrow(run, "a long, b long")


def allowed(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) that set sizes and sketches allow."""
    side = lambda s: classes.select(F.col("cls").alias(s), F.col("n").alias(f"n_{s}"), F.col("sketch").alias(f"sketch_{s}"))
    near = lambda x, y: F.least(x, y) * 100 >= F.greatest(x, y) * percent
    met = pairs.join(classes.select(F.col("cls").alias("b"), F.col("n").alias("n_b")), "b").join(side("a"), "a").where(near("n_a", "n_b"))
    met = met.select("a", "b", "n_a", "sketch_a").join(side("b"), "b").select("a", "b", "n_a", "n_b", "sketch_a", "sketch_b")

    @tidy
    def run(batches):
        for batch in batches:
            a, b, n_a, n_b, s_a, s_b = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            wide = np.fromiter(map(len, s_a), np.int64, len(a)) * (1 << 32) + np.fromiter(map(len, s_b), np.int64, len(a))
            keep = np.zeros(len(a), dtype=bool)
            for w in np.unique(wide):
                at = np.flatnonzero(wide == w)
                least = int(min(w >> 32, w & 0xFFFFFFFF))
                d = np.bitwise_count(matrix(s_a[at], least) ^ matrix(s_b[at], least)).sum(axis=1, dtype=np.int64)
                keep[at] = d * (100 + percent) <= (n_a[at] + n_b[at]) * (100 - percent)
            yield pa.RecordBatch.from_arrays([pa.array(a[keep]), pa.array(b[keep])], names=["a", "b"])

    return met.mapInArrow(run, "a long, b long")


def verified(pairs: DataFrame, classes: DataFrame, docs: DataFrame, percent: int) -> DataFrame:
    """(a, b), staged: the pairs whose texts are that similar. pairs and classes are staged tables."""
    ship(docs.sparkSession)
    needed = stage(pairs.select(F.explode(F.array("a", "b")).alias("cls")).distinct().join(classes.select("cls", "head", "key"), "cls"))
    # by id and text, as rows that share an id may differ; a row without an id is found by its text
    wanted = docs["id"].eqNullSafe(needed["head"]) & (F.xxhash64(docs["text"]) == needed["key"])
    texts = stage(docs.join(_small(needed), wanted).select("cls", "text").dropDuplicates(["cls"]))
    side = lambda s: texts.select(F.col("cls").alias(s), F.col("text").alias(f"text_{s}"))

    @tidy
    def run(batches):
        for batch in batches:
            sets: list[dict[int, np.ndarray]] = []
            for s in "ab":
                ids = batch.column(batch.schema.get_field_index(s)).to_numpy()
                got: dict[int, np.ndarray] = {}
                _, once = np.unique(ids, return_index=True)
                part = batch.select([s, f"text_{s}"]).take(pa.array(once))
                for b in blocks([part], f"text_{s}"):
                    cuts, h = shingle_sets(b)
                    for k, c in enumerate(b.rows.column(0).to_pylist()):
                        got[c] = h[cuts[k] : cuts[k + 1]]
                sets.append(got)
            a, b = (batch.column(batch.schema.get_field_index(s)).to_pylist() for s in "ab")
            keep = []
            for x, y in zip(a, b, strict=True):
                p, q = sets[0][x], sets[1][y]
                o = intersection(p, q)
                keep.append(100 * o >= percent * (len(p) + len(q) - o))
            m = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()).filter(m), pa.array(b, pa.int64()).filter(m)], names=["a", "b"])

    out = stage(pairs.select("a", "b").join(side("a"), "a").join(side("b"), "b").mapInArrow(run, "a long, b long"))
    drop(needed, texts)
    return out


def similarity_classes(docs: DataFrame, percent: int = PERCENT) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows, classes, links) of docs (id, text).

    rows (id, key, n, cls), classes (cls, head, key, copies, n, label): least id with its text's hash, number of rows, set size and
    component, links (a, b): verified links between classes that hold the components together.
    """
    if not 50 < percent <= 100:
        raise ValueError("percent must be over 50 and at most 100")
    docs = docs.select("id", "text")
    rows, renamed = told_apart(stage(class_table(docs)))
    least = F.min(F.struct(F.col("id").isNull().alias("none"), "id", "key"))
    first = rows.where("cls is not null").groupBy("cls").agg(least.alias("least"), F.count(F.lit(1)).alias("copies"), F.first("n").alias("n"), F.first("sketch").alias("sketch"))
    first = first.select("cls", F.col("least.id").alias("head"), F.col("least.key").alias("key"), "copies", "n", "sketch")
    common = stage(common_signatures(docs, percent))
    found = stage(candidates(signature_rows(docs, percent, renamed), common))
    runs = found.where("hot").select(F.col("x").alias("sig"), F.col("y").alias("cls"))
    members = found.where("not hot").select(F.explode(F.array("x", "y")).alias("cls")).unionByName(runs.select("cls")).distinct()
    # classes that share a signature with another, the only ones that may link
    classes = stage(first.join(members, "cls", "left_semi"))
    brief = classes.select("cls", "n", "sketch")
    pairs = found.where("not hot").select(F.col("x").alias("a"), F.col("y").alias("b")).distinct()
    near = allowed(pairs, brief, percent)
    long_runs = not runs.isEmpty()
    if long_runs:
        sizes = stage(runs.groupBy("sig").agg(F.ceil(F.count(F.lit(1)) / BLOCK_CLASSES).cast("int").alias("parts")))
        near = near.unionByName(compared(dealt_runs(runs, _small(sizes)).join(brief, "cls"), percent, across=False)).distinct()
    near = stage(near)
    links = verified(near, classes, docs, percent)
    labels = stage(components(links))
    if long_runs:
        across = dealt_across(runs, _small(sizes), labels).join(brief, "cls")
        rest = stage(compared(across, percent, across=True).distinct().join(near, ["a", "b"], "left_anti"))
        more = verified(rest, classes, docs, percent)
        if not more.isEmpty():
            before = links, more, labels
            links = stage(links.unionByName(more))
            labels = stage(components(links))
            drop(*before)
        drop(sizes, rest)
    drop(common, found, classes, near)
    table = first.select("cls", "head", "key", "copies", "n").join(labels.withColumnRenamed("node", "cls"), "cls", "left").withColumn("label", F.coalesce("label", "cls"))
    return rows.select("id", "key", "n", "cls"), table, links


def similarity_components(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """(id, key, n, component, stays) of docs (id, text).

    key is xxhash64 of the text, n the set's size, component the least id that links lead to, itself included. stays is true for
    the rows of one id and text of each component: those of its least id, among equals of the least key.
    """
    rows, classes, links = similarity_classes(docs, percent)
    least = F.min(F.struct(F.col("head").isNull().alias("none"), "head", "key")).alias("least")
    heads = classes.groupBy("label").agg(least, F.sum("copies").alias("members")).where("members > 1")
    shared = stage(classes.join(heads, "label").select("cls", F.col("least.head").alias("head"), F.col("least.key").alias("head_key"), F.lit(True).alias("shared")))
    drop(links)
    first = F.col("id").eqNullSafe(F.col("head")) & (F.col("key") == F.col("head_key"))
    return rows.join(_small(shared), "cls", "left").select("id", "key", "n", F.coalesce("head", "id").alias("component"), (F.col("shared").isNull() | first).alias("stays"))


OP8_SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
g AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda k: array_to_string(w[k:k + 4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS g
  FROM d),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
m AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS o FROM g a JOIN g b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
e AS (SELECT a, b FROM m JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * o >= 80 * (x.n + y.n - o)),
s AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
r(i, j) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.i, s.b FROM r JOIN s ON s.a = r.j)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.component_id FROM d LEFT JOIN n USING (doc_id) JOIN (SELECT i, min(j) AS component_id FROM r GROUP BY i) c ON c.i = d.doc_id"""


def op8_setjoin(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").alias("id"), "text")
    return similarity_components(docs).select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), F.col("component").alias("component_id"))
