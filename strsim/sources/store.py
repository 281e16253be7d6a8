"""The stored index: immutable Parquet segments of list entries, tombstones, strings, idfs, and a manifest.

Entries (t, sid, len) lie in buckets of a token and a band of lengths, sorted by token and length, so that a read of a few
tokens and a window of lengths prunes folders, files and row groups, and a common token's list is spread over many buckets.
Strings lie in buckets of ids. The numbers of buckets follow the size of what is built. A batch adds a segment of the entries of the
strings it touched and the ids whose earlier entries no longer count; reading drops an entry if a
later segment names its id. So applying a batch reads the buckets of the tokens whose idf moved and of the strings
that hold them, and the table of idfs (which all change with the collection's size), but neither lists nor strings besides.
Everything of one generation becomes visible by one new manifest file.
"""

from __future__ import annotations

import json
import math
import time

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType

from ..functions.text import Tokenizer, gram_tokenizer
from ..operators import updates as up
from ..operators.search import BAND, Index
from ..operators.stats import lengths

ENTRY = "t string, sid long, len double, s string, segment int, bucket int"
STRATEGIES = ("global_sort", "group_then_sort", "direct_insert", "unsorted", "sid_sorted")
#: Dead ids (8 bytes each) up to which they are broadcast to a read; beyond, they are joined by shuffling.
BROADCAST_IDS = 2_000_000
#: A store is compacted when its deltas hold more than this share of the entries, or it has more segments.
DELTA_SHARE, SEGMENTS = 0.05, 20
#: Entries a file holds; a journal that outgrows it rolls over to further files.
FILE_ROWS = 20_000_000
#: Queries up to which a batch's tokens and windows are folded into the scan; beyond, they are joined by shuffling.
FOLDED_QUERIES = 1000
#: Entries and strings that a bucket holds about, and least buckets of entries.
BUCKET_ENTRIES, BUCKET_STRINGS, LEAST_BUCKETS = 5_000_000, 50_000, 16
#: Tokens and ids up to which a read names them and their buckets; beyond, they are joined.
FOLDED_TOKENS, FOLDED_IDS = 20_000, 50_000
#: Portions in which direct insertion adds to the lists before they are merged.
PORTIONS = 4


def band_of(length):
    return F.floor(F.log(F.greatest(length, F.lit(1e-9))) / math.log(BAND)).cast("int")


def bucket_of(t, band, buckets: int):
    return F.pmod(F.xxhash64(t, band), F.lit(buckets)).cast("int")


def string_bucket(sid, buckets: int):
    return F.pmod(F.xxhash64(sid), F.lit(buckets)).cast("int")


class IndexStore:
    """An index kept under one folder of any file system that Spark reads."""

    def __init__(self, spark: SparkSession, path: str, tokenize: Tokenizer | None = None):
        self.spark, self.path, self.tokenize = spark, path.rstrip("/"), tokenize or gram_tokenizer(3)
        self.timings: dict[str, float] = {}

    # -- files --

    def _fs(self, path: str):
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def _numbers(self) -> list[int]:
        fs, p = self._fs(f"{self.path}/manifest")
        return sorted(int(s.getPath().getName().split(".")[0]) for s in fs.listStatus(p) if s.getPath().getName().endswith(".json")) if fs.exists(p) else []

    def manifest(self) -> dict:
        fs, p = self._fs(f"{self.path}/manifest/{self._numbers()[-1]:08d}.json")
        stream = fs.open(p)
        try:
            return json.loads(self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
        finally:
            stream.close()

    def _publish(self, m: dict) -> None:
        """A new generation appears by one rename, which fails if another writer was first."""
        fs, folder = self._fs(f"{self.path}/manifest")
        fs.mkdirs(folder)
        _, draft = self._fs(f"{self.path}/manifest/.{m['generation']:08d}.draft")
        _, final = self._fs(f"{self.path}/manifest/{m['generation']:08d}.json")
        out = fs.create(draft, True)
        out.write(bytearray(json.dumps(m, sort_keys=True).encode()))
        out.close()
        if fs.exists(final) or not fs.rename(draft, final):
            raise RuntimeError("another writer published this generation")

    def _timed(self, name: str, action) -> None:
        began = time.perf_counter()
        action()
        self.timings[name] = self.timings.get(name, 0.0) + time.perf_counter() - began

    # -- building --

    def _write_entries(self, entries: DataFrame, segment: int, buckets: int, strategy: str) -> None:
        df = entries.withColumn("bucket", bucket_of(F.col("t"), band_of(F.col("len")), buckets))
        kept = [c for c in ("len", "sid", "s") if c in entries.columns]
        path = f"{self.path}/entries/segment={segment}"
        order = ("t", "sid") if strategy == "sid_sorted" else ("t", "len", "sid")
        write = lambda d, to, mode="overwrite": d.select("t", *kept, "bucket").write.mode(mode).option("maxRecordsPerFile", FILE_ROWS).partitionBy("bucket").parquet(to)
        if strategy == "group_then_sort":
            # a list a row, sorted as an array: memory holds the longest list
            df = df.groupBy("bucket", "t").agg(F.array_sort(F.collect_list(F.struct(*kept))).alias("l"))
            write(df.select("bucket", "t", F.explode("l").alias("e")).select("t", "e.*", "bucket"), path)
        elif strategy == "direct_insert":
            # each portion goes into the lists as they stand, which are rewritten in order: what insertion into ordered lists costs
            for k in range(PORTIONS):
                part = df.where(F.pmod(F.xxhash64("sid"), F.lit(PORTIONS)) == k)
                if k:
                    part = part.unionByName(self.spark.read.schema(entries.select("t", *kept).schema.add("bucket", IntegerType())).parquet(f"{path}.{k - 1}"))
                write(part.repartition("bucket").sortWithinPartitions("bucket", *order), f"{path}.{k}" if k < PORTIONS - 1 else path)
            for k in range(PORTIONS - 1):
                fs, p = self._fs(f"{path}.{k}")
                fs.delete(p, True)
        elif strategy == "unsorted":
            write(df.repartition("bucket"), path)
        else:
            # one sort of all entries: ranges of (bucket, token, length), as many as the size asks for, so no list is one task's
            write(df.repartitionByRange("bucket", *order).sortWithinPartitions("bucket", *order), path)

    def create(self, index: Index, rho: float, buckets: int | None = None, strategy: str = "global_sort", gram_n: int = 3, payload: str = "id") -> None:
        """Write generation 1 with the lengths of the index's norm, l2 or l0. timings has the seconds of: strings, idfs, entries.

        payload "string" keeps each string in every entry, so that answers come with it; with "id" they look it up.
        """
        if strategy not in STRATEGIES:
            raise ValueError(f"strategy must be one of {STRATEGIES}")
        if index.norm not in ("l2", "l0") or payload not in ("id", "string"):
            raise ValueError("norm must be l2 or l0, payload id or string")
        m = {"rho": rho, "norm": index.norm, "idf_form": index.form, "gram_n": gram_n, "buckets": buckets, "payload": payload, "epochs": [], "string_buckets": max(1, index.n // BUCKET_STRINGS)}
        self._build(index, m, 1, 0, strategy)

    def _build(self, index: Index, m: dict, g: int, segment: int, strategy: str) -> None:
        self._timed("strings", lambda: self._write_strings(index.coll, segment, m["string_buckets"]))
        self._timed("idfs", lambda: index.idf.select("t", "df", "idf", F.col("idf").alias("idf_now")).write.mode("overwrite").parquet(f"{self.path}/idf/generation={g}"))
        if not m["buckets"]:
            total = self.spark.read.parquet(f"{self.path}/idf/generation={g}").agg(F.sum("df")).first()[0] or 0
            m = m | {"buckets": max(LEAST_BUCKETS, total // BUCKET_ENTRIES)}
        self._timed("entries", lambda: self._write_entries(self._fresh_entries(segment, g, m), segment, m["buckets"], strategy))
        self._publish(m | {"generation": g, "n": index.n, "n_b": index.n, "sigma": 1.0, "segments": [segment], "gone": 0, "spread": self._spread(segment)})

    def _spread(self, segment: int) -> list[float]:
        """Least and greatest length in a segment, from the files' footers."""
        row = self.spark.read.schema(ENTRY).parquet(f"{self.path}/entries/segment={segment}").agg(F.min("len"), F.max("len")).first()
        return [float(row[0] or 1.0), float(row[1] or 1.0)]

    def _write_strings(self, strings: DataFrame, segment: int, buckets: int) -> None:
        df = strings.select("sid", "s", F.array_distinct(self.tokenize(F.col("s"))).alias("tokens"), string_bucket(F.col("sid"), buckets).alias("sb"))
        df = df.repartition("sb").sortWithinPartitions("sb", "sid") if buckets > 1 else df
        df.write.mode("overwrite").partitionBy("sb").parquet(f"{self.path}/strings/segment={segment}")

    def _fresh_entries(self, segment: int, g: int, m: dict) -> DataFrame:
        """(t, sid, len), and s if entries keep it, of the strings written as a segment, by the idfs of generation g."""
        strings = self.spark.read.schema("sid long, s string, tokens array<string>, sb int").parquet(f"{self.path}/strings/segment={segment}").drop("sb")
        tokens = self._tokens(strings)
        if m["norm"] == "l0":
            df = strings.select("sid", "s", F.size("tokens").cast("double").alias("len"), F.explode("tokens").alias("t"))
            return df if m["payload"] == "string" else df.drop("s")
        lens = lengths(tokens, self.spark.read.parquet(f"{self.path}/idf/generation={g}"))
        return (self._tokens(strings, "s") if m["payload"] == "string" else tokens).join(lens, "sid")

    @staticmethod
    def _tokens(strings: DataFrame, *more: str) -> DataFrame:
        return strings.select("sid", *more, F.explode("tokens").alias("t"))

    # -- reading --

    def _tombs(self, m: dict) -> DataFrame | None:
        later = [s for s in m["segments"] if s > min(m["segments"])]
        if not later:
            return None
        tombs = self.spark.read.schema("sid long, segment int, held boolean").parquet(*[f"{self.path}/gone/{s}" for s in later])
        return tombs.groupBy("sid").agg(F.max("segment").alias("gone_at"))

    def _live(self, df: DataFrame, m: dict) -> DataFrame:
        tombs = self._tombs(m)
        if tombs is None:
            return df
        tombs = F.broadcast(tombs) if m.get("gone", 0) <= BROADCAST_IDS else tombs
        return df.join(tombs, "sid", "left").where(F.col("gone_at").isNull() | (F.col("segment") >= F.col("gone_at"))).drop("gone_at")

    def entries(self, tokens: list[str] | None = None, low: float | None = None, high: float | None = None) -> DataFrame:
        """(t, sid, len), and s if entries keep it, of the live generation; a list of tokens and a window of lengths reach the scan as literals."""
        m = self.manifest()
        df = self.spark.read.schema(ENTRY).option("basePath", f"{self.path}/entries").parquet(*[f"{self.path}/entries/segment={s}" for s in m["segments"]])
        if tokens is not None:
            lo, hi = m["spread"] if low is None else (max(low, m["spread"][0]), min(high, m["spread"][1]))
            lo = min(lo, hi)
            bands = F.sequence(band_of(F.lit(float(lo))), band_of(F.lit(float(hi))))
            numbers = F.flatten(F.transform(F.lit(list(tokens)), lambda t: F.transform(bands, lambda b: bucket_of(t, b, m["buckets"])))) if tokens else F.array().cast("array<int>")
            df = df.where(F.col("bucket").isin(self._one(F.array_distinct(numbers))) & F.col("t").isin(tokens))
        if low is not None:
            df = df.where((F.col("len") >= low) & (F.col("len") <= high))
        return self._live(df, m).select("t", "sid", "len", *(["s"] if m["payload"] == "string" else []))

    def _one(self, value):
        """The value of an expression of literals, by the hash functions of the engine itself."""
        return self.spark.sql("SELECT 1").select(value).first()[0]

    def strings(self, ids: list[int] | None = None) -> DataFrame:
        """(sid, s, tokens) of the live generation; a list of ids reaches the scan by its buckets."""
        m = self.manifest()
        df = self.spark.read.schema("sid long, s string, tokens array<string>, segment int, sb int").option("basePath", f"{self.path}/strings").parquet(*[f"{self.path}/strings/segment={s}" for s in m["segments"]])
        if ids is not None:
            wanted = self.spark.createDataFrame([(i,) for i in ids], "sid long")
            numbers = F.array_distinct(F.transform(F.lit(list(ids)).cast("array<bigint>"), lambda i: string_bucket(i, m["string_buckets"]))) if ids else F.array().cast("array<int>")
            df = df.where(F.col("sb").isin(self._one(numbers))).join(F.broadcast(wanted), "sid", "left_semi")
        return self._live(df, m).select("sid", "s", "tokens")

    def idf(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/idf/generation={self.manifest()['generation']}").select("t", "df", "idf", "idf_now")

    def index(self) -> Index:
        """The live generation as an index for the search methods."""
        strings, m = self.strings(), self.manifest()
        return Index(strings.select("sid", "s"), self._tokens(strings), self.idf(), m["n"], self.tokenize, m["norm"], m["idf_form"])

    def _met(self, v: DataFrame, few: bool) -> DataFrame:
        """Entries of the tokens of v (qid, t, idf, lq, and lo, hi if lengths count). Few queries' tokens and windows reach the scan."""
        windowed = "lo" in v.columns
        if not few:
            met = self.entries().join(v, "t")
        else:
            span = (F.min("lo"), F.max("hi")) if windowed else (F.lit(None), F.lit(None))
            # one row, of at most FOLDED_QUERIES short strings' tokens
            row = v.agg(F.collect_set("t").alias("t"), span[0].alias("lo"), span[1].alias("hi")).first()
            met = self.entries(sorted(row.t), row.lo, row.hi).join(F.broadcast(v), "t")
        return met.where((F.col("len") >= F.col("lo")) & (F.col("len") <= F.col("hi"))) if windowed else met

    def search(self, queries: DataFrame, tau: float, bound: str = "tight") -> DataFrame:
        """(qid, sid, score, certain), and s if entries keep it, by the stored L2 entries."""
        from ..functions import bounds
        from ..operators.search import query_vectors, reduced_tau

        m, ix = self.manifest(), self.index()
        if m["norm"] != "l2":
            raise ValueError("thresholds need L2 lengths; use best")
        vectors = reduced_tau(query_vectors(queries, ix), tau, m["rho"], bound, m["sigma"])
        lo, hi = bounds.length_window(F.col("tau"), F.col("lq"))
        met = self._met(vectors.select("qid", "t", "idf", "lq", "tau", lo.alias("lo"), hi.alias("hi")), self._few(queries))
        text = [F.first("s").alias("s")] if m["payload"] == "string" else []
        scored = met.groupBy("qid", "sid").agg((F.sum(F.col("idf") * F.col("idf")) / (F.first("lq") * F.first("len"))).alias("score"), F.first("tau").alias("tau"), *text)
        out = scored.where(F.col("score") >= F.col("tau") - bounds.EPS).withColumn("certain", F.col("score") >= bounds.tau_certain(tau, m["rho"]))
        return out.drop("tau")

    def best(self, queries: DataFrame, wanted: DataFrame) -> DataFrame:
        """(qid, sid, score, rank): as many best answers as wanted (qid, k) says for each query, from whole lists."""
        from ..operators.search import query_vectors

        met = self._met(query_vectors(queries.join(wanted, "qid", "left_semi"), self.index()).select("qid", "t", "idf", "lq"), self._few(queries))
        scored = met.groupBy("qid", "sid").agg((F.sum(F.col("idf") * F.col("idf")) / (F.first("lq") * F.first("len"))).alias("score"))
        order = Window.partitionBy("qid").orderBy(F.desc(F.round("score", 9)), "sid")
        return scored.withColumn("rank", F.row_number().over(order)).join(wanted, "qid").where(F.col("rank") <= F.col("k")).drop("k")

    @staticmethod
    def _few(queries: DataFrame) -> bool:
        return queries.limit(FOLDED_QUERIES + 1).count() <= FOLDED_QUERIES

    # -- maintaining --

    def has_epoch(self, epoch: int) -> bool:
        return epoch in self.manifest()["epochs"]

    def apply(self, log: DataFrame, epoch: int | None = None, rho: float | None = None) -> dict:
        """Propagate a batch lazily and publish the next generation. Returns the new manifest.

        L0 lengths hang on no idf: only the strings of the batch are written, and idfs are kept current.
        """
        m = self.manifest()
        rho = rho or m["rho"]
        g, segment = m["generation"] + 1, max(m["segments"]) + 1
        # the batch itself, once: what each id comes to, and its signed tokens
        folder = f"{self.path}/journals/{segment}"
        self._timed("journals", lambda: up.net_effect(up.update_log(log)).write.mode("overwrite").parquet(f"{folder}/net"))
        net = self.spark.read.schema("sid long, old_s string, new_s string").parquet(f"{folder}/net")
        self._timed("journals", lambda: up.signed_tokens(net, self.tokenize).write.mode("overwrite").parquet(f"{folder}/signed"))
        signed = self.spark.read.schema("sid long, t string, sign int").parquet(f"{folder}/signed")
        sums = net.agg(F.count_if(F.col("new_s").isNotNull()) - F.count_if(F.col("old_s").isNotNull()), F.count(F.lit(1))).first()
        n = m["n"] + int(sums[0])
        judged = up.judged(up.merge_df(self.idf(), signed), n, rho, m["idf_form"], m["n"])
        if m["norm"] == "l0":
            judged = judged.withColumns({"idf": F.col("idf_now"), "moved": F.lit(False)})
        self._timed("idfs", lambda: judged.select("t", "df", "idf", "idf_now", "moved").write.mode("overwrite").parquet(f"{self.path}/idf/generation={g}"))
        idf = self.spark.read.parquet(f"{self.path}/idf/generation={g}")
        # the lists of moved tokens name the strings to be measured anew; new entries of the batch get theirs anyhow
        moved = [r.t for r in idf.where("moved").select("t").limit(FOLDED_TOKENS + 1).collect()]
        if len(moved) > FOLDED_TOKENS:
            held = self.entries().join(idf.where("moved").select("t"), "t", "left_semi").select("sid").distinct()
        else:
            held = self.entries(sorted(moved)).select("sid").distinct() if moved else net.select("sid").limit(0)
        self._timed("gone", lambda: held.withColumn("held", F.lit(True)).join(net.select("sid"), "sid", "full_outer").select("sid", F.lit(segment).alias("segment"), F.coalesce("held", F.lit(False)).alias("held")).write.mode("overwrite").parquet(f"{self.path}/gone/{segment}"))
        gone = self.spark.read.parquet(f"{self.path}/gone/{segment}")
        kept = gone.where("held").select("sid").join(net.select("sid"), "sid", "left_anti")
        ids = [r.sid for r in kept.limit(FOLDED_IDS + 1).collect()]
        old = self.strings(sorted(ids)) if len(ids) <= FOLDED_IDS else self.strings().join(kept, "sid", "left_semi")
        fresh = net.where("new_s is not null").select("sid", F.col("new_s").alias("s"))
        self._timed("strings", lambda: self._write_strings((old.select("sid", "s").unionByName(fresh) if ids else fresh), segment, m["string_buckets"]))
        self._timed("entries", lambda: self._write_entries(self._fresh_entries(segment, g, m), segment, m["buckets"], "global_sort"))
        lo, hi = self._spread(segment)
        dead = int(sums[1]) + len(ids) if len(ids) <= FOLDED_IDS else gone.count()
        m |= {"generation": g, "n": n, "sigma": up.sigma(idf), "segments": [*m["segments"], segment], "gone": m.get("gone", 0) + dead, "rho": rho}
        m["spread"] = [min(lo, m["spread"][0]), max(hi, m["spread"][1])]
        m["last"] = {"updates_net": int(sums[1]), "moved": len(moved), "strings_read": len(ids)}
        m["epochs"] = [*m["epochs"], epoch] if epoch is not None else m["epochs"]
        self._publish(m)
        return m

    def sizes(self) -> dict[str, int]:
        """Bytes of what is kept: entries, strings, idfs, journals, tombstones."""
        out = {}
        for part in ("entries", "strings", "idf", "journals", "gone"):
            fs, p = self._fs(f"{self.path}/{part}")
            out[part] = int(fs.getContentSummary(p).getLength()) if fs.exists(p) else 0
        return out

    def needs_rebuild(self) -> bool:
        """Has the collection grown or shrunk so far that even untouched frequencies leave the band?"""
        from ..functions.bounds import n_band

        m = self.manifest()
        low, high = n_band(m["n_b"], float(self.idf().agg(F.max("df")).first()[0] or 1), m["rho"])
        return not low <= m["n"] <= high

    def rebuild(self, strategy: str = "global_sort") -> None:
        """A new generation from the live strings alone, with current idfs."""
        from ..operators.search import make_index

        m = self.manifest()
        self._build(make_index(self.strings().select("sid", "s"), self.tokenize, m["norm"], m["idf_form"]), m, m["generation"] + 1, max(m["segments"]) + 1, strategy)

    def maybe_rebuild(self) -> bool:
        """Rebuild if the collection's size has left its band."""
        if self.needs_rebuild():
            self.rebuild()
            return True
        return False

    def compact(self, force: bool = False) -> bool:
        """Fold all segments into one if deltas have grown; idfs stay as they are."""
        m = self.manifest()
        share = m.get("gone", 0) / max(1, m["n"])
        if not force and share <= DELTA_SHARE and len(m["segments"]) <= SEGMENTS:
            return False
        segment, g = max(m["segments"]) + 1, m["generation"] + 1
        self._write_strings(self.strings(), segment, m["string_buckets"])
        self._write_entries(self.entries(), segment, m["buckets"], "global_sort")
        self.idf().write.mode("overwrite").parquet(f"{self.path}/idf/generation={g}")
        self._publish(m | {"generation": g, "segments": [segment], "gone": 0, "spread": self._spread(segment)})
        return True

    def check(self) -> dict[str, int]:
        """Rows that break an invariant: entries that a fresh build from the same idfs would not have or lacks, frequencies, band."""
        m, ix = self.manifest(), self.index()
        fresh = ix.tokens.join(ix.lengths, "sid").select("t", "sid", F.round("len", 9).alias("len"))
        kept = self.entries().select("t", "sid", F.round("len", 9).alias("len"))
        df = ix.tokens.groupBy("t").agg(F.count(F.lit(1)).alias("df"))
        dev = F.greatest(F.col("idf") / F.col("idf_now"), F.col("idf_now") / F.col("idf"))
        return {
            "missing": fresh.exceptAll(kept).count(),
            "extra": kept.exceptAll(fresh).count(),
            "frequencies": df.exceptAll(ix.idf.select("t", "df")).count() + ix.idf.select("t", "df").exceptAll(df).count(),
            "out_of_band": ix.idf.where(dev > m["rho"] + 1e-9).count(),
        }
