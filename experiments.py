"""Timed experiments on stored indexes at $BENCH_SF_DIR: what bench.py's headline queries cannot show.

Prints one JSON line a measurement. Names given as arguments choose experiments: build, batches, rho, size, queries.
"""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import DataFrame, SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from strsim.functions import collections as coll  # noqa: E402
from strsim.functions.text import gram_tokenizer  # noqa: E402
from strsim.operators import search  # noqa: E402
from strsim.sources.store import IndexStore  # noqa: E402

LENGTHS = {"short": "length(s) <= 10", "mid": "length(s) BETWEEN 11 AND 17", "long": "length(s) >= 18"}


def seconds(action) -> float:
    began = time.perf_counter()
    action()
    return round(time.perf_counter() - began, 2)


def run_all(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


class Bench:
    def __init__(self, spark: SparkSession, d: str, folder: str):
        self.spark, self.folder, self.count = spark, folder, 0
        # strings and feed are stored once, so that no timing holds their derivation
        for name, df in (("base", coll.base(coll.phrases(spark, d))), ("feed", coll.feed(coll.phrases(spark, d)))):
            df.write.parquet(f"{folder}/{name}")
        self.base, self.feed = spark.read.parquet(f"{folder}/base"), spark.read.parquet(f"{folder}/feed")
        self.n = self.feed.count()

    def store(self, base: DataFrame | None = None, norm: str = "l2", n: int = 3, strategy: str = "global_sort", rho: float = 1.03) -> IndexStore:
        self.count += 1
        out = IndexStore(self.spark, f"{self.folder}/store{self.count}", gram_tokenizer(n))
        out.create(search.make_index(self.base if base is None else base, gram_tokenizer(n), norm), rho, 16, strategy, n)
        return out

    def build(self):
        """Seconds of each phase, by gram length and strategy; and the one-pass L0 build."""
        for n in (2, 3, 4):
            for strategy in ("group_then_sort", "global_sort"):
                s = self.store(n=n, strategy=strategy)
                yield {"n": n, "strategy": strategy, "norm": "l2"} | {k: round(v, 2) for k, v in s.timings.items()}
        yield {"n": 3, "strategy": "global_sort", "norm": "l0"} | {k: round(v, 2) for k, v in self.store(norm="l0").timings.items()}

    def batches(self):
        """Seconds to propagate one batch of a given share of the feed, by norm."""
        for norm in ("l2", "l0"):
            for part in (34, 4, 1):
                s = self.store(norm=norm)
                log = self.feed.where(F.col("seq") <= self.n // part)
                took = seconds(lambda s=s, log=log: s.apply(log))
                yield {"norm": norm, "updates": self.n // part, "seconds": took, "updates_per_minute": round(60 * (self.n // part) / took)}

    def rho(self):
        """Seconds to propagate a tenth of the feed, and strings rewritten, by rho."""
        log = self.feed.where(F.col("seq") <= self.n // 10)
        for rho in (1.0, 1.01, 1.03, 1.05):
            s = self.store(rho=rho)
            took = seconds(lambda s=s: s.apply(log))
            yield {"rho": rho, "updates": self.n // 10, "seconds": took, "strings_rewritten": s.manifest()["gone"]}

    def size(self):
        """Seconds to propagate the same insertions into a third, two thirds and all of the base."""
        log = self.feed.where("op = 'insert'")
        self.store(rho=1.04).apply(log)  # warms the engine up, untimed
        for k in (1, 2, 3):
            s = self.store(self.base.where(F.expr(f"sid div {coll.PIECES}") % 3 < k), rho=1.04)
            took = seconds(lambda s=s: s.apply(log))
            yield {"strings": s.manifest()["n"], "seconds": took, "strings_rewritten": s.manifest()["gone"]}

    def queries(self, k: int = 100):
        """Seconds of a batch of k inserted strings, by group of lengths: L2 by threshold, L0 for as many best answers."""
        l2, l0 = self.store(), self.store(norm="l0")
        came = self.feed.where("op = 'insert'").select("sid", F.col("new_s").alias("s"))
        for group, where in LENGTHS.items():
            path = f"{self.folder}/queries_{group}"
            coll.query_sample(came.where(where), k).write.parquet(path)
            q = self.spark.read.parquet(path)
            run_all(l2.search(q, 0.8))  # the first run of each plan is not timed
            run_all(l0.best(q, q.select("qid", F.lit(5).alias("k"))))
            for tau in (0.6, 0.7, 0.8, 0.9):
                # both are timed with the jobs that planning them runs
                took = seconds(lambda q=q, tau=tau: run_all(l2.search(q, tau)))
                found = l2.search(q, tau)
                wanted = self.spark.createDataFrame(found.groupBy("qid").agg(F.count(F.lit(1)).cast("int").alias("k")).collect(), "qid long, k int")  # at most k rows
                yield {"group": group, "tau": tau, "queries": q.count(), "answers": sum(r.k for r in wanted.collect()), "l2": took, "l0": seconds(lambda q=q, wanted=wanted: run_all(l0.best(q, wanted)))}


def main() -> None:
    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(2 * int(cpus))).config("spark.driver.memory", "16g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    folder = tempfile.mkdtemp(prefix="strsim-experiments-")
    try:
        bench = Bench(spark, d, folder)
        for name in sys.argv[1:] or ("build", "batches", "rho", "size", "queries"):
            for row in getattr(bench, name)():
                print(json.dumps({"experiment": name} | row), flush=True)
    finally:
        shutil.rmtree(folder, ignore_errors=True)
        spark.stop()


if __name__ == "__main__":
    main()
