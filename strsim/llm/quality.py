"""Quality by logistic regression over hashed word n-grams, learned with follow-the-regularised-leader.

Tokens are runs of word bytes and runs of signs. Features are hashed unigrams and bigrams of tokens,
and bigrams of their shapes (how a word is cased; a run of signs is its own shape), each with its
share of the text as value. Training visits the sampled documents in a fixed order and updates per
coordinate; scoring is a sparse dot product, summed by numpy for a block of texts at once.

Nulls: a null text is empty; empty texts have no features and get the intercept's score. Very long texts are scored whole. With one
class or nothing to learn from, every score is the share of label 1 (1 without labels). Rows are
independent, so repeated rows, empty tables and further columns need no rule of their own.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.shipping import ship
from .blocks import ASCII_SPACE, Block, blocks, row_slices, run_hashes, splitmix, tidy
from .sampling import in_fold, labelled_sample

#: Labelled documents used for learning. The bound of the model's sample.
SAMPLE_ROWS = 6000
BITS = 18
EPOCHS = 4
#: Values are shares of the text times this.
SCALE = 20.0
ALPHA, BETA, L1, L2 = 0.3, 1.0, 0.02, 0.05

_CLASS = np.full(256, 2, dtype=np.uint8)  # 0 space, 1 word, 2 sign
_CLASS[list(ASCII_SPACE)] = 0
_CLASS[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = 1
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_UPPER = np.zeros(256, dtype=np.int64)
_UPPER[65:91] = 1


def _mix(*parts: np.ndarray | int) -> np.ndarray:
    with np.errstate(over="ignore"):
        h = np.uint64(0)
        for p in parts:
            h = splitmix(np.asarray(p, dtype=np.uint64) + h * np.uint64(31) + np.uint64(0x9E3779B97F4A7C15))
        return h


def tokens(block: Block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, hash and shape of every token."""
    c = _CLASS[block.data]
    n = len(c)
    if not n:
        e = np.zeros(0, dtype=np.int64)
        return e, e.astype(np.uint64), e.astype(np.uint64)
    new = np.ones(n, dtype=bool)
    new[1:] = c[1:] != c[:-1]
    new[block.off[block.off < n]] = True
    starts = np.flatnonzero(new)
    ends = np.append(starts[1:], n)
    kind = c[starts]
    starts, ends, kind = starts[kind > 0], ends[kind > 0], kind[kind > 0]
    low = _LOWER[block.data]
    h = run_hashes(low, starts, ends, seed=6)
    upper = np.concatenate([[0], np.cumsum(_UPPER[block.data])])
    caps = upper[ends] - upper[starts]
    cased = np.where(caps == 0, 0, np.where(caps * 2 <= ends - starts, 1, 2)).astype(np.uint64)
    shape = np.where(kind == 1, cased, h)
    return np.searchsorted(block.off, starts, side="right") - 1, h, shape


def feature_ids(block: Block) -> tuple[np.ndarray, np.ndarray]:
    """Row and slot of every feature, rows ascending."""
    row, h, shape = tokens(block)
    pair = np.flatnonzero(row[1:] == row[:-1]) if len(row) > 1 else np.zeros(0, dtype=np.int64)
    ids = np.concatenate([_mix(h, 1), _mix(h[pair], h[pair + 1], 2), _mix(shape[pair], shape[pair + 1], 3), _mix(shape, 4)]) >> np.uint64(64 - BITS)
    rows = np.concatenate([row, row[pair], row[pair], row])
    order = np.argsort(rows, kind="stable")
    return rows[order], ids[order].astype(np.int64)


@dataclass
class Model:
    weights: np.ndarray  # 2**BITS and the intercept


def train(texts: list[str], labels: list[int], epochs: int = EPOCHS) -> Model:
    size = (1 << BITS) + 1
    y = np.array(labels, dtype=float)
    if len(set(labels)) < 2:
        share = float(np.clip(y.mean() if len(y) else 1.0, 1e-6, 1 - 1e-6))
        w = np.zeros(size, dtype=np.float32)
        w[-1] = np.log(share / (1 - share))
        return Model(w)
    examples: list[tuple[np.ndarray, np.ndarray]] = []
    for b in blocks([pa.record_batch({"text": pa.array(texts, pa.string())})]):
        rows, ids = feature_ids(b)
        cuts = row_slices(rows, b.n)
        for i in range(b.n):
            own, count = np.unique(ids[cuts[i] : cuts[i + 1]], return_counts=True)
            examples.append((np.append(own, size - 1), np.append(count * (SCALE / max(1, count.sum())), 1.0)))
    z, n = np.zeros(size), np.zeros(size)

    def weights(i: np.ndarray) -> np.ndarray:
        # the closed form of the leader: no weight below the L1 bound (which spares the intercept)
        zi = z[i]
        l1 = np.where(i == size - 1, 0.0, L1)
        return np.where(np.abs(zi) <= l1, 0.0, -(zi - np.sign(zi) * l1) / ((BETA + np.sqrt(n[i])) / ALPHA + L2))

    order = np.random.default_rng(5)
    for _ in range(epochs):
        for k in order.permutation(len(examples)):
            i, x = examples[k]
            w = weights(i)
            p = 1 / (1 + np.exp(-np.clip(w @ x, -35, 35)))
            g = (p - y[k]) * x
            z[i] += g - (np.sqrt(n[i] + g * g) - np.sqrt(n[i])) / ALPHA * w
            n[i] += g * g
    return Model(weights(np.arange(size)).astype(np.float32))


def scores(model: Model, block: Block) -> np.ndarray:
    rows, ids = feature_ids(block)
    count = np.bincount(rows, minlength=block.n)
    dot = np.bincount(rows, weights=model.weights[ids], minlength=block.n)
    return 1 / (1 + np.exp(-np.clip(dot * SCALE / np.maximum(count, 1) + model.weights[-1], -35, 35)))


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS) -> Model:
    rows = labelled_sample(docs, labels, "quality", sample_rows).toArrow().sort_by([("doc_id", "ascending"), ("text", "ascending")])
    return train(rows.column("text").to_pylist(), rows.column("label").to_pylist())


def score(docs: DataFrame, model: Model, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns with score."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model.weights)
    names = list(keep)
    fields = [docs.schema[n] for n in names]
    ddl = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in fields] + ["score double"])

    @tidy
    def run(batches):
        m = Model(shared.value)
        for b in blocks(batches, "_text"):
            cols = [b.rows.column(b.rows.schema.get_field_index(n)) for n in names]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(scores(m, b), pa.float64())], names=[*names, "score"])

    return docs.select(*[docs[n] for n in names], docs[text].alias("_text")).mapInArrow(run, ddl)


def op6_quality(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    model = fit(docs, labels.where(~in_fold(4, 2)))
    return score(docs, model).select("doc_id", in_fold(4, 2).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
