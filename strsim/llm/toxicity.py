"""Toxicity by a weighted lexicon, matched with an Aho-Corasick automaton after folding.

Folding undoes disguises: compatibility forms, look-alike letters of other scripts, digits and
signs that stand for letters, marks laid over letters, invisible characters, case, runs of blanks. The lexicon is learned from labelled
documents: words and stems (a word's first letters) that toxic ones hold far more often than others,
weighted by their log odds. Hits begin at a word's start, and end at its end unless they are stems;
those inside an exception phrase do not count. Exception phrases are learned too: a hit with the word before or
after it, where clean labelled documents hold the two together and toxic ones never do. A document's score is a logistic
function of the weight of its hits, in all and per word, with coefficients learned on labelled
documents that the lexicon did not see.

Nulls: a null text is empty; empty texts get the score of a text without hits. Very long texts are matched whole. Ties
between entries for the last place in the lexicon go to the lesser word. With nothing to
learn from, every score is ``NO_LABELS``. Rows are independent, so repeated rows, empty tables
and further columns need no rule of their own.
"""

from __future__ import annotations

import math
import re
import unicodedata
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from itertools import chain, islice

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.shipping import ship
from .blocks import blocks, tidy
from .sampling import in_fold, labelled_sample
from .staging import drop, stage

#: Labelled documents used for learning. The bound of the model's sample.
SAMPLE_ROWS = 30_000
#: Most words a lexicon may hold, the heaviest by weight times documents.
LEXICON_WORDS = 20_000
MIN_TOXIC_DOCS = 5
#: Entries that a worker counts before it hands the counts on to be summed by the shuffle: what it holds doesn't follow the vocabulary.
COUNTED_ENTRIES = 200_000
#: Clean documents that must hold an exception phrase, and most phrases kept, the commonest.
MIN_CLEAN_DOCS, EXCEPTION_PHRASES = 3, 5000
STEM = 5
MIN_LOG_ODDS = 3.0
NO_LABELS = 0.0

# Letters of other scripts that look like Latin ones.
LOOK_ALIKES = {
    "а": "a", "в": "b", "с": "c", "е": "e", "һ": "h", "і": "i", "ј": "j", "к": "k", "м": "m", "н": "h", "о": "o", "р": "p",
    "ѕ": "s", "т": "t", "у": "y", "х": "x", "ԁ": "d", "ԛ": "q", "ԝ": "w", "ո": "n", "ս": "u", "օ": "o",
    "α": "a", "β": "b", "ε": "e", "η": "n", "ι": "i", "κ": "k", "ν": "v", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "χ": "x",
    "ɑ": "a", "ɡ": "g", "ı": "i", "ɩ": "i",
}
# Digits that stand for letters.
DIGITS = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "9": "g"}
SIGNS = {"@": "a", "$": "s"}
INVISIBLE = dict.fromkeys((0xAD, 0x200B, 0x200C, 0x200D, 0x2060, 0xFEFF))

#: Marks laid over letters that make no letter of an alphabet with them; letters such as é stay, as folding them mixes words up.
ACCENTS = dict.fromkeys(range(0x300, 0x370))

_TABLE = INVISIBLE | ACCENTS | {ord(k): v for k, v in (LOOK_ALIKES | DIGITS).items()}
_SIGN = re.compile(r"[@$](?=[^\W\d_])|(?<=[^\W\d_])@(?=\w)")
_WORD = re.compile(r"[^\W_]+")

#: Phrases in which a word of the lexicon is harmless, besides those that are learned.
EXCEPTIONS = ("trash can", "trash bin", "clown fish", "class clown", "sore loser bracket")


def entries(folded: str) -> set[str]:
    """The words of a text, and the stems of its longer words, marked by a final ``*``."""
    words = set(_WORD.findall(folded))
    return words | {w[:STEM] + "*" for w in words if len(w) > STEM}


def fold(text: str) -> str:
    if not text.isascii():
        text = unicodedata.normalize("NFKC", text)
    text = text.lower()
    if "@" in text or "$" in text:
        text = _SIGN.sub(lambda m: SIGNS[m.group()], text)
    return " ".join(text.translate(_TABLE).split())


@dataclass
class Lexicon:
    weights: dict[str, float]
    exceptions: tuple[str, ...] = EXCEPTIONS
    #: intercept, then coefficients of any hit, log of total weight, log of weight per 100 words
    link: tuple[float, float, float, float] = (-4.0, 2.0, 1.0, 1.0)
    _automaton: ahocorasick.Automaton | None = field(default=None, repr=False)

    def automaton(self) -> ahocorasick.Automaton:
        if self._automaton is None:
            a = ahocorasick.Automaton()
            for w, x in self.weights.items():
                stem = w.endswith("*")
                w = w.rstrip("*")
                # a word that is also the stem of others: both count where it stands whole
                had = a.get(w, (0, 0.0, 0.0))
                a.add_word(w, (len(w), had[1] + x, had[2]) if not stem else (len(w), had[1], had[2] + x))
            for e in self.exceptions:
                a.add_word(fold(e), (len(fold(e)), None, None))
            if len(a):
                a.make_automaton()
            self._automaton = a
        return self._automaton

    def hits(self, folded: str) -> list[tuple[int, int, float]]:
        """(start, end, weight) of the matches that count."""
        a = self.automaton()
        if not len(a):
            return []
        found, spared = [], []
        n = len(folded)
        for last, (size, whole, stem) in a.iter(folded):
            start, end = last + 1 - size, last + 1
            if start and folded[start - 1].isalnum():
                continue
            if end < n and folded[end].isalnum():
                if stem:
                    found.append((start, end, stem))
            elif whole is None:
                spared.append((start, end))
            elif whole:
                found.append((start, end, whole))
        if spared:
            found = [h for h in found if not any(s <= h[0] and h[1] <= e for s, e in spared)]
        return found

    def measure(self, text: str) -> tuple[float, int]:
        """Weight of the hits, and words of the text."""
        folded = fold(text)
        return sum(h[2] for h in self.hits(folded)), folded.count(" ") + bool(folded)

    def surroundings(self, folded: str) -> set[str]:
        """The hits that count, each with the word before it and with the word behind it."""
        out = set()
        for start, end, _ in self.hits(folded):
            end = next((k for k in range(end, len(folded)) if not folded[k].isalnum()), len(folded))  # a stem's whole word
            if start > 1 and folded[start - 1] == " " and folded[start - 2].isalnum():
                first = start - 1
                while first and folded[first - 1].isalnum():
                    first -= 1
                out.add(folded[first:end])
            if end + 1 < len(folded) and folded[end] == " " and folded[end + 1].isalnum():
                last = end + 1
                while last < len(folded) and folded[last].isalnum():
                    last += 1
                out.add(folded[start:last])
        return out


def features(weight: np.ndarray, words: np.ndarray) -> np.ndarray:
    return np.stack([np.ones(len(weight)), weight > 0, np.log1p(weight), np.log1p(100 * weight / np.maximum(words, 1))], axis=1)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -35, 35)))


def fit_link(weight: np.ndarray, words: np.ndarray, label: np.ndarray, ridge: float = 0.05) -> tuple[float, ...]:
    """Logistic regression by Newton's method."""
    x, b = features(weight, words), np.zeros(4)
    for _ in range(40):
        p = sigmoid(x @ b)
        penalty = ridge * np.array([0, 1, 1, 1])
        step = np.linalg.solve(x.T @ (x * (p * (1 - p) + 1e-9)[:, None]) + np.diag(penalty + 1e-9), x.T @ (label - p) - penalty * b)
        b = b + step
        if np.abs(step).max() < 1e-6:
            break
    return tuple(float(v) for v in b)


def entry_counts(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(word, held, toxic, other) of batches (text, label, part): documents that hold each entry, with the documents counted under the empty word.

    A word may come several times, as counts are handed on whenever there are COUNTED_ENTRIES of them.
    """
    toxic, other, n = Counter(), Counter(), Counter()

    def handed_on():
        rows = chain(((w, h, c, 0) for (w, h), c in toxic.items()), ((w, h, 0, c) for (w, h), c in other.items()))
        rows = chain(rows, (("", h, n[h, True], n[h, False]) for h in (False, True)))
        while some := list(islice(rows, 50_000)):
            kinds = (pa.string(), pa.bool_(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*some, strict=True), kinds, strict=True)], names=["word", "held", "toxic", "other"])
        for c in (toxic, other, n):
            c.clear()

    for b in batches:
        for text, label, part in zip(b.column("text"), b.column("label").to_pylist(), b.column("part").to_pylist(), strict=True):
            held, label = part == 2, bool(label)
            (toxic if label else other).update((w, held) for w in entries(fold(text.as_py())))
            n[held, label] += 1
            if len(toxic) + len(other) >= COUNTED_ENTRIES:
                yield from handed_on()
    yield from handed_on()


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS) -> Lexicon:
    """Learn lexicon and link from at most sample_rows labelled documents."""
    ship(docs.sparkSession)
    sample = stage(labelled_sample(docs, labels, "toxic", sample_rows).withColumn("part", F.abs(F.xxhash64("doc_id", F.lit(3))) % 3))

    own = lambda c: F.sum(F.when(~F.col("held"), F.col(c)).otherwise(0)).alias(c)
    counts = stage(
        sample.mapInArrow(tidy(entry_counts), "word string, held boolean, toxic long, other long")
        .groupBy("word").agg(own("toxic"), own("other"), F.sum("toxic").alias("toxic_all"), F.sum("other").alias("other_all"))
        .where((F.col("word") == "") | (F.col("toxic_all") >= MIN_TOXIC_DOCS))
    )
    totals = counts.where("word = ''").first()
    if totals is None or not totals.toxic or not totals.other:
        return Lexicon({}, link=(-35.0, 0.0, 0.0, 0.0))

    def words(toxic: str, other: str) -> dict[str, float]:
        odds = F.log((F.col(toxic) + 0.5) / (totals[toxic] + 1.0)) - F.log((F.col(other) + 0.5) / (totals[other] + 1.0))
        kept = counts.where(F.col("word") != "").where(F.col(toxic) >= MIN_TOXIC_DOCS).withColumn("weight", odds).where(F.col("weight") >= MIN_LOG_ODDS)
        kept = kept.orderBy(F.desc(F.col("weight") * F.col(toxic)), "word").limit(LEXICON_WORDS)
        return {r.word: float(r.weight) for r in kept.collect()}

    lexicon = Lexicon(words("toxic_all", "other_all"))

    @tidy
    def surround(batches):
        lex = Lexicon(lexicon.weights)
        for b in batches:
            rows = [(p, part == 2, bool(label)) for text, label, part in zip(b.column("text").to_pylist(), b.column("label").to_pylist(), b.column("part").to_pylist(), strict=True) for p in lex.surroundings(fold(text))]
            cols = list(zip(*rows, strict=True)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.string(), pa.bool_(), pa.bool_()), strict=True)], names=["phrase", "held", "toxic"])

    around = stage(sample.mapInArrow(surround, "phrase string, held boolean, toxic boolean").groupBy("phrase", "held", "toxic").count())

    def phrases(where: str) -> tuple[str, ...]:
        by = around.where(where).groupBy("phrase").agg(F.sum(F.when(F.col("toxic"), F.col("count")).otherwise(0)).alias("t"), F.sum(F.when(~F.col("toxic"), F.col("count")).otherwise(0)).alias("c"))
        rows = by.where((F.col("t") == 0) & (F.col("c") >= MIN_CLEAN_DOCS)).orderBy(F.desc("c"), "phrase").limit(EXCEPTION_PHRASES).collect()
        return EXCEPTIONS + tuple(r.phrase for r in rows)

    # the link is learned where the lexicon did not look; then lexicon and phrases take in those documents too
    seen = measured(sample.where("part = 2"), Lexicon(words("toxic", "other"), phrases("not held")), keep=("label",)).toPandas()
    lexicon.exceptions = phrases("true")
    if seen.label.nunique() == 2:
        lexicon.link = fit_link(seen.weight.to_numpy(), seen.words.to_numpy(), seen.label.to_numpy())
    drop(sample, counts, around)
    return lexicon


def measured(docs: DataFrame, lexicon: Lexicon, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns with weight (of the hits), words, hits and score."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast((lexicon.weights, lexicon.exceptions, lexicon.link))
    names = list(keep)
    fields = [docs.schema[n] for n in names]
    ddl = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in fields] + ["weight double, words long, score double"])

    @tidy
    def run(batches):
        lex = Lexicon(*shared.value)
        for b in blocks(batches, at):
            got = [lex.measure(t) for t in b.texts()]
            weight, words = np.array([g[0] for g in got], dtype=float), np.array([g[1] for g in got], dtype=np.int64)
            score = sigmoid(features(weight, words) @ np.array(lex.link))
            cols = [b.rows.column(b.rows.schema.get_field_index(n)) for n in names]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(weight), pa.array(words), pa.array(score)], names=[*names, "weight", "words", "score"])

    at = text if text in keep else "_text"
    extra = [] if text in keep else [docs[text].alias(at)]
    return docs.select(*[docs[n] for n in names], *extra).mapInArrow(run, ddl)


def op4_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    lexicon = fit(docs, labels.where(~in_fold(5, 0)))
    out = measured(docs, lexicon)
    return out.select("doc_id", in_fold(5, 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
