"""Language identification of mixed text: script ranges, per-word scores and a Viterbi path.

Every word is scored for every language by its letter trigrams (with word boundaries), as log
probabilities learned from labelled text. Scripts narrow the candidates first: a language is a
candidate for a word only if the word's script made up at least ``SCRIPT_SHARE`` of the letters
it was learned from. The most likely path through the words, with a penalty for each
change of language, labels spans; the document's language is the one that labels most letters, which
may count the less the later they stand: of a few rates of decay, learning keeps the one that
agrees best with the given languages. The score is that share of letters times how sure the
trigrams are of the words so labelled.

Nulls: a null text is empty. Text without a letter has language ``und`` and score 0. A word whose
script no language has is labelled with its neighbours. Training rows need a text and a language;
with none to learn from, every text is ``und``. Ties go to the language that sorts first. Very long texts are labelled whole, in a
block of their own. Rows are independent, so repeated rows, empty
tables and further columns need no rule of their own.
"""

from __future__ import annotations

import unicodedata
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.shipping import ship
from .blocks import Block, blocks, row_slices, runs, tidy
from .sampling import in_fold, sampled

#: Labelled documents used for learning, the first by a hash of the id. The bound of the model's sample.
SAMPLE_ROWS = 4000
TABLE_BITS = 16
#: Letters whose trigrams are coded and scored at a time.
SLICE_LETTERS = 1 << 17
SWITCH_PENALTY = 6.0
SCRIPT_SHARE = 0.005
#: Letters after which a letter counts 1/e of the first, as tried in learning.
DECAYS = (np.inf, 1000.0, 200.0, 40.0)
#: Names of the scripts told apart, by the first word of Unicode's character names; all else is "OTHER".
SCRIPTS = ("LATIN", "GREEK", "CYRILLIC", "ARMENIAN", "HEBREW", "ARABIC", "DEVANAGARI", "BENGALI", "THAI", "GEORGIAN", "HANGUL", "HIRAGANA", "KATAKANA", "CJK")
OTHER = len(SCRIPTS)
UND = "und"


@lru_cache(maxsize=1)
def letters() -> tuple[np.ndarray, np.ndarray]:
    """By code point: is it a letter, its script."""
    n = 0x110000
    is_letter, script = np.zeros(n, dtype=bool), np.full(n, OTHER, dtype=np.uint8)
    place = {s: i for i, s in enumerate(SCRIPTS)}
    for i in range(n):
        c = chr(i)
        if c.isalpha():
            is_letter[i] = True
            script[i] = place.get(unicodedata.name(c, "").partition(" ")[0].partition("-")[0], OTHER)
    return is_letter, script


@dataclass
class Model:
    langs: list[str]
    table: np.ndarray  # (2**TABLE_BITS, languages): log probabilities of trigrams
    scripts: np.ndarray  # (scripts, languages): may a word of the script be of the language
    decay: float = np.inf


@dataclass
class Words:
    """The words of a block: rows, letters, and the trigram codes of all of them in a row."""

    row: np.ndarray
    size: np.ndarray
    script: np.ndarray
    codes: np.ndarray
    first: np.ndarray  # where each word's trigrams begin


def _slices(size: np.ndarray) -> list[tuple[int, int]]:
    """Consecutive words in portions of about SLICE_LETTERS letters."""
    ends = np.cumsum(size)
    cuts = np.searchsorted(ends, np.arange(SLICE_LETTERS, int(ends[-1]) if len(ends) else 0, SLICE_LETTERS), side="right")
    cuts = np.unique(np.concatenate([[0], cuts, [len(size)]]))
    return list(zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True))


def cut(block: Block) -> Words:
    is_letter, script = letters()
    texts = [t.lower() for t in block.texts()]
    off = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
    cp = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    del texts
    starts, ends, row = runs(is_letter[cp], off)
    size = ends - starts
    # each word between two marks, one after the other: as many trigrams as letters
    first = np.cumsum(size) - size
    codes = np.zeros(int(size.sum()), dtype=np.uint16)
    for a, b in _slices(size):
        own, begin = size[a:b], first[a:b] - first[a]
        n = int(own.sum())
        mid = cp[np.repeat(starts[a:b] - begin, own) + np.arange(n)].astype(np.uint64)
        left, right = np.zeros_like(mid), np.zeros_like(mid)
        left[1:], right[:-1] = mid[:-1], mid[1:]
        left[begin] = 1
        right[begin + own - 1] = 2
        with np.errstate(over="ignore"):
            h = (left * np.uint64(0x9E3779B97F4A7C15)) ^ (mid * np.uint64(0xC2B2AE3D27D4EB4F)) ^ (right * np.uint64(0x165667B19E3779F9))
            codes[first[a] : first[a] + n] = (h * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(64 - TABLE_BITS)
    return Words(row, size, script[cp[starts]] if len(starts) else np.zeros(0, np.uint8), codes, first)


def train(texts: list[str], langs: list[str]) -> Model:
    names = sorted(set(langs))
    counts = np.zeros((len(names), 1 << TABLE_BITS))
    scripts = np.zeros((OTHER + 1, len(names)))
    for k, name in enumerate(names):
        own = [t for t, la in zip(texts, langs, strict=True) if la == name]
        for at in range(0, len(own), 200):
            batch = pa.record_batch({"text": pa.array(own[at : at + 200], pa.string())})
            for b in blocks([batch]):
                w = cut(b)
                counts[k] += np.bincount(w.codes, minlength=1 << TABLE_BITS)
                scripts[:, k] += np.bincount(w.script, weights=w.size, minlength=OTHER + 1)
    p = (counts + 0.5) / (counts.sum(axis=1, keepdims=True) + 0.5 * (counts.sum(axis=0) > 0).sum() + 1)
    share = scripts / np.maximum(scripts.sum(axis=0, keepdims=True), 1)
    model = Model(names, np.ascontiguousarray(np.log(p).T.astype(np.float32)), share >= SCRIPT_SHARE)
    right = dict.fromkeys(DECAYS, 0)
    for b in blocks([pa.record_batch({"text": pa.array(texts, pa.string()), "at": pa.array(range(len(texts)))})]):
        w, _, label = label_block(model, b)
        want = np.array([names.index(langs[i]) for i in b.rows.column("at").to_pylist()])
        for d in DECAYS:
            right[d] += int((masses(w, label, b.n, len(names), d).argmax(axis=1) == want).sum())
    model.decay = max(DECAYS, key=lambda d: (right[d], d))
    return model


def masses(w: Words, label: np.ndarray, n: int, k: int, decay: float) -> np.ndarray:
    """(documents, languages): letters by label, discounted by their place."""
    before = np.cumsum(w.size) - w.size
    first = row_slices(w.row, n)[w.row]
    value = w.size * np.exp(-(before - before[first]) / decay) if len(w.row) else w.size
    return np.bincount(w.row * k + label, weights=value, minlength=n * k).reshape(n, k)


def word_scores(model: Model, w: Words) -> np.ndarray:
    """(words, languages): 0 for words whose script leaves no candidate."""
    if not len(w.row):
        return np.zeros((0, len(model.langs)), np.float32)
    s = np.empty((len(w.row), len(model.langs)), dtype=np.float32)
    for a, b in _slices(w.size):
        own = model.table[w.codes[w.first[a] : w.first[b - 1] + w.size[b - 1]]]
        s[a:b] = np.add.reduceat(own, w.first[a:b] - w.first[a], axis=0)
    ok = model.scripts[w.script]
    s = np.where(ok, s, -1e4)
    s[~ok.any(axis=1)] = 0
    return s


def viterbi(scores: np.ndarray, rows: np.ndarray, n: int, penalty: float = SWITCH_PENALTY) -> np.ndarray:
    """Labels of all words, the documents of a block advanced side by side, one word a step."""
    label = np.zeros(len(rows), dtype=np.int64)
    if not len(rows):
        return label
    cuts = row_slices(rows, n)
    begin, count = cuts[:-1], np.diff(cuts)
    order = np.argsort(-count, kind="stable")
    begin, count = begin[order], count[order]
    steps = int(count[0])
    alive = np.searchsorted(-count, -np.arange(steps), side="left")  # documents with more than t words
    best = np.zeros((n, scores.shape[1]), dtype=np.float64)
    stay = np.ones(scores.shape, dtype=bool)
    top = np.zeros(len(rows), dtype=np.int16)  # the best language after each word
    for t in range(steps):
        m = alive[t]
        at = begin[:m] + t
        b = best[:m]
        if t:
            jump = b.max(axis=1) - penalty
            keep = b >= jump[:, None]
            stay[at] = keep
            b = np.where(keep, b, jump[:, None])
        b = b + scores[at]
        best[:m] = b
        top[at] = b.argmax(axis=1)
    state = top[np.minimum(begin + np.maximum(count, 1), len(rows)) - 1].astype(np.int64)
    for t in range(steps - 1, -1, -1):
        m = alive[t]
        at = begin[:m] + t
        ends = count[:m] - 1 == t
        s = np.where(ends, top[at], state[:m])
        label[at] = s
        if t:
            state[:m] = np.where(stay[at, s], s, top[at - 1])
    return label


def label_block(model: Model, block: Block) -> tuple[Words, np.ndarray, np.ndarray]:
    w = cut(block)
    s = word_scores(model, w)
    return w, s, viterbi(s, w.row, block.n) if model.langs else np.zeros(len(w.row), np.int64)


def verdicts(model: Model, block: Block) -> tuple[list[str], np.ndarray]:
    w, s, label = label_block(model, block)
    k = len(model.langs)
    if not k or not len(w.row):
        return [UND] * block.n, np.zeros(block.n)
    mass = masses(w, label, block.n, k, model.decay)
    total = mass.sum(axis=1)
    win = mass.argmax(axis=1)
    mine = np.flatnonzero(label == win[w.row])
    sums = np.stack([np.bincount(w.row[mine], weights=s[mine, j], minlength=block.n) for j in range(k)], axis=1)
    got = sums[np.arange(block.n), win]
    sums[np.arange(block.n), win] = -np.inf
    margin = got - sums.max(axis=1) if k > 1 else got * 0 + 30
    words = np.bincount(w.row[mine], minlength=block.n)
    sure = 1 / (1 + np.exp(-np.clip(2 * margin / np.sqrt(np.maximum(words, 1)), -30, 30)))
    score = np.where(total > 0, mass[np.arange(block.n), win] / np.maximum(total, 1e-300) * sure, 0.0)
    return [model.langs[i] if t else UND for i, t in zip(win, total, strict=True)], score


def fit(docs: DataFrame, sample_rows: int = SAMPLE_ROWS) -> Model:
    """Learn from docs (doc_id, text, lang); at most sample_rows of them, chosen by a hash of the id."""
    marked = docs.select("doc_id", "text", "lang").where("text is not null and lang is not null")
    rows = sampled(marked, sample_rows).select("text", "lang").toArrow()
    return train(rows.column("text").to_pylist(), rows.column("lang").to_pylist())


def identify(docs: DataFrame, model: Model, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns with lang_pred and score."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast((model.langs, model.table, model.scripts, model.decay))
    names = list(keep)
    fields = [docs.schema[n] for n in names]
    ddl = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in fields] + ["lang_pred string", "score double"])

    @tidy
    def run(batches):
        m = Model(*shared.value)
        for b in blocks(batches, at):
            lang, score = verdicts(m, b)
            cols = [b.rows.column(b.rows.schema.get_field_index(n)) for n in names]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(lang, pa.string()), pa.array(score, pa.float64())], names=[*names, "lang_pred", "score"])

    at = text if text in keep else "_text"
    extra = [] if text in keep else [docs[text].alias(at)]
    return docs.select(*[docs[n] for n in names], *extra).mapInArrow(run, ddl)


def spans(docs: DataFrame, model: Model, text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(id, first_word, words, letters, lang): the runs of words that got the same label."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast((model.langs, model.table, model.scripts, model.decay))
    kind = docs.schema[id_col].dataType.simpleString()

    @tidy
    def run(batches):
        m = Model(*shared.value)
        for b in blocks(batches, "_text"):
            w, _, label = label_block(m, b)
            if not len(w.row) or not m.langs:
                continue
            new = np.ones(len(label), dtype=bool)
            new[1:] = (label[1:] != label[:-1]) | (w.row[1:] != w.row[:-1])
            at = np.flatnonzero(new)
            first = at - row_slices(w.row, b.n)[w.row[at]]
            ids = b.rows.column(0).take(pa.array(w.row[at]))
            yield pa.RecordBatch.from_arrays(
                [ids, pa.array(first), pa.array(np.diff(np.append(at, len(label)))), pa.array(np.add.reduceat(w.size, at)), pa.array([m.langs[i] for i in label[at]])],
                names=[id_col, "first_word", "words", "letters", "lang"],
            )

    cols = docs.select(docs[id_col], docs[text].alias("_text"))
    return cols.mapInArrow(run, f"`{id_col}` {kind}, first_word long, words long, letters long, lang string")


def op10_langid(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = fit(docs.where(~in_fold(5, 0)).select("doc_id", "text", "lang"))
    out = identify(docs.select("doc_id", "text"), model)
    return out.select("doc_id", in_fold(5, 0).alias("held_out"), "lang_pred", "score")
