"""Batches of queries answered in one pass over the strings: each task cuts its strings into grams in numpy and answers all queries
on them, so no list entry is shuffled. The tables of idfs and of query vectors go to the workers, up to bounds."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import bounds
from ..plans.shipping import ship

#: Idfs, and entries of query vectors, up to which they go to the workers; beyond, callers join.
TOKENS, VECTORS = 1_000_000, 2_000_000
#: Strings whose lists meet in an early-stopped block, and cells of a dense table of strings and queries.
BLOCK, CELLS = 200_000, 2_000_000
#: A dense table of query weights has at most so many cells.
DENSE = 16_000_000

_BITS = 21


def bounded(df: DataFrame, most: int) -> pd.DataFrame | None:
    """df on the driver, or None if it has more rows than that."""
    out = df.limit(most + 1).toArrow()
    return out.to_pandas() if out.num_rows <= most else None


def local(df: DataFrame, most: int = TOKENS) -> DataFrame:
    """df computed once and held as literal rows, or df itself if it has more than most."""
    out = df.limit(most + 1).toArrow()
    return df.sparkSession.createDataFrame(out, df.schema) if out.num_rows <= most else df


def cut(strings: list, n: int, pad: str | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(rows, places, codes): each string's distinct grams as places in codes, by row; a code holds n characters of 21 bits."""
    side = (pad or "") * (n - 1)
    flat = np.frombuffer((side + (side + side).join(["" if s is None else s for s in strings]) + side).encode("utf-32-le", "surrogatepass"), np.uint32)
    size = np.fromiter((0 if s is None else len(s) for s in strings), np.int64, len(strings)) + 2 * len(side)
    many = np.maximum(size - n + 1, 0)
    many[[i for i, s in enumerate(strings) if s is None]] = 0
    rows = np.repeat(np.arange(len(strings)), many)
    at = np.arange(len(rows)) + np.repeat(np.cumsum(size) - size - (np.cumsum(many) - many), many)
    code = np.zeros(len(rows), np.int64)
    for k in range(n):
        code = code << _BITS | flat[at + k]
    coded = pa.array(code).dictionary_encode()
    codes, place = coded.dictionary.to_numpy(), coded.indices.to_numpy().astype(np.int64)
    key = rows * max(len(codes), 1) + place
    key.sort()
    key = key[np.concatenate([[True], key[1:] != key[:-1]])] if len(key) else key
    rows = key // max(len(codes), 1)
    return rows, key - rows * max(len(codes), 1), codes


def encode(tokens: list[str]) -> np.ndarray:
    out = np.zeros(len(tokens), np.int64)
    for i, t in enumerate(tokens):
        c = 0
        for x in t:
            c = c << _BITS | ord(x)
        out[i] = c
    return out


def decode(codes: np.ndarray, n: int) -> list[str]:
    mask = (1 << _BITS) - 1
    return ["".join(chr(c >> _BITS * (n - 1 - k) & mask) for k in range(n)) for c in codes.tolist()]


def frequencies(coll: DataFrame, n: int, pad: str | None) -> DataFrame:
    """(t, df) of coll (sid, s); the row whose t is null counts the strings."""
    ship(coll.sparkSession)

    def merged(held):
        codes, place = np.unique(np.concatenate([c for c, _ in held]), return_inverse=True)
        return codes, np.bincount(place, np.concatenate([d for _, d in held])).astype(np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = lambda t, df: pa.RecordBatch.from_arrays([pa.array(t, pa.string()), pa.array(df, pa.int64())], ["t", "df"])
        strings, held = 0, []
        for b in batches:
            strings += b.num_rows
            _, place, codes = cut(b.column(0).to_pylist(), n, pad)
            if len(codes):
                held.append((codes, np.bincount(place, minlength=len(codes))))
            if sum(len(c) for c, _ in held) > 500_000:
                held = [merged(held)]
                if len(held[0][0]) > 250_000:
                    yield out(decode(held[0][0], n), held[0][1])
                    held = []
        if held:
            codes, df = merged(held)
            yield out(decode(codes, n), df)
        yield out([None], [strings])

    return coll.select("s").mapInArrow(run, "t string, df long").groupBy("t").agg(F.sum("df").alias("df"))


# -- what goes to the workers --


@dataclass(frozen=True)
class Ask:
    """Queries with the idfs that they and the strings are weighed by: vectors (qid, t, idf, lq, tau), idf (t, idf)."""

    vectors: pd.DataFrame
    idf: pd.DataFrame


class Table:
    """The asks of one pass: all tokens as sorted codes, their masses by ask, and the queries' tokens by token."""

    def __init__(self, asks: list[Ask], n: int, pad: str | None, norm: str):
        self.n, self.pad, self.norm = n, pad, norm
        weigh = (lambda x: x) if norm == "l1" else np.square
        coded = [encode(a.idf["t"].tolist()) for a in asks]
        self.codes = np.unique(np.concatenate(coded))
        self.mass = np.zeros((len(asks), len(self.codes)))
        keys, toks, mass = [], [], []
        self.ask, self.qid, self.lq, self.tau = [], [], [], []
        for i, (a, codes) in enumerate(zip(asks, coded)):
            self.mass[i, np.searchsorted(self.codes, codes)] = weigh(a.idf["idf"].to_numpy(float))
            v = a.vectors
            first = v.drop_duplicates("qid")
            where = pd.Series(np.arange(len(first)) + len(self.qid), index=first["qid"].to_numpy())
            place = self.places(encode(v["t"].tolist()))
            held = place >= 0
            keys.append(where.loc[v["qid"].to_numpy()].to_numpy()[held])
            toks.append(place[held])
            mass.append(weigh(v["idf"].to_numpy(float))[held])
            self.ask += [i] * len(first)
            self.qid += first["qid"].tolist()
            self.lq += first["lq"].tolist()
            self.tau += first["tau"].tolist() if "tau" in first else [0.0] * len(first)
        self.ask, self.qid, self.lq, self.tau = np.array(self.ask, np.int64), np.array(self.qid, np.int64), np.array(self.lq, float), np.array(self.tau, float)
        toks, keys, mass = np.concatenate(toks), np.concatenate(keys), np.concatenate(mass)
        order = np.lexsort([keys, toks])
        self.key, self.share = keys[order], mass[order]
        self.start = np.searchsorted(toks[order], np.arange(len(self.codes) + 1))
        self.least = self.tau**2 * (self.lq if norm == "l1" else self.lq**2) * (1 - 1e-6)

    def places(self, codes: np.ndarray) -> np.ndarray:
        """Where codes are among the tokens, or -1."""
        if not len(self.codes):
            return np.full(len(codes), -1)
        at = np.minimum(np.searchsorted(self.codes, codes), len(self.codes) - 1)
        return np.where(self.codes[at] == codes, at, -1)

    def read(self, strings: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(rows, tokens, lens): the strings' known tokens and, by ask, their lengths."""
        rows, place, codes = cut(strings, self.n, self.pad)
        tok = self.places(codes)[place]
        rows, tok = rows[tok >= 0], tok[tok >= 0]
        lens = np.stack([np.bincount(rows, m[tok], len(strings)) for m in self.mass])
        return rows, tok, lens if self.norm == "l1" else np.sqrt(lens)

    def shared(self, rows: np.ndarray, tok: np.ndarray, m: int) -> np.ndarray:
        """The mass that each of m strings shares with each query: by single products, or by a product of tables where these are full."""
        count = np.diff(self.start)
        met = count[tok] > 0
        rows, tok = rows[met], tok[met]
        many, wide, asked = count[tok], len(self.qid), np.flatnonzero(count)
        if wide * len(asked) <= DENSE and many.sum() * 3e-8 > m * wide * len(asked) * 1e-10:
            place = np.cumsum(count > 0) - 1
            if not hasattr(self, "_dense"):
                self._dense = np.zeros((len(asked), wide))
                self._dense[place[np.repeat(np.arange(len(count)), count)], self.key] = self.share
            x = np.zeros((m, len(asked)))
            x[rows, place[tok]] = 1
            return x @ self._dense
        at = np.arange(many.sum()) + np.repeat(self.start[tok] - (np.cumsum(many) - many), many)
        return np.bincount(np.repeat(rows * wide, many) + self.key[at], self.share[at], m * wide).reshape(m, wide)


def thresholds(coll: DataFrame, table: Table) -> DataFrame:
    """(ask, qid, sid, score, s) of the pairs that reach the queries' tau: first by the mass shared, then by length and score."""
    ship(coll.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        low, high = bounds.length_window(table.tau, table.lq, table.norm)
        step = max(1, CELLS // max(1, len(table.qid), int((np.diff(table.start) > 0).sum())))
        for b in batches:
            strings = b.column(1).to_pylist()
            rows, tok, lens = table.read(strings)
            for a in range(0, len(strings), step):
                m = min(step, len(strings) - a)
                i, j = np.searchsorted(rows, [a, a + m])
                x = table.shared(rows[i:j] - a, tok[i:j], m)
                r, q = np.nonzero((x >= table.least) & (x > 0))
                x, r = x[r, q], r + a
                length = lens[table.ask[q], r]
                score = x / (np.sqrt(table.lq[q] * length) if table.norm == "l1" else table.lq[q] * length)
                keep = (length >= low[q]) & (length <= high[q]) & (score >= table.tau[q] - bounds.EPS)
                r, q = pa.array(r[keep]), q[keep]
                yield pa.RecordBatch.from_arrays([pa.array(table.ask[q].astype(np.int32)), pa.array(table.qid[q]), b.column(0).take(r), pa.array(score[keep]), b.column(1).take(r)], ["ask", "qid", "sid", "score", "s"])

    return coll.select(F.col("sid").cast("long").alias("sid"), "s").mapInArrow(run, "ask int, qid long, sid long, score double, s string")


# -- early termination --


def early_stop_lists(lists: list[np.ndarray], mass: np.ndarray, lens: np.ndarray, lq: float, tau: float | None, k: int | None, random_access: bool, floor: float = 0.0) -> tuple[np.ndarray, np.ndarray, int, int]:
    """(ranks, scores, sorted reads, look-ups) of one query; lists hold ranks of strings by length, ascending, and lens the lengths by rank.

    All lists are read from their tops in turns that grow. Weights fall as lengths grow, so no string further down can score more
    than the sum of mass / (lq * next length) over the lists. With tau every string from it on is answered, else the k best and what
    ties with them; floor is a score below which nothing is asked for.
    """
    lower, seen = np.zeros(len(lens)), np.zeros(len(lens), bool)
    whole = np.bincount(np.concatenate(lists), np.repeat(mass, [len(x) for x in lists]), len(lens)) if random_access and lists else None
    reads = looks = cursor = 0
    step, longest = 32, max(map(len, lists), default=0)
    slack = bounds.EPS if tau is not None else 2e-9
    while cursor < longest:
        for x, w in zip(lists, mass):
            new = x[cursor : cursor + step]
            reads += len(new)
            if random_access:
                fresh = new[~seen[new]]
                looks += len(fresh) * (len(lists) - 1)
                lower[fresh] = whole[fresh]
            else:
                lower[new] += w
            seen[new] = True
        cursor += step
        step += step // 4
        live = [i for i, x in enumerate(lists) if cursor < len(x)]
        if not live:
            break
        front = np.array([lens[lists[i][cursor]] for i in live])
        at = None
        if tau is None:
            at = np.flatnonzero(seen)
            best = lower[at] / (lq * lens[at])
            want = max(floor, np.partition(best, len(best) - k)[len(best) - k] if len(best) >= k else -1.0) - slack
        else:
            want = tau - slack
        if (mass[live] / (lq * front)).sum() >= want:
            continue
        if random_access:
            break
        # a list that is past a string's length, or ended, cannot hold it any more
        order = np.argsort(front)
        rest = np.concatenate([[0.0], np.cumsum(mass[live][order])])
        at = np.flatnonzero(seen) if at is None else at
        more = rest[np.searchsorted(front[order], lens[at] + slack, "right")]
        if not ((more > 0) & ((lower[at] + more) / (lq * lens[at]) >= want)).any():
            break
    at = np.flatnonzero(seen)
    score = lower[at] / (lq * lens[at])
    if tau is not None:
        keep = score >= tau - slack
    else:
        keep = score >= max(floor, np.partition(score, len(score) - k)[len(score) - k] if len(score) >= k else 0.0) - slack
    return at[keep], score[keep], reads, looks


EARLY = "method int, qid long, sid long, score double, reads long, looks long, available long"


def _best(score: np.ndarray, sid: np.ndarray, k: int) -> np.ndarray:
    """Places of the k best; ties go to the lesser sid."""
    return np.lexsort([sid, -np.round(score, 9)])[:k]


def early_stops(coll: DataFrame, table: Table, methods: list[tuple[bool, bool]], tau: float | None, k: int | None, size: int = 0) -> DataFrame:
    """(method, qid, sid, score, reads, looks, available) for methods (look-ups or none, window or none), L2: answers, and the reads
    and lengths of lists on one row a block and query. Blocks hold up to BLOCK strings, and the k best of each are answered."""
    ship(coll.sparkSession)
    size = size or BLOCK

    def answer(parts: list, known: np.ndarray) -> pa.RecordBatch:
        sid, lens = np.concatenate([p[0] for p in parts]), np.concatenate([p[3] for p in parts])
        base = np.cumsum([0, *[len(p[0]) for p in parts[:-1]]])
        rows, tok = np.concatenate([p[1] + b for p, b in zip(parts, base)]), np.concatenate([p[2] for p in parts])
        order = np.lexsort([sid, lens])
        sid, lens = sid[order], lens[order]
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(len(order))
        key = tok * len(order) + rank[rows]
        key.sort()
        asked = np.flatnonzero(np.diff(table.start))
        begin = dict(zip(asked.tolist(), np.searchsorted(key, asked * len(order)).tolist()))
        end = dict(zip(asked.tolist(), np.searchsorted(key, (asked + 1) * len(order)).tolist()))
        entry = key % max(len(order), 1)
        of = np.repeat(np.arange(len(table.codes)), np.diff(table.start))
        by_query = np.argsort(table.key, kind="stable")
        starts = np.searchsorted(table.key[by_query], np.arange(len(table.qid) + 1))
        out = []
        for q, qid in enumerate(table.qid.tolist()):
            mine = by_query[starts[q] : starts[q + 1]]
            lists, mass = [entry[begin[t] : end[t]] for t in of[mine].tolist()], table.share[mine]
            whole = sum(map(len, lists))
            if not whole:
                continue
            for i, (random_access, windowed) in enumerate(methods):
                use = lists
                if windowed:
                    low, high = bounds.length_window(tau, table.lq[q])
                    low, high = np.searchsorted(lens, low), np.searchsorted(lens, high, "right")
                    use = [x[np.searchsorted(x, low) : np.searchsorted(x, high)] for x in lists]
                floor = 0.0 if k is None else known[i, q, 0]
                at, score, reads, looks = early_stop_lists(use, mass, lens, table.lq[q], tau, k, random_access, floor)
                if k is not None:
                    top = _best(score, sid[at], k)
                    at, score = at[top], score[top]
                    known[i, q] = np.sort(np.concatenate([known[i, q], score]))[-k:]
                m = max(len(at), 1)
                once = lambda x, m=m: [x] + [0] * (m - 1)
                out.append((np.full(m, i), np.full(m, qid), sid[at].tolist() or [None], score.tolist() or [None], once(reads), once(looks), once(whole)))
        columns = [[x for o in out for x in o[c]] for c in range(7)]
        kinds = [pa.int32(), pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64(), pa.int64()]
        return pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(columns, kinds)], [x.split()[0] for x in EARLY.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = np.diff(table.start)
        known = np.zeros((len(methods), len(table.qid), k or 1))
        parts, held = [], 0
        for b in batches:
            rows, tok, lens = table.read(b.column(1).to_pylist())
            met = count[tok] > 0
            parts.append((b.column(0).to_numpy(), rows[met].astype(np.int32), tok[met], lens[0]))
            held += b.num_rows
            if held >= size:
                yield answer(parts, known)
                parts, held = [], 0
        if parts:
            yield answer(parts, known)

    return coll.select(F.col("sid").cast("long").alias("sid"), "s").mapInArrow(run, EARLY)
