"""Byte-pair encoding by contiguous rank arrays, and decoding.

A word's parts and the merge ranks of neighbouring parts lie in two short arrays. Each step scans
the ranks for the minimum, deletes the boundary there and refreshes the ranks of the two
neighbours, until no pair has a rank. The words of a batch that were not met before are encoded
together, one row of a matrix each, so a step is a handful of numpy operations for all of them;
long words take the same steps one by one.

The vocabulary file names normaliser, pre-tokeniser and merges; only the kind used by
``word_bpe_49k.json`` is supported (NFC, white space folded, lower case, words matched by a
pattern, bytes mapped to letters, a word-end mark), and anything else is refused. Special tokens
that stand in a text are taken as such, before normalising.

Nulls: a null text is empty and has no tokens. Rows are independent, so repeated rows, empty tables
and further columns need no rule of their own.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
import unicodedata
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from ..plans.shipping import ship
from .blocks import blocks, tidy

NO_RANK = np.iinfo(np.int32).max
#: Words of more symbols than this are encoded one by one.
MATRIX_WIDTH = 40
#: Chunks remembered by a worker; beyond this the memory starts afresh.
CACHE_CHUNKS = 200_000
_ODD_SPACE = re.compile(r"[\x1c-\x1f]")


def byte_letters() -> dict[int, str]:
    """The usual map from bytes to printable letters: printable Latin-1 stays, the rest moves above 255."""
    keep = [*range(33, 127), *range(161, 173), *range(174, 256)]
    moved = [b for b in range(256) if b not in set(keep)]
    return {b: chr(b) for b in keep} | {b: chr(256 + i) for i, b in enumerate(moved)}


class BpeModel:
    """Merges and vocabulary as arrays. Built from the text of a tokenizer file."""

    def __init__(self, spec: str):
        j = json.loads(spec)
        m = j["model"]
        norm = [x["type"] for x in (j["normalizer"] or {}).get("normalizers", [])]
        pre = (j["pre_tokenizer"] or {}).get("pretokenizers", [])
        plain = not any(m.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "fuse_unk", "byte_fallback", "ignore_merges"))
        if m["type"] != "BPE" or not plain or norm != ["NFC", "Replace", "Lowercase"] or [p["type"] for p in pre] != ["Split", "ByteLevel"] or j["decoder"] or j["post_processor"]:
            raise ValueError("this kind of tokenizer file is not supported")
        self.pattern = regex.compile(pre[0]["pattern"]["Regex"], regex.V1)
        vocab: dict[str, int] = m["vocab"]
        self.tokens = np.array([""] * (max([*vocab.values(), *(a["id"] for a in j["added_tokens"])]) + 1), dtype=object)
        for t, i in vocab.items():
            self.tokens[i] = t
        for a in j["added_tokens"]:
            self.tokens[a["id"]] = a["content"]
        self.special = {a["content"]: a["id"] for a in j["added_tokens"]}
        self.special_re = re.compile("|".join(re.escape(s) for s in sorted(self.special, key=len, reverse=True))) if self.special else None
        suffix = m.get("end_of_word_suffix") or ""
        letters = byte_letters()
        self.inner = np.array([vocab.get(letters[b], -1) for b in range(256)], dtype=np.int64)
        self.last = np.array([vocab.get(letters[b] + suffix, -1) for b in range(256)], dtype=np.int64)
        left, right, made = [], [], []
        for pair in m["merges"]:
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            left.append(vocab[a])
            right.append(vocab[b])
            made.append(vocab[a + b])
        self.base = len(self.tokens) + 1
        codes = np.array(left, dtype=np.int64) * self.base + np.array(right, dtype=np.int64)
        # the first merge of a pair is the one that counts
        uniq, first = np.unique(codes, return_index=True)
        self._build_hash(uniq, first.astype(np.int32))
        self.made = np.array(made, dtype=np.int64)
        self._by_pair: dict[int, int] | None = None

    def _build_hash(self, codes: np.ndarray, ranks: np.ndarray) -> None:
        """Open-addressed table, so that a look-up of many pairs is a few gathers."""
        self.bits = int(len(codes) * 4).bit_length()
        size = 1 << self.bits
        self.slot_code = np.full(size, -1, dtype=np.int64)
        self.slot_rank = np.full(size, NO_RANK, dtype=np.int32)
        todo, step = np.arange(len(codes)), 0
        while len(todo):
            at = (self._slot(codes[todo]) + step) & (size - 1)
            free = self.slot_code[at] < 0
            _, once = np.unique(at, return_index=True)
            take = np.zeros(len(todo), dtype=bool)
            take[once] = True
            take &= free
            self.slot_code[at[take]] = codes[todo[take]]
            self.slot_rank[at[take]] = ranks[todo[take]]
            todo, step = todo[~take], step + 1

    def _slot(self, codes: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return ((codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        codes = np.where((left >= 0) & (right >= 0), left * self.base + right, -2)
        out = np.full(codes.size, NO_RANK, dtype=np.int32)
        flat = codes.ravel()
        todo = np.flatnonzero(flat >= 0)
        at, size = self._slot(flat[todo]), 1 << self.bits
        while len(todo):
            there = self.slot_code[at]
            hit = there == flat[todo]
            out[todo[hit]] = self.slot_rank[at[hit]]
            on = ~hit & (there >= 0)
            todo, at = todo[on], (at[on] + 1) & (size - 1)
        return out.reshape(codes.shape)

    # -- encoding of words given as bytes --

    def encode_words(self, words: list[bytes]) -> list[list[int]]:
        out: list[list[int]] = [[]] * len(words)
        sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
        order = np.argsort(sizes, kind="stable")
        order = order[sizes[order] > 0]
        short = order[sizes[order] <= MATRIX_WIDTH]
        for i in order[len(short) :]:
            out[i] = self.encode_long(words[i])
        for at in range(0, len(short), 4096):
            some = short[at : at + 4096]
            for i, ids in zip(some, self._encode_matrix([words[i] for i in some], sizes[some]), strict=True):
                out[i] = ids
        return out

    def _encode_matrix(self, words: list[bytes], sizes: np.ndarray) -> Iterator[list[int]]:
        n, width = len(words), int(sizes.max())
        flat = np.frombuffer(b"".join(words), dtype=np.uint8)
        col = np.arange(width)
        filled = col[None, :] < sizes[:, None]
        parts = np.full((n, width), -1, dtype=np.int64)
        parts[filled] = self.inner[flat]
        ends = np.cumsum(sizes) - 1
        parts[np.arange(n), sizes - 1] = self.last[flat[ends]]
        count = sizes.copy()
        rank = np.full((n, width), NO_RANK, dtype=np.int32)
        if width > 1:
            rank[:, :-1] = self.ranks(parts[:, :-1], parts[:, 1:])
        live = np.arange(n)
        while len(live):
            sub = rank[live]
            at = sub.argmin(axis=1)
            best = sub[np.arange(len(live)), at]
            keep = best < NO_RANK
            live, at, best = live[keep], at[keep], best[keep]
            if not len(live):
                break
            # delete the boundary behind `at`: what follows moves one place to the left
            p, r = parts[live], rank[live]
            shift = col[None, :-1] > at[:, None]
            p[:, :-1] = np.where(shift, p[:, 1:], p[:, :-1])
            r[:, :-1] = np.where(shift, r[:, 1:], r[:, :-1])
            p[:, -1], r[:, -1] = -1, NO_RANK
            rows = np.arange(len(live))
            p[rows, at] = self.made[best]
            nxt = np.where(at + 1 < width, p[rows, np.minimum(at + 1, width - 1)], -1)
            r[rows, at] = self.ranks(p[rows, at], nxt)
            prev = at > 0
            r[rows[prev], at[prev] - 1] = self.ranks(p[rows[prev], at[prev] - 1], p[rows[prev], at[prev]])
            parts[live], rank[live] = p, r
            count[live] -= 1
        for i in range(n):
            yield [x for x in parts[i, : count[i]].tolist() if x >= 0]

    def encode_long(self, word: bytes) -> list[int]:
        """Long words: the same order of merges by a heap, in n log n steps."""
        flat = np.frombuffer(word, dtype=np.uint8)
        codes = self.inner[flat]
        codes[-1] = self.last[flat[-1]]
        first = self.ranks(codes[:-1], codes[1:]).tolist()
        parts = codes.tolist()
        n = len(parts)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(r, i, parts[i], parts[i + 1]) for i, r in enumerate(first) if r != NO_RANK]
        heapq.heapify(heap)
        while heap:
            r, i, a, b = heapq.heappop(heap)
            j = after[i]
            if parts[i] != a or j >= n or parts[j] != b:
                continue
            parts[i], parts[j] = int(self.made[r]), None
            after[i] = after[j]
            if after[j] < n:
                before[after[j]] = i
            for x, y in ((before[i], i), (i, after[i])):
                if x >= 0 and y < n and (rank := self.rank_of(parts[x], parts[y])) != NO_RANK:
                    heapq.heappush(heap, (rank, x, parts[x], parts[y]))
        return [x for x in parts if x is not None and x >= 0]

    def rank_of(self, left: int, right: int) -> int:
        if self._by_pair is None:
            used = self.slot_code >= 0
            self._by_pair = dict(zip(self.slot_code[used].tolist(), self.slot_rank[used].tolist(), strict=True))
        return self._by_pair.get(left * self.base + right, NO_RANK) if left >= 0 and right >= 0 else NO_RANK

    # -- texts --

    def chunks(self, text: str) -> list[str]:
        """Normalised text, cut at white space: no match of the pattern crosses it."""
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")  # sigma is lowered letter by letter
        text = text.lower()
        return text.split() if not _ODD_SPACE.search(text) else regex.split(r"[\s--[\x1c-\x1f]]+", text, flags=regex.V1)

    def chunk_words(self, chunk: str) -> list[bytes]:
        return [w.encode() for w in self.pattern.findall(chunk)]

    def decode(self, ids: Iterable[int]) -> str:
        """As the file has no decoder: tokens joined by blanks, special ones included."""
        return " ".join(self.tokens[list(ids)]) if len(ids) else ""


class Encoder:
    """Encodes texts with a memory of chunks: id bytes by chunk."""

    def __init__(self, model: BpeModel):
        self.model = model
        self.memory: dict[str, bytes] = {}

    def learn(self, chunks: set[str]) -> None:
        if len(self.memory) > CACHE_CHUNKS:
            self.memory.clear()
        new = [c for c in chunks if c not in self.memory]
        words, owner = [], []
        for i, c in enumerate(new):
            w = self.model.chunk_words(c)
            words += w
            owner += [i] * len(w)
        found: list[list[int]] = [[] for _ in new]
        distinct = list(dict.fromkeys(words))
        coded = dict(zip(distinct, self.model.encode_words(distinct), strict=True))
        for i, w in zip(owner, words, strict=True):
            found[i] += coded[w]
        for c, ids in zip(new, found, strict=True):
            self.memory[c] = np.array(ids, dtype="<u4").tobytes()

    def pieces(self, text: str) -> list[str | int]:
        """Chunks of the text, and special tokens as ids."""
        m = self.model
        if m.special_re is None or not m.special_re.search(text):
            return m.chunks(text)
        out: list[str | int] = []
        at = 0
        for hit in m.special_re.finditer(text):
            out += m.chunks(text[at : hit.start()])
            out.append(m.special[hit.group()])
            at = hit.end()
        return out + m.chunks(text[at:])

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text, as little-endian 32-bit integers."""
        cut = [self.pieces(t) for t in texts]
        self.learn({c for p in cut for c in p if c.__class__ is str})
        get = self.memory.__getitem__
        return [b"".join(map(get, p)) if not any(c.__class__ is int for c in p) else b"".join(get(c) if isinstance(c, str) else c.to_bytes(4, "little") for c in p) for p in cut]


def load(path: str) -> str:
    with open(path, encoding="utf-8") as f:
        return f.read()


def encode_column(docs: DataFrame, spec: str, text: str = "text", keep: tuple[str, ...] = ("doc_id",), digests: bool = False) -> DataFrame:
    """The kept columns with ids (array of int) and decoded text, or with their digests.

    spec is the text of the tokenizer file. It is parsed here; its arrays go to the workers once, by broadcast
    (their size is that of the vocabulary, whatever the table).
    """
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(BpeModel(spec))
    kept = [f for f in docs.schema.fields if f.name in keep]
    out_cols = "n_tokens long, ids_sha256 string, decoded_sha256 string" if digests else "ids array<int>, decoded string"
    ddl = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in kept] + [out_cols])
    names = [f.name for f in kept]

    @tidy
    def run(batches):
        encoder = Encoder(shared.value)
        for b in blocks(batches, "_text"):
            ids = encoder.encode(b.texts())
            cols = [b.rows.column(b.rows.schema.get_field_index(n)) for n in names]
            views = [np.frombuffer(x, dtype="<u4") for x in ids]
            decoded = [" ".join(encoder.model.tokens[v]) if len(v) else "" for v in views]
            if digests:
                made = [
                    pa.array([len(v) for v in views], pa.int64()),
                    pa.array([hashlib.sha256(x).hexdigest() for x in ids]),
                    pa.array([hashlib.sha256(d.encode("utf-8", "surrogatepass")).hexdigest() for d in decoded]),
                ]
            else:
                made = [pa.array([v.astype(np.int32) for v in views], pa.list_(pa.int32())), pa.array(decoded)]
            all_ = cols + made
            yield pa.RecordBatch.from_arrays(all_, names=names + (["n_tokens", "ids_sha256", "decoded_sha256"] if digests else ["ids", "decoded"]))

    return docs.select(*[docs[n] for n in names], docs[text].alias("_text")).mapInArrow(run, ddl)


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from strsim import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op5_bpe(spark, sf_dir: str, vocabulary: str | None = None) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return encode_column(docs, load(vocabulary or tokenizer_path()), digests=True)
