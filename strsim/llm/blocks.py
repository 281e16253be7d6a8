"""Texts as arrays: Arrow batches cut into blocks of bounded size, words and their hashes by numpy.

Everything here works on the UTF-8 bytes of many texts at once, so no Python object is made per
word. A single text longer than the block bound makes a block of its own.
"""

from __future__ import annotations

import ctypes
import hashlib
from collections.abc import Callable, Iterable, Iterator
from functools import lru_cache, wraps

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

BLOCK_BYTES = 1 << 20
ASCII_SPACE = b" \t\n\v\f\r"
_MULT = 0x9E3779B97F4A7C15 | 1
_U = np.uint64


def splitmix(x: np.ndarray) -> np.ndarray:
    """A well-known 64-bit finaliser."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


@lru_cache(maxsize=4)
def byte_codes(seed: int = 1) -> np.ndarray:
    """A 64-bit code for each byte value, by rule."""
    with np.errstate(over="ignore"):
        return splitmix((np.arange(256, dtype=np.uint64) + _U(seed * 256 + 1)) * _U(_MULT))


def byte_table(members: Iterable[int]) -> np.ndarray:
    t = np.zeros(256, dtype=bool)
    t[list(members)] = True
    return t


NOT_SPACE = ~byte_table(ASCII_SPACE)


class Block:
    """Some consecutive rows of a batch with the bytes of their texts."""

    def __init__(self, rows: pa.RecordBatch, text: pa.Array):
        self.rows = rows
        self.n = rows.num_rows
        text = pc.fill_null(text, "") if text.null_count else text
        wide = pa.types.is_large_string(text.type)
        _, offsets, data = text.buffers()
        off = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[text.offset : text.offset + self.n + 1].astype(np.int64)
        first, last = int(off[0]), int(off[-1])
        self.data = np.frombuffer(data, dtype=np.uint8)[first:last] if last > first else np.zeros(0, dtype=np.uint8)
        self.off = off - first

    def texts(self) -> list[str]:
        raw = self.data.tobytes()
        return [raw[a:b].decode("utf-8", "replace") for a, b in zip(self.off[:-1], self.off[1:], strict=True)]

    def words(self, inside: np.ndarray = NOT_SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Starts, ends and rows of the maximal runs of bytes in the table; none crosses two texts."""
        return runs(inside[self.data], self.off)


def runs(w: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    if not len(w):
        e = np.zeros(0, dtype=np.int64)
        return e, e, e
    n = len(w)
    opens, closes = w.copy(), w.copy()
    opens[1:] &= ~w[:-1]
    closes[:-1] &= ~w[1:]
    at = off[off < n]
    opens[at] = w[at]
    at = off[off > 0] - 1
    closes[at] = w[at]
    starts, ends = np.flatnonzero(opens), np.flatnonzero(closes) + 1
    return starts, ends, np.searchsorted(off, starts, side="right") - 1


#: Runs of more bytes than this are hashed one by one.
LONG_RUN = 512


def run_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int = 1) -> np.ndarray:
    """A 64-bit hash of each run's bytes, the same wherever it stands.

    Eight bytes at a time are mixed into the state by a bijection of 64 bits, for all runs side by side.
    """
    if not len(starts):
        return np.zeros(0, dtype=np.uint64)
    size = ends - starts
    padded = np.concatenate([data, np.zeros(8, dtype=np.uint8)])
    eight = np.ndarray(len(data) + 1, dtype="<u8", buffer=padded, strides=(1,))
    with np.errstate(over="ignore"):
        h = splitmix(size.astype(np.uint64) * _U(0xD6E8FEB86659FD93) + _U(seed * _MULT & 0xFFFFFFFFFFFFFFFF))
        live, lane = np.flatnonzero(size <= LONG_RUN), 0
        while len(live):
            left = size[live] - lane
            live, left = live[left > 0], left[left > 0]
            v = eight[starts[live] + lane]
            v &= _U(0xFFFFFFFFFFFFFFFF) >> (_U(8) * (_U(8) - np.minimum(left, 8).astype(np.uint64)))
            h[live] = splitmix((h[live] ^ v) * _U(_MULT))
            lane += 8
    for i in np.flatnonzero(size > LONG_RUN):
        h[i] = int.from_bytes(hashlib.blake2b(data[starts[i] : ends[i]].tobytes(), digest_size=8, salt=seed.to_bytes(8, "little")).digest(), "little")
    return h


def blocks(batches: Iterable[pa.RecordBatch], text: str = "text", limit: int = BLOCK_BYTES) -> Iterator[Block]:
    for batch in batches:
        column = batch.column(batch.schema.get_field_index(text))
        if batch.num_rows == 0:
            continue
        sizes = np.asarray(pc.fill_null(pc.binary_length(column), 0), dtype=np.int64)
        ends = np.cumsum(sizes)
        at = 0
        while at < batch.num_rows:
            done = int(ends[at - 1]) if at else 0
            to = max(at + 1, int(np.searchsorted(ends, done + limit, side="right")))
            yield Block(batch.slice(at, to - at), column.slice(at, to - at))
            at = to


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """A task function that gives freed memory back to the system when it ends, as its worker lives on and serves others."""

    @wraps(run)
    def tidied(batches):
        try:
            yield from run(batches)
        finally:
            release_memory()

    return tidied


def release_memory() -> None:
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def row_slices(rows: np.ndarray, n: int) -> np.ndarray:
    """For sorted row numbers: where each row's entries begin, with the end appended."""
    return np.searchsorted(rows, np.arange(n + 1), side="left")


def output(schema: pa.Schema, *columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, type=f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)
