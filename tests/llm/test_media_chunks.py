"""Chunks of short media."""

import random

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from strsim.llm import media


def chunks(text: bytes) -> set[bytes]:
    wave = media.to_wave(media.pad(text))
    ends = media.cut_points(wave)
    return {wave[a:b] for a, b in zip([0, *ends[:-1]], ends)}


def test_short_media_share_the_chunks_of_a_common_passage():
    rng = random.Random(5)
    words = lambda n: " ".join("".join(rng.choice("abcdefghij") for _ in range(rng.randrange(2, 9))) for _ in range(n)).encode()
    shared = 0
    for _ in range(100):
        passage, n = words(400)[:1600], rng.randrange(60, 250)
        shared += bool(chunks(words(100)[:n] + passage) & chunks(words(100)[:n] + passage))
    assert shared > 50


def sample(spark, n=60):
    """Texts of words of their own; every third ends in one passage, and one text comes thrice."""
    rng = random.Random(6)
    words = lambda n: " ".join("".join(rng.choice("abcdefghij") for _ in range(rng.randrange(2, 9))) for _ in range(n))
    passage = words(2000)
    texts = [words(rng.randrange(1, 900)) + (" " + passage if i % 3 == 0 else "") for i in range(n)] + ["", "one"]
    texts += [texts[1]] * 2
    return texts, spark.createDataFrame(list(enumerate(texts)), "id long, text string").repartition(4)


def read_back(spark, listed, store, shared):
    read = media.read_media(listed, store, b"", lambda m: [pa.array(m, pa.binary())], "medium binary", shared)
    return [bytes(r.medium) for r in read.collect()]


@pytest.mark.parametrize("most", [media.SHARED_CHUNKS, 0])
def test_only_shared_chunks_leave_their_medium(spark, monkeypatch, most):
    monkeypatch.setattr(media, "SHARED_CHUNKS", most)
    texts, docs = sample(spark)
    listed = media.stage(media.list_media(docs))
    shared = media.shared_chunks(listed)
    store = media.stage(media.chunk_store(docs, b"", shared))
    held = [chunks(t.encode()) for t in set(texts)]
    stored = [media.zstandard.ZstdDecompressor().decompress(bytes(r.body)) for r in store.collect()]
    assert len(stored) == len(set(stored)) and set(stored) == set().union(*held)  # each once
    if most:
        away = {media.zstandard.ZstdDecompressor().decompress(bytes(r.body)) for r in store.where("not own").collect()}
        assert away == {c for k in held for c in k if sum(c in other for other in held) > 1} and 0 < len(away) < len(stored) / 2
    else:
        assert shared is None
    assert sorted(read_back(spark, listed, store, shared)) == sorted(media.to_wave(media.pad(t.encode())) for t in set(texts))


@pytest.mark.parametrize("own", [True, False])
def test_missing_and_damaged_chunks_are_refused(spark, own):
    _, docs = sample(spark)
    listed = media.stage(media.list_media(docs))
    shared = media.shared_chunks(listed)
    store = media.stage(media.chunk_store(docs, b"", shared))
    with pytest.raises(Exception, match="lacks chunks"):
        read_back(spark, listed, store.where(F.col("own") != own), shared)
    other = F.lit(bytearray(media.zstandard.ZstdCompressor().compress(b"other")))
    with pytest.raises(Exception, match="differs from what was stored"):
        read_back(spark, listed, store.withColumn("body", F.when(F.col("own") == own, other).otherwise(F.col("body"))), shared)
