"""Media columns in content-defined chunks, stored once each and read back verified.

A payload becomes an 8-bit mono PCM sample stream in a RIFF/WAVE container. A rolling gear hash over
the container's bytes cuts it where some of its bits are zero, between a least and a greatest chunk
length, so equal passages give equal chunks wherever they stand. Chunks are keyed by their SHA-256
and stored once, compressed; a medium is its SHA-256 and the ordered list of its chunks. A chunk that
only one medium holds, as nearly all do, is stored beside that medium's others, so reading moves only
the chunks that several media hold. Reading
joins lists and chunks, puts every medium together once, however many rows refer to it, and
verifies its digest before anything is computed from it.

Nulls: a null text is an empty payload of one unit of blanks. Very long texts are media of many chunks, put together in one row. Repeated rows and rows of equal text
refer to the same medium, and each keeps its own row. Empty tables give empty results; further
columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.shipping import ship
from .blocks import blocks, byte_codes, tidy
from .sampling import sampled
from .staging import stage

UNIT = 192
RATE = 16_000
HEADER = 44
#: The mean chunk of a long medium is about MIN_CHUNK + 2**CUT_BITS bytes: less than the median payload, so that most media are cut.
CUT_BITS = 10
MIN_CHUNK, MAX_CHUNK = 256, 8192
#: Small chunks cost references and a second shuffle; the strongest compression wins back some of that disk.
LEVEL = 19
#: Documents from whose chunks the compressor's dictionary is made, the first by a hash of the id, and its size.
DICTIONARY_ROWS, DICTIONARY_BYTES = 800, 400_000
#: References from which a chunk counts as hot: its copies are dealt to as many tasks as it has such portions.
HOT_REFERENCES = 2000
#: Hot or shared chunks up to which their list (40 bytes each at most) is broadcast to a join.
BROADCAST_ROWS = 500_000
#: Bytes of a digest that tell whether several media may hold its chunk, and such chunks up to which a worker gets these (as 8 bytes each).
#: With more, all chunks are kept by digest, which takes a second shuffle of them.
PREFIX, SHARED_CHUNKS = 7, 4_000_000


def pad(payload: bytes) -> bytes:
    units = max(1, -(-len(payload) // UNIT))
    return payload.ljust(units * UNIT, b" ")


def to_wave(samples: bytes, rate: int = RATE) -> bytes:
    head = struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", len(samples) + 36, b"WAVE", b"fmt ", 16, 1, 1, rate, rate, 1, 8, b"data", len(samples))
    return head + samples + b"\0" * (len(samples) % 2)


def from_wave(media: bytes) -> bytes:
    riff, _, wave, fmt, _, kind, channels, _, _, _, bits, data, size = struct.unpack("<4sI4s4sIHHIIHH4sI", media[:HEADER])
    if (riff, wave, fmt, data, kind, channels, bits) != (b"RIFF", b"WAVE", b"fmt ", b"data", 1, 1, 8):
        raise ValueError("not an 8-bit mono wave")
    return media[HEADER : HEADER + size]


def cut_points(media: bytes) -> list[int]:
    """Ends of the chunks of one medium.

    The gear hash of a place is the sum of the last bytes' codes, each shifted by its age; as only
    its low 16 bits are kept, 16 bytes of history are all there is, and doubling
    the span four times gives it for all places at once.
    """
    n = len(media)
    h = byte_codes(9).astype(np.uint16)[np.frombuffer(media, dtype=np.uint8)]
    for span in (1, 2, 4, 8):
        h[span:] += h[:-span] << np.uint16(span)
    places = np.flatnonzero((h >> np.uint16(16 - CUT_BITS)) == 0) + 1
    out, last, at = [], 0, 0
    places = places.tolist()
    while last < n:
        while at < len(places) and places[at] < last + MIN_CHUNK:
            at += 1
        to = min(places[at] if at < len(places) else n, last + MAX_CHUNK, n)
        out.append(to)
        last = to
    return out


def dictionary(docs: DataFrame) -> bytes:
    """A compression dictionary from a bounded sample; empty if there is too little text."""
    texts = sampled(docs.select("id", "text"), DICTIONARY_ROWS, "id").toArrow().sort_by([("id", "ascending"), ("text", "ascending")]).column("text").to_pylist()
    waves = [to_wave(pad((t or "").encode())) for t in texts]
    chunks = [w[s:e] for w in waves for c in [cut_points(w)] for s, e in zip([0, *c[:-1]], c, strict=True)]
    if sum(map(len, chunks)) < 2 * DICTIONARY_BYTES:
        return b""
    return zstandard.train_dictionary(DICTIONARY_BYTES, chunks).as_bytes()


def list_media(docs: DataFrame) -> DataFrame:
    """(id, n_bytes, media_sha256, digests) of docs (id, text): the ordered chunk list of each row's medium."""
    ship(docs.sparkSession)

    @tidy
    def run(batches):
        for b in blocks(batches, "text", limit=4 << 20):
            raw, sizes, shas, lists = b.data.tobytes(), [], [], []
            for s, e in zip(b.off[:-1], b.off[1:], strict=True):
                wave = to_wave(pad(raw[s:e]))
                ends = cut_points(wave)
                sizes.append(int(e - s))
                shas.append(hashlib.sha256(wave).digest())
                lists.append([hashlib.sha256(wave[x:y]).digest() for x, y in zip([0, *ends[:-1]], ends, strict=True)])
            cols = [b.rows.column(0), pa.array(sizes, pa.int64()), pa.array(shas, pa.binary()), pa.array(lists, pa.list_(pa.binary()))]
            yield pa.RecordBatch.from_arrays(cols, names=["id", "n_bytes", "media_sha256", "digests"])

    kind = docs.schema["id"].dataType.simpleString()
    return docs.select("id", "text").mapInArrow(run, f"id {kind}, n_bytes long, media_sha256 binary, digests array<binary>")


def _prefix(digest) -> Column:
    return F.conv(F.hex(F.substring(digest, 1, PREFIX)), 16, 10).cast("long")


def shared_chunks(listed: DataFrame) -> DataFrame | None:
    """(prefix), staged: of the digests of chunks that different media hold. None if there are more than SHARED_CHUNKS.

    Chunks that have a prefix in common by chance are taken as shared, which does no harm. listed is the staged table of lists.
    """
    held = listed.select(_prefix("media_sha256").alias("medium"), F.explode("digests").alias("digest")).select(_prefix("digest").alias("prefix"), "medium")
    found = held.groupBy("prefix").agg(F.min("medium").alias("least"), F.max("medium").alias("most")).where("least != most")
    found = stage(found.select("prefix"))
    return found if found.count() <= SHARED_CHUNKS else None


def are_known(digests: list[bytes], prefixes: np.ndarray) -> np.ndarray:
    """Which digests begin with one of the prefixes, which ascend."""
    p = np.array([int.from_bytes(d[:PREFIX], "big") for d in digests], dtype=np.int64)
    at = np.searchsorted(prefixes, p)
    return np.append(prefixes, -1)[at] == p


def chunk_store(docs: DataFrame, words: bytes, shared: DataFrame | None = None) -> DataFrame:
    """(digest, body): every chunk of docs (text) once, compressed. A batch sends each of its chunks once.

    With the staged table of shared prefixes also own and home: the chunks of these are kept by digest, all others by the one medium that holds them (home).
    """
    spark = docs.sparkSession
    ship(spark)
    known = None if shared is None else spark.sparkContext.broadcast(np.sort(shared.toArrow().column("prefix").to_numpy()))

    def chunks(own: bool):
        @tidy
        def run(batches):
            press = zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(words) if words else None)
            for b in blocks(batches, "text", limit=4 << 20):
                raw, found = b.data.tobytes(), {}
                for s, e in zip(b.off[:-1], b.off[1:], strict=True):
                    wave = to_wave(pad(raw[s:e]))
                    ends = cut_points(wave)
                    home = hashlib.sha256(wave).digest() if own else None
                    found |= {(home, hashlib.sha256(wave[x:y]).digest()): wave[x:y] for x, y in zip([0, *ends[:-1]], ends, strict=True)}
                if known is not None:
                    common = are_known([d for _, d in found], known.value)
                    found = {k: chunk for (k, chunk), c in zip(found.items(), common.tolist(), strict=True) if c != own}
                bodies = {k: press.compress(chunk) for k, chunk in found.items()}
                homes, digests = zip(*bodies, strict=True) if bodies else ((), ())
                cols = [pa.array(homes, pa.binary()), pa.array(digests, pa.binary()), pa.array(list(bodies.values()), pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, names=["home", "digest", "body"])

        return docs.select("text").mapInArrow(run, "home binary, digest binary, body binary")

    by_digest = chunks(own=False).groupBy("digest").agg(F.first("body").alias("body"))
    if shared is None:
        return by_digest
    # one shuffle: the rows of a home meet, and stay together for the reader
    at_home = chunks(own=True).repartition("home").groupBy("home", "digest").agg(F.first("body").alias("body"))
    at_home = at_home.select(F.lit(True).alias("own"), "home", "digest", "body")
    return at_home.unionByName(by_digest.select(F.lit(False).alias("own"), F.lit(None).cast("binary").alias("home"), "digest", "body"))


def read_media(listed: DataFrame, store: DataFrame, words: bytes, make, out: str, shared: DataFrame | None = None) -> DataFrame:
    """Put every medium together, verify it, and give what make(media) says of it as columns of out.

    listed is the staged table of lists, shared that with which the store was made. make takes a list of media and returns Arrow arrays; the
    result has media_sha256 and these.
    """
    ship(listed.sparkSession)
    media = listed.groupBy("media_sha256").agg(F.first("digests").alias("digests"))
    exploded = lambda t: t.select("media_sha256", F.size("digests").alias("n_chunks"), F.posexplode("digests").alias("place", "digest"))
    at_home = None
    if shared is None:
        refs = exploded(media)
    else:
        at_home, store = store.where("own").drop("own"), store.where("not own").select("digest", "body")
        # few, and distinct only then: no second shuffle of the lists
        shared = F.broadcast(shared) if shared.count() <= BROADCAST_ROWS else shared
        refs = exploded(listed).join(shared, _prefix("digest") == shared["prefix"]).drop("prefix", "place").distinct()
    hot = stage(refs.groupBy("digest").count().where(F.col("count") >= HOT_REFERENCES).select("digest", F.ceil(F.col("count") / HOT_REFERENCES).cast("int").alias("portions")))
    n_hot = hot.count()
    pieces = refs
    if n_hot:
        hot = F.broadcast(hot) if n_hot <= BROADCAST_ROWS else hot
        pieces = refs.join(hot, "digest", "left_anti")
    parts = pieces.join(store, "digest")  # on the partitioning that the store was grouped by
    if n_hot:
        spread = refs.join(hot, "digest").withColumn("portion", F.pmod(F.xxhash64("media_sha256"), "portions").cast("int")).drop("portions")
        copies = store.join(hot, "digest").withColumn("portion", F.explode(F.sequence(F.lit(0), F.col("portions") - 1))).drop("portions")
        parts = parts.unionByName(spread.join(copies, ["digest", "portion"]).select(*parts.columns))
    # one row a medium: the chunks of a medium meet, never those of many media
    if at_home is None:
        chunk = F.struct("place", "body")
        # a single chunk is whole where it is
        whole = parts.where("n_chunks = 1").select("media_sha256", "n_chunks", F.array(chunk).alias("chunks"))
        several = parts.where("n_chunks > 1").groupBy("media_sha256", "n_chunks").agg(F.sort_array(F.collect_list(chunk)).alias("chunks"))
        whole = whole.unionByName(several)
    else:
        chunks = F.collect_list(F.struct("digest", "body"))
        own = at_home.groupBy(F.col("home").alias("media_sha256")).agg(chunks.alias("own"))
        lent = parts.groupBy("media_sha256").agg(chunks.alias("lent"))
        whole = media.join(own, "media_sha256", "left").join(lent, "media_sha256", "left").select("media_sha256", "digests", "own", "lent")

    def ordered(rows) -> tuple[list[bytes], list[int]]:
        """The compressed chunks of all media in order, and their number in each."""
        if at_place:
            counts, chunks = rows.column("n_chunks").to_pylist(), rows.column("chunks")
            if pc.list_value_length(chunks).to_pylist() != counts:
                raise ValueError("a medium lacks chunks")
            return chunks.flatten().field("body").to_pylist(), counts
        lists, body = rows.column("digests").to_pylist(), []
        for digests, *held in zip(lists, rows.column("own").to_pylist(), rows.column("lent").to_pylist(), strict=True):
            found = {c["digest"]: c["body"] for some in held for c in some or ()}
            if not found.keys() >= set(digests):
                raise ValueError("a medium lacks chunks")
            body += [found[d] for d in digests]
        return body, list(map(len, lists))

    @tidy
    def run(batches):
        unpress = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(words) if words else None)
        for b in batches:
            for at in range(0, b.num_rows, 256):
                rows = b.slice(at, 256)
                shas = rows.column("media_sha256").to_pylist()
                body, counts = ordered(rows)
                ends = np.cumsum(counts).tolist()
                found = [b"".join(unpress.decompress(x) for x in body[e - c : e]) for e, c in zip(ends, counts, strict=True)]
                for m, sha in zip(found, shas, strict=True):
                    if hashlib.sha256(m).digest() != sha:
                        raise ValueError("a medium differs from what was stored")
                cols = make(found)
                yield pa.RecordBatch.from_arrays([rows.column("media_sha256"), *cols], names=["media_sha256", *names])

    at_place, names = at_home is None, [c.split()[0] for c in out.split(", ")]
    return whole.mapInArrow(run, f"media_sha256 binary, {out}")


def describe(samples: bytes) -> str:
    """Features of the samples read back: mean, deviation, extremes, crossings of the middle."""
    x = np.frombuffer(samples, dtype=np.uint8)
    crossings = int(np.count_nonzero(np.diff((x >= 128).view(np.int8))))
    return f"n={len(x)};mean={x.mean():.4f};sd={x.std():.4f};min={x.min()};max={x.max()};cross={crossings}"


def op2_media(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").alias("id"), F.coalesce("text", F.lit("")).alias("text"))
    listed = stage(list_media(docs))
    words = dictionary(docs)

    def make(media):
        samples = [from_wave(m) for m in media]
        return [
            pa.array([len(s) for s in samples], pa.int64()),
            pa.array([hashlib.sha256(s).digest() for s in samples], pa.binary()),
            pa.array([zlib.crc32(s[-16:]) for s in samples], pa.int64()),
            pa.array([len(m) for m in media], pa.int64()),
            pa.array([describe(s) for s in samples], pa.string()),
        ]

    shared = shared_chunks(listed)
    read = read_media(listed, chunk_store(docs, words, shared), words, make, "payload_bytes long, payload_sha256 binary, tail_crc32 long, media_bytes long, feature string", shared)
    digest = lambda c: F.lower(F.hex(c)).alias(c)
    return listed.drop("digests").join(read, "media_sha256").select(
        F.col("id").alias("doc_id"), "n_bytes", "payload_bytes", digest("payload_sha256"), "tail_crc32", "media_bytes", digest("media_sha256"), "feature"
    )
