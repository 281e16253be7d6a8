"""Each operator against brute force on a small table, and on odd and empty ones."""

import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from strsim.llm import bpe, chat, components, langid, licenses, media, merkle, mixing, quality, setjoin, toxicity
from strsim.llm.blocks import Block, blocks, run_hashes
from strsim.llm.queries import QUERIES
from strsim.llm.shingles import element_signatures, intersection, matrix, shingle_sets, signatures, sketches

from .conftest import prose

DOC_QUERIES = [q for q in QUERIES if not q.startswith("op9")]


def texts_of(spark, folder):
    return spark.read.parquet(f"{folder}/documents.parquet").select("doc_id", "text").collect()


@pytest.mark.parametrize("name", DOC_QUERIES)
def test_odd_rows_come_back_once_each(spark, odd, odd_docs, name):
    rows = QUERIES[name](spark, odd).collect()
    assert collections.Counter(r.doc_id for r in rows) == collections.Counter(d[0] for d in odd_docs)


@pytest.mark.parametrize("name", QUERIES)
def test_empty_tables(spark, empty, name):
    rows = QUERIES[name](spark, empty).collect()
    assert [r.conv_id for r in rows] == [-1] if name.startswith("op9") else rows == []


def test_words_of_blocks_do_not_cross_texts():
    batch = pa.record_batch({"text": ["ab cd", None, "", "cd", "é ab"]})
    (b,) = blocks([batch])
    starts, ends, row = b.words()
    got = [(int(r), bytes(b.data[s:e]).decode()) for r, s, e in zip(row, starts, ends)]
    assert got == [(0, "ab"), (0, "cd"), (3, "cd"), (4, "é"), (4, "ab")]
    h = run_hashes(b.data, starts, ends)
    assert h[1] == h[2] and h[0] == h[4] and len(set(h.tolist())) == 3


# -- media --


def test_media_bytes(spark, odd):
    got = collections.defaultdict(list)
    for r in QUERIES["op2_media"](spark, odd).collect():
        got[r.doc_id].append(r)
    for doc_id, text in texts_of(spark, odd):
        t = (text or "").encode()
        p = t.ljust(max(1, -(-len(t) // 192)) * 192, b" ")
        assert any((r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(t), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-16:])) for r in got[doc_id])


def test_hot_chunks_are_dealt(spark, odd, monkeypatch):
    monkeypatch.setattr(media, "HOT_REFERENCES", 2)
    assert QUERIES["op2_media"](spark, odd).count() == len(texts_of(spark, odd))


def test_cuts_follow_content():
    rng = random.Random(2)
    body = bytes(rng.randrange(256) for _ in range(200_000))
    ends = media.cut_points(body)
    assert ends[-1] == len(body) and all(b - a <= media.MAX_CHUNK for a, b in zip([0, *ends], ends))
    shifted = media.cut_points(b"some words before" + body)
    assert len({e - 17 for e in shifted} & set(ends)) > 0.8 * len(ends)
    assert media.from_wave(media.to_wave(b"abc")) == b"abc"


def test_damaged_media_are_refused(spark):
    docs = spark.createDataFrame([(1, "text " * 3000)], "id long, text string")
    listed = media.stage(media.list_media(docs))
    store = media.chunk_store(docs, b"").withColumn("body", F.lit(bytearray(media.zstandard.ZstdCompressor().compress(b"other"))))
    with pytest.raises(Exception, match="differs"):
        media.read_media(listed, store, b"", lambda m: [pa.array([len(x) for x in m])], "n long").collect()


# -- fingerprints --


def test_edits_and_next_documents(spark, sf):
    rows = {r.doc_id: r for r in QUERIES["op3_merkle"](spark, sf).collect()}
    docs = sorted(texts_of(spark, sf))
    for k, (i, t) in enumerate(docs):
        n = docs[(k + 1) % len(docs)][1]
        h = len(t) // 2
        assert rows[i].n_chars == len(t)
        assert rows[i].edited_sha256 == hashlib.sha256((t[: len(t) - h] + n[:h]).encode()).hexdigest()
    by_text = collections.defaultdict(set)
    for i, t in docs:
        by_text[t].add(rows[i].fingerprint)
    assert all(len(f) == 1 for f in by_text.values()) and len({min(f) for f in by_text.values()}) == len(by_text)
    assert np.mean([r.near_edited for r in rows.values()]) > 0.4 > 0.05 > np.mean([r.near_next for r in rows.values()])


def brute_tree(text):
    """(root, paragraph nodes, leaf nodes) by plain Python."""
    h = lambda level, s: hashlib.sha256((level + s).encode()).hexdigest()
    stops, sections, paragraphs, leaves = "aeount.,;:!?аеиоναος", [], [], set()
    for section in re.split(r"(?=\n[ \t]*\n)|(?<=\n)(?=#)", text):
        own = []
        for paragraph in re.split(r"(?<=\n)", section):
            pieces, at = [], 0
            while at < len(paragraph):
                ends = [k for k in range(at + 1, min(at + 48, len(paragraph)) + 1) if k == len(paragraph) or (k >= 2 and paragraph[k - 1] in " \t\n\x0b\f\r" and paragraph[k - 2] in stops)]
                end = ends[0] if ends else min(at + 48, len(paragraph))
                pieces.append(int(np.uint64(xxhash.xxh64_intdigest(paragraph[at:end].encode(), seed=42)).astype(np.int64)))
                at = end
            leaves |= set(pieces)
            own.append(h("p:", ",".join(map(str, pieces)) + ":" + paragraph))
        paragraphs += own
        sections.append(h("s:", "".join(own)))
    return h("r:", "".join(sections)), paragraphs, leaves


def brute_likeness(a, b):
    if a[0] == b[0]:
        return 1.0
    placed = sum(x == y for x, y in zip(a[1], b[1])) / max(len(a[1]), len(b[1]))
    return max(placed, 2 * len(a[2] & b[2]) / max(1, len(a[2]) + len(b[2])))


def test_fingerprints_and_likeness_equal_brute_force(spark, odd, odd_docs):
    rows = collections.Counter((r.doc_id, r.n_chars, r.edited_sha256, r.fingerprint, r.edited_fingerprint, round(r.near_edited, 9), round(r.near_next, 9)) for r in QUERIES["op3_merkle"](spark, odd).collect())
    docs = sorted((i, t or "") for i, t, *_ in odd_docs if i is not None)
    nxt = [(i, t, docs[(k + 1) % len(docs)][1]) for k, (i, t) in enumerate(docs)] + [(None, t, "") for i, t, *_ in odd_docs if i is None]
    want = collections.Counter()
    for i, t, n in nxt:
        half = len(t) // 2
        e = t[: len(t) - half] + n[:half]
        a, b, c = brute_tree(t), brute_tree(e), brute_tree(n)
        want[i, len(t), hashlib.sha256(e.encode()).hexdigest(), a[0], b[0], round(brute_likeness(a, b), 9), round(brute_likeness(a, c), 9)] += 1
    assert rows == want


def test_likeness_does_not_jump_with_length(spark):
    """A text against the same with two more characters, at all lengths from 150 to 250."""
    long_ = prose(random.Random(3), 60)
    df = spark.createDataFrame([(n, long_[:n], long_[: n + 2]) for n in range(150, 251)], "n int, a string, b string")
    df = df.select("n", *[merkle.summary(merkle.tree(F.col(c))).alias(c) for c in "ab"])
    got = [r.x for r in df.orderBy("n").select(merkle.likeness(F.col("a"), F.col("b")).alias("x")).collect()]
    assert min(got) > 0.7


def test_fingerprint_carries_other_columns(spark):
    df = spark.createDataFrame([(1, "a\nb", "x", 5), (2, None, "y", 6)], "doc_id long, text string, root string, _t int")
    got = {r.doc_id: r for r in merkle.fingerprint(df).collect()}
    assert got[1]._t == 5 and got[1].root == brute_tree("a\nb")[0] and got[2].root == merkle.EMPTY_ROOT == brute_tree("")[0]
    assert [r.next_text for r in merkle.with_next(df.withColumn("next_text", F.lit("?"))).orderBy("doc_id").collect()] == ["", "a\nb"]


@pytest.mark.parametrize("ids", [[5], [1, 2, 300, 70_000, 70_001], [0, 2**20, 2**40, 2**62], list(range(0, 5000, 7))])
def test_next_document_for_any_ids(spark, ids):
    df = spark.createDataFrame([(i, f"t{i}") for i in ids], "doc_id long, text string")
    got = {r.doc_id: r.next_text for r in merkle.with_next(df).collect()}
    assert got == {i: f"t{ids[(k + 1) % len(ids)]}" for k, i in enumerate(ids)}


def test_differing_branches(spark):
    a = "# one\np1\np2\n\n# two\nq1\nq2"
    df = spark.createDataFrame([(a, a.replace("q2", "qX")), (a, a), (a, "# one\np1\np2")], "a string, b string")
    got = [r.d for r in df.select(merkle.differing(merkle.tree(F.col("a")), merkle.tree(F.col("b"))).alias("d")).collect()]
    assert got[1] == [] and len(got[0]) == 1 and len(got[0][0].paragraphs) == 1
    assert [d.section for d in got[2]] == list(range(got[2][0].section, got[2][-1].section + 1))


# -- toxicity --


def test_folding_undoes_disguises():
    for s in ("IDIOT", "1d1ot", "id​iot", "ｉｄｉｏｔ", "іdіοt", "id10t"):
        assert toxicity.fold(s) == "idiot"
    assert toxicity.fold("tr@sh $cum") == "trash scum"


def test_hits_boundaries_and_exceptions():
    lex = toxicity.Lexicon({"trash": 2.0, "lowei*": 1.0, "scum": 1.5})
    words = lambda t: [toxicity.fold(t)[s:e] for s, e, _ in lex.hits(toxicity.fold(t))]
    assert words("trash, trashy TR4SH") == ["trash", "trash"]
    assert words("empty the trash can") == [] and words("loweischaft flowein") == ["lowei"]
    assert toxicity.Lexicon({}).hits("anything") == []


def test_toxic_held_out(spark, sf01):
    r = QUERIES["op4_toxicity"](spark, sf01).toPandas().merge(spark.read.parquet(f"{sf01}/labels.parquet").toPandas(), on="doc_id")
    held = r[r.held_out]
    assert held[held.toxic == 1].predicted.mean() > 0.66 and held[held.toxic == 0].predicted.mean() < 0.02
    assert set(r.doc_id[r.held_out]) == {i for i in r.doc_id if zlib.crc32(str(i).encode()) % 5 == 0}


def test_scores_equal_a_naive_scan(spark, sf):
    """The automaton against a look at every place of the text, and the score recomputed by hand."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf}/labels.parquet").select("doc_id", "toxic")
    lex = toxicity.fit(docs, labels)
    lex.weights |= {"the": 1.5, "su*": 0.25, "sun": 0.5}
    lex.exceptions += ("the sun", "of the")
    for r in toxicity.measured(docs, lex).join(docs, "doc_id").limit(60).collect():
        t = toxicity.fold(r.text or "")
        words = [(m.start(), m.end()) for m in re.finditer(r"[^\W_]+", t)]
        spared = [(k, k + len(e)) for e in map(toxicity.fold, lex.exceptions) for k in range(len(t)) if t.startswith(e, k) and not t[k - 1 : k].isalnum() and not t[k + len(e) : k + len(e) + 1].isalnum()]
        weight = 0.0
        for w, x in lex.weights.items():
            stem = w.rstrip("*")
            for a, b in words:
                whole = t[a:b] == stem
                hit = (whole and w == stem) or (w != stem and not whole and t[a:b].startswith(stem))
                if hit and not any(s <= a and a + len(stem) <= e for s, e in spared):
                    weight += x
        assert r.weight == pytest.approx(weight) and r.words == len(t.split())
        x = [1, float(weight > 0), np.log1p(weight), np.log1p(100 * weight / max(1, len(t.split())))]
        assert r.score == pytest.approx(1 / (1 + np.exp(-np.dot(x, lex.link))))


def test_exception_phrases_are_learned(spark):
    """A word that is toxic by itself and harmless before another; blanks of any kind count alike; marks laid over letters are dropped."""
    rng = random.Random(5)
    docs = [(i, prose(rng, 30) + [" you rotten fool ", " such rot here "][i % 2] + prose(rng, 9)) for i in range(120)]
    docs += [(1000 + i, prose(rng, 40) + (" the fool moon rose " if i < 6 else " ") + prose(rng, 5)) for i in range(600)]
    labels = [(i, int(i < 1000)) for i, _ in docs]
    lex = toxicity.fit(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int"))
    assert "fool" in lex.weights and "fool moon" in lex.exceptions and "rotten fool" not in lex.exceptions
    assert lex.measure("the fool  moon")[0] == 0 < lex.measure("a fo\u0335\u0353ol")[0]
    assert lex.measure("a  b\tc\n\nd ")[1] == lex.measure("a b c d")[1] == 4 and lex.measure("")[1] == 0


def test_counts_are_handed_on_before_the_vocabulary_is_held(monkeypatch):
    """Documents of words that never come again: what a worker counts is bounded, and the sums are those of one plain count."""
    monkeypatch.setattr(toxicity, "COUNTED_ENTRIES", 500)
    rng, read = random.Random(8), 0
    rows = [(" ".join(["shared", *("".join(rng.choices("abcdefgh", k=9)) for _ in range(60))]), rng.randrange(2), rng.randrange(3)) for _ in range(200)]

    def batches():
        nonlocal read
        for at in range(0, len(rows), 10):
            read += 1
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows[at : at + 10])], names=["text", "label", "part"])

    got, seen = collections.Counter(), []
    for b in toxicity.entry_counts(batches()):
        seen.append(read)
        for r in b.to_pylist():
            got[r["word"], r["held"], True] += r["toxic"]
            got[r["word"], r["held"], False] += r["other"]
    want = collections.Counter((w, part == 2, bool(label)) for text, label, part in rows for w in [*toxicity.entries(text), ""])
    assert +got == want and seen[0] == 1 and len(seen) >= 20


# -- encoding --


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(bpe.tokenizer_path())
    t.no_truncation()
    t.no_padding()
    return t


def test_encoding_equals_the_library(spark, odd, sf, library):
    texts = [t or "" for _, t in texts_of(spark, odd) + texts_of(spark, sf)]
    rng = random.Random(1)
    texts += ["".join(rng.choice("abcdeiou") for _ in range(n)) for n in (1, 39, 40, 41, 42, 700)]
    texts += ["don't WE'LL 'RE", "x²³ ½ Ⅷ ١٢", "á é", "<|startoftext|><|endoftext|>!", "\x85\xa0　z", "😀👍🏽", "!" * 300]
    model = bpe.BpeModel(bpe.load(bpe.tokenizer_path()))
    got = bpe.Encoder(model).encode(texts)
    for text, ids, want in zip(texts, got, library.encode_batch(texts, add_special_tokens=False)):
        ids = np.frombuffer(ids, "<u4").tolist()
        assert ids == want.ids, text[:80]
        assert model.decode(ids) == library.decode(ids, skip_special_tokens=False)


def test_other_tokenizers_are_refused():
    from strsim import _tokenizer_assets

    with pytest.raises(ValueError):
        bpe.BpeModel(bpe.load(str(_tokenizer_assets.path("byte_bpe_50k.json"))))


# -- quality --


def test_quality_held_out(spark, sf01):
    r = QUERIES["op6_quality"](spark, sf01).toPandas().merge(spark.read.parquet(f"{sf01}/labels.parquet").toPandas(), on="doc_id")
    held = r[r.held_out]
    assert (held.predicted == held.quality).mean() > 0.93


def test_training_equals_a_plain_leader(monkeypatch):
    """Follow-the-regularised-leader step by step over dictionaries, and scores as plain sums."""
    rng = random.Random(7)
    texts = [prose(rng, 25) + (" good words indeed" if k % 2 else " !!! BUY now $$$") for k in range(40)]
    labels = [k % 2 for k in range(40)]
    model = quality.train(texts, labels, epochs=2)
    (block,) = blocks([pa.record_batch({"text": texts})])
    rows, ids = quality.feature_ids(block)
    size = 1 << quality.BITS
    z, n = collections.defaultdict(float), collections.defaultdict(float)

    def weight(i):
        l1 = 0.0 if i == size else quality.L1
        return 0.0 if abs(z[i]) <= l1 else -(z[i] - np.sign(z[i]) * l1) / ((quality.BETA + n[i] ** 0.5) / quality.ALPHA + quality.L2)

    order = np.random.default_rng(5)
    for _ in range(2):
        for k in order.permutation(len(texts)):
            count = collections.Counter(ids[rows == k].tolist())
            x = {i: c * quality.SCALE / sum(count.values()) for i, c in count.items()} | {size: 1.0}
            w = {i: weight(i) for i in x}
            p = 1 / (1 + np.exp(-sum(w[i] * v for i, v in x.items())))
            for i, v in x.items():
                g = (p - labels[k]) * v
                z[i] += g - ((n[i] + g * g) ** 0.5 - n[i] ** 0.5) / quality.ALPHA * w[i]
                n[i] += g * g
    got = quality.scores(model, block)
    for k in range(len(texts)):
        own = ids[rows == k]
        dot = sum(weight(i) for i in own.tolist()) * quality.SCALE / len(own) + weight(size)
        assert got[k] == pytest.approx(1 / (1 + np.exp(-dot)), abs=1e-5)


def test_quality_without_two_classes():
    (b,) = blocks([pa.record_batch({"text": ["a b c", ""]})])
    assert (quality.scores(quality.train(["a b"], [1]), b) > 0.9).all()
    assert (quality.scores(quality.train([], []), b) > 0.9).all()


# -- mixing --


def test_water_filling():
    sizes, weights = [100, 10, 1000, 0], [5, 2, 1, 5]
    targets = [n / d for n, d in mixing.water_fill(sizes, weights)]
    assert sum(targets) == pytest.approx(sum(sizes)) and all(t <= 3 * s + 1e-9 for t, s in zip(targets, sizes))
    assert targets[:2] == [300, 30] and mixing.water_fill([], []) == []


def test_mix_meets_targets(spark, sf01):
    r = QUERIES["op7_mixing"](spark, sf01).toPandas().merge(spark.read.parquet(f"{sf01}/documents.parquet").select("doc_id", "source").toPandas(), on="doc_id")
    assert (r["taken"] <= 3 * r["size"]).all() and r["target"].groupby(r.source).first().sum() == pytest.approx(r["size"].sum())
    for _, g in r.groupby("source"):
        assert abs(g["taken"].sum() - g["target"].iloc[0]) <= g["size"].max() / 2 + 1
    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    mixed = mixing.mix_documents(docs).groupBy("doc_id").count().toPandas()
    want = (r.set_index("doc_id")["taken"] / r.set_index("doc_id")["size"]).fillna(0)
    assert {d: n for d, n in zip(mixed.doc_id, mixed["count"])} == {d: round(n) for d, n in want.items() if n > 0}


def test_repeated_ids_meet_the_targets(spark):
    """Fifty rows of one id, with one text or with several; ties and a source without ids."""
    rows = [(7, "a b c d e f g h i j", "a")] * 50 + [(7, f"w{k} " * 12, "a") for k in range(30)] + [(k, "x y z", "b") for k in range(400)] + [(None, "p q", "c")] * 90 + [(9, None, None), (9, "", "c")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    out = mixing.draw(df).toPandas()
    assert len(out) == len(rows) and (out.epochs <= 3).all() and (out.epochs >= 0).all()
    out["taken"] = out["size"] * out.epochs
    for _, g in out.groupby("source"):
        assert abs(g.taken.sum() - g.target.iloc[0]) <= g["size"].max() / 2 + 1e-6
    mixed = mixing.mix_documents(df).groupBy("source").agg(F.sum(mixing.word_count(F.col("text"))).alias("n")).collect()
    assert {r.source: r.n for r in mixed} == out.groupby("source").taken.sum().to_dict()


def test_many_sources_get_the_same_plan(spark):
    rng = random.Random(9)
    rows = [(f"s{k:04d}", rng.choice([0, 1, 5, 100, 10_000])) for k in range(300)] + [(None, 50), ("é", 7), ("", 3)]
    sizes = spark.createDataFrame(rows, "source string, source_size long")
    few, many = ({r.source: r for r in f(sizes).collect()} for f in (mixing.plan_sources, mixing.plan_many_sources))
    assert few.keys() == many.keys()
    for k, a in few.items():
        b = many[k]
        assert (a.source_size, a.whole) == (b.source_size, b.whole) and a.target == pytest.approx(b.target) and a.quota == pytest.approx(b.quota, abs=1e-6)


# -- set join --


def brute_components(docs, percent=80, size=5):
    rx, low = re.compile(r"[^\x20\x09-\x0D]+"), str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = {}
    for i, t in docs:
        w = rx.findall((t or "").translate(low))
        sets[i] = frozenset(tuple(w[k : k + size]) for k in range(len(w) - size + 1)) if len(w) >= size else frozenset([tuple(w)] if w else [])
    up = {i: i for i in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for a, i in enumerate(ids):
        for j in ids[a + 1 :]:
            p, q = sets[i], sets[j]
            o = len(p & q)
            if p and q and 100 * o >= percent * (len(p) + len(q) - o):
                x, y = sorted((find(i), find(j)))
                up[y] = x
    return {i: (len(sets[i]), find(i)) for i in ids}


def family(rng, n, words, rate):
    """Near copies of one text at many distances, so that pairs fall on either side of the threshold."""
    base = prose(rng, words).split()
    out = []
    for k in range(n):
        w = list(base)
        for _ in range(int(rng.random() * rate * words)):
            w[rng.randrange(len(w))] = f"x{rng.randrange(10**6)}"
        out.append(" ".join(w))
    return out


def test_set_join_equals_brute_force(spark, monkeypatch):
    rng = random.Random(8)
    passage = prose(rng, 60)
    texts = []
    for words in (3, 5, 7, 12, 30, 46, 47, 60, 150, 400, 900):
        texts += family(rng, 14, words, 0.06)
    texts += [passage + " " + prose(rng, rng.randrange(5, 120)) for _ in range(60)]
    texts += ["", None, "one", "ONE", "a b c d", "a b c d e"]
    docs = list(enumerate(texts))
    rng.shuffle(docs)
    df = spark.createDataFrame(docs, "id long, text string").repartition(5)
    want = brute_components(docs)
    for cold, block, common in ((8, 4096, 8), (2, 7, 8), (3, 5, 1)):  # long runs, in several blocks; common signatures dealt by class
        monkeypatch.setattr(setjoin, "COLD_RUN", cold)
        monkeypatch.setattr(setjoin, "BLOCK_CLASSES", block)
        monkeypatch.setattr(setjoin, "SAMPLED_RUN", common)
        monkeypatch.setattr(setjoin, "SAMPLE_SHARE", 64 if common > 1 else 2)
        got = {r.id: (r.n, r.component) for r in setjoin.similarity_components(df).collect()}
        assert got == want


def test_sets_that_share_a_digest_are_told_apart(spark):
    rows = [(1, 1, 3, 77, 5, b"x"), (2, 2, 3, 77, 5, b"x"), (3, 3, 4, 77, 6, b"y"), (4, 4, 4, 77, 7, b"z"), (5, 5, 1, 78, 9, b"w"), (6, 6, 0, None, None, b"")]
    df = spark.createDataFrame(rows, "id long, key long, n long, cls long, second long, sketch binary")
    out, renamed = setjoin.told_apart(df)
    cls = {r.id: r.cls for r in out.collect()}
    assert cls[1] == cls[2] == 77 and len({cls[1], cls[3], cls[4], cls[5]}) == 4 and cls[6] is None
    assert renamed == {(77, 6): cls[3], (77, 7): cls[4]}
    cuts, h = np.array([0, 3]), np.array([4, 5, 6], dtype=np.uint64)
    d, second = int(setjoin.digests(cuts, h).view(np.int64)[0]), int(setjoin.digests(cuts, h, setjoin.SECOND_SALT).view(np.int64)[0])
    assert setjoin.class_ids(cuts, h, {(d, second): 9}).tolist() == [9] and setjoin.class_ids(cuts, h, {(d, 1): 9}).tolist() == [d]


def test_ids_with_several_texts(spark):
    """Texts count, not ids: (3, b) is no copy, and a row without an id is a copy like others."""
    a, b = "one two three four five six seven", "quite another text with other words in it"
    rows = [(1, a), (3, a), (3, b), (None, a), (None, "a third text that nobody else has at all"), (4, None), (4, "")]
    got = sorted(((r.id, r.n, r.component, r.stays) for r in setjoin.similarity_components(spark.createDataFrame(rows, "id long, text string")).collect()), key=repr)
    assert got == sorted([(1, 3, 1, True), (3, 3, 1, False), (3, 4, 3, True), (None, 3, 1, False), (None, 5, None, True), (4, 0, 4, True), (4, 0, 4, True)], key=repr)


def test_word_hashes():
    """No two of many words that differ little, or are long, hash alike; equal words do at any place."""
    rng = random.Random(6)
    words = {bytes(rng.choice(b"ab") for _ in range(rng.choice([1, 7, 8, 9, 16, 511, 512, 513, 1024]))) for _ in range(3000)}
    # each byte value doubled as sums of powers have it: the same total, another order
    words |= {b"ab" * 512, b"ba" * 512, b"abba" * 256, b"a" * 1024, b"\0" * 8, b"\0" * 9, b"\0"}
    words = sorted(words)
    data = np.frombuffer(b"".join(words) * 2, dtype=np.uint8)
    ends = np.cumsum([len(w) for w in words * 2])
    h = run_hashes(data, np.concatenate([[0], ends[:-1]]), ends)
    assert (h[: len(words)] == h[len(words) :]).all() and len(set(h.tolist())) == len(words)


def test_linked_sets_share_a_signature_and_sketches_bound_distance():
    rng = np.random.default_rng(3)
    for n in (1, 2, 5, 10, 39, 40, 49, 50, 64, 100, 700):
        for _ in range(60):
            a = np.unique(rng.integers(0, 2**63, n).astype(np.uint64) * np.uint64(2))
            worst = 2 * len(a) // 9 // 2  # swapped elements that keep the Jaccard coefficient at 0.8 or more
            b = np.unique(np.concatenate([a[rng.permutation(len(a))[worst:]], rng.integers(0, 2**63, worst).astype(np.uint64) * np.uint64(2)]))
            o = intersection(a, b)
            if 100 * o < 80 * (len(a) + len(b) - o):
                continue
            cuts, h = np.array([0, len(a), len(a) + len(b)]), np.concatenate([a, b])
            row, sig = signatures(cuts, h, 80)
            # equal sets are one class and need none
            assert not worst or set(sig[row == 0]) & set(sig[row == 1])
            s = np.array(sketches(cuts, h), dtype=object)
            m = matrix(s, min(map(len, s)))
            assert np.bitwise_count(m[0] ^ m[1]).sum() <= len(a) + len(b) - 2 * o


def test_linked_sets_whose_elements_lie_in_few_parts_share_a_signature():
    """Elements in 16 places of the hashed domain, with a difference at each of them."""
    rng = np.random.default_rng(4)
    at = lambda k, m: (np.uint64((2 * k + 1) * 2**32 // 40) << np.uint64(32)) + rng.integers(0, 2**32, m).astype(np.uint64)
    core = np.concatenate([at(k, 4) for k in range(16)])
    a = np.sort(np.concatenate([core, *[at(k, 1) for k in range(8)]]))
    b = np.sort(np.concatenate([core, *[at(k, 1) for k in range(8, 16)]]))
    assert intersection(a, b) * 100 == 80 * (len(a) + len(b) - intersection(a, b))
    row, sig = signatures(np.array([0, len(a), len(a) + len(b)]), np.concatenate([a, b]), 80)
    assert set(sig[row == 0]) & set(sig[row == 1])


@pytest.mark.parametrize("n", [4, 5, 6, 8, 9, 12, 16, 20, 27, 33, 40, 52, 53, 80, 200])
def test_every_linked_pair_shares_a_signature_at_every_size(n):
    """Sets within the largest distance, also such as lie in a small part of the domain."""
    rng = np.random.default_rng(n)
    for trial in range(200):
        top = 2**63 if trial % 2 else 2**56
        a = np.unique(rng.integers(0, top, n).astype(np.uint64) * np.uint64(2))
        less = int(rng.integers(0, len(a) // 5 + 1))
        more = int(rng.integers(0, len(a) // 4 + 1))
        b = np.unique(np.concatenate([a[rng.permutation(len(a))[less:]], rng.integers(0, top, more).astype(np.uint64) * np.uint64(2) + np.uint64(1)]))
        o = intersection(a, b)
        if 100 * o < 80 * (len(a) + len(b) - o) or (less == 0 and more == 0):
            continue
        row, sig = signatures(np.array([0, len(a), len(a) + len(b)]), np.concatenate([a, b]), 80)
        assert set(sig[row == 0].tolist()) & set(sig[row == 1].tolist())


def test_hardly_a_set_needs_single_elements():
    rng = np.random.default_rng(5)
    for n in (7, 12, 20, 40, 64, 81, 128, 2000):
        sets = [np.sort(rng.integers(0, 2**63, n).astype(np.uint64) * np.uint64(2)) for _ in range(200)]
        row, sig = signatures(np.arange(201) * n, np.concatenate(sets), 80)
        assert not np.isin(sig, element_signatures(np.concatenate(sets))).any()


def test_components_of_paths_and_stars(spark):
    links = [(i, i + 1) for i in range(60)] + [(100, 100 + i) for i in range(1, 30)] + [(200, 200), (300, 301), (301, 300)]
    got = {r.node: r.label for r in components.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(61)} | {100 + i: 100 for i in range(30)} | {300: 300, 301: 300}


# -- chats --


def test_chat_round_trip(spark, odd):
    given = spark.read.parquet(f"{odd}/conversations.parquet")
    turns = collections.defaultdict(list)
    for r in given.collect():
        turns[r.conv_id].append((r.turn, r.role or "", r["text"] or ""))
    probe = [(0, "user", chat.PROBE), (1, "assistant", chat.PROBE)]
    turns[-1] = probe
    for r in QUERIES["op9_chat"](spark, odd).collect():
        own = sorted(turns[r.conv_id], key=lambda t: (t[0] is not None, t))
        assert r.turns_sha256 == hashlib.sha256("".join(f"{a}\n{b}\n" for _, a, b in own).encode()).hexdigest()
        loss = "".join(b for _, a, b in own if a == "assistant")
        assert (r.n_turns, r.loss_chars, r.loss_sha256) == (len(own), len(loss), hashlib.sha256(loss.encode()).hexdigest())
    valid = {r.conv_id: r.valid for r in QUERIES["op9_chat"](spark, odd).collect()}
    assert valid[1] and valid[4] and not valid[2] and not valid[3] and not valid[5]


@pytest.mark.parametrize("template", [chat.ChatTemplate(begin="[INST]", after_role="[ROLE]", end="[/INST]\n"), chat.ChatTemplate(begin="[[S]]", end="[[E]]"), chat.ChatTemplate(begin="<s>", after_role=": \n", end="</s>")])
def test_other_templates_are_reversible(spark, template):
    marks = [template.begin, template.end, template.after_role, "[", "<", "\\", "/", "INST]", "a", "%", "\n"]
    rng = random.Random(3)
    turns = [(c, k, "".join(rng.choices(marks, k=rng.randrange(0, 4))), "".join(rng.choices(marks, k=rng.randrange(0, 9)))) for c in range(60) for k in range(3)]
    out = chat.format_chats(spark.createDataFrame(turns, "conv_id long, turn long, role string, text string"), template)
    for r in out.select("conv_id", chat.read_turns(F.col("formatted"), template).alias("t")).collect():
        assert [(t.role, t.text) for t in r.t] == [(role, text) for c, _, role, text in turns if c == r.conv_id]


def test_templates_that_cannot_be_kept_apart_are_refused():
    for bad in ({"begin": "["}, {"end": " x"}, {"after_role": " "}, {"begin": "\\x"}):
        with pytest.raises(ValueError):
            chat.ChatTemplate(**bad)


# -- languages --


def test_language_spans_and_scripts(spark):
    texts = ["the cat and the dog were of the house that is there"] * 30 + ["der hund und die katze sind nicht in dem haus und ist"] * 30 + ["это текст на русском языке и он длинный"] * 30
    model = langid.train(texts, ["en"] * 30 + ["de"] * 30 + ["ru"] * 30)
    mixed = "the cat and the house that is there der hund und die katze sind nicht это текст на русском"
    df = spark.createDataFrame([(1, mixed), (2, "12 !!"), (3, None), (4, "язык и текст"), (5, "猫")], "doc_id long, text string")
    got = [(r.lang, r.words) for r in langid.spans(df.where("doc_id = 1"), model).collect()]
    assert [g[0] for g in got] == ["en", "de", "ru"] and sum(g[1] for g in got) == 19
    pred = {r.doc_id: r.lang_pred for r in langid.identify(df, model).collect()}
    assert pred[2] == pred[3] == "und" and pred[4] == "ru" and pred[5] in ("en", "de", "ru")


def test_verdicts_equal_brute_force():
    """Word scores from trigram probabilities, labels by dynamic programming, the document's language and score, in plain Python."""
    rng = random.Random(11)
    en, de = "the cat and the dog were of the house".split(), "der hund und die katze sind nicht".split()
    model = langid.train([" ".join(rng.choices(en, k=30)) for _ in range(20)] + [" ".join(rng.choices(de, k=30)) for _ in range(20)] + ["это текст на русском языке"] * 9, ["en"] * 20 + ["de"] * 20 + ["ru"] * 9)
    texts = [" ".join(rng.choices(en + de + ["это"], k=rng.randrange(1, 40))) for _ in range(60)]  # no word without a script, whose label is a tie
    (block,) = blocks([pa.record_batch({"text": texts})])
    lang, score = langid.verdicts(model, block)
    k = len(model.langs)
    is_letter, script = langid.letters()
    mask = (1 << 64) - 1

    def code(a, b, c):
        h = (a * 0x9E3779B97F4A7C15 & mask) ^ (b * 0xC2B2AE3D27D4EB4F & mask) ^ (c * 0x165667B19E3779F9 & mask)
        return (h * 0xD6E8FEB86659FD93 & mask) >> (64 - langid.TABLE_BITS)

    for t, got_lang, got_score in zip(texts, lang, score):
        words = t.split()
        s = []
        for w in words:
            c = [1, *map(ord, w), 2]
            own = np.sum([model.table[code(*c[i : i + 3])].astype(np.float64) for i in range(len(w))], axis=0)
            ok = model.scripts[script[ord(w[0])]]
            s.append(np.where(ok, own, -1e4) if ok.any() else np.zeros(k))
        best = {(j,): s[0][j] for j in range(k)}
        for x in s[1:]:
            best = {max(((p, v - (langid.SWITCH_PENALTY if p[-1] != j else 0)) for p, v in best.items()), key=lambda e: e[1])[0] + (j,): max(v - (langid.SWITCH_PENALTY if p[-1] != j else 0) for p, v in best.items()) + x[j] for j in range(k)}
        path = max(best.items(), key=lambda e: e[1])[0]
        mass, before = np.zeros(k), 0
        for w, j in zip(words, path):
            mass[j] += len(w) * np.exp(-before / model.decay)
            before += len(w)
        win = int(mass.argmax())
        own = np.sum([x for x, j in zip(s, path) if j == win], axis=0)
        margin = own[win] - max(own[j] for j in range(k) if j != win)
        sure = 1 / (1 + np.exp(-np.clip(2 * margin / np.sqrt(path.count(win)), -30, 30)))
        assert got_lang == model.langs[win] and got_score == pytest.approx(mass[win] / mass.sum() * sure, abs=1e-3)


def test_letters_of_all_planes_are_letters():
    model = langid.train(["the cat and the dog"] * 5 + ["der hund und die katze"] * 5, ["en"] * 5 + ["de"] * 5)
    (block,) = blocks([pa.record_batch({"text": ["\U00030000\U00030001", "\U0001F600 12", None]})])
    assert [x == "und" for x in langid.verdicts(model, block)[0]] == [False, True, True]


def test_viterbi_equals_dynamic_programming():
    rng = np.random.default_rng(1)
    rows = np.repeat([0, 2, 3], [7, 1, 12])
    s = rng.normal(0, 3, (20, 3))
    got = langid.viterbi(s, rows, 5, 2.0)
    at = 0
    for n in (7, 1, 12):
        own, best = s[at : at + n], None
        paths = {(k,): own[0, k] for k in range(3)}
        for t in range(1, n):
            top = {}
            for p, v in paths.items():
                for k in range(3):
                    w = v + own[t, k] - (2.0 if k != p[-1] else 0)
                    if k not in top or w > top[k][1]:
                        top[k] = (p + (k,), w)
            paths = dict(top.values())
        best = max(paths.items(), key=lambda kv: kv[1])[0]
        assert tuple(got[at : at + n]) == best
        at += n


def test_language_held_out(spark, sf01):
    r = QUERIES["op10_langid"](spark, sf01).toPandas().merge(spark.read.parquet(f"{sf01}/documents.parquet").select("doc_id", "lang").toPandas(), on="doc_id")
    assert (r.lang_pred == r.lang)[r.held_out].mean() > 0.98


# -- licences --


def test_licence_families(spark):
    model = licenses.train([])
    texts = ["Some words.\nReleased under the MIT License.\nMore words of no interest here", "licensed under the apache license version 2.0", "Her driving license expired in May.", None, ""]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: [(x.family, x.start) for x in r.licences] for r in licenses.scan(df, model).collect()}
    assert got == {0: [("mit", 12)], 1: [("apache-2.0", 0)], 2: [], 3: [], 4: []}


WRAPPED = {
    "mit": """MIT License

Copyright (c) 2020 Somebody

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:""",
    "bsd": """# Redistribution and use in source and binary forms, with or without
# modification, are permitted provided that the following conditions are
# met:
#
# 1. Redistributions of source code must retain the above copyright
#    notice, this list of conditions and the following disclaimer.""",
    "gpl": """ * This program is free software: you can redistribute it and/or modify
 * it under the terms of the GNU General Public License as published by
 * the Free Software Foundation, either version 3 of the License, or
 * (at your option) any later version.""",
    "apache-2.0": """Licensed under the Apache License, Version 2.0 (the "License");
you may not use this file except in compliance with the License.
You may obtain a copy of the License at""",
}


@pytest.mark.parametrize("ending", ["\n", "\r\n"])
def test_wrapped_notices(spark, sf, ending):
    model = licenses.fit(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text"))
    texts = [("Words before.\n\n" + t + "\n\nWords after.\nMore of them.").replace("\n", ending) for t in WRAPPED.values()]
    texts += ["The warranty covers parts and\nlabour for two years.", "Permission is hereby granted\n\nto deal in the garden", "all rights of the child\nare reserved to the court"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.licences for r in licenses.scan(df, model).collect()}
    assert [[x.family for x in got[i]] for i in range(len(texts))] == [[f] for f in WRAPPED] + [[], [], []]
    mit = got[0][0]
    part = texts[0].encode()[mit.start : mit.end].decode()
    assert part.startswith("Permission is hereby") and "without restriction" in part and mit.containment > 0.8


def test_a_notice_in_narrow_lines_and_twice(spark):
    model = licenses.train([])
    words = licenses.TEMPLATES["gpl"][1].split()
    narrow = "\n".join(" ".join(words[i : i + 3]) for i in range(0, len(words), 3))
    df = spark.createDataFrame([(0, narrow), (1, narrow + "\n" + narrow), (2, "Released under\nthe MIT License.")], "doc_id long, text string")
    got = {r.doc_id: [x.family for x in r.licences] for r in licenses.scan(df, model).collect()}
    assert got == {0: ["gpl"], 1: ["gpl", "gpl"], 2: ["mit"]}


def test_notices_inside_lines_of_other_words(spark, sf):
    model = licenses.fit(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text"))
    rng = np.random.default_rng(4)
    pad = lambda n: " ".join(rng.choice("the river ran slowly past old houses where people met in the evening".split(), size=n).tolist())
    texts, want = [], []
    for family, templates in licenses.TEMPLATES.items():
        for t in templates:
            for n in (0, 7, 300):
                texts.append(f"{pad(n)} {t} {pad(n // 2)}")
                want.append([family])
    texts += [f"{pad(60)} {t} {pad(30)}" for t in licenses.NOT_LICENCES]
    want += [[] for _ in licenses.NOT_LICENCES]
    two = f"{pad(90)} {licenses.TEMPLATES['apache-2.0'][1]} {pad(120)} {licenses.TEMPLATES['mit'][2]} {pad(90)}"
    texts.append(two)
    want.append(["apache-2.0", "mit"])
    got = {r.doc_id: r.licences for r in licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), model).collect()}
    assert [[x.family for x in got[i]] for i in range(len(texts))] == want
    parts = [two.encode()[x.start : x.end].decode() for x in got[len(texts) - 1]]
    assert [p + "." for p in parts] == [licenses.TEMPLATES["apache-2.0"][1], licenses.TEMPLATES["mit"][2] + "."]


def test_paragraph_scores_by_a_plain_sum():
    model = licenses.train([])
    texts = ["Released under the MIT License.\n\nOne  more line, of other WORDS\n --- \nx", "", "naïve café 2024", "All rights reserved"]
    batch = pa.record_batch({"text": pa.array(texts)})
    (row, start, end), p = model.probabilities(next(blocks([batch])))
    hashed = lambda w: int(run_hashes(np.frombuffer(w, dtype=np.uint8), np.array([0]), np.array([len(w)]), seed=4)[0])
    slot = lambda h: int(licenses._slots(np.array([h % 2**64], dtype=np.uint64))[0])
    want = []
    for i, t in enumerate(texts):
        for line in t.encode().split(b"\n"):
            h = [hashed(w) for w in re.findall(rb"[0-9a-z\x80-\xff]+", line.lower())]
            if h:
                ids = [slot(x) for x in h] + [slot(a * 3 + b * 7 + 11) for a, b in zip(h, h[1:])]
                z = (sum(model.weights[s].astype(float) for s in ids) / math.sqrt(len(ids)) + model.bias) / model.temperature
                want.append((i, np.exp(z) / np.exp(z).sum()))
    assert row.tolist() == [i for i, _ in want]
    assert np.allclose(p, [q for _, q in want], atol=1e-4)
