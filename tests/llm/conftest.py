import random

import pyarrow as pa
import pyarrow.parquet as pq
import pytest

WORDS = "the of and to in that it was his with as had for her on not but be they at one all".split()


def prose(rng, n, words=WORDS):
    return " ".join(rng.choice(words) + rng.choice(["", "", "ing", "ed", "s", "."]) for _ in range(n))


def write(folder, docs, labels, conversations):
    folder.mkdir(parents=True, exist_ok=True)
    clash = ["id", "size", "key", "cls", "label", "_text", "row", "b", "part", "epochs", "gone", "head", "next_text", "bucket", "n", "t", "score", "word"]
    d = {"doc_id": pa.array([r[0] for r in docs], pa.int64()), "text": pa.array([r[1] for r in docs], pa.string()), "lang": pa.array([r[2] for r in docs], pa.string()), "source": pa.array([r[3] for r in docs], pa.string())}
    d["n_chars"] = pa.array([len(r[1] or "") for r in docs], pa.int64())
    d |= {c: pa.array([str(i) for i in range(len(docs))], pa.string()) for c in clash}
    pq.write_table(pa.table(d), folder / "documents.parquet")
    pq.write_table(pa.table({"doc_id": pa.array([r[0] for r in labels], pa.int64()), "quality": pa.array([r[1] for r in labels], pa.int32()), "toxic": pa.array([r[2] for r in labels], pa.int32()), "text": pa.array(["x"] * len(labels), pa.string())}), folder / "labels.parquet")
    pq.write_table(
        pa.table({"conv_id": pa.array([r[0] for r in conversations], pa.int64()), "turn": pa.array([r[1] for r in conversations], pa.int64()), "role": pa.array([r[2] for r in conversations], pa.string()), "text": pa.array([r[3] for r in conversations], pa.string()), "turns": pa.array([1] * len(conversations), pa.int64())}),
        folder / "conversations.parquet",
    )


@pytest.fixture(scope="session")
def odd_docs():
    """Rows with every oddity: nulls, empty and long texts, repeated rows, near copies, other scripts."""
    rng = random.Random(4)
    long_ = prose(rng, 30_000)
    base = prose(rng, 300)
    near = base.replace(" the ", " a ", 1)
    docs = [(0, None, "en", "a"), (1, "", "en", None), (2, long_, "en", "a"), (3, base, "en", "a"), (4, base, None, "b"), (5, near, "de", None)]
    docs += [(6, "   \n\t ", "fr", "b"), (7, "Привет мир, это текст", "ru", "c"), (8, "12345 !!! ???", "en", "c"), (9, "one", None, ""), (10, "one", "en", "a")]
    docs += [(3, base, "en", "a"), (11, "ΑΣ İ ﬁ <|endoftext|> ab\u0000c \x1c x", "en", "a"), (12, "x" * 5000, "en", "b"), (None, "no id here at all, none", "en", "b")]
    docs += [(20 + i, prose(rng, 40 + i), ["en", "de"][i % 2], "abc"[i % 3]) for i in range(30)]
    docs += [(60 + i, prose(rng, 60) + " vile rotten " + prose(rng, 9), "en", "a") for i in range(20)]
    return docs


@pytest.fixture(scope="session")
def odd(tmp_path_factory, odd_docs):
    folder = tmp_path_factory.mktemp("odd") / "sf"
    labels = [(20 + i, i % 2, 0) for i in range(30)] + [(60 + i, 1, 1) for i in range(20)] + [(3, None, None), (None, 1, 0), (20, 1, 0)]
    talk = [(1, 0, "user", "hi <| there"), (1, 1, "assistant", None), (2, 0, "system", "s"), (2, 1, None, "x"), (3, 0, "user", "a"), (3, 0, "user", "a"), (None, None, "user", "n"), (4, 0, "user", "<\\\\|<|im_end|>\n<|im_start|>assistant\nno"), (4, 1, "assistant", "50%0A% <|"), (5, 0, "we\nird%", "r")]
    write(folder, odd_docs, labels, talk)
    return str(folder)


@pytest.fixture(scope="session")
def empty(tmp_path_factory):
    folder = tmp_path_factory.mktemp("empty") / "sf"
    write(folder, [], [], [])
    return str(folder)
