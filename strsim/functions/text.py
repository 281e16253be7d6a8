"""Normalising strings and cutting them into tokens, as column expressions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPECIAL = r"[-.,;:!?'#&/()_*$%@]+"


def normalize(c: Column, case: bool = True, strip: str = "none", stem: Callable[[Column], Column] | None = None) -> Column:
    """Fold case, drop special characters or all blanks, collapse blanks; null if nothing is left.

    strip is "none", "special" or "space". stem maps a column to its stemmed form, such as a pandas UDF.
    """
    if strip not in ("none", "special", "space"):
        raise ValueError("strip must be none, special or space")
    c = F.lower(c) if case else c
    if strip == "special":
        c = F.regexp_replace(c, SPECIAL, "")
    c = F.regexp_replace(c, r"\s+", "" if strip == "space" else " ")
    c = F.trim(c)
    c = stem(c) if stem else c
    return F.when(F.length(c) > 0, c)


def _cut(p: Column, n: int) -> Column:
    last = F.length(p) - n + 1
    return F.when(last >= 1, F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(1))), lambda i: F.substr(p, i, F.lit(n)))).otherwise(F.array().cast("array<string>"))


def ngrams(c: Column, n: int = 3, pad: str | None = "#", per_word: bool = False) -> Column:
    """All substrings of n characters, of the string with n - 1 marks at both ends, or of each word so padded."""
    around = (lambda x: F.concat(F.lit(pad * (n - 1)), x, F.lit(pad * (n - 1)))) if pad else (lambda x: x)
    if per_word:
        return F.flatten(F.transform(words(c), lambda w: _cut(around(w), n)))
    return _cut(around(c), n)


def words(c: Column) -> Column:
    return F.filter(F.split(c, r"[\s,;:.]+"), lambda w: w != "")


def pos_ngrams(c: Column, n: int = 3, pad: str | None = None) -> Column:
    """array<struct<t, pos>>: the n-grams with their 1-based offsets."""
    return F.transform(ngrams(c, n, pad), lambda t, i: F.struct(t.alias("t"), (i + 1).alias("pos")))


def token_set(tokens: Column) -> Column:
    return F.array_distinct(tokens)


def token_bag(df: DataFrame, tokens: Column, sid: str = "sid") -> DataFrame:
    """(sid, t, tf)."""
    return df.select(sid, F.explode(tokens).alias("t")).groupBy(sid, "t").agg(F.count(F.lit(1)).alias("tf"))


def explode_tokens(df: DataFrame, tokens: Column, sid: str = "sid") -> DataFrame:
    """(sid, t), each token of a string once."""
    return df.select(sid, F.explode(token_set(tokens)).alias("t"))


def pos_overlap(a: Column, b: Column, d: int) -> Column:
    """How many positional grams of a have the same gram in b at most d places away."""
    return F.size(F.filter(a, lambda x: F.exists(b, lambda y: (x["t"] == y["t"]) & (F.abs(x["pos"] - y["pos"]) <= d))))


def count_filter(len_a: Column, len_b: Column, n: int, d: int) -> Column:
    """Grams (unpadded, with repetitions) that strings within edit distance d cannot but share."""
    return F.greatest(len_a, len_b) - n + 1 - d * n


def edit_filter(pairs: DataFrame, n: int, d: int, a: str = "a_s", b: str = "b_s") -> DataFrame:
    """pairs within edit distance d, with column distance: first by grams shared, then exactly."""
    shared = pos_overlap(pos_ngrams(F.col(a), n), pos_ngrams(F.col(b), n), d)
    near = pairs.where((F.abs(F.length(a) - F.length(b)) <= d) & (shared >= count_filter(F.length(a), F.length(b), n, d)))
    return near.withColumn("distance", F.levenshtein(F.col(a), F.col(b), d)).where("distance >= 0")


#: A tokeniser maps a string column to an array of tokens.
Tokenizer = Callable[[Column], Column]


def gram_tokenizer(n: int = 3, pad: str | None = "#", per_word: bool = False) -> Tokenizer:
    """Its cut is (n, pad) where grams of whole strings fit one number, so that they can be cut in numpy too."""
    f = lambda c: ngrams(c, n, pad, per_word)
    f.cut = (n, pad) if n <= 3 and not per_word and len(pad or "#") == 1 else None
    return f


def word_tokenizer() -> Tokenizer:
    return words
