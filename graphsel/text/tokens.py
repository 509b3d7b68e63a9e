"""Words, phrases and bags of them; no Python in the data path."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsel.functions.bind import let

#: A word is a run of letters and digits.
WORD = r"[\p{L}\p{N}]+"


def tokens(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0))


def ngrams(words: Column, n: int) -> Column:
    """Phrases of exactly ``n`` words, in order."""
    if n == 1:
        return words

    def phrases(w: Column) -> Column:
        many = F.transform(F.sequence(F.lit(1), F.size(w) - (n - 1)), lambda i: F.array_join(F.slice(w, i, F.lit(n)), " "))
        return F.when(F.size(w) >= n, many).otherwise(F.array().cast("array<string>"))

    return let(words, phrases)


def grams(text: Column, n: int) -> Column:
    """All phrases of one up to ``n`` words."""
    return let(tokens(text), lambda w: F.flatten(F.array(*[ngrams(w, k) for k in range(1, n + 1)])))


def gram_bag(attr_edges: DataFrame, n: int = 1) -> DataFrame:
    """``a, s, gram, tf``: phrases of text values with their counts; any other value is one gram."""
    words = F.when(F.col("kind") == "text", grams(F.col("v"), n)).otherwise(F.array("v"))
    return attr_edges.select("a", "s", F.explode(words).alias("gram")).groupBy("a", "s", "gram").agg(F.count("*").alias("tf"))


def contains_word(text: Column, word: str) -> Column:
    return F.array_contains(tokens(text), word.lower())


def contains_phrase(text: Column, phrase: str) -> Column:
    words = phrase.lower().split()
    return F.array_contains(ngrams(tokens(text), len(words)), " ".join(words))
