"""A training-data pipeline in five stages over ``documents``.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read
again as the next stage's docs. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from collections.abc import Callable

from graphsel import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsel.llm import bpe, chunks, dart, language, mixing
from graphsel.llm.columns import BLANKS, named, pack, unpack, unused
from graphsel.runtime import materialize, table


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter, or that the nearest language parses in far more phrases than its own held-out texts, go.

    A null or empty text has no letter; a null ``lang`` is never learnt from and is no reason to go; without any
    labelled text every document goes. Repeated rows are judged alike; extra columns pass.
    """
    made = unused(docs.columns, language.MADE)
    found = language.predict(docs, language.fit(docs), docs.columns, made=made)
    return found.where(F.col(made[-1])).select(*[named(c) for c in docs.columns])


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated runs of lines go; so do documents of which nothing is left. ``n_chars`` follows the text.

    A null or blank text that lost nothing stays as it is; exact repeats of a row lose the same lines; extra columns pass.
    """
    row = docs.select("doc_id", "text", pack(docs).alias("packed"))
    out = chunks.without_repeats(row)
    left = F.col("removed_lines").isNull() | (F.btrim(F.col("text"), F.lit(BLANKS)) != "")
    length = F.when(F.col("removed_lines").isNull(), F.col("packed").getField("n_chars")).otherwise(F.length("text").cast("long"))
    return out.where(left).select(*unpack("packed", docs.columns, {"text": F.col("text"), "n_chars": length}))


def dedup_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of each class stays.

    Null and blank texts are near nothing but their exact copies; of rows that repeat an id and a text the first by ``lang``,
    ``source`` and ``n_chars`` stays; a null id stays alone unless its text has copies, of which it is the first. Extra columns pass.
    """
    classes = dart.near_duplicates(docs)
    kept = classes.where(F.col("id").eqNullSafe(F.col("class_id"))).select("id", "digest")
    own = F.unhex(F.sha2(F.coalesce("text", F.lit("")), 256))
    rows = docs.select(pack(docs).alias("packed"), "doc_id", "lang", "source", "n_chars", own.alias("own"))
    out = rows.join(kept, F.col("doc_id").eqNullSafe(F.col("id")) & (F.col("own") == F.col("digest")), "left_semi")
    once = Window.partitionBy("doc_id", "own").orderBy("lang", "source", "n_chars")
    out = out.withColumn("number", F.row_number().over(once)).where("number = 1")
    return out.select(*unpack("packed", docs.columns, {}))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it.

    A null or blank text has no words and is taken 0 times; a null source is a source of its own, the last; exact repeats of a row
    are taken together or not at all. Extra columns pass.
    """
    text = F.coalesce("text", F.lit(""))
    row = docs.select(pack(docs).alias("packed"), "doc_id", "source", "text")
    out = mixing.mix(row, mixing.n_words(text), mixing.quality(text), keep=["packed"]).where("mix_times > 0")
    out = out.select("packed", F.explode(F.array_repeat(F.lit(1), F.col("mix_times").cast("int"))))
    return out.select(*unpack("packed", docs.columns, {}))


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """``doc_id, lang, source, n_tokens, token_ids`` of each row; a null or empty text has no tokens, repeated rows have equal ones."""
    own = docs.select("doc_id", "lang", "source", "text")
    out = bpe.encode(own, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)
    return out.select("doc_id", "lang", "source", F.size("token_ids").cast("long").alias("n_tokens"), "token_ids")


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language", identify_language),
    ("lines", dedup_lines),
    ("near_duplicates", dedup_near),
    ("mixing", mix_sources),
    ("tokens", encode_tokens),
]

#: Automata, dart signatures and rank queues have no SQL form; tests/llm holds the stages against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
