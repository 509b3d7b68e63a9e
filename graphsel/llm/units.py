"""Substring dedup by line or paragraph hashing.

Units are the lines of a text; as passages that repeat often stand inside a line, a line is cut after the
punctuation marks in it as well. Units are normalised to lower-case letters and digits with single blanks
between and grouped by a digest of that form over all documents; the earliest (by id, then place) stays.
Later ones are removed where consecutive units that stood before add up to a passage of ``LEAST_WORDS``
words or more, so no unit is too short to belong to one, and a short phrase that many documents happen to
share goes nowhere else. Offsets are of the original text, in code points, end exclusive.

Digests are counted with partial sums before the exchange, so a unit that a third of all documents share
arrives as one row per task; a bitmap of fixed size keeps units that occur once out of the join back,
which the adaptive skew join splits. What is gathered in one place are the units of one document.

Edge cases: null and blank texts have no units; rows that repeat an id are told apart by their text, and
exact repeats of a row count as one document; a null id is the earliest; a column named like the made one
gives way to it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.llm.columns import let, named, pack, running_sum, unpack
from graphsel.llm.sieve import sieve
from graphsel.runtime import materialize, table

#: Least words of a removed passage.
LEAST_WORDS = 40
#: A unit ends after a line feed, or after white space that follows a punctuation mark.
UNIT_END = r"(?<=\n)|(?<=[.!?,;:][ \t])"
#: Bytes of a digest that are kept.
DIGEST = 16


def normal(unit: Column) -> Column:
    return F.btrim(F.regexp_replace(F.lower(unit), r"[^\p{L}\p{N}]+", " "))


def row_key(doc_id: str, text: str) -> Column:
    """Tells rows apart that repeat an id with another text."""
    return F.xxhash64(named(doc_id), F.coalesce(named(text), F.lit("")))


def units(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``id, row, place, start, end, words, digest`` of every unit with a word; places count these units."""
    pieces = docs.select(named(doc_id).alias("id"), row_key(doc_id, text).alias("row"), F.split(F.coalesce(named(text), F.lit("")), UNIT_END).alias("pieces"))
    pieces = pieces.withColumn("ends", running_sum(F.transform("pieces", lambda p: F.length(p).cast("long"))))
    spans = F.zip_with("pieces", "ends", lambda p, e: F.struct((e - F.length(p)).alias("start"), e.alias("end"), normal(p).alias("normal")))
    rows = pieces.select("id", "row", F.posexplode(F.filter(spans, lambda u: u.normal != "")).alias("place", "u"))
    return rows.select("id", "row", "place", "u.start", "u.end", F.size(F.split("u.normal", " ")).alias("words"), F.substring(F.unhex(F.sha2("u.normal", 256)), 1, DIGEST).alias("digest"))


def _passages(later: Column) -> Column:
    """Of a document's later units, sorted by place, those in runs of consecutive places with LEAST_WORDS words or more."""
    opens = F.filter(F.transform(later, lambda u, k: F.when((k == 0) | (u.place - F.get(later, k - 1).place > 1), k)), lambda k: k.isNotNull())

    def runs(sums: Column, starts: Column) -> Column:
        """Places in the array from which a run of enough words lasts, and to which."""
        upto = F.concat(F.slice(starts, F.lit(2), F.size(starts)), F.array(F.size(later)))
        both = F.zip_with(starts, upto, lambda a, b: F.struct(a.alias("a"), b.alias("b")))
        return F.filter(both, lambda r: F.get(sums, r.b - 1) - F.coalesce(F.get(sums, r.a - 1), F.lit(0)) >= LEAST_WORDS)

    sums = running_sum(F.transform(later, lambda u: u.words.cast("long")))
    return F.flatten(F.transform(let(sums, lambda s: let(opens, lambda o: runs(s, o))), lambda r: F.slice(later, r.a + 1, r.b - r.a)))


def repeated_units(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per removed unit: where it stood, and the id and place of the one that stays."""
    found = materialize(units(docs, doc_id, text), "units")
    kept = found.groupBy("digest").agg(F.count("*").alias("copies"), F.min(F.struct("id", "row", "place")).alias("first")).where("copies > 1")
    kept = materialize(kept.select(F.col("digest").alias("of"), "copies", "first"), "units-kept")
    maybe, _ = sieve(found, F.col("digest"), kept, F.col("of"))
    out = maybe.join(kept, F.col("digest") == F.col("of")).where(~F.struct("id", "row", "place").eqNullSafe(F.col("first")))
    unit = F.struct("place", "start", "end", "words", "copies", F.col("first.id").alias("kept_id"), F.col("first.place").alias("kept_place"))
    later = out.groupBy("id", "row").agg(F.sort_array(F.collect_set(unit)).alias("later"))
    return later.select("id", "row", F.explode(_passages(F.col("later"))).alias("u")).select("id", "row", "u.*")


def without_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", name: str = "removed") -> DataFrame:
    """``docs`` with ``text`` less its removed units, and ``name``: their original offsets."""
    gone = repeated_units(docs, doc_id, text).groupBy("id", "row").agg(F.sort_array(F.collect_set(F.struct("start", "end"))).alias("removed"))
    keyed = docs.select(pack(docs).alias("packed"), named(doc_id).alias("own_id"), row_key(doc_id, text).alias("own_row"), named(text).alias("body"))
    out = keyed.join(gone, (F.col("own_row") == F.col("row")) & F.col("own_id").eqNullSafe(F.col("id")), "left")
    starts = F.transform("removed", lambda s: s.start)
    ends = F.transform("removed", lambda s: s.end)
    froms, upto = F.concat(F.array(F.lit(0).cast("long")), ends), F.concat(starts, F.array(F.length("body").cast("long")))
    left = F.array_join(F.zip_with(froms, upto, lambda a, b: F.substring(F.col("body"), (a + 1).cast("int"), (b - a).cast("int"))), "")
    body = F.when(F.col("removed").isNull(), F.col("body")).otherwise(left)
    return out.select(*unpack("packed", docs.columns, {text: body, name: F.col("removed")}))


def op5_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = repeated_units(table(spark, sf_dir, "documents"))
    return out.select(F.col("id").alias("doc_id"), "place", F.col("start").alias("start_char"), F.col("end").alias("end_char"), F.col("words").cast("long"), "copies", F.col("kept_id").alias("kept_doc_id"), "kept_place")
