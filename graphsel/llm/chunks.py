"""Line dedup by content-defined chunks of lines; built-in expressions only.

A rolling hash over the hashes of the last ``WINDOW`` lines, hashed again for each cut, is a boundary where it
is divisible by ``DIVISOR``. Of boundaries in a row every second one counts, so each chunk has two lines or
more, and an inserted or lost line moves none beyond the next line that is no boundary. A text is cut ``CUTS``
times, by independent boundaries, since the ends of a repeated run that one cut leaves in mixed chunks are
often whole chunks of the other. Chunks that occur again, in the same document too, are removed but for the
earliest (by id, then place). Every removed line has an equal one at an earlier place, and the first of
these stays. Chunks are grouped by their bytes, not by a digest alone: two chunks that differ never count as
one. The digest only leads the decision back to the documents, and one that two different chunks share
(which SHA-256 does not let happen) would leave both.

The grouping sums before the exchange, so a chunk that a third of all documents share arrives as one
row per task; the joins back are split by the adaptive skew join.

Edge cases: a null text stays null and has no chunks; nor has a text of one line; a run of equal lines is
one chunk or pairs; lines of a repeated run that share their chunks of every cut with other lines stay;
rows that repeat an id are told apart by their text, and exact repeats of a row count as one
document; a null id is the earliest; a document may end up with an empty text; a column named like the
made one gives way to it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.llm.columns import named, pack, unpack
from graphsel.llm.sieve import sieve
from graphsel.llm.units import row_key
from graphsel.runtime import materialize, table

#: Lines of the rolling hash, and cuts of a text by boundaries of their own.
WINDOW, CUTS = 2, 2
#: One line of so many is a boundary; a chunk has at least so many lines.
DIVISOR, LEAST_LINES = 2, 2
BASE, PRIME = 1_000_003, (1 << 31) - 1


def _lines(text: str) -> Column:
    return F.split(F.col(text), "\n")


def _rolled(hashes: str) -> Column:
    """At each line the polynomial hash of it and of those before it in the window."""
    own, size = F.col(hashes), F.size(hashes)
    rolled = own
    for _ in range(WINDOW - 1):
        rolled = F.slice(F.zip_with(own, F.concat(F.array(F.lit(0).cast("long")), rolled), lambda h, r: (h + r * BASE) % PRIME), F.lit(1), size)
    return rolled


def _bounds(rolled: str, cut: int) -> Column:
    """Which lines end a chunk of this cut, as far as the rolling hash goes."""
    return F.transform(rolled, lambda r: F.pmod(F.xxhash64(r, F.lit(cut)), F.lit(DIVISOR)) == 0)


def _ends(bounds: str) -> Column:
    """Last lines of the chunks: the last of all, and of neighbouring boundaries the first, the third and so on, so that no chunk is a single line."""
    last = F.size(bounds) - 1
    closed = F.filter(F.sequence(F.lit(0), last), lambda i: (i == 0) | (i >= last - 1) | ~F.get(F.col(bounds), i))
    after = F.concat(F.slice(closed, F.lit(2), F.size(bounds)), F.array(last))
    none = F.array().cast("array<int>")
    within = F.zip_with(closed, after, lambda a, b: F.when(b - a > 1, F.sequence(a + 1, b - 1, F.lit(2))).otherwise(none))
    return F.concat(F.flatten(within), F.array(last))


def _spans(ends: str) -> Column:
    """Chunks as longs, the first line in the upper half and the number of lines in the lower one."""
    def span(end: Column, k: Column) -> Column:
        first = F.when(k > 0, F.get(F.col(ends), k - 1) + 1).otherwise(0)
        return F.shiftleft(first.cast("long"), 32) + (end - first + 1)

    return F.transform(ends, span)


def _first(span: Column) -> Column:
    return F.shiftright(span, 32).cast("int")


def _count(span: Column) -> Column:
    return span.bitwiseAND(F.lit((1 << 32) - 1)).cast("int")


def chunks(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``id, row, span, chunk`` of the chunks of all cuts, once each."""
    rows = docs.where(F.col(text).isNotNull()).select(F.col(doc_id).alias("id"), row_key(doc_id, text).alias("row"), _lines(text).alias("lines"))
    rows = rows.where(F.size("lines") >= LEAST_LINES).withColumn("hashes", F.transform("lines", lambda x: F.pmod(F.xxhash64(x), F.lit(PRIME))))
    rows = rows.select("id", "row", "lines", _rolled("hashes").alias("rolled"))
    rows = rows.select("id", "row", "lines", *[_bounds("rolled", n).alias(f"bounds{n}") for n in range(CUTS)])
    rows = rows.select("id", "row", "lines", *[_ends(f"bounds{n}").alias(f"ends{n}") for n in range(CUTS)])
    rows = rows.select("id", "row", "lines", F.array_distinct(F.concat(*[_spans(f"ends{n}") for n in range(CUTS)])).alias("spans"))
    cut = F.transform("spans", lambda s: F.struct(s.alias("span"), F.array_join(F.slice("lines", _first(s) + 1, _count(s)), "\n").alias("chunk")))
    return rows.select("id", "row", F.explode(cut).alias("c")).select("id", "row", "c.span", "c.chunk")


def repeated_chunks(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per removed chunk: ``id, row, first_line, n_lines, copies, kept_id, kept_line``."""
    digest = F.unhex(F.sha2("chunk", 256))
    found = chunks(docs, doc_id, text)
    same = found.groupBy("chunk").agg(F.count("*").alias("copies"), F.min(F.struct("id", "row", "span")).alias("first"))
    same = same.where("copies > 1").select(digest.alias("of"), "copies", "first")
    kept = materialize(same.groupBy("of").agg(F.count("*").alias("n"), F.max("copies").alias("copies"), F.max("first").alias("first")).where("n = 1").drop("n"), "chunks-kept")
    out = found.select("id", "row", "span", digest.alias("digest")).join(kept, F.col("digest") == F.col("of"))
    out = out.where(~F.struct("id", "row", "span").eqNullSafe(F.col("first")))
    return out.select("id", "row", _first(F.col("span")).alias("first_line"), _count(F.col("span")).alias("n_lines"), "copies", F.col("first.id").alias("kept_id"), _first(F.col("first.span")).alias("kept_line"))


def _runs(lines: Column) -> Column:
    """Sorted numbers of lines as spans of consecutive ones."""
    opens = F.filter(lines, lambda p, k: (k == 0) | (p - F.get(lines, k - 1) > 1))
    closes = F.filter(lines, lambda p, k: (k == F.size(lines) - 1) | (F.get(lines, k + 1) - p > 1))
    return F.zip_with(opens, closes, lambda a, b: F.struct(a.alias("first_line"), (b - a + 1).alias("n_lines")))


def without_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", name: str = "removed_lines") -> DataFrame:
    """``docs`` with ``text`` less its removed lines, and ``name``: array<struct<first_line,n_lines>> of the original."""
    gone = repeated_chunks(docs, doc_id, text).groupBy("id", "row").agg(F.collect_set(F.struct("first_line", "n_lines")).alias("spans"))
    lines = F.flatten(F.transform("spans", lambda s: F.sequence(s.first_line, s.first_line + s.n_lines - 1)))
    gone = gone.select("id", "row", F.sort_array(F.array_distinct(lines)).alias("lines"))
    gone = materialize(gone.select("id", "row", _runs(F.col("lines")).alias("removed")), "chunks-gone")
    keyed = docs.select(pack(docs).alias("packed"), named(doc_id).alias("own_id"), row_key(doc_id, text).alias("own_row"), named(text).alias("body"))
    maybe, others = sieve(keyed, F.col("own_row"), gone, F.col("row"))
    out = maybe.join(gone, (F.col("own_row") == F.col("row")) & F.col("own_id").eqNullSafe(F.col("id")), "left").select("packed", "body", "removed")
    out = out.unionByName(others.select("packed", "body", F.lit(None).cast(dict(gone.dtypes)["removed"]).alias("removed")))
    out = out.withColumn("lines", F.when(F.col("removed").isNotNull(), _lines("body")))
    froms = F.concat(F.array(F.lit(0)), F.transform("removed", lambda s: s.first_line + s.n_lines))
    upto = F.concat(F.transform("removed", lambda s: s.first_line), F.array(F.size("lines")))
    left = F.array_join(F.flatten(F.zip_with(froms, upto, lambda a, b: F.slice("lines", a + 1, b - a))), "\n")
    body = F.when(F.col("removed").isNull(), F.col("body")).otherwise(left)
    return out.select(*unpack("packed", docs.columns, {text: body, name: F.col("removed")}))


def op9_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out = without_repeats(docs)
    removed = F.coalesce("removed_lines", F.array().cast("array<struct<first_line:int,n_lines:int>>"))
    n = F.aggregate(removed, F.lit(0).cast("long"), lambda acc, s: acc + s.n_lines)
    spans = F.array_join(F.transform(removed, lambda s: F.concat_ws(":", s.first_line, s.n_lines)), ",")
    return out.select("doc_id", "text", n.alias("n_removed"), spans.alias("removed_lines"))
