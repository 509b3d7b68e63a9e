"""Document fingerprints: one-permutation MinHash, built-in expressions only.

One hash per five-word shingle is thrown into one of ``BINS`` bins and each bin keeps its smallest
hash. A bin that stays empty borrows from a bin that a fixed random walk over the bins reaches first
(optimal densification), the same walk for every document. Of each bin the low ``BITS`` bits are
packed, eight bins to a long; likeness corrects the chance agreement of so few bits.

Edge cases: a null text counts as empty; a text without words has the empty fingerprint, which is
1.0 like another empty one and 0.0 like any other; a text of one to four words has one shingle.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsel.llm.columns import let, named, pack, unpack, word_list
from graphsel.runtime import table

SHINGLE = 5
BINS = 256
BITS = 8
#: Steps of the walk before all filled bins are ranked at once (the same law, in one step).
WALK = 8
_LOW = (1 << 55) - 1
_BYTE_ENDS = 0x0101010101010101
#: Rows aimed at in a bucket of the document order up to EVEN_BUCKETS buckets; from there on both grow with the root of the rows.
BUCKET_ROWS, EVEN_BUCKETS = 500, 4096


def _binned(hashes: Column) -> Column:
    """Sorted longs ``bin << 55 | rest``, with one end mark for each bin."""
    count = F.size(hashes)
    shingles = F.transform(
        F.sequence(F.lit(0), F.greatest(count - SHINGLE, F.lit(0))),
        lambda i: F.xxhash64(*[F.get(hashes, i + k) for k in range(SHINGLE)]),
    )
    packed = F.transform(shingles, lambda v: F.shiftleft(v.bitwiseAND(F.lit(BINS - 1).cast("long")), 55).bitwiseOR(F.shiftrightunsigned(v, 9)))
    marks = F.transform(F.sequence(F.lit(0).cast("long"), F.lit(BINS - 1).cast("long")), lambda b: F.shiftleft(b, 55).bitwiseOR(F.lit(_LOW)))
    return F.sort_array(F.concat(packed, marks))


def _first_of_bins(ordered: Column) -> Column:
    return F.filter(ordered, lambda x, i: (i == 0) | (F.shiftright(x, 55) != F.shiftright(F.get(ordered, i - 1), 55)))


def _filled(minima: Column, dense: Column) -> Column:
    def ranked(i: Column) -> Column:
        """The filled bin that comes first when all filled bins are ranked by a hash of both bins."""
        full = F.filter(minima, lambda x: x.bitwiseAND(F.lit(_LOW)) != F.lit(_LOW))
        best = F.array_min(F.transform(full, lambda x: let(F.shiftright(x, 55), lambda b: F.xxhash64(i, b, F.lit("rank")).bitwiseAND(F.lit(-BINS)).bitwiseOR(b))))
        return F.get(dense, best.bitwiseAND(F.lit(BINS - 1).cast("long")).cast("int"))

    def step(i: Column, t: int) -> Column:
        return F.get(dense, F.xxhash64(i, F.lit(t)).bitwiseAND(F.lit(BINS - 1).cast("long")).cast("int"))

    return F.transform(dense, lambda v, i: F.coalesce(v, *[step(i, t) for t in range(WALK)], ranked(i)))


def _packed(filled: Column) -> Column:
    per = 64 // BITS

    def word(j: Column) -> Column:
        out = None
        for k in range(per):
            low = F.get(filled, j * per + k).bitwiseAND(F.lit((1 << BITS) - 1).cast("long"))
            out = low if out is None else out.bitwiseOR(F.shiftleft(low, BITS * k))
        return out

    return F.transform(F.sequence(F.lit(0), F.lit(BINS // per - 1)), word)


def add_fingerprint(df: DataFrame, text: str, name: str) -> DataFrame:
    """``df`` with ``name``: the packed bins of column ``text`` as an array of longs, empty where there are no words.

    Each step is a column of its own, so that the next one reads it from the row and does not
    compute it again for every element.
    """
    tmp = [f"__{name}_{k}" for k in range(4)]
    out = df.withColumn(tmp[0], F.transform(word_list(F.col(text)), lambda w: F.xxhash64(w)))
    out = out.withColumn(tmp[1], _binned(F.col(tmp[0])))
    out = out.withColumn(tmp[2], _first_of_bins(F.col(tmp[1])))
    out = out.withColumn(tmp[3], F.transform(tmp[2], lambda x: F.nullif(x.bitwiseAND(F.lit(_LOW)), F.lit(_LOW))))
    packed = let(_filled(F.col(tmp[2]), F.col(tmp[3])), _packed)
    return out.withColumn(name, F.when(F.size(tmp[0]) == 0, F.array().cast("array<bigint>")).otherwise(packed)).drop(*tmp)


def as_hex(packed: Column) -> Column:
    return F.array_join(F.transform(packed, lambda x: F.lpad(F.hex(x), 16, "0")), "")


def likeness(a: Column, b: Column) -> Column:
    """Estimated Jaccard likeness of two packed fingerprints, corrected for chance agreement, in 0..1.

    Agreeing bins are the zero bytes of the exclusive or of each pair of longs; a byte's bits are folded into its lowest.
    """

    def fold(shift: int):
        return lambda d: d.bitwiseOR(F.shiftrightunsigned(d, shift))

    def agree(x: Column, y: Column) -> Column:
        folded = x.bitwiseXOR(y)
        for shift in (4, 2, 1):
            folded = let(folded, fold(shift))
        return F.lit(8) - F.bit_count(folded.bitwiseAND(F.lit(_BYTE_ENDS))).cast("long")

    same = F.aggregate(F.zip_with(a, b, agree), F.lit(0).cast("long"), lambda acc, x: acc + x)
    chance = 2.0**-BITS
    corrected = F.greatest(F.lit(0.0), (same / F.lit(float(BINS)) - F.lit(chance)) / F.lit(1 - chance))
    bare_a, bare_b = F.size(a) == 0, F.size(b) == 0
    return F.when(bare_a & bare_b, F.lit(1.0)).when(bare_a | bare_b, F.lit(0.0)).otherwise(corrected)


def with_next(df: DataFrame, order_by: str, carry: list[str]) -> DataFrame:
    """``df`` with ``next_<c>`` for each carried column of the row that follows in descending ``order_by``; the last is followed by the first.

    The order is cut into buckets, whose number grows with the rows, at quantiles that are values of the
    column, so the head of each bucket is known and is sent as a guest to the bucket before it: one
    exchange, no global sort, no task with all rows. Equal values follow by the carried columns; null
    values come last. Where every value is null, the last row is followed by nothing (null).
    """
    df = df.drop(*[f"next_{c}" for c in carry])  # what is made takes the place of columns of that name
    ids = df.select(order_by)
    n, top = ids.agg(F.count(order_by), F.max(order_by)).first()
    even = max(1, n // BUCKET_ROWS)
    buckets = even if even <= EVEN_BUCKETS else int(EVEN_BUCKETS * (even / EVEN_BUCKETS) ** 0.5)
    cuts: list[int] = []
    if n:
        cuts = [top]
        if buckets > 1:
            shares = F.array(*[F.lit(k / buckets) for k in range(1, buckets)])
            cuts = sorted({top, *ids.agg(F.percentile_approx(order_by, shares, max(10_000, 4 * buckets))).first()[0]}, reverse=True)
    last = max(0, len(cuts) - 1)
    width = max(1, int(len(cuts) ** 0.5))
    groups = [cuts[k : k + width] for k in range(0, len(cuts), width)]

    def literal(values: list[int]) -> Column:
        return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")

    value = F.col(order_by).cast("long")
    if cuts:
        group = F.size(F.filter(literal([g[0] for g in groups]), lambda c: c >= value)) - 1
        inside = F.split(F.lit("|".join(",".join(map(str, g)) for g in groups)), "\\|")
        place = let(group, lambda g: g * width + F.size(F.filter(F.split(F.get(inside, g), ",").cast("array<bigint>"), lambda c: c >= value)) - 1)
        own = F.when(value.isNull(), F.lit(last)).otherwise(place)
        at = F.floor(F.col("__own") / width).cast("int")
        cut = F.get(F.split(F.get(inside, at), ","), F.col("__own") - at * width).cast("bigint")
        guest = F.when(value == cut, F.when(value == cuts[0], F.lit(last)).otherwise(F.col("__own") - 1))
    else:
        own, guest = F.lit(0), F.lit(None).cast("int")
    spots = F.array(F.struct(F.col("__own").alias("b"), F.lit(0).alias("g")), F.struct(guest.alias("b"), F.lit(1).alias("g")))
    dealt = df.withColumn("__own", own).withColumn("__spot", F.explode(F.filter(spots, lambda s: s.b.isNotNull())))
    order = [F.col("__spot.g"), F.col(order_by).desc_nulls_last(), *[F.col(c) for c in carry]]
    ahead = Window.partitionBy("__spot.b").orderBy(*order)
    out = dealt.select(*dealt.columns, *[F.lead(c).over(ahead).alias(f"next_{c}") for c in carry])
    return out.where("__spot.g = 0").drop("__own", "__spot")


def fingerprint_documents(docs: DataFrame, text: str = "text", name: str = "fingerprint") -> DataFrame:
    """General form: ``docs`` and a column with the fingerprint in hex, in place of one of that name."""
    out = add_fingerprint(docs.select(pack(docs).alias("packed"), named(text).alias("body")), "body", "longs")
    return out.select(*unpack("packed", docs.columns, {name: as_hex(F.col("longs"))}))


def op1_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    pairs = with_next(add_fingerprint(docs, "text", "own_fp"), "doc_id", ["text", "own_fp"])
    n = F.length("text")
    third = F.floor(n / 3).cast("int")
    kept, lent = F.substring(F.col("text"), F.lit(1), n - third), F.substring(F.coalesce("next_text", F.lit("")), F.lit(1), third)
    edited = pairs.select("doc_id", n.cast("long").alias("n_chars"), F.concat(kept, lent).alias("edited"), "own_fp", "next_own_fp")
    out = add_fingerprint(edited, "edited", "edited_fp")
    return out.select(
        "doc_id",
        "n_chars",
        F.sha2("edited", 256).alias("edited_sha256"),
        as_hex(F.col("own_fp")).alias("fingerprint"),
        as_hex(F.col("edited_fp")).alias("edited_fingerprint"),
        likeness(F.col("own_fp"), F.col("edited_fp")).alias("near_edited"),
        likeness(F.col("own_fp"), F.coalesce("next_own_fp", F.array().cast("array<bigint>"))).alias("near_next"),
    )
