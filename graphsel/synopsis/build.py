"""String synopses of the words of each attribute: what is kept, under which element, with which counts.

All builders take a gram bag (a, s, gram, tf) and return ``a, gram, elem, cnt, mass``: the kept gram,
the element it maps to, how many grams share that element, and its weight. Choices per attribute are
made in two steps, within salts first, so that an attribute with very many words is no task of its own.
"""

from __future__ import annotations

import math
from typing import Literal

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphsel.runtime import materialize

SALTS = 32
#: Share of foreign words to which one filter says yes.
FPP = 0.001


def gram_counts(bag: DataFrame) -> DataFrame:
    """``a, gram, occ, ents``: occurrences of each gram and entities that hold it; counts that are there already stay as they are."""
    if set(bag.columns) == {"a", "gram", "occ", "ents"}:
        return bag
    return bag.groupBy("a", "gram").agg(F.sum("tf").alias("occ"), F.count("*").alias("ents"))


def _first(counts: DataFrame, order: list[Column], k: int) -> DataFrame:
    """The first ``k`` grams of each attribute."""
    salted = counts.withColumn("_salt", F.pmod(F.xxhash64("gram"), F.lit(SALTS)))
    near = salted.withColumn("_n", F.row_number().over(Window.partitionBy("a", "_salt").orderBy(*order))).where(F.col("_n") <= k)
    return near.withColumn("_n", F.row_number().over(Window.partitionBy("a").orderBy(*order))).where(F.col("_n") <= k).drop("_n", "_salt")


def _plain(kept: DataFrame, mass: str = "ents") -> DataFrame:
    return kept.select("a", "gram", F.col("gram").alias("elem"), F.lit(1).cast("long").alias("cnt"), F.col(mass).alias("mass"))


def build_identity(bag: DataFrame) -> DataFrame:
    return _plain(gram_counts(bag))


def build_topk(bag: DataFrame, k: int, weight: Literal["occurrences", "entities"] = "occurrences") -> DataFrame:
    by = "occ" if weight == "occurrences" else "ents"
    return _plain(_first(gram_counts(bag), [F.desc(by), F.asc("gram")], k), by)


def build_sample(bag: DataFrame, k: int, seed: int = 42, over: Literal["distinct", "occurrences"] = "distinct") -> DataFrame:
    """Bottom-k by hash; over occurrences, a gram's hash is the least of as many draws as it occurs (an exponential key)."""
    draw = F.md5(F.concat_ws(":", F.lit(str(seed)), "gram").cast("binary"))
    counts = gram_counts(bag).withColumn("_h", draw)
    if over == "distinct":
        return _plain(_first(counts, [F.asc("_h"), F.asc("gram")], k).drop("_h"))
    u = (F.conv(F.substring("_h", 1, 12), 16, 10).cast("double") + 1) / F.lit(2.0**48)
    return _plain(_first(counts.withColumn("_e", -F.log(u) / F.col("occ")), [F.asc("_e"), F.asc("gram")], k).drop("_h", "_e"))


def stratum(count: Column, base: float = 2.0) -> Column:
    return F.floor(F.log(count) / F.lit(math.log(base)) + F.lit(1e-9)).cast("long")


def build_sbf(bag: DataFrame, k: int, base: float = 2.0, mode: Literal["gram", "bucket", "print"] = "gram") -> DataFrame:
    """The ``k`` most frequent grams in strata of like counts. By gram, each keeps an element of its own and the mean count of its
    stratum; by bucket, the stratum is the element; by print, the element is the 64-bit hash of the gram, as where filters stand for the words."""
    kept = _first(gram_counts(bag), [F.desc("occ"), F.asc("gram")], k).withColumn("elem", stratum(F.col("ents"), base).cast("string"))
    of = kept.groupBy("a", "elem").agg(F.count("*").alias("cnt"), F.avg("ents").alias("mean"), F.sum("ents").alias("total"))
    kept = kept.join(of, ["a", "elem"])
    if mode == "bucket":
        return kept.select("a", "gram", "elem", "cnt", F.col("total").alias("mass"))
    own = F.col("gram") if mode == "gram" else F.hex(F.xxhash64("gram"))
    return kept.select("a", "gram", own.alias("elem"), F.lit(1).cast("long").alias("cnt"), F.col("mean").alias("mass"))


def sbf_strata(bag: DataFrame, k: int, base: float = 2.0) -> DataFrame:
    """``a, stratum, grams, mean_ents``: the strata of :func:`build_sbf`."""
    kept = _first(gram_counts(bag), [F.desc("occ"), F.asc("gram")], k)
    return kept.groupBy("a", stratum(F.col("ents"), base).alias("stratum")).agg(F.count("*").alias("grams"), F.avg("ents").alias("mean_ents"))


def sbf_bitmaps(bag: DataFrame, k: int, base: float = 2.0, fpp: float = FPP) -> DataFrame:
    """``a, stratum, bits, hashes, page, bitmap``: the Bloom filter of each stratum in pages of 32768 bits, made with bitmap aggregates."""
    kept = _first(gram_counts(bag), [F.desc("occ"), F.asc("gram")], k).withColumn("stratum", stratum(F.col("ents"), base))
    sized = kept.groupBy(F.col("a").alias("_a"), F.col("stratum").alias("_s")).agg(F.count("*").alias("n"))
    hashes = max(1, round(-math.log2(fpp)))
    bits = F.ceil(F.col("n") * F.lit(-math.log(fpp) / math.log(2) ** 2)).cast("long")
    rows = kept.join(sized, (F.col("a") == F.col("_a")) & (F.col("stratum") == F.col("_s"))).withColumn("bits", F.greatest(bits, F.lit(64).cast("long")))
    spots = F.array(*[F.pmod(F.xxhash64(F.lit(h), "gram"), F.col("bits")) for h in range(hashes)])
    rows = rows.select("a", "stratum", "bits", F.explode(spots).alias("spot")).select("a", "stratum", "bits", F.bitmap_bucket_number("spot").alias("page"), F.bitmap_bit_position("spot").alias("bit"))
    return rows.groupBy("a", "stratum", "bits", F.lit(hashes).alias("hashes"), "page").agg(F.bitmap_construct_agg("bit").alias("bitmap"))


def sbf_lookup(bitmaps: DataFrame, words: DataFrame, pick: Literal["lowest", "highest"] = "lowest") -> DataFrame:
    """``a, gram, stratum`` of ``words(a, gram)``: of the strata whose filter says yes, the lowest or the highest (null where none does)."""
    w = words.select(F.col("a").alias("wa"), "gram")
    pages = bitmaps.groupBy("a", "stratum", "bits", "hashes").agg(F.map_from_entries(F.collect_list(F.struct("page", "bitmap"))).alias("pages"))
    tried = w.join(pages, F.col("wa") == F.col("a"), "left")
    most = 16
    spots = F.filter(F.transform(F.sequence(F.lit(0), F.lit(most - 1)), lambda h: F.when(h < F.col("hashes"), F.pmod(F.xxhash64(h, F.col("gram")), F.col("bits")))), lambda s: s.isNotNull())

    def on(spot: Column) -> Column:
        at = F.bitmap_bit_position(spot)
        octet = F.conv(F.hex(F.substring(F.element_at("pages", F.bitmap_bucket_number(spot)), (F.floor(at / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
        return F.coalesce(F.call_function("getbit", octet, F.pmod(at, F.lit(8)).cast("int")) == 1, F.lit(False))

    hit = F.when(F.forall(spots, on), F.col("stratum"))
    return tried.groupBy("wa", "gram").agg((F.min(hit) if pick == "lowest" else F.max(hit)).alias("stratum")).withColumnRenamed("wa", "a")


def _ranked(counts: DataFrame) -> DataFrame:
    """``counts`` with ``rank`` of each gram in its attribute and ``words``, how many that has; ranges of words are tasks of their own, so none sorts a vocabulary."""
    parts = int(counts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = materialize(counts.repartitionByRange(parts, "a", "gram").withColumn("part", F.spark_partition_id()), "words-by-range")
    sizes = dealt.groupBy("a", "part").agg(F.count("*").alias("n"))  # a row per attribute and range
    by = Window.partitionBy("a").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.select("a", "part", F.coalesce(F.sum("n").over(by), F.lit(0)).alias("before"), F.sum("n").over(Window.partitionBy("a")).alias("words"))
    inner = F.row_number().over(Window.partitionBy("a", "part").orderBy("gram")) - 1
    return dealt.withColumn("inner", inner).join(F.broadcast(sizes), ["a", "part"]).withColumn("rank", F.col("before") + F.col("inner")).drop("part", "inner", "before")


def build_histogram(bag: DataFrame, buckets: int) -> DataFrame:
    """Ranges of words in lexical order with equal numbers of words; the range is the element."""
    ranked = _ranked(gram_counts(bag))
    each, more = F.floor(F.col("words") / buckets), F.col("words") % buckets
    wide = more * (each + 1)
    at = F.when(F.col("rank") < wide, F.floor(F.col("rank") / (each + 1))).otherwise(more + F.floor((F.col("rank") - wide) / F.greatest(each, F.lit(1))))
    counts = ranked.select("a", "gram", (at + 1).cast("long").cast("string").alias("elem"), "ents")
    ranges = counts.groupBy("a", "elem").agg(F.count("*").alias("cnt"), F.sum("ents").alias("mass"))
    return counts.select("a", "gram", "elem").join(ranges, ["a", "elem"]).select("a", "gram", "elem", "cnt", "mass")


def build_markov(bag: DataFrame, min_count: int = 2) -> DataFrame:
    """``a, w1, w2, p``: how often ``w2`` follows among the occurrences of ``w1``, from a bag of one- and two-word grams; rare pairs are pruned."""
    counts = gram_counts(bag)
    one = counts.where(F.instr("gram", " ") == 0).select(F.col("a").alias("a1"), F.col("gram").alias("g1"), F.col("occ").alias("n1"))
    two = counts.where((F.instr("gram", " ") > 0) & (F.col("occ") >= min_count)).select("a", F.split("gram", " ").alias("w"), "occ")
    two = two.select("a", F.get("w", 0).alias("w1"), F.get("w", 1).alias("w2"), "occ")
    return two.join(one, (F.col("a") == F.col("a1")) & (F.col("w1") == F.col("g1"))).select("a", "w1", "w2", (F.col("occ") / F.col("n1")).alias("p"))


def markov_phrase(table: dict[tuple[str, str], float], first: dict[str, float], words: list[str]) -> float:
    """Probability of a phrase as a chain over its words."""
    p = first.get(words[0], 0.0)
    for a, b in zip(words, words[1:], strict=False):
        p *= table.get((a, b), 0.0)
    return p


def bottom(bag: DataFrame, synopsis: DataFrame) -> DataFrame:
    """``a, grams, mass``: number and entity mass of what the synopsis dropped."""
    gone = gram_counts(bag).join(synopsis.select("a", "gram"), ["a", "gram"], "left_anti")
    return gone.groupBy("a").agg(F.count("*").alias("grams"), F.sum("ents").alias("mass"))


def backoff(words: DataFrame, synopsis: DataFrame, side: Literal["prefix", "postfix"] = "prefix", least: int = 3) -> DataFrame:
    """``a, gram, known, mass``: the longest kept word that is a prefix (postfix) of each word in ``words(a, gram)``."""
    n = F.length("gram")
    spans = F.when(n >= least, F.sequence(F.lit(least), n)).otherwise(F.array().cast("array<int>"))
    part = (lambda k: F.substring(F.col("gram"), F.lit(1), k)) if side == "prefix" else (lambda k: F.substring(F.col("gram"), n - k + 1, k))
    tries = words.select("a", "gram", F.explode(F.transform(spans, part)).alias("known"))
    kept = synopsis.select(F.col("a").alias("_a"), F.col("gram").alias("_g"), "mass")
    hits = tries.join(kept, (F.col("a") == F.col("_a")) & (F.col("known") == F.col("_g")))
    return hits.groupBy("a", "gram").agg(F.max_by("known", F.length("known")).alias("known"), F.max_by("mass", F.length("known")).alias("mass"))


def size_bytes(kind: str, k: int, mean_gram: float = 8.0, base_strata: int = 12, fpp: float = FPP, parents: int = 0) -> int:
    """Bytes of one attribute's synopsis of ``k`` grams, with the cells of its table under ``parents`` parent elements."""
    cells = k * parents * 12
    if kind == "sbf":
        return math.ceil(k * -math.log(fpp) / math.log(2) ** 2 / 8) + 16 * base_strata + cells
    if kind == "markov":
        return math.ceil(k * (2 * mean_gram + 8)) + cells
    return math.ceil(k * (mean_gram + 8)) + cells


def grams_for_budget(kind: str, budget: int, parents: int = 0) -> int:
    """The most grams per attribute whose synopsis and cells fit in ``budget`` bytes."""
    low, high = 0, 1
    while size_bytes(kind, high, parents=parents) <= budget:
        low, high = high, high * 2
    while high - low > 1:
        mid = (low + high) // 2
        low, high = (mid, high) if size_bytes(kind, mid, parents=parents) <= budget else (low, mid)
    return low
