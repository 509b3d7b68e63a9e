"""Joins that Spark lacks or that want a plan of their own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphsel.runtime import materialize
from graphsel.text.tokens import gram_bag

#: A side is broadcast only if the optimizer's bound on its size is below this.
BROADCAST_BYTES = 64 << 20


def size_bound(df: DataFrame) -> int:
    """The optimizer's bound on the bytes of a plan's result."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def small_join(left: DataFrame, right: DataFrame, on: Column, how: str = "inner") -> DataFrame:
    """Broadcast the right side if its checked size allows it; otherwise an ordinary shuffled join."""
    return left.join(F.broadcast(right) if size_bound(right) <= BROADCAST_BYTES else right, on, how)


def dearer_pairs(part: DataFrame) -> DataFrame:
    """``p_brand, n``: pairs of a brand's parts in which the second is dearer.

    The number of dearer partners is a count over a range, so no pair is made.
    """
    dearer = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice")).rangeBetween(Window.unboundedPreceding, Window.currentRow)
    same = Window.partitionBy("p_brand", "p_retailprice")
    counted = part.select("p_brand", (F.count("*").over(dearer) - F.count("*").over(same)).alias("n"))
    return counted.groupBy("p_brand").agg(F.sum("n").alias("n")).where("n > 0")


def range_join(df: DataFrame, value: str, bands: list[tuple[int, float, float]]) -> DataFrame:
    """The band [lo, hi) of each row; the bands are a stated short list and become one expression."""
    found = F.lit(None).cast("int")
    for band, lo, hi in reversed(bands):
        found = F.when((F.col(value) >= lo) & (F.col(value) < hi), F.lit(band)).otherwise(found)
    return df.withColumn("band", found).where("band IS NOT NULL")


def asof(events: DataFrame, of: str, last: str) -> DataFrame:
    """For each event of one type, when the same user's last event of the other type was, at the same time or before."""
    seen = Window.partitionBy("user_id").orderBy("ts", F.col("event_type") != last)
    marked = events.where(F.col("event_type").isin(of, last)).withColumn("click_ts", F.last(F.when(F.col("event_type") == last, F.col("ts")), ignorenulls=True).over(seen))
    return marked.where(F.col("event_type") == of).select("event_id", "click_ts")


def interval(events: DataFrame, of: str, before: str, seconds: int) -> DataFrame:
    """Pairs of a user's events at most ``seconds`` apart: equal time slots (the event's and the one before), then the exact check."""
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    slot = F.floor(at / F.lit(seconds * 1_000_000))
    p = events.where(F.col("event_type") == of).select("event_id", "user_id", at.alias("pt"), F.explode(F.array(slot, slot - 1)).alias("slot"))
    c = events.where(F.col("event_type") == before).select(F.col("event_id").alias("click_id"), F.col("user_id").alias("cu"), at.alias("ct"), slot.alias("cs"))
    near = (F.col("user_id") == F.col("cu")) & (F.col("slot") == F.col("cs")) & (F.col("ct") <= F.col("pt")) & (F.col("ct") >= F.col("pt") - seconds * 1_000_000)
    return p.join(c, near).select("event_id", "click_id")


def word_pairs(attr_edges: DataFrame) -> DataFrame:
    """``w1, w2, n``: entities whose text holds both words; pairs are made inside each entity's own list."""
    own = gram_bag(attr_edges).groupBy("s").agg(F.sort_array(F.collect_set("gram")).alias("w"))
    pairs = own.select(F.posexplode("w").alias("i", "w1"), "w").select("w1", F.explode(F.slice("w", F.col("i") + 2, F.size("w"))).alias("w2"))
    return pairs.groupBy("w1", "w2").agg(F.count("*").alias("n"))


def lateral_top(customer: DataFrame, orders: DataFrame, k: int) -> DataFrame:
    """The ``k`` dearest orders of each customer, as a lateral subquery turned into a window."""
    first = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    top = orders.withColumn("k", F.row_number().over(first)).where(F.col("k") <= k)
    return customer.join(top, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


def jaccard_join(sets: DataFrame, least: float) -> DataFrame:
    """``a, b, jaccard`` of pairs of ``sets(id, w)`` with at least that likeness.

    Words are ordered from rare to common; two sets that alike share a word among the first
    ``n - ceil(least * n) + 1`` of each, so only those meet. Pairs are then measured on the whole sets.
    """
    own = materialize(sets.where(F.size("w") > 0), "jaccard-sets")
    rank = own.select(F.explode("w").alias("word")).groupBy("word").agg(F.count("*").alias("n"))
    words = own.select("id", F.explode("w").alias("word")).join(rank, "word").groupBy("id").agg(F.sort_array(F.collect_list(F.struct("n", "word"))).alias("o"))
    size = F.size("o")
    head = F.slice("o", F.lit(1), size - F.ceil(F.lit(least) * size).cast("int") + 1)
    heads = words.select("id", size.alias("size"), F.explode(F.transform(head, lambda x: x.word)).alias("word"))
    x, y = heads.alias("x"), heads.alias("y")
    near = (F.col("x.word") == F.col("y.word")) & (F.col("x.id") < F.col("y.id")) & (F.least("x.size", "y.size") >= F.lit(least) * F.greatest("x.size", "y.size"))
    pairs = x.join(y, near).select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).distinct()
    wa, wb = own.toDF("ia", "wa"), own.toDF("ib", "wb")
    full = pairs.join(wa, F.col("a") == F.col("ia")).join(wb, F.col("b") == F.col("ib"))
    shared = F.size(F.array_intersect("wa", "wb"))
    likeness = shared / (F.size("wa") + F.size("wb") - shared)
    return full.where(likeness >= least).select("a", "b", F.round(likeness, 6).alias("jaccard"))


def nearest(vectors: DataFrame, k: int) -> DataFrame:
    """``vec_id, other, cosine``: the ``k`` nearest others of each vector with a stated query set: ids divisible by 50, against all rows."""
    norm = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda acc, x: acc + x * x))
    own = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("v")).where("v IS NOT NULL").withColumn("n", norm(F.col("v"))).where("n > 0")
    asked = own.where(F.col("vec_id") % 50 == 0).select(F.col("vec_id").alias("q"), F.col("v").alias("qv"), F.col("n").alias("qn"), F.explode(F.sequence(F.lit(0), F.lit(15))).alias("b"))
    rows = own.withColumn("b0", F.pmod(F.xxhash64("vec_id"), F.lit(16)).cast("int"))
    dot = F.aggregate(F.zip_with("qv", "v", lambda a, b: a * b), F.lit(0.0), lambda acc, x: acc + x)
    scored = asked.join(rows, F.col("b") == F.col("b0")).where("q <> vec_id").select("q", F.col("vec_id").alias("other"), (dot / (F.col("qn") * F.col("n"))).alias("cosine"), "b")
    near = scored.withColumn("k", F.row_number().over(Window.partitionBy("q", "b").orderBy(F.desc("cosine"), "other"))).where(F.col("k") <= k)
    best = near.withColumn("k", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("cosine"), "other"))).where(F.col("k") <= k)
    return best.select(F.col("q").alias("vec_id"), "other", "cosine")
