"""A bitmap of fixed size over hashed keys that spares rows a shuffle.

Rows whose key is surely not among the wanted ones are told apart where they are read; only the rest
goes to the exact join. The bitmap is broadcast, and its size is fixed by ``BITS`` (an eighth of that
in bytes, 4 KB a page) however many keys there are. With very many keys it lets more rows through,
which costs the shuffle it would have spared and never changes the result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BITS = 1 << 24


def _place(key: Column) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(BITS))


def sieve(rows: DataFrame, key: Column, wanted: DataFrame, wanted_key: Column) -> tuple[DataFrame, DataFrame]:
    """``rows`` whose key may be in ``wanted``, and those whose key is surely not."""
    place = _place(wanted_key)
    pages = wanted.groupBy(F.bitmap_bucket_number(place).alias("__page")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(place)).alias("__bits"))
    spot = _place(key)
    at = rows.withColumn("__at", F.bitmap_bucket_number(spot)).withColumn("__bit", F.bitmap_bit_position(spot))
    at = at.join(F.broadcast(pages), F.col("__at") == F.col("__page"), "left")
    octet = F.conv(F.hex(F.substring(F.col("__bits"), (F.floor(F.col("__bit") / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    maybe = F.coalesce(F.call_function("getbit", octet, F.pmod("__bit", F.lit(8)).cast("int")) == 1, F.lit(False))
    return tuple(at.where(c).select(rows.columns) for c in (maybe, ~maybe))
