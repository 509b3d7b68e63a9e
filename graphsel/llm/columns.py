"""Column helpers that several operators share; all of them are built-in Spark expressions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: White space between words: blank, tab, line feed, vertical tab, form feed, carriage return.
BLANKS = " \t\n\x0b\f\r"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body(value)`` with ``value`` computed once, however often the body names it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def word_list(text: Column) -> Column:
    """Lower-case words between white space; a null or blank text has none."""
    bare = F.btrim(F.lower(F.coalesce(text, F.lit(""))), F.lit(BLANKS))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, "[ \\t\\n\\x0B\\f\\r]+"))


def running_sum(values: Column, block: int = 64) -> Column:
    """Inclusive prefix sums of an array of longs, by blocks so that long arrays stay cheap."""

    def add(part: Column) -> Column:
        return F.aggregate(part, F.lit(0).cast("long"), lambda acc, x: acc + x)

    def with_blocks(a: Column, sums: Column) -> Column:
        def at(_: Column, i: Column) -> Column:
            b = F.floor(i / block).cast("int")
            return add(F.slice(sums, F.lit(1), b)) + add(F.slice(a, b * block + 1, i - b * block + 1))

        return F.transform(a, at)

    def start(a: Column) -> Column:
        last = F.floor((F.size(a) - 1) / block).cast("int")
        sums = F.transform(F.sequence(F.lit(0), last), lambda b: add(F.slice(a, b * block + 1, F.lit(block))))
        return let(sums, lambda s: with_blocks(a, s))

    return F.when(F.size(values) == 0, F.array().cast("array<bigint>")).otherwise(let(values, start))


def named(name: str) -> Column:
    """A column by its very name, whatever characters that holds."""
    return F.col("`" + name.replace("`", "``") + "`")


def pack(df: DataFrame) -> Column:
    """All columns as one struct, so that none of their names can clash with those an operator makes."""
    return F.struct(*[named(c) for c in df.columns])


def unpack(packed: str, columns: list[str], made: dict[str, Column]) -> list[Column]:
    """The packed columns, in place of those that ``made`` names anew the made ones, and then the rest of ``made``."""
    by = {n.lower(): (n, c) for n, c in made.items()}
    out = []
    for c in columns:
        _, new = by.pop(c.lower(), (None, None))
        out.append((F.col(packed).getField(c) if new is None else new).alias(c))
    return out + [c.alias(n) for n, c in by.values()]


def unused(columns: list[str], wanted: tuple[str, ...]) -> tuple[str, ...]:
    """Names like ``wanted`` that none of ``columns`` has."""
    have = {c.lower() for c in columns}
    out = []
    for w in wanted:
        while w.lower() in have:
            w += "_"
        out.append(w)
    return tuple(out)
