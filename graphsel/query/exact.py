"""Exact answers of a query: semi-joins for class and keyword predicates, equi-joins for relations, then a count."""

from __future__ import annotations

import re
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsel.graph.build import Graph, entities
from graphsel.query.model import ClassP, Query, RelP, StrP
from graphsel.runtime import materialize
from graphsel.text.tokens import contains_phrase, contains_word


def matches(p: StrP) -> Column:
    """Whether a value of the attribute contains the keyword: as a word or phrase of a text, as a whole otherwise."""
    in_text = contains_word(F.col("v"), p.word) if " " not in p.word else contains_phrase(F.col("v"), p.word)
    return F.when(F.col("kind") == "text", in_text).otherwise(F.col("v") == p.word)


def bindings(graph: Graph, q: Query) -> DataFrame:
    """One row per answer, a column per variable."""
    own: dict[str, DataFrame] = {}
    for p in q.preds:
        if isinstance(p, ClassP):
            found = graph.class_edges.where(F.col("c") == p.cls).select("s")
        elif isinstance(p, StrP) and p.word is not None:
            found = graph.attr_edges.where((F.col("a") == p.attr) & matches(p)).select("s").distinct()
        elif isinstance(p, RelP) and p.const:
            found = graph.rel_edges.where((F.col("r") == p.rel) & (F.col("t") == p.obj)).select("s").distinct()
        else:
            continue
        found = found.withColumnRenamed("s", p.var)
        own[p.var] = own[p.var].join(found, p.var, "left_semi") if p.var in own else found
    joins = [graph.rel_edges.where(F.col("r") == p.rel).select(F.col("s").alias(p.var), F.col("t").alias(p.obj)) for p in q.preds if isinstance(p, RelP) and not p.const]
    joins += [graph.attr_edges.where(F.col("a") == p.attr).select(F.col("s").alias(p.var), F.col("v").alias(f"_value_{k}")) for k, p in enumerate(q.preds) if isinstance(p, StrP) and p.word is None]
    out: DataFrame | None = None
    while joins:
        part = next((j for j in joins if out is not None and set(j.columns) & set(out.columns)), joins[0])
        joins.remove(part)
        for v in part.columns:
            if v in own:
                part = part.join(own[v], v, "left_semi")
        shared = [] if out is None else [c for c in part.columns if c in out.columns]
        out = part if out is None else out.join(part, shared) if shared else out.crossJoin(part)
    for v in q.variables:
        if out is None:
            out = own.get(v, entities(graph).withColumnRenamed("s", v))
        elif v not in out.columns:
            out = out.crossJoin(own.get(v, entities(graph).withColumnRenamed("s", v)))
    return out


def _factors(graph: Graph, q: Query) -> list[tuple[tuple[str, ...], DataFrame]]:
    """A narrow table with a count for each predicate, named by its variables."""
    out: list[tuple[tuple[str, ...], DataFrame]] = []
    for p in q.preds:
        if isinstance(p, ClassP):
            found = graph.class_edges.where(F.col("c") == p.cls).select(F.col("s").alias(p.var), F.lit(1).cast("long").alias("cnt"))
        elif isinstance(p, RelP) and not p.const:
            if p.var == p.obj:
                found = graph.rel_edges.where((F.col("r") == p.rel) & (F.col("s") == F.col("t"))).select(F.col("s").alias(p.var), F.lit(1).cast("long").alias("cnt"))
            else:
                out.append(((p.var, p.obj), graph.rel_edges.where(F.col("r") == p.rel).select(F.col("s").alias(p.var), F.col("t").alias(p.obj), F.lit(1).cast("long").alias("cnt"))))
                continue
        elif isinstance(p, RelP):
            found = graph.rel_edges.where((F.col("r") == p.rel) & (F.col("t") == p.obj)).select("s").distinct().select(F.col("s").alias(p.var), F.lit(1).cast("long").alias("cnt"))
        elif p.word is not None:
            found = graph.attr_edges.where((F.col("a") == p.attr) & matches(p)).select("s").distinct().select(F.col("s").alias(p.var), F.lit(1).cast("long").alias("cnt"))
        else:
            found = graph.attr_edges.where(F.col("a") == p.attr).groupBy(F.col("s").alias(p.var)).agg(F.count("*").alias("cnt"))
        out.append(((p.var,), found))
    return out


def exact_count(graph: Graph, q: Query) -> DataFrame:
    """``cnt``: the number of answers, one variable summed out at a time.

    A variable's tables are joined on it and what they share, and the counts are added up by the
    variables that are left, so a pattern without cycles never holds more rows than edges, however many
    answers it has. Parts that share no variable are multiplied as single numbers.
    """
    factors = _factors(graph, q)
    while left := {v for names, _ in factors for v in names}:
        v = min(left, key=lambda v: (len({w for names, _ in factors if v in names for w in names}), v))
        own = sorted((f for f in factors if v in f[0]), key=lambda f: len(f[0]))
        names, rows = own[0]
        for more, df in own[1:]:
            shared = [n for n in more if n in names]
            rows = rows.join(df.withColumnRenamed("cnt", "more"), shared).withColumn("cnt", F.col("cnt") * F.col("more")).drop("more")
            names = (*names, *(n for n in more if n not in names))
        rest = tuple(n for n in names if n != v)
        total = F.coalesce(F.sum("cnt"), F.lit(0).cast("long")).alias("cnt")
        factors = [f for f in factors if v not in f[0]] + [(rest, rows.groupBy(*rest).agg(total) if rest else rows.agg(total))]
    out = factors[0][1]
    for _, df in factors[1:]:  # single rows
        out = out.crossJoin(df.withColumnRenamed("cnt", "more")).select((F.col("cnt") * F.col("more")).alias("cnt"))
    return out


TEXT_ATTRIBUTES = frozenset({"text", "title", "name"})


def _quoted(text: str) -> str:
    """A string literal; quotes and backslashes in it are spelt by their code points, which every dialect reads alike."""
    parts = [f"chr({ord(x)})" if x in "'\\" else f"'{x}'" for x in re.split(r"(['\\])", text) if x]
    return parts[0] if len(parts) == 1 else f"concat({', '.join(parts)})" if parts else "''"


def to_sql(q: Query, text_attributes: frozenset[str] = TEXT_ATTRIBUTES) -> str:
    """The query in SQL over views ``class_edges``, ``rel_edges``, ``attr_edges`` and a bag of words ``grams(a, s, gram)``; words of texts are lower case."""
    terms, conditions, at = [], [], {}

    def bind(var: str, column: str) -> None:
        if var in at:
            conditions.append(f"{at[var]} = {column}")
        else:
            at[var] = column

    for k, p in enumerate(q.preds):
        if isinstance(p, ClassP):
            terms.append(f"class_edges c{k}")
            conditions.append(f"c{k}.c = {_quoted(p.cls)}")
            bind(p.var, f"c{k}.s")
        elif isinstance(p, RelP):
            terms.append(f"rel_edges r{k}")
            conditions.append(f"r{k}.r = {_quoted(p.rel)}")
            bind(p.var, f"r{k}.s")
            if p.const:
                conditions.append(f"r{k}.t = {_quoted(p.obj)}")
            else:
                bind(p.obj, f"r{k}.t")
        elif p.word is not None:
            terms.append(f"grams g{k}")
            conditions.append(f"g{k}.a = {_quoted(p.attr)} AND g{k}.gram = {_quoted(p.word.lower() if p.attr in text_attributes else p.word)}")
            bind(p.var, f"g{k}.s")
        else:
            terms.append(f"attr_edges v{k}")
            conditions.append(f"v{k}.a = {_quoted(p.attr)}")
            bind(p.var, f"v{k}.s")
    return f"SELECT CAST(count(*) AS BIGINT) AS cnt FROM {', '.join(terms)} WHERE {' AND '.join(conditions)}"


#: Bits of a long that stand for predicates.
BITS = 62
#: Shapes that are counted at once; the plans of all of these are in the driver's memory.
SHAPES = 3


def _needs(q: Query, text_attributes: frozenset[str]) -> dict[str, tuple[list[tuple], list[str]]]:
    """For each variable the predicates that an entity has or has not, and the attributes whose values are counted."""
    out: dict[str, tuple[list[tuple], list[str]]] = {v: ([], []) for v in q.variables}
    for p in q.preds:
        if isinstance(p, ClassP):
            out[p.var][0].append(("class", p.cls, ""))
        elif isinstance(p, RelP):
            if p.const:
                out[p.var][0].append(("rel", p.rel, p.obj))
        elif p.word is None:
            out[p.var][1].append(p.attr)
        else:
            out[p.var][0].append(("gram", p.attr, p.word.lower() if p.attr in text_attributes else p.word))
    return out


def _shape(q: Query) -> tuple[tuple[tuple[str, int, int], ...], list[str]] | None:
    """The relations of a query over numbered variables, and these in order; None unless they make one tree over all variables."""
    names: list[str] = []
    edges = []
    for p in q.preds:
        if isinstance(p, RelP) and not p.const:
            for v in (p.var, p.obj):
                if v not in names:
                    names.append(v)
            edges.append((p.rel, names.index(p.var), names.index(p.obj)))
    names = names or list(q.variables)
    seen, more = {0}, True
    while more:
        more = [v for _, a, b in edges for v in (a, b) if (a in seen or b in seen) and v not in seen]
        seen.update(more)
    return (tuple(edges), names) if set(names) == set(q.variables) and len(edges) == len(names) - 1 == len(seen) - 1 else None


def exact_counts(graph: Graph, bag: DataFrame, queries: list[Query], text_attributes: frozenset[str] = TEXT_ATTRIBUTES, names: DataFrame | None = None) -> tuple[dict[str, int], list[Query]]:
    """Counts of all queries whose relations make a tree, those of one shape at a time, and the queries that are left.

    One pass over the edges and the bag notes for each entity as bits which of all the queries' predicates it has. A shape
    sends its counts, a column per query, along the relations from its leaves to its first variable. With ``names(s, p)`` of the
    entities, classes, values and bag are those of a folded graph, and relations those between entities.
    """
    shapes: dict[tuple, list[tuple[str, list[tuple[list[tuple], list[str]]]]]] = {}
    rest: list[Query] = []
    for q in queries:
        found = _shape(q)
        if found is None:
            rest.append(q)
            continue
        needs = _needs(q, text_attributes)
        shapes.setdefault(found[0], []).append((q.name, [needs[v] for v in found[1]]))
    own = [need for members in shapes.values() for _, needs in members for need in needs]
    bits = {f: k for k, f in enumerate(sorted({f for has, _ in own for f in has}))}
    counted = {a: k for k, a in enumerate(sorted({a for _, attrs in own for a in attrs}))}
    if not own:
        return {}, rest
    longs = len(bits) // BITS + 1
    spark = graph.rel_edges.sparkSession
    rows = [(*f, *[1 << k % BITS if k // BITS == i else 0 for i in range(longs)]) for f, k in bits.items()]
    wanted = F.broadcast(spark.createDataFrame(rows, ", ".join(["kind string", "x string", "y string", *(f"f{i} bigint" for i in range(longs))])))  # one row per predicate
    parts, alone = [], []
    for kind, df, x, y in (("class", graph.class_edges, "c", F.lit("")), ("rel", graph.rel_edges, "r", F.col("t")), ("gram", bag, "a", F.col("gram"))):
        if any(f[0] == kind for f in bits):
            # labels by name as well, so that whole groups of the file are passed over
            named = df.where(F.col(x).isin(sorted({f[1] for f in bits if f[0] == kind}))).select("s", F.col(x).alias("at"), y.alias("of"))
            hit = named.join(wanted.where(F.col("kind") == kind), (F.col("at") == F.col("x")) & (F.col("of") == F.col("y")))
            (alone if kind == "rel" and names is not None else parts).append(hit.select("s", *[f"f{i}" for i in range(longs)], *[F.lit(0).cast("long").alias(f"n{k}") for k in counted.values()]))
    if counted:
        valued = graph.attr_edges.where(F.col("a").isin(list(counted)))
        parts.append(valued.select("s", *[F.lit(0).cast("long").alias(f"f{i}") for i in range(longs)], *[(F.col("a") == a).cast("long").alias(f"n{k}") for a, k in counted.items()]))

    def summed(parts: list[DataFrame]) -> DataFrame:
        return reduce(DataFrame.unionByName, parts).groupBy("s").agg(*[F.bit_or(f"f{i}").alias(f"f{i}") for i in range(longs)], *[F.sum(f"n{k}").alias(f"n{k}") for k in counted.values()])

    held = summed(parts or alone)
    if names is not None and parts:
        found = held.select(F.struct("s.p1", "s.p2").alias("q"), *held.columns[1:])
        held = names.select("s", "p").join(found, F.col("p") == F.col("q")).drop("p", "q")
        held = summed([held, *alone]) if alone else held
    held = materialize(held.withColumnRenamed("s", "e"), "predicates")
    marks = [c for c in held.columns if c != "e"]

    def number(need: tuple[list[tuple], list[str]]) -> Column:
        """How often an entity counts for a variable: the product of its values, or nothing if a predicate is missing."""
        masks = [sum({1 << bits[f] % BITS for f in need[0] if bits[f] // BITS == i}) for i in range(longs)]
        there = reduce(lambda a, b: a & b, [F.col(f"f{i}").bitwiseAND(F.lit(m).cast("long")) == m for i, m in enumerate(masks) if m], F.lit(True))
        return F.when(there, reduce(lambda a, b: a * b, [F.col(f"n{counted[a]}") for a in need[1]], F.lit(1).cast("long"))).otherwise(0)

    def at(v: int, above: int | None, edges: tuple, members: list) -> DataFrame:
        """``e, c0, c1, ...``: how many answers of the part below variable ``v`` each entity has, a column per query."""
        columns = [f"c{k}" for k in range(len(members))]
        own = [needs[v] for _, needs in members]
        out: DataFrame | None = None
        for r, a, b in edges:
            if v not in (a, b) or above in (a, b):
                continue
            child, here, there = (b, "s", "t") if v == a else (a, "t", "s")
            ends = graph.rel_edges.where(F.col("r") == r).select(F.col(here).alias("h"), F.col(there).alias("o"))
            leaf = not any(child in (x, y) and v not in (x, y) for _, x, y in edges)
            if leaf and any(not has and not attrs for _, needs in members for has, attrs in [needs[child]]):  # all that the relation reaches counts
                below = ends.join(held, F.col("o") == F.col("e"), "left").fillna(0, marks).select("h", *[number(needs[child]).alias(c) for c, (_, needs) in zip(columns, members, strict=True)])
            else:
                below = ends.join(at(child, v, edges, members), F.col("o") == F.col("e")).select("h", *columns)
            sums = below.groupBy("h").agg(*[F.sum(c).alias(c) for c in columns])
            if out is None:
                out = sums
            else:
                out = out.join(sums.toDF("h2", *[f"{c}_" for c in columns]), F.col("h") == F.col("h2")).select("h", *[(F.col(c) * F.col(f"{c}_")).alias(c) for c in columns])
        if out is None:
            out = held.select("e", *[number(need).alias(c) for c, need in zip(columns, own, strict=True)])
        else:
            out = out.join(held, F.col("h") == F.col("e"), "left").fillna(0, marks).select(F.col("h").alias("e"), *[(F.col(c) * number(need)).alias(c) for c, need in zip(columns, own, strict=True)])
        return out.where(reduce(lambda a, b: a | b, [F.col(c) > 0 for c in columns]))

    def count(shape: tuple[tuple, list]) -> dict[str, int]:
        edges, members = shape
        row = at(0, None, edges, members).agg(*[F.coalesce(F.sum(f"c{k}"), F.lit(0)).alias(f"c{k}") for k in range(len(members))]).first()
        return {name: row[k] for k, (name, _) in enumerate(members)}

    counts: dict[str, int] = {}
    with ThreadPoolExecutor(min(len(shapes), SHAPES)) as pool:
        for found in pool.map(count, shapes.items()):
            counts |= found
    return counts, rest
