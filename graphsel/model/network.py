"""The learnt template network: structure, sparse tables, synopsis; built by a few Spark jobs, held in memory, stored as Parquet."""

from __future__ import annotations

import base64
import json
import time
from collections import Counter
from collections.abc import Callable, Mapping
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.graph.build import Folded, Graph
from graphsel.model import statistics as st
from graphsel.model.cells import Cells, Shared, split
from graphsel.model.structure import Structure, assert_acyclic, relation_parents, spanning_forest
from graphsel.query.model import Query
from graphsel.runtime import materialize
from graphsel.synopsis.filters import Filters, fingerprint

#: What a model is learnt up to, each with what stands before it: words, values of single templates, edges of the forest, relations.
PARTS = ("synopsis", "values", "forest", "relations")
#: Sums of a cell: count, and weighted by a hidden value on the first side, the second, and both.
Cell = tuple[float, float, float, float]
#: Cells of all relations, at most, that reach the driver at once; where there may be more, they are written and fetched by relation.
AT_ONCE = 1 << 20


@dataclass
class Network:
    n: int
    structure: Structure
    one: dict[str, dict[str, tuple[float, float]]] = field(default_factory=dict)
    two: dict[tuple[str, str], Mapping[tuple[str, str], Cell]] = field(default_factory=dict)
    three: dict[str, Mapping[tuple[str, str], Cell]] = field(default_factory=dict)
    edges: dict[str, tuple[int, int, int]] = field(default_factory=dict)
    elements: dict[str, dict[str, str]] = field(default_factory=dict)
    counts: dict[str, dict[str, float]] = field(default_factory=dict)
    bottom: dict[str, tuple[int, float]] = field(default_factory=dict)
    text: set[str] = field(default_factory=set)
    #: Entities in each skeleton, a (kind, label) with kind class, attr, source or target, and in a class (first) and another at once.
    holders: dict[tuple[str, str], int] = field(default_factory=dict)
    shared: dict[tuple[str, str, str, str], int] = field(default_factory=dict)
    #: Edges of each attribute.
    values: dict[str, int] = field(default_factory=dict)
    #: Where filters stand for the words of an attribute, its elements are hashes.
    filters: dict[str, Filters] = field(default_factory=dict)
    seconds: dict[str, float] = field(default_factory=dict)
    #: Tables made while answering, by what they depend on.
    kept: dict[tuple, object] = field(default_factory=dict, init=False, repr=False, compare=False)

    #: The counts as arrays, for inference.
    arrays: object | None = field(default=None, init=False, repr=False, compare=False)

    def forget(self) -> None:
        """Drop what earlier answers left."""
        self.kept.clear()

    def release(self) -> None:
        """Drop the arrays too, which are made again when they are next read."""
        self.forget()
        self.arrays = None

    def __getstate__(self) -> dict:
        return self.__dict__ | {"kept": {}, "arrays": None}

    def unary(self, t: str, x: str) -> tuple[float, float]:
        return self.one.get(t, {}).get(x, (0.0, 0.0))

    def find(self, attr: str, word: str) -> tuple[str, float] | None:
        """The element of a word and the entities that hold it, if the synopsis (or a filter, wrongly or not) says it is there."""
        if attr in self.filters:
            mean = self.filters[attr].mean(word)
            return None if mean is None else (fingerprint(word), mean)
        elem = self.elements.get(attr, {}).get(word)
        return None if elem is None else (elem, self.unary(f"a:{attr}", elem)[0] / self.counts[attr].get(elem, 1.0))

    def cell(self, parent: str, px: str, child: str, cx: str) -> Cell:
        """Sums of (parent value, child value), parent first."""
        if parent < child:
            return self.two.get((parent, child), {}).get((px, cx), (0.0,) * 4)
        m, w1, w2, w12 = self.two.get((child, parent), {}).get((cx, px), (0.0,) * 4)
        return m, w2, w1, w12

    def presence(self, ctx: tuple[str, str], kind: str, label: str) -> float:
        """Share of the context's entities that are in a skeleton."""
        return self.shared.get((*ctx, kind, label), 0) / max(1, self.holders.get(ctx, 0))

    def lift(self, ctx: tuple[str, str] | None, kind: str, label: str) -> float:
        """How much more often the context's entities are in a skeleton than any entity is; 1 without a context."""
        have = self.holders.get((kind, label), 0)
        if not ctx or not have:
            return 1.0
        return self.presence(ctx, kind, label) / (have / self.n)

    def context(self, q: Query, var: str) -> tuple[str, str] | None:
        """What is known of a variable before its other predicates: its smallest class."""
        classes = q.classes(var)
        return ("class", min(classes, key=lambda c: (self.unary(f"c:{c}", "T")[0], c))) if classes else None

    def size_bytes(self) -> dict[str, int]:
        """Bytes by part: strings once (or the filters that stand for them), eight bytes a number."""
        words = sum(len(g.encode()) + 8 for a, d in self.elements.items() if a not in self.filters for g in d)
        return {
            "synopsis": words + sum(f.size_bytes() for f in self.filters.values()),
            "one": sum(16 * len(d) for d in self.one.values()),
            "two": sum(40 * len(d) for d in self.two.values()),
            "three": sum(40 * len(d) for d in self.three.values()),
        }


def _grouped(rows: DataFrame, outer: int, inner: int) -> dict[str, dict]:
    """A small result by its first column, then by the next ``outer`` columns and the ``inner`` after those; the rest are the sums."""
    columns = [c.to_pylist() for c in rows.toArrow().itercolumns()]
    out: dict[str, dict] = {}

    def keys(part: list[list]) -> list:
        return part[0] if len(part) == 1 else list(zip(*part, strict=True))

    heads, cells = keys(columns[1 : 1 + outer]), keys(columns[1 + outer : 1 + outer + inner])
    for cfg, head, cell, sums in zip(columns[0], heads, cells, zip(*columns[1 + outer + inner :], strict=True), strict=True):
        out.setdefault(cfg, {}).setdefault(head, {})[cell] = sums
    return out


def _dealt(rows: DataFrame, names: list[str], elements: dict[str, dict[str, dict[str, str]]], put: Callable) -> None:
    """Values that many synopses share, to each that ``g`` (the last column) says has them: ``put(cfg, t, x, own, values)`` with the synopsis's own element."""
    for t, x, *values, g in zip(*[c.to_pylist() for c in rows.toArrow().itercolumns()], strict=True):
        for k, cfg in enumerate(names):
            if g >> k & 1:
                put(cfg, t, x, elements.get(cfg, {}).get(t, {}).get(x) or st.unmarked(x), values)


def _tables(shared: dict[tuple, Shared], names: list[str], elements: dict[str, dict[str, dict[str, str]]], put: Callable, sizes: dict[tuple, list[int]] | None = None) -> None:
    """Cells that many synopses share, to each that has some: ``put(cfg, key, cells)``; a key ends with the templates of both sides."""
    for key, own in shared.items():
        held = [int(np.count_nonzero(own.columns()[-1] & (1 << k))) for k in range(len(names))] if sizes is None else sizes[key]
        for k, cfg in enumerate(names):
            if held[k]:
                put(cfg, key, Cells(own, k, held[k], tuple(elements.get(cfg, {}).get(t, {}) for t in key[-2:])))


@dataclass(frozen=True)
class Facts:
    """What models of a graph share, whatever their synopses."""

    n: int
    allowed: frozenset[tuple[str, str]]
    relations: dict[str, tuple[int, int, int]]
    holders: dict[tuple[str, str], int]
    shared: dict[tuple[str, str, str, str], int]
    text: frozenset[str]
    values: dict[str, int]

    @property
    def single(self) -> frozenset[str]:
        """Attributes that are no texts and have as many edges as entities, so each entity has one value."""
        return frozenset(a for a, n in self.values.items() if a not in self.text and n == self.holders.get(("attr", a)))

    @property
    def alike(self) -> bool:
        """Whether values are nearly all of such attributes, so that many entities have everything in common."""
        return sum(self.values[a] for a in self.single) > 0.8 * sum(self.values.values())


def facts(graph: Graph) -> Facts:
    """Counts over the graph alone, from how many entities lie in each set of skeletons; one row per such set reaches the driver, and per template.

    The sets are bits, so entities meet in one exchange.
    """
    attrs = graph.attr_edges.groupBy("a").agg(F.max(F.col("kind") == "text").alias("text"), F.count("*").alias("n")).collect()
    edges = {r["r"]: r["n"] for r in graph.rel_edges.groupBy("r").agg(F.count("*").alias("n")).collect()}
    classes = [r["c"] for r in graph.class_edges.select("c").distinct().collect()]
    own = [*(("class", c) for c in classes), *(("attr", r["a"]) for r in attrs), *(("source", r) for r in edges), *(("target", r) for r in edges)]
    at = {f: divmod(k, 62) for k, f in enumerate(own)}
    longs = range(len(own) // 62 + 1)
    parts = []
    for kind, df, label, entity in (("class", graph.class_edges, "c", "s"), ("attr", graph.attr_edges, "a", "s"), ("source", graph.rel_edges, "r", "s"), ("target", graph.rel_edges, "r", "t")):
        rows = [(x, *[1 << k if j == i else 0 for i in longs]) for (of, x), (j, k) in at.items() if of == kind]
        bits = graph.rel_edges.sparkSession.createDataFrame(rows, ", ".join(["label string", *(f"f{i} bigint" for i in longs)]))
        parts.append(df.select(F.col(entity).alias("e"), F.col(label).alias("x")).join(F.broadcast(bits), F.col("x") == F.col("label")).select("e", *[f"f{i}" for i in longs]))  # one row per label
    each = st.union_all(parts).groupBy("e").agg(*[F.bit_or(f"f{i}").alias(f"f{i}") for i in longs])
    sets = each.groupBy(F.col("e").isNotNull().alias("named"), *[f"f{i}" for i in longs]).agg(F.count("*").alias("n")).collect()
    return _facts(sets, at, attrs, edges)


def folded_facts(of: Folded) -> Facts:
    """:func:`facts` of a folded graph: of entities that no relation leads to only the sets are counted, the others meet the relations that lead to them."""
    attrs = of.kinds.select("n", F.explode("vs").alias("x")).groupBy("x.a").agg(F.max(F.col("x.kind") == "text").alias("text"), F.sum("n").alias("n")).collect()
    edges = {r["r"]: r["n"] for r in of.links.groupBy("r").agg(F.sum("n").alias("n")).collect()}
    forms = ["cs", F.array_distinct("vs.a").alias("has"), F.array_distinct("out.r").alias("from")]
    leaves, own = ([(r["cs"], r["has"], r["from"], r["n"]) for r in df.select(*forms).groupBy("cs", "has", "from").agg(F.count("*").alias("n")).collect()] for df in (of.leaves, of.named))  # one row per form
    classes = sorted({c for cs, *_ in (*leaves, *own) for c in cs})
    every = [*(("class", c) for c in classes), *(("attr", r["a"]) for r in attrs), *(("source", r) for r in edges), *(("target", r) for r in edges)]
    at = {f: divmod(k, 62) for k, f in enumerate(every)}
    longs = range(len(every) // 62 + 1)

    def bits(inside: list[tuple[str, str]]) -> list[int]:
        return [sum(1 << k for j, k in map(at.get, inside) if j == i) for i in longs]

    def inside(form: tuple) -> list[tuple[str, str]]:
        cs, has, out, _ = form
        return [*(("class", c) for c in cs), *(("attr", a) for a in has), *(("source", r) for r in out)]

    spark, names = of.named.sparkSession, [f"f{i}" for i in longs]
    numbers = ", ".join(f"{f} bigint" for f in names)
    known = F.broadcast(spark.createDataFrame([(*form[:3], *bits(inside(form))) for form in own], f"k1 array<string>, k2 array<string>, k3 array<string>, {numbers}"))
    led = F.broadcast(spark.createDataFrame([(r, *bits([("target", r)])) for r in edges], f"label string, {numbers}"))
    parts = [
        of.named.select(F.col("s").alias("e"), *forms).join(known, (F.col("cs") == F.col("k1")) & (F.col("has") == F.col("k2")) & (F.col("from") == F.col("k3"))).select("e", *names),
        of.rel_edges.join(led, F.col("r") == F.col("label")).select(F.col("t").alias("e"), *names),
    ]
    each = st.union_all(parts).groupBy("e").agg(*[F.bit_or(f).alias(f) for f in names])
    sets = [r.asDict() for r in each.groupBy(F.col("e").isNotNull().alias("named"), *names).agg(F.count("*").alias("n")).collect()]
    sets += [{"named": True, "n": form[3], **dict(zip(names, bits(inside(form)), strict=True))} for form in leaves]
    return _facts(sets, at, attrs, edges)


def _facts(sets: list, at: dict[tuple[str, str], tuple[int, int]], attrs: list, edges: dict[str, int]) -> Facts:
    """From the number ``n`` of entities in each set of skeletons, as bits, and the edges of each attribute and relation."""
    n, holders, named, shared, allowed = 0, Counter(), Counter(), Counter(), set()
    for r in sets:
        inside = [f for f, (j, k) in at.items() if r[f"f{j}"] >> k & 1]
        n += r["n"]
        holders.update(dict.fromkeys(inside, r["n"]))
        if r["named"]:
            named.update(dict.fromkeys(inside, r["n"]))
            shared.update({("class", c, *f): r["n"] for kind, c in inside if kind == "class" for f in inside})
        attributes = sorted(f"a:{x}" for kind, x in inside if kind == "attr")
        allowed.update((a, b) for k, a in enumerate(attributes) for b in (*attributes[k + 1 :], *(f"c:{x}" for kind, x in inside if kind == "class")))
    return Facts(
        n=n, allowed=frozenset(allowed), relations={r: (k, named["source", r], named["target", r]) for r, k in edges.items()}, holders=dict(holders), shared=dict(shared),
        text=frozenset(r["a"] for r in attrs if r["text"]), values={r["a"]: r["n"] for r in attrs},
    )


def learn(graph: Graph, bag: DataFrame, synopsis: DataFrame, mode: str = "iterative", form: str = "literal", known: Facts | None = None) -> Network:
    """Structure and tables from the graph's bag of grams and a synopsis of it."""
    return learn_many(graph, bag, {"": synopsis}, mode, form, known)[""]


def learn_many(graph: Graph, bag: DataFrame, synopses: dict[str, DataFrame], mode: str = "iterative", form: str = "literal", known: Facts | None = None, counts: DataFrame | None = None, upto: str = PARTS[-1]) -> dict[str, Network]:
    """A network for each named synopsis of the same bag, by the jobs of one: a count that several synopses share is made once.

    Learnt up to one of ``PARTS``; what comes after it is left empty. With the synopsis alone, ``one`` only says which elements there are.
    Counts made for the weights are kept and serve the tables as well. What reaches the driver is one
    row per template pair and the cells of the chosen edges, which the synopsis bounds. The graph may be that of a :class:`Folded` one,
    with its bag, facts and counts.
    """
    names = list(synopses)
    known = known or facts(graph)
    t0 = time.perf_counter()
    every = materialize(st.union_all([df.select(F.lit(c).alias("cfg"), *_columns(df)) for c, df in synopses.items()]), "synopses")
    kept = _grouped(every.select("cfg", "a", "gram", "elem", "cnt"), 1, 1)
    #: Elements that are not spelt as their grams, by template.
    spelt = {cfg: {f"a:{a}": {gram: elem for gram, (elem, cnt) in d.items() if cnt == 1 and elem != gram} for a, d in own.items()} for cfg, own in kept.items()}
    built = time.perf_counter() - t0
    depth = PARTS.index(upto)
    structures: dict[str, Structure] = {cfg: Structure() for cfg in names}
    one: dict[str, dict] = {}
    two: dict[str, dict] = {}
    three: dict[str, dict] = {}
    sums = [F.col(c).cast("double").alias(c) for c in ("m", "w1", "w2", "w12")]
    spark = graph.rel_edges.sparkSession

    #: Values of each template as the counts spell them.
    raw: dict[str, set[str]] = {}

    def put_one(cfg: str, t: str, x: str, own: str, values: list) -> None:
        raw.setdefault(t, set()).add(x)
        one.setdefault(cfg, {}).setdefault(t, {})[own] = tuple(values)

    def put_two(cfg: str, key: tuple, cells: Cells) -> None:
        two.setdefault(cfg, {})[key] = cells

    def put_three(cfg: str, key: tuple, cells: Cells) -> None:
        three.setdefault(cfg, {})[key[0]] = cells

    def bring_three(rows: DataFrame, plan: dict[tuple, int]) -> None:
        """All at once if they are few for sure; else written by relation, and large ones stay there until they are read."""
        side = lambda t: sorted(raw.get(t, set()) | {st.ABSENT}) if t else [""]
        if sum(len(side(a or "")) * len(side(b or "")) for _, a, b in plan) <= AT_ONCE:
            return _tables(split(rows.toArrow(), 3), names, spelt, put_three)
        rows = materialize(rows, "m3", "r")
        held = [F.count_if(F.col("g").bitwiseAND(1 << k) != 0) for k in range(len(names))]
        sizes = {(r, a, b): [n, *each] for r, a, b, n, *each in rows.groupBy("r", "ps", "pt").agg(F.count("*"), *[c.alias(f"n{k}") for k, c in enumerate(held)]).collect()}
        few, total = [], 0
        for key, (n, *_) in sorted(sizes.items(), key=lambda x: (x[1][0], x[0])):
            total += n
            if total <= AT_ONCE:
                few.append(key)
        if few:
            wanted = F.broadcast(spark.createDataFrame(few, "r string, ps string, pt string"))  # one row per table
            _tables(split(rows.join(wanted, ["r", "ps", "pt"]).select(*rows.columns).toArrow(), 3), names, spelt, put_three)
        for key in sizes.keys() - set(few):
            own = rows.where((F.col("r") == key[0]) & (F.col("ps") == key[1]) & (F.col("pt") == key[2])).drop("r", "ps", "pt")
            n, *each = sizes[key]
            _tables({key: Shared(side(key[1]), side(key[2]), n, rows=own)}, names, spelt, put_three, {key: each})

    t1 = t2 = time.perf_counter()
    if depth == 0:
        one = {cfg: {f"a:{a}": {elem: (0.0, 0.0) for elem, _ in d.values()} for a, d in own.items()} for cfg, own in kept.items()}
    else:
        enc = st.encode_many(graph, bag, every, names, known.single)
        entities = None
        if "n" in graph.rel_edges.columns:
            enc = materialize(st.numbered(enc), "enc")
        elif depth > 1 and known.alike:
            entities = materialize(st.gathered(enc), "entities")
            enc = materialize(st.folded(entities), "enc")
        elif depth > 1:
            enc = materialize(enc, "enc")
        m1 = materialize(st.unary(enc), "m1")
        _dealt(m1.select("t", "x", F.col("m").cast("double"), "w", "g"), names, spelt, put_one)
    if depth >= 2:
        with ThreadPoolExecutor(2) as pool:
            at_ends = pool.submit(st.relation_weights, m1, st.relation_pairs(graph, enc, entities), graph.rel_edges, known.n, names) if depth == 3 else None
            pairs = materialize(st.pairs(enc, sorted(known.allowed)), "m2")
            t1 = time.perf_counter()
            info = st.pair_weights(m1, pairs, known.n, names, form)
            ends = at_ends.result() if at_ends else dict.fromkeys(names, [])
        for cfg in names:
            weights = {pair: w for pair, w in info[cfg].items() if pair in known.allowed}
            parent, deleted = spanning_forest(weights, mode)
            assert_acyclic(parent)
            rel_info = ends[cfg]
            chosen = {r: (None, None) for r in known.relations} | relation_parents(rel_info)
            structures[cfg] = Structure(parent, chosen, weights | {(t, f"r:{r}:{side}"): mi for r, side, t, mi in rel_info}, deleted)
        t2 = time.perf_counter()
        used: dict[tuple[str, str], int] = {}
        plan: dict[tuple, int] = {}
        for k, x in enumerate(structures.values()):
            for a, p in x.parent.items():
                used[min(a, p), max(a, p)] = used.get((min(a, p), max(a, p)), 0) | 1 << k
            for r, (a, b) in x.relation.items():
                plan[r, a, b] = plan.get((r, a, b), 0) | 1 << k
        jobs = []
        if used:
            wanted = F.broadcast(spark.createDataFrame([(*e, g) for e, g in used.items()], "t1 string, t2 string, g0 bigint"))  # one row per edge of a forest
            cells = pairs.join(wanted, ["t1", "t2"]).withColumn("g", F.col("g").bitwiseAND(F.col("g0"))).where("g <> 0")
            jobs.append(lambda: _tables(split(cells.select("t1", "t2", "x1", "x2", *sums, "g").toArrow(), 2), names, spelt, put_two))
        if plan and depth == 3:
            ends = st.triples(graph, enc if entities is None else st.scattered(entities, sorted({t for e in plan for t in e[1:] if t})), [(*e, g) for e, g in plan.items()])
            jobs.append(lambda: bring_three(ends.select("r", "ps", "pt", "x_src", "x_tgt", *sums, "g"), plan))
        with ThreadPoolExecutor(2) as pool:
            list(pool.map(lambda job: job(), jobs))
    gone = _grouped(_bottoms(bag if counts is None else counts, every).select("cfg", "a", F.lit(""), "grams", "mass"), 1, 1)
    t3 = time.perf_counter()
    out = {}
    for cfg in synopses:
        net = Network(
            n=known.n, structure=structures[cfg], one=one.get(cfg, {}), two=two.get(cfg, {}), three=three.get(cfg, {}),
            edges=known.relations, holders=known.holders, shared=known.shared, text=set(known.text), values=known.values,
            bottom={a: (int(grams), float(mass)) for a, d in gone.get(cfg, {}).items() for grams, mass in d.values()},
        )
        for a, d in kept.get(cfg, {}).items():
            net.elements[a] = {gram: elem for gram, (elem, _) in d.items()}
            net.counts[a] = {elem: float(cnt) for elem, cnt in d.values()}
        share = 1 / len(synopses)
        net.seconds = {"synopsis": built * share, "statistics": (t1 - t0 - built) * share, "structure": (t2 - t1) * share, "parameters": (t3 - t2) * share}
        out[cfg] = net
    return out


def _columns(synopsis: DataFrame) -> list:
    return [F.col(c).cast(kind) for c, kind in (("a", "string"), ("gram", "string"), ("elem", "string"), ("cnt", "bigint"), ("mass", "double"))]


def _bottoms(bag: DataFrame, synopses: DataFrame) -> DataFrame:
    """``cfg, a, grams, mass``: number and entity mass of what each synopsis dropped."""
    from graphsel.synopsis.build import gram_counts

    counts = gram_counts(bag)
    whole = counts.groupBy("a").agg(F.count("*").alias("g"), F.sum("ents").alias("m"))
    kept = synopses.select("cfg", "a", "gram").join(counts, ["a", "gram"]).groupBy("cfg", "a").agg(F.count("*").alias("kg"), F.sum("ents").alias("km"))
    every = whole.crossJoin(F.broadcast(synopses.select("cfg").distinct())).join(kept, ["cfg", "a"], "left")
    rest = every.select("cfg", "a", (F.col("g") - F.coalesce("kg", F.lit(0))).alias("grams"), (F.col("m") - F.coalesce("km", F.lit(0))).alias("mass"))
    return rest.where("grams > 0")


def save_model(spark: SparkSession, net: Network, path: str) -> None:
    """Sparse tables as Parquet rows, the rest as one JSON line."""
    rows = [("one", t, "", x, "", m, w, 0.0, 0.0) for t, d in net.one.items() for x, (m, w) in d.items()]
    rows += [("two", a, b, x, y, *c) for (a, b), d in net.two.items() for (x, y), c in d.items()]
    rows += [("three", r, "", x, y, *c) for r, d in net.three.items() for (x, y), c in d.items()]
    spark.createDataFrame(rows, "part string, t1 string, t2 string, x1 string, x2 string, m double, w1 double, w2 double, w12 double").coalesce(1).write.mode("overwrite").parquet(f"{path}/cells")
    head = {
        "filters": {a: [[*x[:4], base64.b64encode(x[4]).decode()] for x in f.strata] for a, f in net.filters.items()},
        "n": net.n, "parent": net.structure.parent, "relation": net.structure.relation, "deleted": net.structure.deleted, "edges": net.edges, "elements": net.elements, "counts": net.counts, "bottom": net.bottom, "text": sorted(net.text),
        "values": net.values, "weights": [[*k, w] for k, w in net.structure.weights.items()], "holders": [[*k, n] for k, n in net.holders.items()], "shared": [[*k, n] for k, n in net.shared.items()],
    }
    spark.createDataFrame([(json.dumps(head),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load_model(spark: SparkSession, path: str) -> Network:
    head = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    weights = {(a, b): w for a, b, w in head["weights"]}
    net = Network(head["n"], Structure(head["parent"], {r: tuple(e) for r, e in head["relation"].items()}, weights, head["deleted"]), edges={r: tuple(e) for r, e in head["edges"].items()}, elements=head["elements"], counts=head["counts"], bottom={a: tuple(b) for a, b in head["bottom"].items()}, text=set(head["text"]), holders={tuple(k): n for *k, n in head["holders"]}, shared={tuple(k): n for *k, n in head["shared"]}, values=head["values"], filters={a: Filters([(*x[:4], base64.b64decode(x[4])) for x in f]) for a, f in head["filters"].items()})
    for r in spark.read.parquet(f"{path}/cells").collect():
        if r["part"] == "one":
            net.one.setdefault(r["t1"], {})[r["x1"]] = (r["m"], r["w1"])
        elif r["part"] == "two":
            net.two.setdefault((r["t1"], r["t2"]), {})[(r["x1"], r["x2"])] = (r["m"], r["w1"], r["w2"], r["w12"])
        else:
            net.three.setdefault(r["t1"], {})[(r["x1"], r["x2"])] = (r["m"], r["w1"], r["w2"], r["w12"])
    return net
