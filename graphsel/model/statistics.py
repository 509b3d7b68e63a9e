"""Sufficient statistics of templates: counts of one, two and three values over shared entities and relation edges.

``enc(s, t, x, b)`` holds, per entity and template, the values that a synopsis keeps (``x``) and the
size ``b`` of the whole bag; grams that the synopsis dropped are one value, marked ``DROPPED``. With a
count ``m`` come three weighted sums, for a hidden value drawn evenly from its bag on either side or both.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsel.graph.build import Graph, overlaps
from graphsel.operators.joins import small_join

DROPPED, ABSENT = "⊥dropped", "⊥absent"


def encode(graph: Graph, bag: DataFrame, synopsis: DataFrame) -> DataFrame:
    """Class memberships have the single value ``T``; dropped grams of an entity fall together, with weight ``k`` in its bag."""
    size = bag.groupBy(F.col("a").alias("_a"), F.col("s").alias("_s")).agg(F.count("*").alias("b"))
    kept = bag.join(synopsis.select("a", "gram", "elem"), ["a", "gram"], "left").withColumn("x", F.coalesce("elem", F.lit(DROPPED)))
    kept = kept.groupBy("a", "s", "x").agg(F.count("*").alias("k")).join(size, (F.col("a") == F.col("_a")) & (F.col("s") == F.col("_s")))
    attrs = kept.select("s", F.concat(F.lit("a:"), "a").alias("t"), "x", (F.col("k") / F.col("b")).alias("w"))
    classes = graph.class_edges.select("s", F.concat(F.lit("c:"), "c").alias("t"), F.lit("T").alias("x"), F.lit(1.0).alias("w"))
    return classes.unionByName(attrs)


def encode_many(graph: Graph, bag: DataFrame, synopses: DataFrame, names: list[str], single: frozenset[str] = frozenset()) -> DataFrame:
    """``s, t, x, w, g``: :func:`encode` for many synopses ``(cfg, a, gram, elem, cnt)`` of the same bag at once.

    An element that stands for one gram is the same in all synopses that keep it, so its row is made once; bit k of ``g`` says that the
    synopsis ``names[k]`` has it. Elements of several grams and dropped grams carry the number of their synopsis (:func:`marked`).
    Entities have one gram at most of each attribute in ``single``, so its rows are looked up as they are and not brought together.
    """
    number, bit = (F.element_at(F.create_map(*[x for k, n in enumerate(names) for x in (F.lit(n), F.lit(f(k)))]), F.col("cfg")).cast("long") for f in (int, lambda k: 1 << k))
    kept = synopses.select("a", "gram", bit.alias("bit"), F.when(F.col("cnt") == 1, F.col("gram")).otherwise(marked(F.col("elem"), number)).alias("x"))
    kept = kept.groupBy("a", "gram", "x").agg(F.bit_or("bit").alias("g"))
    units = kept.groupBy("a", "gram").agg(F.collect_list(F.struct("x", "g")).alias("own"))
    held = F.expr("aggregate(coalesce(own, array()), 0L, (r, y) -> r | y.g)")
    alone = F.coalesce(F.col("a").isin(sorted(single)), F.lit(False)) if single else F.lit(False)
    rows = bag.where(~alone).select("a", "s", "gram").join(units, ["a", "gram"], "left").select("a", "s", "own", held.alias("held"))
    counts = [F.count_if(F.col("held").bitwiseAND(1 << k) == 0).alias(f"gone{k}") for k in range(len(names))]
    rows = rows.groupBy("a", "s").agg(F.count("*").alias("b"), F.flatten(F.collect_list("own")).alias("own"), *counts)
    of = [F.col("a"), F.col("s"), F.col("b")]
    values = rows.select(*of, F.explode("own").alias("v")).groupBy(*of, "v.x").agg(F.count("*").alias("k"), F.bit_or("v.g").alias("g"))
    gone = F.array(*[F.struct(marked(F.lit(DROPPED), F.lit(k)).alias("x"), F.col(f"gone{k}").alias("k"), F.lit(1 << k).cast("long").alias("g")) for k in range(len(names))])
    dropped = rows.select(*of, F.explode(F.filter(gone, lambda v: v.k > 0)).alias("v")).select(*of, "v.x", "v.k", "v.g")
    attrs = values.select(*of, "x", "k", "g").union(dropped).select("s", F.concat(F.lit("a:"), "a").alias("t"), "x", (F.col("k") / F.col("b")).alias("w"), "g")
    if single:
        none = F.array(*[F.struct(marked(F.lit(DROPPED), F.lit(k)).alias("x"), F.lit(1 << k).cast("long").alias("g")) for k in range(len(names))])
        lacking = units.where(alone).select("a", "gram", F.concat("own", F.filter(none, lambda v: v.g.bitwiseAND(held) == 0)).alias("own"))
        looked = small_join(bag.where(alone).select(F.col("a").alias("_a"), "s", F.col("gram").alias("_gram")), lacking, (F.col("_a") == F.col("a")) & (F.col("_gram") == F.col("gram")), "left")
        looked = looked.select("s", F.concat(F.lit("a:"), "_a").alias("t"), F.explode(F.coalesce("own", none)).alias("v")).select("s", "t", "v.x", F.lit(1.0).alias("w"), "v.g")
        attrs = attrs.unionByName(looked)
    classes = graph.class_edges.select("s", F.concat(F.lit("c:"), "c").alias("t"), F.lit("T").alias("x"), F.lit(1.0).alias("w"), F.lit((1 << len(names)) - 1).cast("long").alias("g"))
    return classes.unionByName(attrs)


def marked(elem: Column, number: Column) -> Column:
    """An element that only one synopsis has, as many synopses at once name it; no gram holds the sign."""
    return F.concat(F.lit("⊥"), number.cast("string"), F.lit(":"), elem)


def unmarked(x: str) -> str:
    return x.split(":", 1)[1] if x.startswith("⊥") and x[1:2].isdigit() else x


def gathered(enc: DataFrame) -> DataFrame:
    """``s, v, p1, p2``: what an entity has in one row, with the two hashes that stand for it."""
    rows = enc.repartition("s").groupBy("s").agg(F.sort_array(F.collect_list(F.struct("t", "x", "w", "g"))).alias("v"))
    return rows.select("s", "v", F.xxhash64("v").alias("p1"), F.xxhash64(F.lit(1), F.col("v")).alias("p2"))


def scattered(entities: DataFrame, only: list[str] | None = None) -> DataFrame:
    """The rows of :func:`encode_many` again, of some templates alone if they are named."""
    rows = entities.select("s", F.explode("v").alias("v")).select("s", "v.*")
    return rows if only is None else rows.where(F.col("t").isin(only))


def folded(entities: DataFrame) -> DataFrame:
    """``s, t, x, w, g, n``: entities that have all in common are one, which stands for ``n``; its name is a pair of hashes."""
    return entities.groupBy("p1", "p2", "v").agg(F.count("*").alias("n")).select(F.struct("p1", "p2").alias("s"), F.explode("v").alias("v"), "n").select("s", "v.*", "n")


def numbered(enc: DataFrame) -> DataFrame:
    """:func:`encode_many` of a :class:`Folded` graph, whose names have their number inside them, as :func:`folded` gives it."""
    return enc.select(F.struct("s.p1", "s.p2").alias("s"), "t", "x", "w", "g", F.col("s.n").alias("n"))


def unary(enc: DataFrame) -> DataFrame:
    """``t, x, m, w``; ``g`` too where ``enc`` has it."""
    m, w = (F.sum("n"), F.sum(F.col("w") * F.col("n"))) if "n" in enc.columns else (F.count("*"), F.sum("w"))
    return enc.groupBy("t", "x").agg(m.alias("m"), w.alias("w"), *([F.min("g").alias("g")] if "g" in enc.columns else []))


def _sums(df: DataFrame, keys: list[str], w1: Column, w2: Column) -> DataFrame:
    shared = [F.min("g").alias("g")] if "g" in df.columns else []
    m, n = (F.sum("n"), F.col("n")) if "n" in df.columns else (F.count("*"), F.lit(1))
    return df.groupBy(*keys).agg(m.alias("m"), F.sum(w1 * n).alias("w1"), F.sum(w2 * n).alias("w2"), F.sum(w1 * w2 * n).alias("w12"), *shared)


def pairs(enc: DataFrame, only: list[tuple[str, str]] | None = None) -> DataFrame:
    """``t1, x1, t2, x2, m, w1, w2, w12`` for t1 < t2 sharing entities: one exchange by entity, templates paired first, then their values, then partial sums.

    Values of one template never meet each other, so a long text costs its kept words times the other attributes' values. Where ``enc``
    has ``g``, pairs are of values that a synopsis has both of, and ``g`` says which have.
    """
    more = ["g"] if "g" in enc.columns else []
    own = enc.repartition("s").groupBy("s", "t").agg(F.collect_list(F.struct("x", "w", *more, *(["n"] if "n" in enc.columns else []))).alias("v"))
    own = own.groupBy("s").agg(F.sort_array(F.collect_list("t")).alias("ts"), F.map_from_entries(F.collect_list(F.struct("t", "v"))).alias("v"))
    both = own.select(F.posexplode("ts").alias("i", "t1"), "ts", "v").select("t1", F.explode(F.slice("ts", F.col("i") + 2, F.size("ts"))).alias("t2"), "v")
    if only is not None:
        both = both.where(F.concat_ws("|", "t1", "t2").isin([f"{a}|{b}" for a, b in only]))
    both = both.select("t1", "t2", F.element_at("v", F.col("t1")).alias("p"), F.element_at("v", F.col("t2")).alias("q"))
    both = both.select("t1", "t2", F.explode("p").alias("p"), "q").select("t1", "t2", "p", F.explode("q").alias("q"))
    if more:
        both = both.withColumn("g", F.col("p.g").bitwiseAND(F.col("q.g"))).where("g <> 0")
    named = both.select("t1", F.col("p.x").alias("x1"), "t2", F.col("q.x").alias("x2"), F.col("p.w").alias("pw"), F.col("q.w").alias("qw"), *more, *([F.col("p.n").alias("n")] if "n" in enc.columns else []))
    return _sums(named, ["t1", "x1", "t2", "x2"], F.col("pw"), F.col("qw"))


def triples(graph: Graph, enc: DataFrame, parents: list[tuple]) -> DataFrame:
    """``r, x_src, x_tgt, m, w1, w2, w12`` for relations with their chosen parents (source side, target side; None: no parent).

    With ``g`` in ``enc``, each of ``parents`` ends with the bits of the synopses that chose it, and its parents come after the relation.
    Relations that have a number ``n`` count so often.
    """
    more = ["g"] if "g" in enc.columns else []
    plan = graph.rel_edges.sparkSession.createDataFrame([(r, a or "", b or "", *g) for r, a, b, *g in parents], "r0 string, ps string, pt string" + ", g0 bigint" * len(more))
    edges = graph.rel_edges.join(F.broadcast(plan), F.col("r") == F.col("r0"))  # one row per relation and choice of its parents
    src = enc.select(F.col("s").alias("s1"), F.col("t").alias("t1"), F.col("x").alias("x_src"), F.col("w").alias("sw"), *[F.col(c).alias("g1") for c in more])
    tgt = enc.select(F.col("s").alias("s2"), F.col("t").alias("t2"), F.col("x").alias("x_tgt"), F.col("w").alias("tw"), *[F.col(c).alias("g2") for c in more])
    src, tgt = (df.where(F.col(c).isin(sorted({p[k] for p in parents if p[k]}))) for df, c, k in ((src, "t1", 1), (tgt, "t2", 2)))
    rows = edges.join(src, (F.col("s") == F.col("s1")) & (F.col("ps") == F.col("t1")), "left").join(tgt, (F.col("t") == F.col("s2")) & (F.col("pt") == F.col("t2")), "left")
    if more:
        every = F.lit(-1).cast("long")
        rows = rows.withColumn("g", F.col("g0").bitwiseAND(F.coalesce("g1", every)).bitwiseAND(F.coalesce("g2", every))).where("g <> 0")
    keys = ["r", *(["ps", "pt"] if more else []), "x_src", "x_tgt"]
    rows = rows.select("r", "ps", "pt", F.when(F.col("ps") == "", "").otherwise(F.coalesce("x_src", F.lit(ABSENT))).alias("x_src"), F.when(F.col("pt") == "", "").otherwise(F.coalesce("x_tgt", F.lit(ABSENT))).alias("x_tgt"), F.coalesce("sw", F.lit(1.0)).alias("sw"), F.coalesce("tw", F.lit(1.0)).alias("tw"), *more, *(["n"] if "n" in graph.rel_edges.columns else []))
    return _sums(rows, keys, F.col("sw"), F.col("tw"))


def relation_pairs(graph: Graph, enc: DataFrame, names: DataFrame | None = None) -> DataFrame:
    """``r, side, t, x, m``: relation edges by the value of an attribute at their source or target, for the choice of parents.

    If ``enc`` is :func:`folded`, ``names`` are the :func:`gathered` entities it was made from; edges are counted by what their ends have in common.
    """
    numbers = ["n"] if "n" in graph.rel_edges.columns else []
    ends = graph.rel_edges.select("r", F.explode(F.array(F.struct(F.lit("source").alias("side"), F.col("s").alias("e")), F.struct(F.lit("target").alias("side"), F.col("t").alias("e")))).alias("end"), *numbers).select("r", "end.side", "end.e", *numbers)
    if names is None:
        ends = ends.groupBy("r", "side", "e").agg((F.sum("n") if numbers else F.count("*")).alias("n"))
        enc = enc.drop("n")
    else:
        ends = ends.join(names.select("s", F.struct("p1", "p2").alias("p")), F.col("e") == F.col("s")).groupBy("r", "side", F.col("p").alias("e")).agg(F.count("*").alias("n"))
        enc = enc.drop("n")
    shared = [F.min("g").alias("g")] if "g" in enc.columns else []
    return ends.join(enc.where(F.col("t").startswith("a:")), F.col("e") == F.col("s")).groupBy("r", "side", "t", "x").agg(F.sum("n").alias("m"), *shared)


def _each(part: Column, names: list[str]) -> list[Column]:
    """A sum for each synopsis, over the rows whose ``g`` has its bit; null where there are none."""
    return [F.sum(F.when(F.col("g").bitwiseAND(1 << k) != 0, part)).alias(f"sum{k}") for k in range(len(names))]


def _kept_cells(x: str) -> Column:
    """Not what a synopsis dropped, by its plain or marked name."""
    return (F.col(x) != DROPPED) & ~F.col(x).rlike(f"^⊥[0-9]+:{DROPPED}$")


def _literal(m1: DataFrame, m2: DataFrame, n: int) -> tuple[DataFrame, Column]:
    """Cells of pairs with the counts of their values, and the part of each in the mutual information over all ``n`` entities."""
    a = m1.select(F.col("t").alias("t1"), F.col("x").alias("x1"), F.col("m").alias("ma"))
    b = m1.select(F.col("t").alias("t2"), F.col("x").alias("x2"), F.col("m").alias("mb"))
    cells = m2.where(_kept_cells("x1") & _kept_cells("x2")).select("t1", "x1", "t2", "x2", "m", *(["g"] if "g" in m2.columns else []))
    cells = cells.join(a, ["t1", "x1"]).join(b, ["t2", "x2"])
    p, pa, pb = F.col("m") / n, F.col("ma") / n, F.col("mb") / n
    false_m = F.when(F.col("t2").startswith("c:"), F.col("ma") - F.col("m")).when(F.col("t1").startswith("c:"), F.col("mb") - F.col("m"))
    false_of = F.when(F.col("t2").startswith("c:"), F.col("ma")).otherwise(F.col("mb"))
    class_m = F.when(F.col("t2").startswith("c:"), F.col("mb")).otherwise(F.col("ma"))
    false_part = F.when(false_m > 0, false_m / n * F.log((false_m / n) / ((false_of / n) * ((n - class_m) / n)))).otherwise(0.0)
    return cells, p * F.log(p / (pa * pb)) + F.coalesce(false_part, F.lit(0.0))


def _occurrence(cells: DataFrame, pair: list[str]) -> DataFrame:
    """The cells of a pair normalised to a proper joint."""
    totals = cells.groupBy(*pair).agg(F.sum("m").alias("n"))
    left = cells.groupBy(*pair, "x1").agg(F.sum("m").alias("l"))
    right = cells.groupBy(*pair, "x2").agg(F.sum("m").alias("r"))
    joint = cells.select(*pair, "x1", "x2", "m").join(totals, pair).join(left, [*pair, "x1"]).join(right, [*pair, "x2"])
    return joint.groupBy(*pair).agg(F.sum(F.col("m") / F.col("n") * F.log(F.col("m") * F.col("n") / (F.col("l") * F.col("r")))).alias("occurrence"))


def mutual_information(m1: DataFrame, m2: DataFrame, n: int) -> DataFrame:
    """``t1, t2, literal, occurrence`` of pairs of templates.

    Literal: probabilities are counts over all ``n`` entities, and a class has a false state by complement.
    Occurrence: the cells of the pair are normalised to a proper joint, so it is never negative.
    """
    cells, part = _literal(m1, m2, n)
    return cells.groupBy("t1", "t2").agg(F.sum(part).alias("literal")).join(_occurrence(cells, ["t1", "t2"]), ["t1", "t2"])


def pair_weights(m1: DataFrame, m2: DataFrame, n: int, names: list[str], form: str) -> dict[str, dict[tuple[str, str], float]]:
    """Mutual information of pairs of templates in one of both forms, for each of the synopses that ``g`` tells apart; a row per pair reaches the driver."""
    cells, part = _literal(m1, m2, n)
    out: dict[str, dict[tuple[str, str], float]] = {name: {} for name in names}
    if form == "literal":
        for r in cells.groupBy("t1", "t2").agg(*_each(part, names)).collect():
            for k, name in enumerate(names):
                if r[f"sum{k}"] is not None:
                    out[name][r["t1"], r["t2"]] = r[f"sum{k}"]
        return out
    own = cells.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(len(names) - 1)))).where(F.expr("(shiftright(g, k) & 1) = 1"))
    for r in _occurrence(own, ["k", "t1", "t2"]).collect():
        out[names[r["k"]]][r["t1"], r["t2"]] = r["occurrence"]
    return out


def _relation_part(m1: DataFrame, by_end: DataFrame, edges: DataFrame, n: int) -> tuple[DataFrame, Column]:
    counts = m1.select("t", "x", F.col("m").alias("ma"))
    sizes = edges.groupBy("r").agg((F.sum("n") if "n" in edges.columns else F.count("*")).alias("e"))
    cells = by_end.where(_kept_cells("x")).join(counts, ["t", "x"]).join(sizes, "r")
    nn = float(n) * n
    true_p, all_p, rel_p = F.col("m") / nn, F.col("ma") * n / nn, F.col("e") / nn
    false_p = all_p - true_p
    return cells, true_p * F.log(true_p / (all_p * rel_p)) + F.when(false_p > 0, false_p * F.log(false_p / (all_p * (1 - rel_p)))).otherwise(0.0)


def relation_information(m1: DataFrame, by_end: DataFrame, edges: DataFrame, n: int) -> DataFrame:
    """``r, side, t, mi`` over all pairs of entities: an edge is one of n * n pairs, a value at an end holds for m * n of them."""
    cells, part = _relation_part(m1, by_end, edges, n)
    return cells.groupBy("r", "side", "t").agg(F.sum(part).alias("mi"))


def relation_weights(m1: DataFrame, by_end: DataFrame, edges: DataFrame, n: int, names: list[str]) -> dict[str, list[tuple[str, str, str, float]]]:
    """:func:`relation_information` for each of the synopses that ``g`` tells apart."""
    cells, part = _relation_part(m1, by_end, edges, n)
    rows = cells.groupBy("r", "side", "t").agg(*_each(part, names)).collect()
    return {name: [(r["r"], r["side"], r["t"], r[f"sum{k}"]) for r in rows if r[f"sum{k}"] is not None] for k, name in enumerate(names)}


def candidates(graph: Graph) -> DataFrame:
    """``t1, t2, shared`` of attribute pairs and class-attribute pairs that share entities; classes never have parents, relations are chosen later."""
    o = overlaps(graph)
    attr = lambda c: F.col(c).startswith("a:")
    return o.where((attr("t1") & attr("t2")) | (attr("t1") & F.col("t2").startswith("c:")))


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)
