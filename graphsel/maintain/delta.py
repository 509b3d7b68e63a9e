"""Keeping a model up to date: touched entities are counted anew, untouched ones are not read."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsel.graph.build import Graph
from graphsel.model import statistics as st
from graphsel.model.structure import spanning_forest
from graphsel.text.tokens import gram_bag

KEYS = ["t1", "x1", "t2", "x2"]


def changed(graph: Graph, adds: Graph, dels: Graph) -> Graph:
    """The graph after the changes."""
    return Graph(*(a.union(b).dropDuplicates().join(c, a.columns, "left_anti") for a, b, c in zip((graph.class_edges, graph.rel_edges, graph.attr_edges), (adds.class_edges, adds.rel_edges, adds.attr_edges), (dels.class_edges, dels.rel_edges, dels.attr_edges), strict=True)))


def touched(adds: Graph, dels: Graph) -> DataFrame:
    """Entities with a class or attribute edge among the changes; the weights of all their cells may move."""
    parts = [df.select("s") for g in (adds, dels) for df in (g.class_edges, g.attr_edges)]
    return st.union_all(parts).distinct()


def pair_delta(before: Graph, after: Graph, who: DataFrame, synopsis: DataFrame) -> DataFrame:
    """What the pair sums change by: the touched entities as they were, negative, and as they are."""

    def of(graph: Graph, sign: int) -> DataFrame:
        own = Graph(graph.class_edges.join(who, "s", "left_semi"), graph.rel_edges, graph.attr_edges.join(who, "s", "left_semi"))
        sums = st.pairs(st.encode(own, gram_bag(own.attr_edges), synopsis))
        return sums.select(*KEYS, *[(F.col(c) * sign).alias(c) for c in ("m", "w1", "w2", "w12")])

    return of(before, -1).unionByName(of(after, 1))


def apply_delta(sums: DataFrame, delta: DataFrame) -> DataFrame:
    """Sums plus changes; cells that fall to nothing go."""
    out = sums.unionByName(delta.select(sums.columns)).groupBy(*KEYS).agg(*[F.sum(c).alias(c) for c in ("m", "w1", "w2", "w12")])
    return out.where("m <> 0")


def drift(old: dict[tuple[str, str], float], new: dict[tuple[str, str], float], share: float = 0.1) -> tuple[float, bool]:
    """Share of the new forest's weight in edges that the old forest lacks, and whether that asks for a rebuild."""
    before, _ = spanning_forest(old)
    after, _ = spanning_forest(new)
    weight = {e: new.get((min(e), max(e)), 0.0) for e in after.items()}
    total = sum(weight.values())
    moved = sum(w for e, w in weight.items() if before.get(e[0]) != e[1])
    ratio = moved / total if total else 0.0
    return ratio, ratio > share
