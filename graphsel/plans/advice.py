"""Join-order advice from estimated sizes: what selectivity estimates are for."""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsel.estimate.systems import network
from graphsel.graph.build import Graph
from graphsel.model.network import Network
from graphsel.query.exact import bindings
from graphsel.query.model import Query, RelP


def _connected(q: Query, relations: tuple[RelP, ...]) -> Query:
    own = {v for r in relations for v in (r.var, r.obj)}
    return Query(tuple(p for p in q.preds if (isinstance(p, RelP) and p in relations) or (not isinstance(p, RelP) and p.var in own)), q.name)


def advise_order(q: Query, net: Network) -> list[tuple[tuple[RelP, ...], float]]:
    """Orders of the query's relations in which each joins what is there, cheapest first; the cost is the sum of estimated intermediate sizes."""
    relations = tuple(p for p in q.preds if isinstance(p, RelP) and not p.const)
    out = []
    for order in permutations(relations):
        seen = {order[0].var, order[0].obj}
        if any(not (seen & {r.var, r.obj}) or seen.update((r.var, r.obj)) for r in order[1:]):
            continue
        out.append((order, sum(network(_connected(q, order[:k]), net).sel for k in range(1, len(order) + 1))))
    return sorted(out, key=lambda o: (o[1], [r.rel for r in o[0]]))


def advised(graph: Graph, q: Query, net: Network) -> DataFrame:
    """The exact count with relations joined in the advised order."""
    best = advise_order(q, net)[0][0]
    rest = tuple(p for p in q.preds if not (isinstance(p, RelP) and not p.const))
    return bindings(graph, Query(rest + best, q.name)).agg(F.count("*").alias("cnt"))
