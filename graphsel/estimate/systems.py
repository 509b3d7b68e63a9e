"""Estimators: the template network, the independence baseline and its relatives, all over the same synopses."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Literal

from graphsel.infer import factors as fx
from graphsel.infer.ground import Own, ground, missing_split
from graphsel.model.network import Network
from graphsel.query.model import ClassP, Query, RelP, StrP

LEAST_PREFIX = 3


@dataclass(frozen=True)
class Estimate:
    bound: float
    prob: float
    gamma: float
    sel: float
    missed: int
    steps: int


def upper_bound(q: Query, net: Network) -> float:
    """Product over the variables of the size of their smallest class, or of all entities."""
    out = 1.0
    for v in q.variables:
        out *= min((net.unary(f"c:{c}", "T")[0] for c in q.classes(v)), default=float(net.n))
    return out


def left_backoff(word: str, attr: str, net: Network, side: Literal["prefix", "postfix", "both"] = "both") -> float:
    """Probability of a keyword that the synopsis dropped: that of its longest known leading part, word by word for phrases, character by
    character for a word; failing that of an end; failing that the mean of the dropped grams."""
    words = word.split(" ")
    if len(words) > 1:
        for k in range(len(words), 0, -1):
            found = net.find(attr, " ".join(words[:k]))
            if found:
                rest = " ".join(words[k:])
                return found[1] / net.n * (left_backoff(rest, attr, net, side) if rest else 1.0)
        return left_backoff(words[0], attr, net, side) * left_backoff(" ".join(words[1:]), attr, net, side)
    found = net.find(attr, word)
    if found:
        return found[1] / net.n
    if attr in net.text:
        parts = []
        if side in ("prefix", "both"):
            parts += [word[:k] for k in range(len(word) - 1, LEAST_PREFIX - 1, -1)]
        if side in ("postfix", "both"):
            parts += [word[-k:] for k in range(len(word) - 1, LEAST_PREFIX - 1, -1)]
        for part in parts:
            found = net.find(attr, part)
            if found:
                return found[1] / net.n
    grams, mass = net.bottom.get(attr, (0, 0.0))
    return mass / grams / net.n if grams else 0.0


def gamma(q: Query, net: Network) -> float:
    """One over the grams that share the elements of the query's keywords."""
    known, _ = missing_split(q, net)
    out = 1.0
    for (_, a), elems in known.items():
        for e in elems:
            out /= net.counts[a].get(e, 1.0)
    return out


def _edge(p: RelP, q: Query, net: Network) -> float:
    """Probability of a relation between two bindings: edges over pairs, by how likely the variables' classes are at its ends."""
    ends = net.lift(net.context(q, p.var), "source", p.rel) * net.lift(net.context(q, p.obj), "target", p.rel)
    return min(1.0, net.edges.get(p.rel, (0, 0, 0))[0] / (float(net.n) * net.n) * ends)


def _others(q: Query, net: Network) -> float:
    """Relations to a constant and attributes bound to any value, which the network has no node for."""
    out = 1.0
    for p in q.preds:
        if isinstance(p, RelP) and p.const:
            n, _, targets = net.edges.get(p.rel, (0, 0, 1))
            out *= n / (net.n * max(1, targets)) * net.lift(net.context(q, p.var), "source", p.rel)
        elif isinstance(p, StrP) and p.word is None:
            out *= net.values.get(p.attr, 0) / net.n * net.lift(net.context(q, p.var), "attr", p.attr)
    return out


def network(q: Query, net: Network, own: Own = "mixture", side: Literal["prefix", "postfix", "both"] = "both") -> Estimate:
    known, missing = missing_split(q, net)
    prob, _, steps = fx.run(ground(q, net, known, own).factors)
    prob *= _others(q, net)
    for p in missing:
        prob *= min(1.0, left_backoff(p.word.lower() if p.attr in net.text else p.word, p.attr, net, side) * net.lift(net.context(q, p.var), "attr", p.attr))
    g = gamma(q, net)
    bound = upper_bound(q, net)
    prob = min(1.0, max(0.0, prob))
    return Estimate(bound, prob, g, bound * prob * g, len(missing), steps)


def independence(q: Query, net: Network, side: Literal["prefix", "postfix", "both"] = "both") -> Estimate:
    """Every predicate by itself: class and relation histograms, one look-up in the synopsis per keyword. A variable's class
    tells how many of its entities have the attribute or relation at all, and no more."""
    bound, prob, steps, missed = upper_bound(q, net), _others(q, net), 0, 0
    for v in q.variables:
        classes = sorted(q.classes(v), key=lambda c: (net.unary(f"c:{c}", "T")[0], c))
        for c in classes[1:]:
            prob *= net.unary(f"c:{c}", "T")[0] / net.n
    for p in q.preds:
        steps += 1
        if isinstance(p, RelP) and not p.const:
            prob *= _edge(p, q, net)
        elif isinstance(p, StrP) and p.word is not None:
            word = p.word.lower() if p.attr in net.text else p.word
            missed += net.find(p.attr, word) is None
            prob *= min(1.0, left_backoff(word, p.attr, net, side) * net.lift(net.context(q, p.var), "attr", p.attr))
    return Estimate(bound, prob, 1.0, bound * prob, missed, steps)


def uniform(q: Query, net: Network) -> Estimate:
    """All values of an attribute alike: the share of entities that have it over its number of values."""
    bound, prob = upper_bound(q, net), _others(q, net)
    for p in q.preds:
        if isinstance(p, RelP) and not p.const:
            prob *= _edge(p, q, net)
        elif isinstance(p, StrP) and p.word is not None:
            own = net.one.get(f"a:{p.attr}", {})
            grams = len(own) + net.bottom.get(p.attr, (0, 0.0))[0]
            mass = sum(m for x, (m, _) in own.items() if not x.startswith("⊥")) + net.bottom.get(p.attr, (0, 0.0))[1]
            prob *= mass / max(1, grams) / net.n * net.lift(net.context(q, p.var), "attr", p.attr)
    return Estimate(bound, prob, 1.0, bound * prob, 0, len(q.preds))


def join_independence(q: Query, net: Network) -> Estimate:
    """Values inside an entity by the network, edges independent of values and of each other."""
    inner = Query(tuple(p for p in q.preds if not (isinstance(p, RelP) and not p.const)), q.name)
    base = network(inner, net) if inner.preds else Estimate(1.0, 1.0, 1.0, 1.0, 0, 0)
    prob = base.prob
    for p in q.preds:
        if isinstance(p, RelP) and not p.const:
            prob *= _edge(p, q, net)
    bound = upper_bound(q, net)
    return Estimate(bound, prob, base.gamma, bound * prob * base.gamma, base.missed, base.steps)


ESTIMATORS = {"network": network, "independence": independence, "uniform": uniform, "join_independence": join_independence}

__all__ = ["ESTIMATORS", "ClassP", "Estimate", "gamma", "independence", "join_independence", "left_backoff", "network", "uniform", "upper_bound"]
