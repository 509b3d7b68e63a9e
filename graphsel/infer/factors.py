"""Sparse factors and a junction tree over them; enumeration as the check."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations
from math import prod

import numpy as np


@dataclass
class Factor:
    """``values[k]`` belongs to the states ``states[k]`` of ``names``; states that are not listed have the value zero."""

    names: tuple[str, ...]
    states: np.ndarray
    values: np.ndarray

    @staticmethod
    def of(names: tuple[str, ...], cells: dict[tuple[int, ...], float]) -> Factor:
        states = np.array(list(cells), np.int64).reshape(len(cells), len(names))
        return Factor(names, states, np.array(list(cells.values()), np.float64))

    def times(self, other: Factor) -> Factor:
        shared = [v for v in self.names if v in other.names]
        extra = [v for v in other.names if v not in self.names]
        if len(other.names) == 1 and not extra and (out := self._scaled(other)) is not None:
            return out
        if len(self.names) == 1 and len(extra) < len(other.names) and (out := other._scaled(self)) is not None:
            return out
        a, b = _codes(self.states[:, [self.names.index(v) for v in shared]], other.states[:, [other.names.index(v) for v in shared]])
        order = np.argsort(b, kind="stable")
        low, high = np.searchsorted(b[order], a, "left"), np.searchsorted(b[order], a, "right")
        left = np.repeat(np.arange(len(a)), high - low)
        right = order[np.arange(len(left)) - np.repeat(np.cumsum(high - low) - (high - low), high - low) + np.repeat(low, high - low)]
        states = np.concatenate([self.states[left], other.states[right][:, [other.names.index(v) for v in extra]]], 1)
        return Factor(self.names + tuple(extra), states, self.values[left] * other.values[right])

    def _scaled(self, by: Factor) -> Factor | None:
        """The product with a factor of one of the variables that has each state once (None: it has not), without rows brought together."""
        own, states = self.states[:, self.names.index(by.names[0])], by.states[:, 0]
        size = int(max(own.max(initial=-1), states.max(initial=-1))) + 1
        there = np.zeros(size, bool)
        there[states] = True
        if np.count_nonzero(there) < len(states):
            return None
        value = np.zeros(size)
        value[states] = by.values
        out, held = value[own], there[own]
        out *= self.values
        return Factor(self.names, self.states, out) if held.all() else Factor(self.names, self.states[held], out[held])

    def keep(self, names: tuple[str, ...]) -> Factor:
        """All other variables summed out."""
        names = tuple(v for v in names if v in self.names)
        if not names:
            return Factor((), np.zeros((1, 0), np.int64), self.values.sum(keepdims=True))
        if len(names) == 1:
            own = self.states[:, self.names.index(names[0])]
            unique = np.flatnonzero(np.bincount(own))
            return Factor(names, unique[:, None], np.bincount(own, self.values)[unique] if len(own) else np.zeros(0))
        states = self.states[:, [self.names.index(v) for v in names]]
        unique, at = np.unique(states, axis=0, return_inverse=True)
        return Factor(names, unique.reshape(-1, len(names)), np.bincount(at.reshape(-1), self.values, len(unique)) if len(states) else np.zeros(0))

    def total(self) -> float:
        return float(self.values.sum())


def _codes(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """One number per row of states, equal in ``a`` and ``b`` for equal rows: mixed radix where it fits, else ranks of the rows."""
    radix = [int(max(a[:, k].max(initial=0), b[:, k].max(initial=0))) + 1 for k in range(a.shape[1])]
    if prod(radix) < 1 << 62:
        weights = np.array([prod(radix[k + 1 :]) for k in range(len(radix))], np.int64)
        return a @ weights, b @ weights
    _, at = np.unique(np.concatenate([a, b]), axis=0, return_inverse=True)
    return at[: len(a)], at[len(a) :]


def enumerate_total(factors: list[Factor]) -> float:
    """The sum over all joint states, by brute force."""
    if not factors:
        return 1.0
    out = factors[0]
    for f in factors[1:]:
        out = out.times(f)
    return out.total()


@dataclass
class JunctionTree:
    cliques: list[frozenset[str]]
    links: list[tuple[int, int]]


def junction_tree(scopes: list[tuple[str, ...]]) -> JunctionTree:
    """Moral graph of the scopes, triangulated by least fill, and a maximum spanning tree of its cliques by shared variables."""
    near: dict[str, set[str]] = {}
    for s in scopes:
        for v in s:
            near.setdefault(v, set()).update(w for w in s if w != v)
    rest = {v: set(w) for v, w in near.items()}
    cliques: list[frozenset[str]] = []
    while rest:
        def fill(v: str) -> int:
            return sum(b not in rest[a] for a, b in combinations(rest[v], 2))

        v = min(rest, key=lambda v: (fill(v), len(rest[v]), v))
        clique = frozenset({v, *rest[v]})
        for a, b in combinations(rest[v], 2):
            rest[a].add(b)
            rest[b].add(a)
        for w in rest.pop(v):
            rest[w].discard(v)
        if not any(clique <= c for c in cliques):
            cliques.append(clique)
    joined, links = {0}, []
    while len(joined) < len(cliques):
        weight, a, b = max((len(cliques[a] & cliques[b]), -a, -b) for a in joined for b in range(len(cliques)) if b not in joined)
        links.append((-a, -b))
        joined.add(-b)
    return JunctionTree(cliques, links)


def run(factors: list[Factor]) -> tuple[float, dict[str, Factor], int]:
    """Total, unnormalised marginal of each variable, and cells touched, by messages up and down the tree."""
    steps = 0
    if not factors:
        return 1.0, {}, 0
    constant = float(np.prod([f.total() for f in factors if not f.names]))
    factors = [f for f in factors if f.names]
    if not factors:
        return constant, {}, 0
    tree = junction_tree([f.names for f in factors])
    belief: list[Factor | None] = [None] * len(tree.cliques)
    for f in factors:
        k = next(k for k, c in enumerate(tree.cliques) if set(f.names) <= c)
        belief[k] = f if belief[k] is None else belief[k].times(f)
        steps += len(belief[k].values)
    one = Factor((), np.zeros((1, 0), np.int64), np.ones(1))
    belief = [f or one for f in belief]
    up: dict[int, Factor] = {}
    for a, b in reversed(tree.links):  # b is the child
        message = belief[b].keep(tuple(tree.cliques[a] & tree.cliques[b]))
        up[b] = message
        belief[a] = belief[a].times(message)
        steps += len(message.values) + len(belief[a].values)
    for a, b in tree.links:
        whole = belief[a].keep(tuple(tree.cliques[a] & tree.cliques[b]))
        back = up[b]
        if whole.names:
            inverse = Factor(back.names, back.states, np.divide(1.0, back.values, out=np.zeros_like(back.values), where=back.values != 0))
            down = whole.times(inverse)
        else:
            down = Factor((), np.zeros((1, 0), np.int64), np.array([whole.total() / back.total() if back.total() else 0.0]))
        belief[b] = belief[b].times(down)
        steps += len(belief[b].values)
    marginals: dict[str, Factor] = {}
    for f in belief:
        for v in f.names:
            marginals.setdefault(v, f.keep((v,)))
    return constant * belief[0].total(), {v: Factor(f.names, f.states, f.values * constant) for v, f in marginals.items()}, steps
