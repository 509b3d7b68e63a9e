"""Structure of the template network: a maximum spanning forest over classes and attributes, then the parents of relations.

All of it is over templates (tens to hundreds), so it runs on the driver.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import combinations
from math import prod
from typing import Literal


@dataclass
class Structure:
    """``parent`` of each attribute (a class or an attribute), parents of each relation by side, and the weights used."""

    parent: dict[str, str] = field(default_factory=dict)
    relation: dict[str, tuple[str | None, str | None]] = field(default_factory=dict)
    weights: dict[tuple[str, str], float] = field(default_factory=dict)
    deleted: int = 0

    def edges(self) -> list[tuple[str, str, float, str]]:
        out = [(p, a, self.weights.get((min(a, p), max(a, p)), 0.0), "class" if p.startswith("c:") else "attribute") for a, p in sorted(self.parent.items())]
        for r, ends in sorted(self.relation.items()):
            out += [(p, f"r:{r}", self.weights.get((p, f"r:{r}:{side}"), 0.0), side) for p, side in zip(ends, ("source", "target"), strict=True) if p]
        return out


def _components(nodes: set[str], edges: list[tuple[float, str, str]]) -> list[set[str]]:
    root = {n: n for n in nodes}

    def find(x: str) -> str:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for _, a, b in edges:
        root[find(a)] = find(b)
    out: dict[str, set[str]] = {}
    for n in nodes:
        out.setdefault(find(n), set()).add(n)
    return list(out.values())


def _is_class(node: str) -> bool:
    return node.startswith("c:")


def _kruskal(edges: list[tuple[float, str, str]], one_class: bool) -> list[tuple[float, str, str]]:
    nodes = {n for _, a, b in edges for n in (a, b)}
    root, classes, kept = {n: n for n in nodes}, {n: int(_is_class(n)) for n in nodes}, []

    def find(x: str) -> str:
        while root[x] != x:
            x = root[x]
        return x

    for w, a, b in sorted(edges, key=lambda e: (-e[0], e[1], e[2])):
        x, y = find(a), find(b)
        if x != y and not (one_class and classes[x] + classes[y] > 1):
            root[x] = y
            classes[y] += classes[x]
            kept.append((w, a, b))
    return kept


def spanning_forest(weights: dict[tuple[str, str], float], mode: Literal["iterative", "constrained"] = "iterative") -> tuple[dict[str, str], int]:
    """Parent of each attribute, and how many edges were deleted.

    A tree can be directed with classes as roots only if it holds at most one. Iterative: the weakest
    edge of a component with several classes goes until no component has them. Constrained: one pass
    from the heaviest edge down that never joins two trees which both hold a class.
    """
    edges = [(w, a, b) for (a, b), w in weights.items()]
    deleted = 0
    if mode == "iterative":
        open_edges, edges = [edges], []
        while open_edges:
            part = open_edges.pop()
            for nodes in _components({n for _, a, b in part for n in (a, b)}, part):
                own = [e for e in part if e[1] in nodes]
                if sum(map(_is_class, nodes)) <= 1:
                    edges += own
                else:
                    weakest = min(own, key=lambda e: (e[0], e[1], e[2]))
                    deleted += 1
                    rest = [e for e in own if e is not weakest]
                    if rest:
                        open_edges.append(rest)
    tree = _kruskal(edges, one_class=mode == "constrained")
    near: dict[str, list[str]] = {}
    for _, a, b in tree:
        near.setdefault(a, []).append(b)
        near.setdefault(b, []).append(a)
    parent: dict[str, str] = {}
    for nodes in _components(set(near), tree):
        start = min((n for n in nodes if _is_class(n)), default=min(nodes))
        seen, stack = {start}, [start]
        while stack:
            x = stack.pop()
            for y in near[x]:
                if y not in seen:
                    seen.add(y)
                    parent[y] = x
                    stack.append(y)
    return parent, deleted


def unrestricted(weights: dict[tuple[str, str], float], most: int) -> dict[str, list[str]]:
    """Up to ``most`` parents of each attribute among all templates it shares entities with, heaviest edges first, without a cycle.

    Classes take no parents. An edge whose one direction would close a cycle or overfill a template takes the other.
    """
    parents: dict[str, list[str]] = {}

    def above(node: str) -> set[str]:
        seen, stack = set(), [node]
        while stack:
            for p in parents.get(stack.pop(), ()):
                if p not in seen:
                    seen.add(p)
                    stack.append(p)
        return seen

    for (a, b), _ in sorted(weights.items(), key=lambda e: (-e[1], e[0])):
        for child, parent in ((a, b), (b, a)):
            if not _is_class(child) and len(parents.get(child, ())) < most and child not in above(parent):
                parents.setdefault(child, []).append(parent)
                break
    return parents


def table_cells(parents: dict[str, list[str]], states: dict[str, int]) -> int:
    """Cells of all tables: a child's states times those of its parents."""
    return sum(states[c] * prod(states[p] for p in own) for c, own in parents.items())


def brute_force_weight(weights: dict[tuple[str, str], float]) -> float:
    """Largest weight of an edge set without cycle in which no tree holds two classes; for small inputs."""
    edges = [(w, a, b) for (a, b), w in weights.items()]
    best = 0.0
    for size in range(len(edges) + 1):
        for chosen in combinations(edges, size):
            nodes = {n for _, a, b in chosen for n in (a, b)}
            parts = _components(nodes, list(chosen))
            if len(chosen) == len(nodes) - len(parts) and all(sum(map(_is_class, p)) <= 1 for p in parts):
                best = max(best, sum(e[0] for e in chosen))
    return best


def relation_parents(information: list[tuple[str, str, str, float]]) -> dict[str, tuple[str | None, str | None]]:
    """Per relation the attribute with the most information at its source and at its target; ties by name."""
    best: dict[tuple[str, str], tuple[float, str]] = {}
    for r, side, t, mi in information:
        at = (r, side)
        if at not in best or (-mi, t) < (-best[at][0], best[at][1]):
            best[at] = (mi, t)
    names = {r for r, *_ in information}
    return {r: tuple(best[(r, side)][1] if (r, side) in best else None for side in ("source", "target")) for r in sorted(names)}


def assert_acyclic(parent: dict[str, str]) -> None:
    for start in parent:
        seen, at = set(), start
        while at in parent:
            if at in seen:
                raise ValueError(f"cycle through {at}")
            seen.add(at)
            at = parent[at]
