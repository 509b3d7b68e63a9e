"""Conjunctive graph-pattern queries of class, relation and keyword predicates, and their text form."""

from __future__ import annotations

import re
from dataclasses import dataclass


@dataclass(frozen=True)
class ClassP:
    var: str
    cls: str


@dataclass(frozen=True)
class RelP:
    """``obj`` is a variable, or a constant entity if ``const``."""

    var: str
    rel: str
    obj: str
    const: bool = False


@dataclass(frozen=True)
class StrP:
    """``word`` is a word or phrase of a text, or the value of an exact attribute; None binds any value."""

    var: str
    attr: str
    word: str | None


Predicate = ClassP | RelP | StrP


@dataclass(frozen=True)
class Query:
    preds: tuple[Predicate, ...]
    name: str = ""

    def __post_init__(self) -> None:
        for p in self.preds:
            label = p.cls if isinstance(p, ClassP) else p.rel if isinstance(p, RelP) else p.attr
            if not re.fullmatch(r"[a-z]\w*", p.var):
                raise ValueError(f"subject {p.var!r} is no variable")
            if not label or label.startswith("?"):
                raise ValueError("a predicate must be constant")

    @property
    def variables(self) -> list[str]:
        out: dict[str, None] = {}
        for p in self.preds:
            out[p.var] = None
            if isinstance(p, RelP) and not p.const:
                out[p.obj] = None
        return list(out)

    def classes(self, var: str) -> list[str]:
        return [p.cls for p in self.preds if isinstance(p, ClassP) and p.var == var]


def query(*preds: Predicate, name: str = "") -> Query:
    return Query(tuple(preds), name)


_LINE = re.compile(r"<\s*\?(\w+)\s*,\s*([\w:]+)\s*,\s*(.+?)\s*>")


def parse(text: str, name: str = "") -> Query:
    """One ``<?s, predicate, object>`` per line. The predicate ``type`` is a class; a quoted object is a keyword, one with ``?`` a
    variable (of a relation, or any value with ``attr:`` before the predicate), any other a constant entity."""
    preds: list[Predicate] = []
    for line in filter(None, map(str.strip, text.splitlines())):
        m = _LINE.fullmatch(line)
        if not m:
            raise ValueError(f"no triple pattern: {line!r}")
        s, p, o = m.groups()
        if p == "type":
            preds.append(ClassP(s, o))
        elif p.startswith("attr:"):
            preds.append(StrP(s, p[5:], None))
        elif o[0] == o[-1] == '"':
            preds.append(StrP(s, p, o[1:-1]))
        elif o.startswith("?"):
            preds.append(RelP(s, p, o[1:]))
        else:
            preds.append(RelP(s, p, o, True))
    return Query(tuple(preds), name)


def render(q: Query) -> str:
    """The text form that :func:`parse` reads."""
    lines = []
    for p in q.preds:
        if isinstance(p, ClassP):
            lines.append(f"<?{p.var}, type, {p.cls}>")
        elif isinstance(p, RelP):
            lines.append(f"<?{p.var}, {p.rel}, {p.obj if p.const else '?' + p.obj}>")
        else:
            lines.append(f"<?{p.var}, attr:{p.attr}, ?_>" if p.word is None else f'<?{p.var}, {p.attr}, "{p.word}">')
    return "\n".join(lines)


def split_phrases(q: Query, n: int = 1, text_attributes: frozenset[str] | None = None) -> Query:
    """Keywords of more than ``n`` words become several predicates on the same variable, of ``n`` words each (the last may be shorter)."""
    out: list[Predicate] = []
    for p in q.preds:
        if isinstance(p, StrP) and p.word is not None and (text_attributes is None or p.attr in text_attributes):
            words = re.findall(r"[^\W_]+", p.word.lower()) or [p.word]
            out += [StrP(p.var, p.attr, " ".join(words[k : k + n])) for k in range(0, len(words), n)]
        else:
            out.append(p)
    return Query(tuple(out), q.name)
