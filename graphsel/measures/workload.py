"""The workload of 100 queries: 46 on the correlated graph, 54 on the independent one, in families.

Keywords come from bands of entity frequency by the order of their hash, so small synopses miss some.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsel.query.model import ClassP, Query, RelP, StrP, query

#: The keywords of the named queries of the families.
SEVEN = ("the", "of", "and", "to", "in", "is", "that")


@dataclass(frozen=True)
class Words:
    """Grams by attribute with the entities that hold them, most frequent first; a bounded head of the vocabulary."""

    heads: dict[str, list[tuple[str, int]]]

    def pick(self, attr: str, low: float, high: float, n: int, seed: int = 42) -> list[str]:
        """``n`` grams between two shares of the head's rank, in hash order; repeated if there are fewer."""
        own = self.heads.get(attr, [("none", 0)])
        band = own[int(low * len(own)) : max(int(low * len(own)) + 1, int(high * len(own)))]
        ordered = sorted((g for g, _ in band), key=lambda g: hashlib.md5(f"{seed}:{g}".encode()).hexdigest())
        return [ordered[k % len(ordered)] for k in range(n)]


def heads(bag: DataFrame, most: int = 400) -> Words:
    """The ``most`` most frequent grams of each attribute."""
    from graphsel.synopsis.build import build_topk

    rows = build_topk(bag, most, "entities").select("a", "gram", "mass").orderBy("a", F.desc("mass"), "gram").collect()
    out: dict[str, list[tuple[str, int]]] = {}
    for r in rows:
        out.setdefault(r["a"], []).append((r["gram"], r["mass"]))
    return Words(out)


def _family(name: str, n: int, make: Callable[[int], tuple]) -> list[Query]:
    return [query(*make(k), name=f"{name}.{k + 1}") for k in range(n)]


def docs_workload(w: Words) -> list[Query]:
    top, mid, low = w.pick("text", 0, 0.1, 24), w.pick("text", 0.1, 0.5, 24), w.pick("text", 0.5, 1, 24)
    languages = ["fr", "de", "es", "en"]
    x = ClassP("x", "Document")
    turn = {v: ClassP(v, "Turn") for v in "xyz"}
    pairs = [("und", "der"), ("le", "les"), ("para", "que"), (top[0], top[1]), (top[2], mid[0]), (mid[1], mid[2]), (mid[3], low[0]), (low[1], low[2])]
    out = _family("C1", 8, lambda k: (x, StrP("x", "text", pairs[k][0]), StrP("x", "text", pairs[k][1])))
    out += _family("C2", 4, lambda k: (x, StrP("x", "lang", languages[k]), StrP("x", "text", ["les", "der", "que", mid[4]][k])) + ((StrP("x", "len_band", None),) if k == 3 else ()))
    opposed = [("der", "que"), ("les", "und"), ("para", "der"), ("the", "und")]
    out += _family("C3", 4, lambda k: (x, StrP("x", "text", opposed[k][0]), StrP("x", "text", opposed[k][1])))
    ends = [("und", "und"), ("the", "the"), (top[3], top[4]), ("les", "les"), (mid[5], top[5]), ("und", "the")]
    out += _family("C4", 6, lambda k: (turn["x"], turn["y"], RelP("y", "reply_to", "x"), StrP("x", "text", ends[k][1]), StrP("y", "text", ends[k][0])))
    out += _family("C5", 5, lambda k: (turn["x"], turn["y"], RelP("y", "reply_to", "x"), StrP("y", "role", ["assistant", "user", "assistant", "assistant", "user"][k]), StrP("x", "text", ["the", "und", top[6], mid[6], "of"][k])))
    quoted = ["the", "to", "of", "and", "in"]
    out += _family("C6", 5, lambda k: (x, RelP("x", "quotes", "p"), StrP("p", "text", quoted[k])) + ((ClassP("p", "Passage"),) if k == 4 else ()))
    judged = ["the", "und", "license", mid[7], top[7]]
    out += _family("C7", 5, lambda k: (ClassP("j", "Judgement"), x, RelP("j", "judges", "x"), StrP("j", "toxic", "1" if k < 3 else "0"), StrP("x", "text", judged[k])) + ((StrP("j", "quality", None),) if k == 4 else ()))
    out += _family("C8", 3, lambda k: (x, *(StrP("x", "text", v) for v in (SEVEN if k == 0 else top[8:15] if k == 1 else [*top[15:19], *mid[8:11]]))))
    chain = (turn["x"], turn["y"], turn["z"], RelP("z", "reply_to", "y"), RelP("y", "reply_to", "x"))
    conversation = (RelP("x", "in_conversation", "c"), ClassP("c", "Conversation"))
    out += _family("C9", 6, lambda k: chain + [(StrP("x", "text", "the"),), (StrP("x", "text", "und"), StrP("z", "text", "und")), (StrP("z", "text", top[9]),), (*conversation, StrP("x", "text", "of")), (*conversation, StrP("z", "text", "the")), (StrP("x", "text", mid[9]), StrP("z", "text", top[10]))][k])
    return out


def star_workload(w: Words) -> list[Query]:
    words = w.pick("name", 0, 0.2, 12)
    segments, types, priorities, kinds = (w.pick(a, 0, 1, 12) for a in ("segment", "ptype", "priority", "event_type"))
    part, order, customer, event, line = ClassP("x", "Part"), ClassP("o", "Order"), ClassP("c", "Customer"), ClassP("e", "Event"), ClassP("l", "Line")
    out = _family("U1", 6, lambda k: (part, StrP("x", "name", ["red", *words][k]), StrP("x", "ptype", ["PROMO", *types][k])))
    out += _family("U2", 11, lambda k: (order, customer, RelP("o", "placed_by", "c"), StrP("c", "segment", ["BUILDING", *segments][k]), StrP("o", "priority", ["1-URGENT", *priorities][k])) + ((StrP("c", "name", None),) if k == 10 else ()))
    out += _family("U3", 12, lambda k: (event, RelP("e", "by_user", "c"), StrP("e", "event_type", ["click", *kinds][k]), StrP("c", "segment", ["BUILDING", *segments][k])))
    out += _family("U4", 4, lambda k: (StrP("x", "name", ["000000001", "000000002", "customer", words[0]][k]),))
    out += _family("U5", 10, lambda k: (line, order, customer, ClassP("p", "Part"), RelP("l", "of_part", "p"), RelP("l", "line_of", "o"), RelP("o", "placed_by", "c"), StrP("p", "name", ["red", *words][k]), StrP("c", "segment", ["BUILDING", *segments][k])))
    regions = ["asia", "europe", "africa", "america", "asia", "europe", "africa"]
    out += _family("U6", 7, lambda k: (customer, ClassP("r", "Region"), *((ClassP("n", "Nation"),) if k < 5 else ()), RelP("c", "in_nation", "n"), RelP("n", "in_region", "r"), StrP("r", "name", regions[k]), StrP("c", "segment", ["BUILDING", *segments][k])))
    out += _family("U7", 4, lambda k: (line, StrP("l", "quantity", f"{17 + k}.00"), StrP("l", "returnflag", "R")) if k < 2 else (order, StrP("o", "order_year", str(1996 + k)), StrP("o", "priority", "1-URGENT"), *((StrP("o", "status", None),) if k == 3 else ())))
    return out


def query_preds(queries: list[Query]) -> list[tuple]:
    """``qid, pos, kind, s, p, o, o_is_var`` of every predicate."""
    rows = []
    for q in queries:
        for k, p in enumerate(q.preds):
            if isinstance(p, ClassP):
                rows.append((q.name, k, "class", p.var, "type", p.cls, False))
            elif isinstance(p, RelP):
                rows.append((q.name, k, "rel", p.var, p.rel, p.obj, not p.const))
            else:
                rows.append((q.name, k, "str", p.var, p.attr, p.word, p.word is None))
    return rows


def workload(bag: DataFrame, kind: str) -> list[Query]:
    return docs_workload(heads(bag)) if kind == "docs" else star_workload(heads(bag))


__all__ = ["Words", "docs_workload", "heads", "query_preds", "star_workload", "workload"]
