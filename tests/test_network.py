from __future__ import annotations

import math
import random

import numpy as np
import pytest

from graphsel.estimate import systems as es
from graphsel.infer import factors as fx
from graphsel.infer.ground import ground, missing_split, stochastic_weights
from graphsel.model import statistics as st
from graphsel.model.network import learn, load_model, save_model
from graphsel.model.structure import assert_acyclic, brute_force_weight, relation_parents, spanning_forest
from graphsel.query.exact import exact_count
from graphsel.query.model import ClassP, RelP, StrP, parse, query, render, split_phrases
from graphsel.synopsis import build as sy
from graphsel.text.tokens import gram_bag
from tests.mini import mini_graph


@pytest.fixture(scope="module")
def mini(spark):
    graph = mini_graph(spark)
    bag = gram_bag(graph.attr_edges).cache()
    return graph, bag


@pytest.fixture(scope="module")
def net(mini):
    graph, bag = mini
    return learn(graph, bag, sy.build_identity(bag))


def test_counts(net):
    assert net.n == 9
    assert [net.unary("a:title", w)[0] for w in ("red", "river", "night", "blue", "train")] == [2, 2, 2, 1, 1]
    assert [net.unary("a:name", w)[0] for w in ("stone", "mara")] == [3, 2]


def test_structure(net):
    assert_acyclic(net.structure.parent)
    assert not any(t.startswith("c:") for t in net.structure.parent)
    assert net.structure.relation["written_by"] == ("a:title", "a:name")


def test_relation_family_is_exact(net, mini):
    q = query(StrP("x", "title", "night"), RelP("x", "written_by", "y"), StrP("y", "name", "stone"))
    assert exact_count(mini[0], q).first()[0] == 2
    assert es.independence(q, net).sel == pytest.approx(81 * 2 / 9 * 3 / 9 * 5 / 81)
    assert es.network(q, net).sel == pytest.approx(2.0)
    c = net.three["written_by"][("night", "stone")]
    assert c[0] == 2 and c[0] / (net.unary("a:title", "night")[0] * net.unary("a:name", "stone")[0]) == pytest.approx(2 / 6)


def test_single_predicates_are_exact(net, mini):
    graph, _ = mini
    for q in (query(ClassP("x", "Book")), query(StrP("x", "title", "red")), query(StrP("x", "year", "1990")), query(RelP("x", "born_in", "y"))):
        assert es.network(q, net).sel == pytest.approx(exact_count(graph, q).first()[0])


def test_bound(net):
    q = query(ClassP("x", "Book"), ClassP("y", "Author"), RelP("x", "written_by", "y"))
    assert es.upper_bound(q, net) == 12


def test_occurrence_information(mini, spark):
    graph, bag = mini
    enc = st.encode(graph, bag, sy.build_identity(bag))
    rows = st.mutual_information(st.unary(enc), st.pairs(enc), 9).collect()
    mi = {(r["t1"], r["t2"]): r["occurrence"] for r in rows}
    assert mi[("a:title", "a:year")] == pytest.approx(math.log(1.5))
    assert all(v >= -1e-12 for v in mi.values())


def test_synopses(mini):
    _, bag = mini
    top = sy.build_topk(bag.where("a = 'name'"), 2).collect()
    assert {(r["gram"], r["mass"]) for r in top} == {("stone", 3), ("mara", 2)}
    b = sy.bottom(bag.where("a = 'name'"), sy.build_topk(bag.where("a = 'name'"), 2)).first()
    assert (b["grams"], b["mass"]) == (4, 4)


def test_backoff(mini):
    graph, bag = mini
    net = learn(graph, bag, sy.build_topk(bag, 2, "entities"))
    assert es.left_backoff("stones", "name", net) == pytest.approx(3 / 9)
    assert es.left_backoff("reed", "name", net) == pytest.approx(1 / 9)
    known, missing = missing_split(query(StrP("x", "name", "stone"), StrP("x", "name", "reed")), net)
    assert known == {("x", "name"): ["stone"]} and [p.word for p in missing] == ["reed"]


def test_stochastic_weights():
    assert stochastic_weights(["mara", "stone"]) == {"mara": 0.5, "stone": 0.5}
    assert sum(stochastic_weights(["a", "b", "a"]).values()) == pytest.approx(1)


def test_keywords_on_one_variable(net, mini):
    q = query(RelP("x", "written_by", "y"), StrP("y", "name", "mara"), StrP("y", "name", "stone"))
    assert exact_count(mini[0], q).first()[0] == 3
    for own in ("mixture", "product", "min"):
        assert 0 <= es.network(q, net, own).sel <= 81


def test_hidden_values_sum_to_the_marginal(net):
    """With nothing asked of a parent, what is below it keeps its own marginal."""
    for r, (a, b) in net.structure.relation.items():
        if a and b:
            assert es.network(query(RelP("x", r, "y")), net).sel == pytest.approx(net.edges[r][0])
    for a, p in net.structure.parent.items():
        for x in list(net.one[a])[:3]:
            if a[2:] in net.elements and x in net.elements[a[2:]]:
                assert es.network(query(StrP("x", a[2:], x)), net).sel == pytest.approx(net.unary(a, x)[0]), (a, p, x)


def test_forest_example():
    w = {("a:a", "c:1"): 5.0, ("a:a", "c:2"): 3.0, ("a:a", "a:b"): 1.0}
    it, _ = spanning_forest(w)
    co, _ = spanning_forest(w, "constrained")
    assert it == {"a:a": "c:1"}
    assert co == {"a:a": "c:1", "a:b": "a:a"}


def test_constrained_forest_is_optimal():
    rnd = random.Random(4)
    for _ in range(30):
        nodes = ["a:1", "a:2", "a:3", "c:1", "c:2"]
        w = {(a, b): round(rnd.random(), 3) for i, a in enumerate(nodes) for b in nodes[i + 1 :] if a[0] == "a" and rnd.random() < 0.8}
        parent, _ = spanning_forest(w, "constrained")
        got = sum(w[(min(a, p), max(a, p))] for a, p in parent.items())
        assert got == pytest.approx(brute_force_weight(w))
        assert_acyclic(parent)


def test_relation_parents_ties():
    assert relation_parents([("r", "source", "a:z", 1.0), ("r", "source", "a:b", 1.0), ("r", "target", "a:c", 0.1)]) == {"r": ("a:b", "a:c")}


def test_junction_tree_equals_enumeration():
    rnd = np.random.default_rng(3)
    for _ in range(40):
        names = [f"v{k}" for k in range(5)]
        fs = []
        for _ in range(6):
            scope = tuple(rnd.choice(names, size=rnd.integers(1, 4), replace=False))
            cells = {tuple(s): float(rnd.random()) for s in rnd.integers(0, 3, size=(12, len(scope)))}
            fs.append(fx.Factor.of(scope, cells))
        total, marginals, _ = fx.run(fs)
        whole = fs[0]
        for f in fs[1:]:
            whole = whole.times(f)
        assert total == pytest.approx(whole.total(), rel=1e-12, abs=1e-15)
        for v, f in marginals.items():
            exact = whole.keep((v,))
            got = {tuple(s): x for s, x in zip(f.states.tolist(), f.values, strict=True)}
            for s, x in zip(exact.states.tolist(), exact.values, strict=True):
                assert got.get(tuple(s), 0.0) == pytest.approx(x, rel=1e-9, abs=1e-12)


def test_two_relations_between_the_same_variables(net):
    q = query(RelP("x", "written_by", "y"), RelP("x", "born_in", "y"), StrP("x", "title", "red"))
    g = ground(q, net, missing_split(q, net)[0])
    assert fx.run(g.factors)[0] == pytest.approx(fx.enumerate_total(g.factors), rel=1e-12)


def test_no_edges_is_independence(net):
    from dataclasses import replace

    from graphsel.model.structure import Structure

    bare = replace(net, structure=Structure({}, {r: (None, None) for r in net.edges}), three={r: {("", ""): (float(n),) * 4} for r, (n, _, _) in net.edges.items()})
    q = query(ClassP("x", "Book"), StrP("x", "title", "red"), RelP("x", "written_by", "y"), StrP("y", "name", "mara"))
    assert es.network(q, bare).sel == pytest.approx(es.independence(q, bare).sel)


def test_store_round_trip(net, spark, tmp_path):
    save_model(spark, net, str(tmp_path / "m"))
    back = load_model(spark, str(tmp_path / "m"))
    q = query(ClassP("x", "Book"), StrP("x", "title", "night"), RelP("x", "written_by", "y"), StrP("y", "name", "stone"))
    assert es.network(q, back).sel == pytest.approx(es.network(q, net).sel)
    assert back.structure.parent == net.structure.parent


def test_parser():
    text = '<?x, type, Book>\n<?x, title, "red night">\n<?x, written_by, ?y>\n<?y, born_in, c1>\n<?y, attr:name, ?n>'
    q = parse(text)
    assert q.preds == (ClassP("x", "Book"), StrP("x", "title", "red night"), RelP("x", "written_by", "y"), RelP("y", "born_in", "c1", True), StrP("y", "name", None))
    assert parse(render(q)).preds == q.preds
    assert [p.word for p in split_phrases(q).preds if isinstance(p, StrP)] == ["red", "night", None]
    with pytest.raises(ValueError):
        parse("nonsense")
    with pytest.raises(ValueError):
        query(ClassP("Book1", "Book"))


def test_exact_variants(mini):
    graph, _ = mini
    assert exact_count(graph, query(RelP("x", "born_in", "c1", True))).first()[0] == 2
    assert exact_count(graph, query(ClassP("x", "Author"), StrP("x", "name", None))).first()[0] == 3
    assert exact_count(graph, query(StrP("x", "title", "red night"))).first()[0] == 1
