"""Exact counts, inference and synopses against plainer ways to the same numbers."""

from __future__ import annotations

import pickle
import random
import threading
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphsel.estimate import systems as es
from graphsel.graph.build import Graph, docs_graph, entities, fold, quotes, star_graph, star_rows
from graphsel.infer import factors as fx
from graphsel.keys import QUERIES as QUERIES_OF_ALL
from graphsel.measures import experiments as ex
from graphsel.model import statistics as st
from graphsel.model.network import PARTS, facts, folded_facts, learn, learn_many, load_model, save_model
from graphsel.model.structure import assert_acyclic, spanning_forest, table_cells, unrestricted
from graphsel.query.exact import bindings, exact_count, exact_counts, to_sql
from graphsel.query.model import ClassP, RelP, StrP, query
from graphsel.runtime import materialize
from graphsel.synopsis import build as sy
from graphsel.synopsis.filters import Filters, fingerprint, load_filters
from graphsel.text.tokens import gram_bag
from tests.mini import mini_graph

BOOK, AUTHOR = ClassP("x", "Book"), ClassP("y", "Author")
WROTE = RelP("x", "written_by", "y")
QUERIES = {
    "join": query(BOOK, AUTHOR, WROTE, StrP("x", "title", "river")),
    "two parts": query(BOOK, ClassP("z", "City"), StrP("x", "title", "red")),
    "chain": query(WROTE, RelP("y", "born_in", "z"), StrP("z", "name", "stone")),
    "cycle": query(WROTE, RelP("w", "written_by", "y"), RelP("w", "written_by", "v"), RelP("x", "written_by", "v")),
    "constant": query(BOOK, RelP("x", "written_by", "a1", True)),
    "any value": query(BOOK, StrP("x", "year", None), StrP("x", "title", "red")),
    "any name": query(AUTHOR, WROTE, StrP("y", "name", None)),
    "nothing": query(BOOK, StrP("x", "title", "none"), ClassP("z", "City")),
}


@pytest.fixture(scope="module")
def graph(spark):
    return mini_graph(spark)


@pytest.mark.parametrize("name", QUERIES)
def test_counts_by_elimination(spark, graph, name):
    q = QUERIES[name]
    want = bindings(graph, q).count()
    assert exact_count(graph, q).first()["cnt"] == want
    for view, df in (("class_edges", graph.class_edges), ("rel_edges", graph.rel_edges), ("attr_edges", graph.attr_edges), ("grams", gram_bag(graph.attr_edges))):
        df.createOrReplaceTempView(view)
    assert spark.sql(to_sql(q)).first()["cnt"] == want


def test_sql_quotes_words(spark, graph):
    attrs = graph.attr_edges.union(spark.createDataFrame([("b1", "note", "it's a \\ 'b'", "exact")], graph.attr_edges.schema))
    for view, df in (("class_edges", graph.class_edges), ("grams", gram_bag(attrs))):
        df.createOrReplaceTempView(view)
    assert spark.sql(to_sql(query(BOOK, StrP("x", "note", "it's a \\ 'b'")))).first()["cnt"] == 1


def test_variables_shared_by_four(spark):
    """States of many shared variables stay apart, also where their product overflows 64 bits."""
    rnd = np.random.default_rng(3)
    for sizes in ((3, 17, 2, 5), (1 << 20,) * 5):
        names = tuple("abcde"[: len(sizes)])
        states = np.unique(np.stack([rnd.integers(0, n, 60) for n in sizes], 1), axis=0)
        f, g = (fx.Factor(names, states, rnd.random(len(states))) for _ in range(2))
        h = fx.Factor(names[1:], np.unique(states[:, 1:], axis=0), rnd.random(len(np.unique(states[:, 1:], axis=0))))
        by_tail = {tuple(s): v for s, v in zip(h.states, h.values, strict=True)}
        want = sum(a * b * by_tail[tuple(s[1:])] for s, a, b in zip(states, f.values, g.values, strict=True))
        assert fx.enumerate_total([f, g, h]) == pytest.approx(want) and fx.run([f, g, h])[0] == pytest.approx(want)


def test_any_value_counts_edges(graph):
    bag = gram_bag(graph.attr_edges)
    net = learn(graph, bag, sy.build_identity(bag))
    for e in (es.network, es.independence):
        assert e(query(BOOK, StrP("x", "title", None)), net).sel == pytest.approx(4)
        assert e(query(BOOK, StrP("x", "year", None)), net).sel == pytest.approx(3)


def test_relations_scale_by_class(spark):
    """Where an attribute at the ends of a relation belongs to other classes as well, the edges of a class are still all met, and a chain of them too."""
    rnd = random.Random(2)
    classes = [(f"d{k}", "Doc") for k in range(30)] + [(f"t{k}", "Turn") for k in range(20)]
    relations = [(f"t{k}", "reply_to", f"t{k - 1}") for k in range(1, 20)]
    attrs = [(s, "text", " ".join(rnd.choice("abcdef") for _ in range(3)), "text") for s, _ in classes]
    graph = Graph(spark.createDataFrame(classes, "s string, c string"), spark.createDataFrame(relations, "s string, r string, t string"), spark.createDataFrame(attrs, "s string, a string, v string, kind string"))
    bag = gram_bag(graph.attr_edges)
    net = learn(graph, bag, sy.build_identity(bag))
    assert net.structure.relation["reply_to"] == ("a:text", "a:text")
    x, y, z = (ClassP(v, "Turn") for v in "xyz")
    one, two = query(x, y, RelP("x", "reply_to", "y")), query(x, y, z, RelP("x", "reply_to", "y"), RelP("y", "reply_to", "z"))
    net.structure.parent.pop("a:text")
    assert es.network(one, net).sel == pytest.approx(19)
    assert es.network(two, net).sel == pytest.approx(18, rel=0.2)


def test_grid_equals_single_models(spark, graph):
    bag = gram_bag(graph.attr_edges)
    synopses = {"all": sy.build_identity(bag), "top": sy.build_topk(bag, 3), "histogram": sy.build_histogram(bag, 2)}
    grid = learn_many(graph, bag, synopses, known=facts(graph))
    for name, synopsis in synopses.items():
        alone = learn(graph, bag, synopsis)
        for part in ("n", "one", "two", "three", "elements", "counts", "bottom", "holders", "shared", "values"):
            assert getattr(grid[name], part) == pytest.approx(getattr(alone, part)) if part == "n" else getattr(grid[name], part) == getattr(alone, part), part
        assert grid[name].structure.parent == alone.structure.parent and grid[name].structure.relation == alone.structure.relation


def test_filters_are_asked(spark):
    """Kept words are found in their stratum or a lower one, a few foreign ones wrongly too, and Spark's look-up says the same."""
    rnd = random.Random(4)
    rows = [("text", f"e{k}", w, 1) for k in range(400) for w in {f"w{int(rnd.paretovariate(0.6)) % 900}" for _ in range(12)}]
    bag = spark.createDataFrame(rows, "a string, s string, gram string, tf long")
    filters = load_filters(bag, 200)
    means = {r["stratum"]: r["mean_ents"] for r in sy.sbf_strata(bag, 200).collect()}
    kept = {r["gram"]: r["mass"] for r in sy.build_sbf(bag, 200).collect()}
    words = spark.createDataFrame([("text", w) for w in [*kept, *(f"foreign{k}" for k in range(3000))]], "a string, gram string")
    found = {r["gram"]: r["stratum"] for r in sy.sbf_lookup(sy.sbf_bitmaps(bag, 200), words).collect()}
    own = filters["text"]
    assert all((own.mean(w) is None) == (s is None) and (s is None or own.mean(w) == means[s]) for w, s in found.items())
    assert all(own.mean(w) is not None and own.mean(w) <= kept[w] + 1e-9 for w in kept)
    assert sum(own.mean(w) == kept[w] for w in kept) >= 0.95 * len(kept)
    assert sum(own.mean(f"foreign{k}") is not None for k in range(3000)) <= 3000 * sy.FPP * len(means) * 3 + 5
    assert own.size_bytes() <= 1.2 * sy.size_bytes("sbf", 200) and own.size_bytes() < sum(len(w) + 8 for w in kept)
    assert fingerprint("the") == spark.sql("SELECT hex(xxhash64('the')) AS h").first()["h"]


def test_models_with_filters(spark, graph, tmp_path):
    """Estimates go through the filters; a word that a filter wrongly knows is not evidence."""
    bag = gram_bag(graph.attr_edges)
    net = learn(graph, bag, sy.build_sbf(bag, 50, mode="print"))
    net.filters, net.elements = load_filters(bag, 50), {}
    exact = learn(graph, bag, sy.build_identity(bag))
    q = query(BOOK, AUTHOR, WROTE, StrP("x", "title", "river"), StrP("y", "name", "mara"))
    assert es.network(q, net).sel == pytest.approx(es.network(q, exact).sel)
    save_model(spark, net, str(tmp_path / "m"))
    assert es.network(q, load_model(spark, str(tmp_path / "m"))).sel == pytest.approx(es.network(q, net).sel)

    class Liar(Filters):
        def mean(self, word):
            return 2.0

    net.filters = {a: Liar(f.strata) for a, f in net.filters.items()}
    odd = es.network(query(BOOK, StrP("x", "title", "zebra")), net)
    assert odd.missed == 1 and 0 < odd.sel <= 4 and es.independence(query(BOOK, StrP("x", "title", "zebra")), net).missed == 0


def test_quotes_of_any_length(spark):
    rnd = random.Random(8)
    words = ["ab", "cd", "ef", "gh", "ij", "kl"]
    texts = [" ".join(rnd.choice(words) for _ in range(rnd.randint(0, 60))) for _ in range(80)]
    passages = [" ".join(rnd.choice(words) for _ in range(n)) for n in (1, 2, 3, 3, 4, 5, 6, 7, 9)] + ["b cd e", "d e", "...", texts[5], "ab, cd"]
    got = quotes(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), spark.createDataFrame(list(enumerate(passages)), "item_id long, text string"))
    assert {tuple(r) for r in got.collect()} == {(i, j) for i, t in enumerate(texts) for j, p in enumerate(passages) if p in t}


def test_unrestricted_structures(spark):
    rnd = random.Random(6)
    names = ["c:A", "c:B", *(f"a:{k}" for k in range(7))]
    weights = {(min(a, b), max(a, b)): rnd.random() for a in names for b in names if a < b and not (a[0] == "c" and b[0] == "c")}
    forest, _ = spanning_forest(weights, "constrained")
    assert_acyclic(forest)
    states = {n: 2 + k for k, n in enumerate(names)}
    cells = table_cells({c: [p] for c, p in forest.items()}, states)
    for most in (1, 2, 3):
        parents = unrestricted(weights, most)
        order, left = [], {c: set(p) for c, p in parents.items()}
        while left:
            ready = [c for c, p in left.items() if not p & left.keys()]
            assert ready
            order += ready
            left = {c: p for c, p in left.items() if c not in ready}
        assert all(len(p) <= most and not c.startswith("c:") for c, p in parents.items())
        more = table_cells(parents, states)
        assert most == 1 or more > cells


def test_a_cold_model_forgets(graph):
    bag = gram_bag(graph.attr_edges)
    net = learn(graph, bag, sy.build_identity(bag))
    q = query(BOOK, AUTHOR, WROTE, StrP("x", "title", "river"))
    first = es.network(q, net).sel
    assert es.network(q, net).sel == first
    net.forget()
    assert not net.kept and es.network(q, net).sel == first


def test_scales_beside_a_folder():
    assert [p.rsplit("/", 1)[1] for p in ex.scales("/root/testdata/sf0.01")] == ["sf0.001", "sf0.01"]
    assert ex.scales("viewfs://store/in/sf0.01") == ["viewfs://store/in/sf0.01"]


def test_synopses_share_what_they_both_keep(spark):
    """An element that several synopses keep is encoded, paired and joined once, whatever their number."""
    graph = mini_graph(spark)
    bag = gram_bag(graph.attr_edges)
    two, all_ = sy.build_topk(bag, 2, "entities"), sy.build_identity(bag)
    rows = [df.select(F.lit(n).alias("cfg"), "a", "gram", "elem", "cnt") for n, df in (("two", two), ("all", all_), ("again", all_))]
    enc = st.encode_many(graph, bag, rows[0].union(rows[1]).union(rows[2]), ["two", "all", "again"])
    alone = st.encode_many(graph, bag, rows[1], ["all"])
    left_out = enc.where(f"x LIKE '%{st.DROPPED}'")
    assert enc.count() == alone.count() + left_out.count() and {r["g"] for r in left_out.collect()} == {1}
    assert {r["g"] for r in enc.where("t = 'a:title'").collect()} == {1, 6, 7}


def test_exact_counts_of_many_queries(spark):
    """Queries of one shape are counted together: as one by one, with hidden values, ends that nothing is known of, constants, and a cycle left over."""
    graph = mini_graph(spark)
    bag = gram_bag(graph.attr_edges)
    b, a, w = ClassP("b", "Book"), ClassP("a", "Author"), RelP("b", "written_by", "a")
    queries = [
        query(b, StrP("b", "title", "red"), name="one"), query(b, StrP("b", "title", None), StrP("b", "year", "1990"), name="value"), query(b, w, name="open end"), query(b, a, w, StrP("a", "name", "stone"), name="two"),
        query(w, RelP("a", "born_in", "c"), StrP("b", "title", "RED"), StrP("c", "name", "harbour"), name="chain"), query(b, w, RelP("b", "written_by", "z"), StrP("z", "name", "mara"), name="fork"),
        query(b, RelP("b", "written_by", "a1", True), name="constant"), query(StrP("x", "name", "nobody"), name="none"),
    ]
    cycle = query(w, RelP("b", "written_by", "a"), name="cycle")
    counts, rest = exact_counts(graph, bag, [*queries, cycle])
    assert rest == [cycle]
    assert counts == {q.name: exact_count(graph, q).first()[0] for q in queries}


def test_facts_by_sets_of_skeletons(spark):
    graph = mini_graph(spark)
    known = facts(graph)
    assert known.n == entities(graph).count()
    assert known.allowed == {(r["t1"], r["t2"]) for r in st.candidates(graph).collect()}
    assert known.relations == {"written_by": (5, 4, 3), "born_in": (3, 3, 2)}
    assert known.holders["class", "Novelist"] == 2 and known.shared["class", "Novelist", "attr", "name"] == 2 and known.shared["class", "Author", "class", "Novelist"] == 2


def _rows(df, *columns):
    return sorted(tuple(round(x, 9) if isinstance(x, float) else x for x in r) for r in df.select(*columns).collect())


def test_entities_alike_are_counted_once(spark):
    """Entities that have everything in common are one row that stands for many, and every count is as without that."""
    rnd = random.Random(9)
    classes = [(f"e{k}", "A") for k in range(60)] + [(f"e{k}", "B") for k in range(20)]
    attrs = [(f"e{k}", a, rnd.choice("xyz"), "exact") for k in range(60) for a in ("p", "q")] + [(f"e{k}", "text", rnd.choice(["a b c", "b d"]), "text") for k in range(0, 60, 5)]
    edges = [(f"e{rnd.randrange(60)}", "r", f"e{rnd.randrange(60)}") for _ in range(90)]
    graph = Graph(spark.createDataFrame(classes, "s string, c string"), spark.createDataFrame(edges, "s string, r string, t string").distinct(), spark.createDataFrame(attrs, "s string, a string, v string, kind string"))
    bag, known = gram_bag(graph.attr_edges), facts(graph)
    assert known.single == {"p", "q"} and known.alike
    names = ["two", "all"]
    every = sy.build_topk(bag, 2).select(F.lit("two").alias("cfg"), "a", "gram", "elem", "cnt").union(sy.build_identity(bag).select(F.lit("all"), "a", "gram", "elem", "cnt"))
    plain, enc = st.encode_many(graph, bag, every, names), st.encode_many(graph, bag, every, names, known.single)
    columns = ("s", "t", "x", "w", "g")
    assert _rows(enc, *columns) == _rows(plain, *columns)
    entities_ = st.gathered(enc)
    packed = st.folded(entities_)
    assert packed.count() < plain.count() and packed.agg(F.max("n")).first()[0] > 1
    assert _rows(st.scattered(entities_), *columns) == _rows(plain, *columns)
    assert _rows(st.unary(packed), "t", "x", "m", "w", "g") == _rows(st.unary(plain), "t", "x", "m", "w", "g")
    cells = ("t1", "x1", "t2", "x2", "m", "w1", "w2", "w12", "g")
    assert _rows(st.pairs(packed, sorted(known.allowed)), *cells) == _rows(st.pairs(plain, sorted(known.allowed)), *cells)
    ends = ("r", "side", "t", "x", "m", "g")
    assert _rows(st.relation_pairs(graph, packed, entities_), *ends) == _rows(st.relation_pairs(graph, plain), *ends)
    net, exact = learn(graph, bag, sy.build_identity(bag)), query(ClassP("x", "B"), StrP("x", "p", "y"))
    assert es.network(query(ClassP("x", "A"), StrP("x", "p", "y")), net).sel == pytest.approx(exact_count(graph, query(ClassP("x", "A"), StrP("x", "p", "y"))).first()[0])
    assert es.independence(exact, net).bound == 20


def test_models_are_learnt_as_far_as_they_are_read(spark, graph):
    """Baselines say the same of a model without the parts that they do not read, and missed keywords need the words alone."""
    bag = gram_bag(graph.attr_edges)
    made = {"top": sy.build_topk(bag, 3), "print": sy.build_sbf(bag, 3, mode="print")}
    by = {part: learn_many(graph, bag, made, upto=part) for part in PARTS}
    assert not by["synopsis"]["top"].two and not by["values"]["top"].two and by["forest"]["top"].two and not by["forest"]["top"].three and by["relations"]["top"].three
    for name, part in ex.READS.items():
        for q in QUERIES.values():
            assert es.ESTIMATORS[name](q, by[part]["top"]) == es.ESTIMATORS[name](q, by["relations"]["top"]), name
    for name in made:
        assert {t: set(d) for t, d in by["synopsis"][name].one.items()} == {t: {x for x in d if x != st.DROPPED} for t, d in by["values"][name].one.items() if t.startswith("a:")}


def test_times_and_missed_keywords_ask_for_no_exact_answers(spark, monkeypatch):
    """Neither reads them, and missed keywords are those that the estimates report."""
    d = "/root/testdata/sf0.001"
    want = ex.estimates(spark, d, sizes=(50,)).groupBy("graph", "synopsis").agg((F.sum("missed") / F.sum("n_preds")).alias("share"))
    monkeypatch.setattr(ex, "exact_answers", lambda *a: pytest.fail("exact answers"))
    monkeypatch.setattr(ex, "SIZES", (50,))
    got = ex.missed_keywords(spark, d).groupBy("graph", "synopsis").agg((F.sum("missed") / F.sum("n_preds")).alias("share"))
    assert _rows(got, "graph", "synopsis", "share") == _rows(want, "graph", "synopsis", "share")
    assert {r["exact"] for r in ex.estimates(spark, d, kinds=("docs",), sizes=(50,), errors=False).collect()} == {None}


def test_storage_reads_no_text_twice(spark, monkeypatch):
    """What is counted was written before, so no plan of a count looks for words or joins triples."""
    plans, plain = [], st.encode
    monkeypatch.setattr(st, "encode", lambda graph, bag, kept: plans.append([df._jdf.queryExecution().optimizedPlan().toString() for df in (bag, graph.attr_edges)]) or plain(graph, bag, kept))
    rows = QUERIES_OF_ALL["storage_same_model"](spark, "/root/testdata/sf0.001").collect()
    assert len(rows) == 3 and len({tuple(r)[1:] for r in rows}) == 1
    assert len(plans) == 3 and not any(x in p.lower() for own in plans for p in own for x in ("regexp_extract_all", "join"))


def test_both_graphs_are_prepared_at_once(spark, monkeypatch):
    """Models and exact answers of both graphs are begun together, and steps that others wait for are made once."""
    meet, made = threading.Barrier(4, timeout=30), []

    def waits(out):
        return lambda *a: (meet.wait(), out)[1]

    monkeypatch.setattr(ex, "models", waits({}))
    monkeypatch.setattr(ex, "exact_answers", waits({}))
    monkeypatch.setattr(ex, "queries_of", lambda *a: [])
    assert ex._rows(spark, "none", ex.KINDS, ("topk",), (7,), ("uniform",), 1) == []
    assert ex.together(*[lambda: ex._once(("once", "test"), lambda: made.append(time.sleep(0.2)) or 5)] * 4) == [5] * 4 and len(made) == 1


def test_longer_grams_are_counted_once(spark, monkeypatch):
    """Each bag of longer grams is counted once, and once more for the phrases; the word spaces are as by a plain count."""
    counted, plain = [], sy.gram_counts
    monkeypatch.setattr(sy, "gram_counts", lambda bag: (None if "occ" in bag.columns else counted.append(bag)) or plain(bag))
    d = "/root/testdata/sf0.001"
    edges = ex.setting(spark, d, "docs")[0].attr_edges
    rows = QUERIES_OF_ALL["longer_grams"](spark, d).collect()
    assert len(counted) == 4 and [r["n"] for r in rows] == [1, 1, 2, 2, 3, 3]
    for r in rows[::2]:
        assert (r["grams"], r["occurrences"]) == tuple(gram_bag(edges, r["n"]).agg(F.countDistinct("a", "gram"), F.sum("tf")).first())


def test_folded_graph_equals_plain(spark, tmp_path):
    """Keys missing, repeated or leading nowhere: what is learnt and counted of entities folded alike is what it is of each on its own."""
    d = "/root/testdata/sf0.001"
    for name in ("customer", "supplier", "part", "orders", "lineitem", "nation", "region", "events", "embeddings"):
        df = spark.read.parquet(f"{d}/{name}.parquet")
        if name == "customer":
            df = df.unionByName(df.where("c_custkey in (3, 4)").withColumn("c_mktsegment", F.lit("OTHER"))).withColumn("c_acctbal", F.expr("if(c_custkey = 5, null, c_acctbal)"))
        if name == "orders":
            df = df.withColumns({"o_orderkey": F.expr("if(o_orderkey % 97 = 0, null, o_orderkey)"), "o_custkey": F.expr("if(o_orderkey % 89 = 0, null, o_custkey)")})
        if name == "lineitem":
            df = df.withColumns({"l_orderkey": F.expr("if(l_partkey % 61 = 0, null, l_orderkey)"), "l_tax": F.expr("if(l_suppkey = 3, null, l_tax)")})
        df.write.parquet(f"{tmp_path}/{name}.parquet")
    graph = star_graph(spark, str(tmp_path)).map(lambda df: materialize(df, "plain"))
    folded = fold(*star_rows(spark, str(tmp_path)), materialize)
    assert folded.every.count() == entities(graph).where("s not like 'Order/%' or s is null").count() + graph.class_edges.where("c = 'Order' and s is not null").count()  # lines of orders without a row
    assert folded.kinds.count() < 0.95 * folded.every.count()
    known = facts(graph)
    assert folded_facts(folded) == known
    bag, small = gram_bag(graph.attr_edges), gram_bag(folded.graph().attr_edges)
    counts = sy.gram_counts(bag)
    synopses = {"top": sy.build_topk(counts, 20)}
    want, got = (learn_many(g, b, synopses, known=known, counts=counts) for g, b in ((graph, bag), (folded.graph(), small)))
    for name in synopses:
        assert got[name].structure.relation == want[name].structure.relation and got[name].structure.parent == want[name].structure.parent
        assert got[name].one.keys() == want[name].one.keys() and got[name].two.keys() == want[name].two.keys() and got[name].three.keys() == want[name].three.keys()
        for part in ("one", "two", "three"):
            for at, cells in getattr(want[name], part).items():
                assert getattr(got[name], part)[at] == {k: pytest.approx(v) for k, v in cells.items()}
    order, customer = ClassP("o", "Order"), RelP("o", "placed_by", "c")
    asked = [query(order, customer, StrP("c", "segment", "OTHER")), query(ClassP("l", "Line"), RelP("l", "line_of", "o"), customer, StrP("l", "quantity", "17.00")), query(order, StrP("o", "status", None)), query(ClassP("l", "Line"), RelP("l", "of_part", "Part/7", True)), query(ClassP("l", "Line"), StrP("l", "tax", "0.02"), RelP("l", "of_part", "Part/7", True))]
    asked = [type(q)(q.preds, str(k)) for k, q in enumerate(asked)]
    real = Graph(folded.graph().class_edges, folded.rel_edges, folded.graph().attr_edges)
    assert exact_counts(real, small, asked, names=folded.every) == exact_counts(graph, bag, asked)


def test_cells_fetched_by_relation_equal_those_at_once(spark, monkeypatch):
    """Relations with many cells stay where they were written until a query reads them, in files; models and estimates are the same."""
    graph = docs_graph(spark, "/root/testdata/sf0.001").map(lambda df: materialize(df, "g"))
    bag = materialize(gram_bag(graph.attr_edges), "b")
    counts = sy.gram_counts(bag)
    synopses = {"top": sy.build_topk(counts, 30), "sbf": sy.build_sbf(counts, 60, mode="print")}
    want = learn_many(graph, bag, synopses, counts=counts)
    monkeypatch.setattr("graphsel.model.network.AT_ONCE", 0)
    monkeypatch.setattr("graphsel.model.cells.LARGE", 1)
    got = learn_many(graph, bag, synopses, counts=counts)
    read = [RelP("y", "reply_to", "x"), RelP("x", "quotes", "p")]
    later = [cells.shared for cells in got["top"].three.values()]
    assert later and all(own._columns is None for own in later)  # nothing has come to the driver
    for name in synopses:
        assert want[name].three.keys() == got[name].three.keys() and want[name].size_bytes() == got[name].size_bytes()
        for rel in read:
            q = query(rel)
            assert es.network(q, got[name]).sel == pytest.approx(es.network(q, want[name]).sel) and es.network(q, got[name]).steps == es.network(q, want[name]).steps
    assert isinstance(got["top"].three["reply_to"].shared.columns()[0], np.memmap)
    assert any(own._columns is None for own in later)  # no query has asked for these
    for name in synopses:
        for part in ("two", "three"):
            for at, cells in getattr(want[name], part).items():
                assert dict(getattr(got[name], part)[at].items()) == {k: pytest.approx(v) for k, v in cells.items()}
    back = pickle.loads(pickle.dumps(got["top"]))
    assert dict(back.three["reply_to"].items()) == dict(got["top"].three["reply_to"].items())


def test_products_with_one_variable_bring_no_rows_together():
    """A table times a message of one variable, on either side, with states that only one of them has and a state twice."""
    table = fx.Factor(("a", "b"), np.array([[0, 0], [0, 2], [1, 2], [3, 1]], np.int32), np.array([1.0, 2.0, 3.0, 4.0]))
    for states in ([2, 0], [5, 2, 1], [2, 2, 0], []):
        by = fx.Factor(("b",), np.array(states, np.int64).reshape(-1, 1), np.arange(1.0, len(states) + 1))
        want = sorted((a, b, v * w) for (a, b), v in zip(table.states.tolist(), table.values, strict=True) for [c], w in zip(by.states.tolist(), by.values, strict=True) if b == c)
        for out in (table.times(by), by.times(table)):
            at = [out.names.index(x) for x in "ab"]
            assert sorted((*s, v) for s, v in zip(out.states[:, at].tolist(), out.values, strict=True)) == want
            assert dict(zip(out.keep(("b",)).states[:, 0].tolist(), out.keep(("b",)).values, strict=True)) == {b: sum(v for _, c, v in want if c == b) for _, b, _ in want}
