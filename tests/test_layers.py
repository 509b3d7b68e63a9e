"""Synopses, graph storage, baselines, maintenance and registered queries on small inputs."""

from __future__ import annotations

import pytest
from hypothesis import given
from hypothesis import strategies as hs
from pyspark.sql import functions as F

import __spark_entry__
from graphsel.estimate import tables as tb
from graphsel.graph import build as g
from graphsel.maintain import delta as mt
from graphsel.measures.error import me_value, reduction
from graphsel.model import statistics as st
from graphsel.operators import joins as jn
from graphsel.query.model import StrP
from graphsel.synopsis import build as sy
from graphsel.text.tokens import contains_phrase, gram_bag, grams
from tests.mini import mini_graph

SF = "/root/testdata/sf0.001"


@given(hs.floats(0, 1e9), hs.floats(0, 1e9))
def test_error_measure(a, b):
    assert me_value(a, b) >= 1
    assert me_value(a, b) == me_value(b, a)
    assert me_value(a, a) == 1


def test_reduction(spark):
    df = spark.createDataFrame([("independence", 13.6), ("network", 1.0)], "estimator string, me double").withColumn("k", F.lit(1))
    r = reduction(df, ["k"]).first()
    assert r["factor"] == pytest.approx(13.6) and round(r["reduction"], 3) == 0.926


def test_phrases(spark):
    df = spark.createDataFrame([("Red night, blue river",), ("",)], "v string")
    rows = df.select(grams(F.col("v"), 2).alias("g"), contains_phrase(F.col("v"), "blue river").alias("c")).collect()
    assert rows[0]["g"] == ["red", "night", "blue", "river", "red night", "night blue", "blue river"] and rows[0]["c"]
    assert rows[1]["g"] == [] and not rows[1]["c"]


def test_sbf_has_no_false_negative(spark):
    bag = gram_bag(g.docs_graph(spark, SF).attr_edges.where("a = 'title'"))
    maps = sy.sbf_bitmaps(bag, 200)
    kept = sy.build_sbf(bag, 200)
    true = {r["gram"]: r["s"] for r in sy.gram_counts(bag).join(kept.select("gram"), "gram").select("gram", sy.stratum(F.col("ents")).alias("s")).collect()}
    found = {r["gram"]: r["stratum"] for r in sy.sbf_lookup(maps, kept.select("a", "gram")).collect()}
    assert all(found[w] is not None and found[w] <= s for w, s in true.items())
    others = [("title", f"zz{k}zz") for k in range(500)]
    wrong = sy.sbf_lookup(maps, spark.createDataFrame(others, "a string, gram string")).where("stratum IS NOT NULL").count()
    assert wrong < 60


def test_sizes_and_missing_fall_with_k(spark):
    bag = gram_bag(g.docs_graph(spark, SF).attr_edges).cache()
    missed = []
    for k in (10, 50, 200):
        for kept in (sy.build_topk(bag, k), sy.build_sample(bag, k), sy.build_sbf(bag, k)):
            assert kept.groupBy("a").count().agg(F.max("count")).first()[0] <= k
        missed.append(sy.bottom(bag, sy.build_topk(bag, k)).agg(F.sum("mass")).first()[0])
    assert missed == sorted(missed, reverse=True)
    assert sy.grams_for_budget("topk", 1_000_000) > sy.grams_for_budget("topk", 100_000)
    assert sy.size_bytes("sbf", 1000) < sy.size_bytes("topk", 1000)


def test_histogram_gamma(spark):
    bag = spark.createDataFrame([("n", f"e{k}", w, 1) for k, w in enumerate(("stone", "reed", "reedville", "stone"))], "a string, s string, gram string, tf bigint")
    h = {r["gram"]: r["cnt"] for r in sy.build_histogram(bag, 2).collect()}
    assert h == {"reed": 2, "reedville": 2, "stone": 1}


def test_storage_round_trip(spark, tmp_path):
    graph = mini_graph(spark)
    back = g.graph_from_triples(g.to_triples(graph), text_attributes=("title", "name"))
    for a, b in ((graph.class_edges, back.class_edges), (graph.rel_edges, back.rel_edges), (graph.attr_edges, back.attr_edges)):
        assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))
    g.to_vertical(graph, str(tmp_path / "v"))
    assert spark.read.parquet(str(tmp_path / "v")).count() == g.to_triples(graph).count()


def test_quotes_with_short_passages(spark):
    docs = spark.createDataFrame([(1, "aa bb cc dd ee ff gg"), (2, "xx aa bb"), (3, "xaa bb cc dd ee ff")], "doc_id bigint, text string")
    passages = spark.createDataFrame([(1, "aa bb"), (2, "aa bb cc dd ee ff"), (3, "zz")], "item_id bigint, text string")
    got = {(r["doc_id"], r["item_id"]) for r in g.quotes(docs, passages).collect()}
    assert got == {(1, 1), (2, 1), (3, 1), (1, 2), (3, 2)}


def test_delta_is_rebuild(spark):
    graph = mini_graph(spark)
    bag = gram_bag(graph.attr_edges)
    kept = sy.build_identity(bag)
    adds = g.Graph(graph.class_edges.limit(0), graph.rel_edges.limit(0), spark.createDataFrame([("b4", "year", "1990", "exact")], graph.attr_edges.schema))
    dels = g.Graph(graph.class_edges.limit(0), graph.rel_edges.limit(0), graph.attr_edges.where("s = 'b1' AND a = 'title'"))
    after = mt.changed(graph, adds, dels)
    got = mt.apply_delta(st.pairs(st.encode(graph, bag, kept)), mt.pair_delta(graph, after, mt.touched(adds, dels), kept))
    want = st.pairs(st.encode(after, gram_bag(after.attr_edges), kept))

    def shape(df):
        return sorted((r["t1"], r["x1"], r["t2"], r["x2"], r["m"], round(r["w1"], 9), round(r["w2"], 9)) for r in df.collect())

    assert shape(got) == shape(want)


def test_drift():
    old = {("a:x", "c:1"): 5.0, ("a:x", "a:y"): 2.0}
    assert mt.drift(old, old) == (0.0, False)
    share, again = mt.drift(old, {("a:x", "c:2"): 5.0, ("a:x", "a:y"): 2.0})
    assert again and share > 0.5


def test_table_baselines(spark):
    graph = mini_graph(spark)
    hits = {r["c"]: r["hits"] for r in tb.table_class(graph, "name", "stone").collect()}
    assert hits["Author"] == 2 and hits["City"] == 1 and hits["Book"] == 0
    r = tb.join_synopsis(graph, "written_by", StrP("x", "title", "night"), StrP("y", "name", "stone"), 1.0).first()
    assert (r["sampled"], r["hits"], r["sel"]) == (5, 2, 2.0)


def test_jaccard_join_is_exact(spark):
    sets = spark.createDataFrame([(k, [f"w{(k * 7 + j) % 23}" for j in range(5 + k % 4)]) for k in range(60)], "id bigint, w array<string>").withColumn("w", F.array_distinct("w"))
    rows = [(r["id"], set(r["w"])) for r in sets.collect()]
    want = {(a, b) for a, x in rows for b, y in rows if a < b and len(x & y) / len(x | y) >= 0.6}
    assert {(r["a"], r["b"]) for r in jn.jaccard_join(sets, 0.6).collect()} == want


def test_small_join_checks_the_size(spark, monkeypatch):
    left, right = spark.range(10).withColumnRenamed("id", "l"), spark.range(5).withColumnRenamed("id", "r")
    assert jn.size_bound(right) <= jn.BROADCAST_BYTES
    assert jn.small_join(left, right, F.col("l") == F.col("r")).count() == 5
    monkeypatch.setattr(jn, "BROADCAST_BYTES", 1)
    assert jn.small_join(left, right, F.col("l") == F.col("r")).count() == 5


def test_entry(spark):
    row = __spark_entry__.entry(spark).first()
    assert row["me_network"] < row["me_independence"]
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


@pytest.mark.parametrize("name", ["graph_stats", "skeleton_overlap", "syn_topk_occ", "exact_c2", "join_star4", "scan_triples_source", "stream_tumbling"])
def test_queries_run(spark, name):
    assert __spark_entry__.queries()[name](spark, SF).count() > 0
