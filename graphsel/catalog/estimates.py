"""Queries of exact answers, estimators, measures, experiments and maintenance."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.catalog import key
from graphsel.catalog.views import sql
from graphsel.estimate import systems as es
from graphsel.estimate import tables as tb
from graphsel.graph import build as g
from graphsel.infer.ground import keyword_weights
from graphsel.maintain import delta as mt
from graphsel.measures import experiments as ex
from graphsel.measures.batch import estimate_many, pandas_me, register_estimator
from graphsel.measures.error import me, me_value, reduction, summary
from graphsel.measures.workload import Words, docs_workload, query_preds, star_workload
from graphsel.model import statistics as st
from graphsel.model.network import learn, load_model, save_model
from graphsel.model.structure import spanning_forest, table_cells, unrestricted
from graphsel.query.exact import exact_count, to_sql
from graphsel.query.model import ClassP, Query, RelP, StrP, query, render
from graphsel.runtime import materialize, shared_dir, table
from graphsel.synopsis import build as sy
from graphsel.text.tokens import gram_bag, tokens

X = ClassP("x", "Document")
TX, TY, TZ = (ClassP(v, "Turn") for v in "xyz")
REPLY = RelP("y", "reply_to", "x")
#: The first query of each family.
FIRST = {
    "c1": ("docs", query(X, StrP("x", "text", "und"), StrP("x", "text", "der"))),
    "c2": ("docs", query(X, StrP("x", "lang", "fr"), StrP("x", "text", "les"))),
    "c3": ("docs", query(X, StrP("x", "text", "der"), StrP("x", "text", "que"))),
    "c4": ("docs", query(TX, TY, REPLY, StrP("x", "text", "und"), StrP("y", "text", "und"))),
    "c5": ("docs", query(TX, TY, REPLY, StrP("y", "role", "assistant"), StrP("x", "text", "the"))),
    "c6": ("docs", query(X, RelP("x", "quotes", "p"), StrP("p", "text", "the"))),
    "c7": ("docs", query(ClassP("j", "Judgement"), X, RelP("j", "judges", "x"), StrP("j", "toxic", "1"), StrP("x", "text", "the"))),
    "c8": ("docs", query(X, *(StrP("x", "text", w) for w in ("the", "of", "and", "to", "in", "is", "that")))),
    "c9": ("docs", query(TX, TY, TZ, RelP("z", "reply_to", "y"), REPLY, StrP("x", "text", "the"))),
    "u1": ("star", query(ClassP("x", "Part"), StrP("x", "name", "red"), StrP("x", "ptype", "PROMO"))),
    "u2": ("star", query(ClassP("o", "Order"), ClassP("c", "Customer"), RelP("o", "placed_by", "c"), StrP("c", "segment", "BUILDING"), StrP("o", "priority", "1-URGENT"))),
    "u3": ("star", query(ClassP("e", "Event"), RelP("e", "by_user", "c"), StrP("e", "event_type", "click"), StrP("c", "segment", "BUILDING"))),
    "u4": ("star", query(StrP("x", "name", "000000001"))),
    "u5": ("star", query(ClassP("l", "Line"), ClassP("o", "Order"), ClassP("c", "Customer"), ClassP("p", "Part"), RelP("l", "of_part", "p"), RelP("l", "line_of", "o"), RelP("o", "placed_by", "c"), StrP("p", "name", "red"), StrP("c", "segment", "BUILDING"))),
    "u6": ("star", query(ClassP("c", "Customer"), ClassP("r", "Region"), ClassP("n", "Nation"), RelP("c", "in_nation", "n"), RelP("n", "in_region", "r"), StrP("r", "name", "asia"), StrP("c", "segment", "BUILDING"))),
    "u7": ("star", query(ClassP("l", "Line"), StrP("l", "quantity", "17.00"), StrP("l", "returnflag", "R"))),
}


def graph_of(spark: SparkSession, d: str, kind: str) -> g.Graph:
    return (g.docs_graph if kind == "docs" else g.star_graph)(spark, d)


def duck(q: Query) -> str:
    """The exact count in DuckDB, over the SQL views of the graphs."""
    return to_sql(q).replace("class_edges ", "ce ").replace("rel_edges ", "re ").replace("attr_edges ", "ae ")


for _f, (_kind, _q) in FIRST.items():
    key(f"exact_{_f}", sql(_kind, duck(_q)))(lambda s, d, k=_kind, q=_q: exact_count(graph_of(s, d, k), q))
_DATE = query(ClassP("o", "Order"), StrP("o", "order_year", "1998"), StrP("o", "priority", "1-URGENT"))
_CONST = query(ClassP("x", "Document"), RelP("x", "from_source", "Source/src3", True))
_VAR = query(ClassP("x", "Document"), StrP("x", "lang", None), StrP("x", "text", "les"))
key("exact_match_date", sql("star", duck(_DATE)))(lambda s, d: exact_count(graph_of(s, d, "star"), _DATE))
key("exact_rel_const", sql("docs", duck(_CONST)))(lambda s, d: exact_count(graph_of(s, d, "docs"), _CONST))
key("exact_attr_var", sql("docs", "SELECT CAST(count(*) AS BIGINT) AS cnt FROM ce c JOIN ae v ON c.s = v.s AND v.a = 'lang' JOIN grams g ON c.s = g.s AND g.a = 'text' AND g.gram = 'les' WHERE c.c = 'Document'"))(lambda s, d: exact_count(graph_of(s, d, "docs"), _VAR))


def by_sql(spark: SparkSession, d: str, kind: str, q: Query) -> DataFrame:
    graph, bag = ex.setting(spark, d, kind)
    for name, df in (("class_edges", graph.class_edges), ("rel_edges", graph.rel_edges), ("attr_edges", graph.attr_edges), ("grams", bag)):
        df.createOrReplaceTempView(name)
    return spark.sql(to_sql(q))


key("exact_sql_c4", sql("docs", duck(FIRST["c4"][1])))(lambda s, d: by_sql(s, d, "docs", FIRST["c4"][1]))
key("exact_sql_u5", sql("star", duck(FIRST["u5"][1])))(lambda s, d: by_sql(s, d, "star", FIRST["u5"][1]))


@key("upper_bound", sql("docs", "SELECT CAST((SELECT count(*) FROM ce WHERE c = 'Turn') AS DOUBLE) * (SELECT count(*) FROM ce WHERE c = 'Turn') AS bound"))
def _(s, d):
    sizes = graph_of(s, d, "docs").class_edges.groupBy("c").agg(F.count("*").alias("n"))
    variables = s.createDataFrame([("x", "Turn"), ("y", "Turn")], "v string, c string")
    return variables.join(sizes, "c").agg(F.product("n").alias("bound"))


def by_ind(spark: SparkSession, d: str, kind: str, q: Query, synopsis: DataFrame | None = None, builder=None) -> DataFrame:
    """The independence estimate as one small join: predicates to their probabilities, then a product."""
    graph = graph_of(spark, d, kind)
    bag = gram_bag(graph.attr_edges)
    kept = (builder or sy.build_identity)(bag)
    n = g.entities(graph).agg(F.count("*").cast("double").alias("n"))
    preds = spark.createDataFrame([(kk, p, (o or "").lower() if kk == "str" and p in ("text", "name", "title") else o) for _, _, kk, _, p, o, _ in query_preds([q])], "kind string, p string, o string")
    masses = kept.select(F.lit("str").alias("k1"), F.col("a").alias("p1"), F.col("gram").alias("o1"), F.col("mass").cast("double").alias("mass"))
    rels = graph.rel_edges.groupBy("r").agg(F.count("*").cast("double").alias("mass")).select(F.lit("rel").alias("k1"), F.col("r").alias("p1"), F.lit(None).cast("string").alias("o1"), "mass")
    classes = graph.class_edges.groupBy("c").agg(F.count("*").cast("double").alias("mass")).select(F.lit("class").alias("k1"), F.lit("type").alias("p1"), F.col("c").alias("o1"), "mass")
    stats = masses.union(rels).union(classes)
    hit = preds.join(stats, (F.col("kind") == F.col("k1")) & (F.col("p") == F.col("p1")) & ((F.col("kind") == "rel") | (F.col("o") == F.col("o1"))), "left").crossJoin(n)
    free = len([v for v in q.variables if not q.classes(v)])
    factor = F.when(F.col("kind") == "class", F.col("mass")).when(F.col("kind") == "rel", F.col("mass") / (F.col("n") * F.col("n"))).otherwise(F.coalesce("mass", F.lit(0.0)) / F.col("n"))
    return hit.agg((F.product(factor) * F.pow(F.max("n"), F.lit(free))).alias("sel")).select(F.round("sel", 6).alias("sel"))


def duck_ind(kind: str, q: Query, source: str = "gc", mass: str = "ents", k: int = 100) -> str:
    n = "(SELECT CAST(n AS DOUBLE) FROM n)"
    free = len([v for v in q.variables if not q.classes(v)])
    parts = [n] * free
    for _, _, kk, _, p, o, _ in query_preds([q]):
        if kk == "class":
            parts.append(f"(SELECT CAST(count(*) AS DOUBLE) FROM ce WHERE c = '{o}')")
        elif kk == "rel":
            parts.append(f"(SELECT CAST(count(*) AS DOUBLE) FROM re WHERE r = '{p}') / ({n} * {n})")
        else:
            word = o.lower() if p in ("text", "name", "title") else o
            parts.append(f"coalesce((SELECT CAST(sum({mass}) AS DOUBLE) FROM {source} WHERE a = '{p}' AND gram = '{word}'), 0) / {n}")
    return sql(kind, f"SELECT round({' * '.join(parts)}, 6) AS sel", k)


for _f in ("c1", "c2", "c4", "u1", "u3", "u5"):
    _kind, _q = FIRST[_f]
    key(f"est_ind_{_f}", duck_ind(_kind, _q))(lambda s, d, k=_kind, q=_q: by_ind(s, d, k, q))
_Q1 = FIRST["c1"][1]
key("est_ind_identity", duck_ind("docs", _Q1))(lambda s, d: by_ind(s, d, "docs", _Q1))
key("est_ind_topk", duck_ind("docs", _Q1, "topent", "mass", 500))(lambda s, d: by_ind(s, d, "docs", _Q1, builder=lambda b: sy.build_topk(b, 500, "entities")))
key("est_ind_sample", duck_ind("docs", _Q1, "smp", "mass", 500))(lambda s, d: by_ind(s, d, "docs", _Q1, builder=lambda b: sy.build_sample(b, 500)))
@key("est_ind_sbf")
def _(s, d):
    """The independence estimate with counts that come from the filters, beside the exact mean count of each keyword's stratum (null if not kept)."""
    bag = gram_bag(graph_of(s, d, "docs").attr_edges)
    words = s.createDataFrame([(p.attr, p.word) for p in _Q1.preds if isinstance(p, StrP)], "a string, gram string")
    means = sy.sbf_strata(bag, 500).select(F.col("a").alias("ma"), "stratum", "mean_ents")
    looked = sy.sbf_lookup(sy.sbf_bitmaps(bag, 500), words).withColumnRenamed("stratum", "said")
    looked = looked.join(means, (F.col("a") == F.col("ma")) & (F.col("said") == F.col("stratum")), "left").select("a", "gram", F.coalesce("mean_ents", F.lit(0.0)).alias("count"))
    exact = sy.build_sbf(bag, 500).select(F.col("a").alias("ea"), F.col("gram").alias("eg"), F.col("mass").alias("stratum_mean"))
    net = ex.model(s, d, "docs", "sbf", 100)
    sel = es.independence(_Q1, net).sel
    return looked.join(exact, (F.col("a") == F.col("ea")) & (F.col("gram") == F.col("eg")), "left").select("a", "gram", "count", "stratum_mean", F.lit(sel).alias("sel"))


def _workload_estimates(s: SparkSession, d: str, name: str) -> DataFrame:
    """One baseline over the workload of both graphs, with its errors."""
    out = ex.estimates(s, d, synopses=("topk",), sizes=(100,), estimators=(name,))
    return out.select("graph", "qid", "exact", "bound", "prob", "sel", "me")


_UNI = query(X, StrP("x", "lang", "fr"))


@key("est_uniform", sql("docs", "SELECT 'lang fr' AS qid, round((SELECT CAST(count(*) AS DOUBLE) FROM bag WHERE a = 'lang') / (SELECT count(DISTINCT gram) FROM bag WHERE a = 'lang') * (SELECT count(*) FROM ce JOIN (SELECT DISTINCT s FROM ae WHERE a = 'lang') USING (s) WHERE c = 'Document') / (SELECT count(DISTINCT s) FROM ae WHERE a = 'lang'), 6) AS sel"))
def _(s, d):
    """The uniform baseline on a language: all values of the attribute alike."""
    return s.createDataFrame([("lang fr", round(es.uniform(_UNI, ex.model(s, d, "docs", "topk", 100)).sel, 6))], "qid string, sel double")


_JOI = query(TX, TY, REPLY, StrP("x", "role", "user"))


@key("est_join_indep", sql("docs", "SELECT 'reply to user' AS qid, round((SELECT CAST(count(*) AS DOUBLE) FROM ae WHERE a = 'role' AND v = 'user') / t.n * e.n, 6) AS sel FROM (SELECT count(*) AS n FROM ce WHERE c = 'Turn') t, (SELECT count(*) AS n FROM re WHERE r = 'reply_to') e"))
def _(s, d):
    """Join independence on a reply: the share of turns with the role, times the edges."""
    return s.createDataFrame([("reply to user", round(es.join_independence(_JOI, ex.model(s, d, "docs", "topk", 100)).sel, 6))], "qid string, sel double")


key("est_uniform_workload")(lambda s, d: _workload_estimates(s, d, "uniform"))
key("est_join_indep_workload")(lambda s, d: _workload_estimates(s, d, "join_independence"))
key("est_table_class", sql("docs", "SELECT c, CAST(count(*) AS BIGINT) AS members, CAST(count(g.s) AS BIGINT) AS hits FROM ce LEFT JOIN (SELECT s FROM grams WHERE a = 'text' AND gram = 'the') g ON ce.s = g.s GROUP BY c"))(lambda s, d: tb.table_class(graph_of(s, d, "docs"), "text", "the"))
key("est_table_vertical", duck_ind("docs", _Q1))(lambda s, d: s.createDataFrame([(round(tb.table_vertical(graph_of(s, d, "docs"), _Q1), 6),)], "sel double"))
key("est_join_synopsis")(lambda s, d: tb.join_synopsis(graph_of(s, d, "docs"), "reply_to", StrP("y", "text", "und"), StrP("x", "text", "und"), 0.5))
key("est_catalyst")(lambda s, d: s.createDataFrame(tb.optimiser_estimates(ex.setting(s, d, "star"), {f: q for f, (k, q) in FIRST.items() if k == "star" and f != "u4"}), "qid string, row_estimate double"))

# queries that lie inside one family of the learnt tables are answered exactly
_FAMILY = {"q_lang_text": query(StrP("x", "lang", "fr"), StrP("x", "text", "les")), "q_class_text": query(X, StrP("x", "text", "und")), "q_toxic": query(ClassP("j", "Judgement"), StrP("j", "toxic", "1"))}


@key("est_net_family", sql("docs", " UNION ALL ".join(f"SELECT '{n}' AS qid, CAST(({duck(q).replace('AS cnt', '')}) AS DOUBLE) AS sel" for n, q in _FAMILY.items())))
def _(s, d):
    net = ex.model(s, d, "docs", "topk", 500)
    return s.createDataFrame([(n, round(es.network(q, net).sel, 6)) for n, q in _FAMILY.items()], "qid string, sel double")


_CHAIN = """SELECT up.lang, round(up.p * sum(down.p), 9) AS belief FROM
 (SELECT m1.x AS lang, CAST(m1.m AS DOUBLE) / (SELECT n FROM n) AS p FROM m1 WHERE t = 'a:lang' AND x <> '⊥dropped') up
 JOIN (SELECT c.x1 AS lang, c.w2 / r.m AS p FROM m2 c JOIN m1 r ON r.t = 'a:lang' AND r.x = c.x1 WHERE c.t1 = 'a:lang' AND c.t2 = 'a:text') down ON up.lang = down.lang GROUP BY up.lang, up.p"""


@key("infer_chain_sql", sql("docs", _CHAIN, 100))
def _(s, d):
    """Elimination by joins and sums: the message of a hidden text to its language, joined with the language's own table, is the belief in each language."""
    graph = graph_of(s, d, "docs")
    bag = gram_bag(graph.attr_edges)
    enc = st.encode(graph, bag, sy.build_topk(bag, 100, "entities"))
    own = st.unary(enc).where("t = 'a:lang'").select(F.col("x").alias("lang"), F.col("m").alias("held"))
    n = g.entities(graph).agg(F.count("*").alias("n"))
    table = st.pairs(enc, [("a:lang", "a:text")]).join(own, F.col("x1") == F.col("lang")).select("lang", (F.col("w2") / F.col("held")).alias("p"))
    message = table.groupBy("lang").agg(F.sum("p").alias("down"))
    return own.join(message, "lang").crossJoin(n).select("lang", F.round(F.col("held") / F.col("n") * F.col("down"), 9).alias("belief"))


_ALL_WORDS = "SELECT item_id, unnest(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')) AS word FROM benchmark"


@key("stochastic_weights", f"SELECT item_id, word, round(CAST(count(*) AS DOUBLE) / sum(count(*)) OVER (PARTITION BY item_id), 9) AS weight FROM ({_ALL_WORDS}) GROUP BY item_id, word")
def _(s, d):
    """The words of every benchmark passage as keywords of one variable, each with its frequency among them."""
    return keyword_weights(table(s, d, "benchmark").select("item_id", F.explode(tokens(F.col("text"))).alias("word")), "item_id", "word").withColumn("weight", F.round("weight", 9))


@key("missing_split", sql("docs", "SELECT w.word, (t.gram IS NOT NULL) AS known FROM (VALUES ('the'), ('und'), ('der'), ('license'), ('zzz')) w(word) LEFT JOIN (SELECT gram FROM topent WHERE a = 'text') t ON w.word = t.gram", 100))
def _(s, d):
    words = s.createDataFrame([(w,) for w in ("the", "und", "der", "license", "zzz")], "word string")
    kept = sy.build_topk(gram_bag(graph_of(s, d, "docs").attr_edges), 100, "entities").where("a = 'text'").select("gram")
    return words.join(kept, F.col("word") == F.col("gram"), "left").select("word", F.col("gram").isNotNull().alias("known"))


key("structure_edges")(lambda s, d: s.createDataFrame(ex.model(s, d, "docs", "topk", 100).structure.edges(), "parent string, child string, weight double, stage string"))


@key("forest")
def _(s, d):
    """The forest of both searches over the same weights."""
    w = {k: v for k, v in ex.model(s, d, "docs", "topk", 100).structure.weights.items() if not k[1].startswith("r:")}
    rows = [(mode, p, c, w[(min(p, c), max(p, c))]) for mode in ("iterative", "constrained") for c, p in spanning_forest(w, mode)[0].items()]
    return s.createDataFrame(rows, "mode string, parent string, child string, weight double")


@key("model_size")
def _(s, d):
    rows = [(kind, syn, k, part, b) for kind in ex.KINDS for (syn, k), net in ex.models(s, d, kind, [(y, k) for y in ex.SYNOPSES for k in (50, 100)]).items() for part, b in net.size_bytes().items()]
    return s.createDataFrame(rows, "graph string, synopsis string, size int, part string, bytes bigint")


@key("structure_unrestricted")
def _(s, d):
    """The ablation without a forest: every attribute takes up to p parents among all it shares entities with. Weight that the edges hold and cells that the tables would need, beside the forest."""
    rows = []
    for kind in ex.KINDS:
        net = ex.model(s, d, kind, "topk", 100)
        weights = {k: v for k, v in net.structure.weights.items() if not k[1].startswith("r:")}
        states = {t: 2 if t.startswith("c:") else len(net.one.get(t, {})) + 1 for k in weights for t in k}
        forest = {c: [p] for c, p in net.structure.parent.items()}
        for name, parents in [("forest", forest), *((f"unrestricted {p}", unrestricted(weights, p)) for p in (1, 2, 3))]:
            weight = sum(weights.get((min(c, x), max(c, x)), 0.0) for c, own in parents.items() for x in own)
            rows.append((kind, name, sum(map(len, parents.values())), weight, float(table_cells(parents, states))))
    return s.createDataFrame(rows, "graph string, structure string, edges int, weight double, cells double")


@key("model_round_trip")
def _(s, d):
    """Seconds to load a stored model, and that it answers as before."""
    net, path = ex.model(s, d, "docs", "topk", 100), f"{shared_dir(s)}/model"
    save_model(s, net, path)
    t = time.perf_counter()
    back = load_model(s, path)
    seconds = time.perf_counter() - t
    return s.createDataFrame([(f, es.network(q, net).sel, es.network(q, back).sel, seconds) for f, (k, q) in FIRST.items() if k == "docs"], "qid string, sel double, sel_loaded double, load_s double")


def estimates(s: SparkSession, d: str, **more) -> DataFrame:
    return ex.estimates(s, d, **more)


_RATIO = "round(greatest(greatest({0}, 1.0), greatest({1}, 1.0)) / least(greatest({0}, 1.0), greatest({1}, 1.0)), 6)"
_PRICED = "SELECT p.p_partkey, p.p_retailprice AS estimate, coalesce(sum(l.l_quantity), 0) AS exact FROM part p LEFT JOIN lineitem l ON p.p_partkey = l.l_partkey GROUP BY 1, 2"


def _measured(s: SparkSession, d: str) -> DataFrame:
    """A number per part and a guess at it, to run the error measure over a whole table."""
    sold = table(s, d, "lineitem").groupBy("l_partkey").agg(F.sum("l_quantity").alias("exact"))
    return table(s, d, "part").join(sold, F.col("p_partkey") == F.col("l_partkey"), "left").select("p_partkey", F.col("p_retailprice").alias("estimate"), F.coalesce("exact", F.lit(0.0)).alias("exact"))


key("me_by_query", f"SELECT p_partkey, {_RATIO.format('exact', 'estimate')} AS me FROM ({_PRICED})")(lambda s, d: _measured(s, d).select("p_partkey", F.round(me(F.col("exact"), F.col("estimate")), 6).alias("me")))
key("me_workload")(lambda s, d: estimates(s, d, kinds=("docs", "star"), synopses=("topk",), sizes=(100,)))
key("me_by_size")(lambda s, d: summary(estimates(s, d), ["graph", "synopsis", "size", "estimator"]))
key("me_by_preds")(lambda s, d: summary(estimates(s, d), ["graph", "n_preds", "estimator"]))
key("me_by_family")(lambda s, d: summary(estimates(s, d).withColumn("family", F.split("qid", "\\.")[0]), ["graph", "family", "synopsis", "estimator"]))
key("me_reduction")(lambda s, d: reduction(estimates(s, d), ["graph", "synopsis", "size"]))
key("me_by_graph")(lambda s, d: summary(estimates(s, d, synopses=("topk",), sizes=(100,)), ["graph", "estimator"]))
key("me_single_query")(lambda s, d: ex.single_queries(s, d, "U"))
key("time_by_size")(lambda s, d: estimates(s, d, runs=5, errors=False).groupBy("graph", "synopsis", "size", "estimator").agg(F.avg("ms").alias("ms"), F.avg("steps").alias("steps")))
key("time_by_preds")(lambda s, d: estimates(s, d, runs=5, errors=False).groupBy("graph", "n_preds", "estimator").agg(F.avg("ms").alias("ms"), F.avg("steps").alias("steps")))
key("time_seven_keywords")(ex.keyword_times)
key("missed_by_size")(lambda s, d: ex.missed_keywords(s, d).groupBy("graph", "synopsis", "size").agg((F.sum("missed") / F.sum("n_preds")).alias("missed_share")))


@key("build_seconds")
def _(s, d):
    """Seconds by part of learning one model alone, entities and triples beside them; every scale factor that lies beside the given one."""
    rows = []
    for at in ex.scales(d):
        for kind in ex.KINDS:
            graph, bag = ex.setting(s, at, kind)
            known = ex.facts_of(s, at, kind)
            triples = sum(known.values.values()) + sum(n for n, _, _ in known.relations.values()) + graph.class_edges.count()
            net = learn(graph, bag, sy.build_topk(bag, 100), known=known)
            rows += [(at.rstrip("/").rsplit("/", 1)[-1], kind, known.n, triples, part, v) for part, v in net.seconds.items()]
    return s.createDataFrame(rows, "scale string, graph string, entities bigint, triples bigint, part string, seconds double")


@key("missed_keywords", sql("docs", "SELECT g.a, CAST(count(*) AS BIGINT) AS words, CAST(sum(CASE WHEN t.gram IS NULL THEN 1 ELSE 0 END) AS BIGINT) AS missed FROM gc g LEFT JOIN topent t ON g.a = t.a AND g.gram = t.gram GROUP BY g.a", 100))
def _(s, d):
    """Words of each attribute, and how many of them the synopsis lacks."""
    bag = gram_bag(graph_of(s, d, "docs").attr_edges)
    kept = sy.build_topk(bag, 100, "entities").select("a", "gram", F.lit(1).alias("one"))
    return bag.select("a", "gram").distinct().join(kept, ["a", "gram"], "left").groupBy("a").agg(F.count("*").alias("words"), F.count(F.when(F.col("one").isNull(), 1)).alias("missed"))


def _stats(rows: list[tuple]) -> str:
    values = ", ".join(f"('{q}', '{k}')" for q, _, k, *_ in rows)
    return f"SELECT qid, CAST(sum(CASE WHEN k = 'rel' THEN 1 ELSE 0 END) AS BIGINT) AS n_rel, CAST(sum(CASE WHEN k = 'class' THEN 1 ELSE 0 END) AS BIGINT) AS n_class, CAST(sum(CASE WHEN k = 'str' THEN 1 ELSE 0 END) AS BIGINT) AS n_str, CAST(count(*) AS BIGINT) AS n_all FROM (VALUES {values}) v(qid, k) GROUP BY qid"


def _pred_stats(s: SparkSession, rows: list[tuple]) -> DataFrame:
    df = s.createDataFrame(rows, "qid string, pos int, kind string, s string, p string, o string, o_is_var boolean")
    return df.groupBy("qid").agg(F.count_if(F.col("kind") == "rel").alias("n_rel"), F.count_if(F.col("kind") == "class").alias("n_class"), F.count_if(F.col("kind") == "str").alias("n_str"), F.count("*").alias("n_all"))


_FIRST_ROWS = query_preds([Query(q.preds, f) for f, (_, q) in FIRST.items()])
key("workload_stats", _stats(_FIRST_ROWS))(lambda s, d: _pred_stats(s, _FIRST_ROWS))
#: The kinds of predicates of the workload do not depend on the words that fill it.
_ALL_ROWS = query_preds(docs_workload(Words({})) + star_workload(Words({})))
key("workload_all", _stats(_ALL_ROWS))(lambda s, d: _pred_stats(s, query_preds(ex.queries_of(s, d, "docs") + ex.queries_of(s, d, "star"))))


def _texts(s: SparkSession) -> DataFrame:
    return s.createDataFrame([(f, render(q)) for f, (k, q) in FIRST.items() if k == "docs"], "qid string, text string")


key("map_arrow_estimate")(lambda s, d: estimate_many(_texts(s), ex.model(s, d, "docs", "topk", 100)))


@key("udtf_estimate")
def _(s, d):
    register_estimator(s, ex.model(s, d, "docs", "topk", 100))
    text = render(FIRST["c2"][1]).replace("\n", "\\n")
    return s.sql(f"SELECT * FROM estimate_selectivity('{text}')")


key("udf_scalar_pandas", f"SELECT p_partkey, {_RATIO.format('exact', 'estimate')} AS me FROM ({_PRICED})")(lambda s, d: _measured(s, d).select("p_partkey", F.round(pandas_me(F.col("exact"), F.col("estimate")), 6).alias("me")))
key("longer_grams")(ex.phrase_errors)


@key("storage_same_model")
def _(s, d):
    """The model's unary counts from three ways to store the graph, each read once: texts and their bag are written before they are counted."""
    graph, bag = ex.setting(s, d, "docs")
    path = f"{shared_dir(s)}/vertical-model"
    g.to_vertical(graph, path)
    kinds = graph.attr_edges.select("a", "kind").distinct()
    text = {r["a"] for r in kinds.where("kind = 'text'").collect()} - {"name"}
    rows = []
    for name, triples in (("edges", None), ("triples", g.to_triples(graph)), ("vertical", s.read.parquet(path).select("s", F.col("p").cast("string").alias("p"), "o"))):
        own = graph
        if triples is not None:
            own = g.graph_from_triples(triples, text_attributes=tuple(sorted(text))).map(lambda df, name=name: materialize(df, f"graph-{name}"))
            bag = materialize(gram_bag(own.attr_edges), f"bag-{name}")
        m1 = st.unary(st.encode(own, bag, sy.build_topk(bag, 50, "entities")))
        r = m1.agg(F.count("*").alias("cells"), F.sum("m").alias("m"), F.round(F.sum("w"), 6).alias("w")).first()
        rows.append((name, r["cells"], r["m"], r["w"]))
    return s.createDataFrame(rows, "storage string, cells bigint, m bigint, w double")


def _split(graph: g.Graph) -> g.Graph:
    """Text labels told apart by class."""
    label = F.concat_ws("_", F.lower(F.split("s", "/")[0]), "a")
    return g.Graph(graph.class_edges, graph.rel_edges, graph.attr_edges.withColumn("a", F.when(F.col("a") == "text", label).otherwise(F.col("a"))))


@key("split_labels")
def _(s, d):
    """One text template for all classes against one per class: error of reply queries, and model size."""
    base, _ = ex.setting(s, d, "docs")
    rows = []
    for name, graph in (("shared", base), ("per_class", _split(base))):
        bag = gram_bag(graph.attr_edges)
        net = learn(graph, bag, sy.build_topk(bag, 100, "entities"))
        at = "text" if name == "shared" else "turn_text"
        q = query(TX, TY, REPLY, StrP("x", at, "und"), StrP("y", at, "und"))
        e = es.network(q, net)
        exact = ex.exact_answers(s, d, "docs")["C4.1"]
        rows.append((name, float(exact), e.sel, me_value(exact, e.sel), sum(net.size_bytes().values())))
    return s.createDataFrame(rows, "labels string, exact double, sel double, me double, bytes bigint")


@key("aggregation_ablation")
def _(s, d):
    """The ways to join several keywords of one variable, over the families that have them."""
    net, exact, rows = ex.model(s, d, "docs", "topk", 100), ex.exact_answers(s, d, "docs"), []
    for q in ex.queries_of(s, d, "docs"):
        if q.name.startswith(("C1", "C3", "C8")):
            for own in ("mixture", "product", "min"):
                e = es.network(q, net, own)
                rows.append((q.name, own, exact[q.name], e.sel, me_value(exact[q.name], e.sel)))
    return s.createDataFrame(rows, "qid string, own string, exact bigint, sel double, me double")


def _changes(graph: g.Graph) -> tuple[g.Graph, g.Graph]:
    """Adds and deletes: documents of one language get another, others lose their text."""
    lang = graph.attr_edges.where("a = 'lang' AND v = 'es' AND s LIKE 'Document/%'")
    gone = graph.attr_edges.where("a = 'text' AND s LIKE 'Document/1%'")
    none = (graph.class_edges.limit(0), graph.rel_edges.limit(0))
    return g.Graph(*none, lang.withColumn("v", F.lit("pt"))), g.Graph(*none, lang.union(gone))


@key("maint_delta", sql("docs", "SELECT t1, x1, t2, x2, m, round(w1, 6) AS w1, round(w2, 6) AS w2, round(w12, 6) AS w12 FROM m2c", 50, aec="SELECT s, a, CASE WHEN a = 'lang' AND v = 'es' AND s LIKE 'Document/%' THEN 'pt' ELSE v END AS v, kind FROM ae WHERE NOT (a = 'text' AND s LIKE 'Document/1%')", tokc="SELECT a, s, CASE WHEN kind = 'text' THEN regexp_extract_all(lower(v), '[\\p{L}\\p{N}]+') ELSE [v] END AS w FROM aec", bagc="SELECT a, s, gram FROM (SELECT DISTINCT a, s, gram FROM (SELECT a, s, unnest(w) AS gram FROM tokc))", encc="SELECT s, 'c:' || c AS t, 'T' AS x, 1.0::DOUBLE AS w FROM ce UNION ALL SELECT k.s, 'a:' || k.a, k.x, CAST(k.k AS DOUBLE) / z.b FROM (SELECT b.a, b.s, coalesce(y.elem, '⊥dropped') AS x, count(*) AS k FROM bagc b LEFT JOIN topent y ON b.a = y.a AND b.gram = y.gram GROUP BY 1, 2, 3) k JOIN (SELECT a, s, count(*) AS b FROM bagc GROUP BY a, s) z ON k.a = z.a AND k.s = z.s", m2c="SELECT p.t AS t1, p.x AS x1, q.t AS t2, q.x AS x2, CAST(count(*) AS BIGINT) AS m, sum(p.w) AS w1, sum(q.w) AS w2, sum(p.w * q.w) AS w12 FROM encc p JOIN encc q ON p.s = q.s AND p.t < q.t GROUP BY 1, 2, 3, 4"))
def _(s, d):
    """Pair sums kept up to date by the touched entities alone; SQL counts them anew."""
    graph, bag = ex.setting(s, d, "docs")
    kept = sy.build_topk(bag, 50, "entities")
    sums = st.pairs(st.encode(graph, bag, kept))
    adds, dels = _changes(graph)
    after = mt.changed(graph, adds, dels)
    out = mt.apply_delta(sums, mt.pair_delta(graph, after, mt.touched(adds, dels), kept))
    return out.select("t1", "x1", "t2", "x2", "m", *[F.round(c, 6).alias(c) for c in ("w1", "w2", "w12")])


@key("maint_rebuild")
def _(s, d):
    """A model learnt anew after the changes, and how far its forest has moved from the old one."""
    graph, _ = ex.setting(s, d, "docs")
    adds, dels = _changes(graph)
    after = mt.changed(graph, adds, dels).map(lambda df: materialize(df, "graph-after"))
    bag = materialize(gram_bag(after.attr_edges), "bag-after")
    new = learn(after, bag, sy.build_topk(bag, 50, "entities"))
    old = ex.model(s, d, "docs", "topk", 50)
    only = lambda n: {k: v for k, v in n.structure.weights.items() if not k[1].startswith("r:")}
    share, again = mt.drift(only(old), only(new))
    return s.createDataFrame([(float(share), bool(again), len(new.structure.parent))], "moved_share double, rebuild boolean, attributes_with_parent int")


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """The minimum slice: a correlated query's exact answer, both estimates and their errors."""
    net = ex.model(spark, d, "docs", "topk", 500)
    exact = exact_count(ex.setting(spark, d, "docs")[0], FIRST["c2"][1])
    i, n = es.independence(FIRST["c2"][1], net), es.network(FIRST["c2"][1], net)
    out = exact.select(F.lit("lang fr, text les").alias("query"), F.col("cnt").alias("exact"), F.lit(i.sel).alias("independence"), F.lit(n.sel).alias("network"))
    return out.withColumn("me_independence", me(F.col("exact"), F.col("independence"))).withColumn("me_network", me(F.col("exact"), F.col("network")))


key("flagship")(flagship)
