"""Queries of the graph, text, synopsis, statistics, structure and parameter layers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.catalog import key
from graphsel.catalog.views import TOKENS, sql
from graphsel.graph import build as g
from graphsel.model import statistics as st
from graphsel.runtime import shared_dir, table
from graphsel.synopsis import build as sy
from graphsel.text import tokens as tk

K = 100


def docs(spark: SparkSession, d: str) -> g.Graph:
    return g.docs_graph(spark, d)


def bag(spark: SparkSession, d: str, n: int = 1) -> DataFrame:
    return tk.gram_bag(docs(spark, d).attr_edges, n)


def encoded(spark: SparkSession, d: str, k: int = K) -> DataFrame:
    graph = docs(spark, d)
    b = tk.gram_bag(graph.attr_edges)
    return st.encode(graph, b, sy.build_topk(b, k, "entities"))


key("graph_class_edges", sql("docs", "SELECT s, c FROM ce"))(lambda s, d: docs(s, d).class_edges)
key("graph_rel_edges", sql("docs", "SELECT s, r, t FROM re"))(lambda s, d: docs(s, d).rel_edges)
key("graph_attr_edges", sql("docs", "SELECT s, a, v, kind FROM ae"))(lambda s, d: docs(s, d).attr_edges)
key("star_class_edges", sql("star", "SELECT s, c FROM ce"))(lambda s, d: g.star_graph(s, d).class_edges)
key("star_rel_edges", sql("star", "SELECT s, r, t FROM re"))(lambda s, d: g.star_graph(s, d).rel_edges)
key("star_attr_edges", sql("star", "SELECT s, a, v, kind FROM ae"))(lambda s, d: g.star_graph(s, d).attr_edges)


@key("graph_from_triples", sql("docs", "SELECT 'class' AS part, s, 'type' AS p, c AS o FROM ce UNION ALL SELECT 'rel', s, r, t FROM re UNION ALL SELECT DISTINCT 'attr', s, a, v FROM ae"))
def _(s, d):
    back = g.graph_from_triples(g.to_triples(docs(s, d)))
    parts = [back.class_edges.select(F.lit("class").alias("part"), "s", F.lit("type").alias("p"), F.col("c").alias("o")), back.rel_edges.select(F.lit("rel").alias("part"), "s", F.col("r").alias("p"), F.col("t").alias("o")), back.attr_edges.select(F.lit("attr").alias("part"), "s", F.col("a").alias("p"), F.col("v").alias("o"))]
    return st.union_all(parts)


@key("storage_vertical", sql("docs", "SELECT p, CAST(count(*) AS BIGINT) AS n FROM (SELECT 'type' AS p FROM ce UNION ALL SELECT r FROM re UNION ALL SELECT a FROM ae) GROUP BY p"))
def _(s, d):
    path = f"{shared_dir(s)}/vertical"
    g.to_vertical(docs(s, d), path)
    return s.read.parquet(path).groupBy(F.col("p").cast("string").alias("p")).agg(F.count("*").alias("n"))


@key("storage_class", sql("docs", "SELECT s, max(CASE WHEN a = 'role' THEN v END) AS role, max(CASE WHEN a = 'text' THEN v END) AS text, max(CASE WHEN a = 'turn_no' THEN v END) AS turn_no FROM ae WHERE s IN (SELECT s FROM ce WHERE c = 'Turn') GROUP BY s"))
def _(s, d):
    return g.to_class_tables(docs(s, d), "Turn").select("s", "role", "text", "turn_no")


key("tokens_docs", f"SELECT doc_id, CAST(len(w) AS INTEGER) AS n, array_to_string(w, ' ') AS words FROM (SELECT doc_id, {TOKENS.format('text')} AS w FROM documents)")(lambda s, d: table(s, d, "documents").select("doc_id", tk.tokens(F.col("text")).alias("w")).select("doc_id", F.size("w").alias("n"), F.array_join("w", " ").alias("words")))


def _ngram_sql(n: int) -> str:
    parts = " || ' ' || ".join(f"w[i + {k}]" for k in range(n))
    return f"SELECT gram, CAST(count(*) AS BIGINT) AS occ FROM (SELECT {parts} AS gram FROM (SELECT w, unnest(range(1, len(w) - {n - 2})) AS i FROM (SELECT {TOKENS.format('text')} AS w FROM benchmark))) GROUP BY gram"


for _n in (2, 3):
    key(f"ngrams_{_n}", _ngram_sql(_n))(lambda s, d, n=_n: table(s, d, "benchmark").select(F.explode(tk.ngrams(tk.tokens(F.col("text")), n)).alias("gram")).groupBy("gram").agg(F.count("*").alias("occ")))
key("gram_bag", sql("docs", "SELECT a, s, gram, tf FROM bag"))(bag)
key("exact_grams", sql("star", "SELECT a, v AS gram, CAST(count(*) AS BIGINT) AS n FROM ae WHERE kind = 'exact' GROUP BY a, v"))(lambda s, d: g.star_graph(s, d).attr_edges.where("kind = 'exact'").groupBy("a", F.col("v").alias("gram")).agg(F.count("*").alias("n")))
for _g in ("docs", "star"):
    key("graph_stats" if _g == "docs" else "graph_stats_star", sql(_g, "SELECT (SELECT count(*) FROM ent) AS entities, (SELECT count(*) FROM ce) + (SELECT count(*) FROM re) + (SELECT count(*) FROM ae) AS triples, (SELECT CAST(sum(tf) AS BIGINT) FROM bag) AS one_grams, (SELECT count(DISTINCT a) FROM ae) AS attributes, (SELECT count(DISTINCT r) FROM re) AS relations, (SELECT count(DISTINCT c) FROM ce) AS classes"))(lambda s, d, k=_g: g.graph_stats(docs(s, d) if k == "docs" else g.star_graph(s, d)))
for _kind in ("class", "attr", "source", "target"):
    key(f"skeleton_{_kind}", sql("docs", f"SELECT tpl, e FROM sk WHERE kind = '{_kind}'"))(lambda s, d, k=_kind: g.skeletons(docs(s, d)).where(F.col("kind") == k).select("tpl", "e"))
key("skeleton_rel", sql("docs", "SELECT r, s, t FROM re"))(lambda s, d: docs(s, d).rel_edges.select("r", "s", "t").distinct())
key("skeleton_overlap", sql("docs", "SELECT t1, t2, shared FROM ov"))(lambda s, d: g.overlaps(docs(s, d)))
key("contains_word", f"SELECT doc_id FROM documents WHERE list_contains({TOKENS.format('text')}, 'und')")(lambda s, d: table(s, d, "documents").where(tk.contains_word(F.col("text"), "und")).select("doc_id"))
key("contains_phrase", "SELECT doc_id FROM documents WHERE contains(' ' || array_to_string(" + TOKENS.format("text") + ", ' ') || ' ', ' of the ')")(lambda s, d: table(s, d, "documents").where(tk.contains_phrase(F.col("text"), "of the")).select("doc_id"))

_SYN = "SELECT a, gram, elem, cnt, mass FROM "
key("syn_sample", sql("docs", _SYN + "smp", K))(lambda s, d: sy.build_sample(bag(s, d), K))
_DRAWN = "SELECT a, gram, gram AS elem, CAST(1 AS BIGINT) AS cnt, ents AS mass FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY -ln((CAST(CAST('0x' || substr(md5('42:' || gram), 1, 12) AS BIGINT) AS DOUBLE) + 1) / 281474976710656.0) / occ, gram) AS k FROM gc) WHERE k <= {K}"
key("syn_sample_occurrences", sql("docs", _SYN + "drawn", K, drawn=_DRAWN))(lambda s, d: sy.build_sample(bag(s, d), K, over="occurrences"))
key("syn_topk_occ", sql("docs", _SYN + "topocc", K))(lambda s, d: sy.build_topk(bag(s, d), K))
key("syn_topk_ent", sql("docs", _SYN + "topent", K))(lambda s, d: sy.build_topk(bag(s, d), K, "entities"))
key("syn_identity", sql("docs", "SELECT a, gram, gram AS elem, CAST(1 AS BIGINT) AS cnt, ents AS mass FROM gc"))(lambda s, d: sy.build_identity(bag(s, d)))
_STRATA = "SELECT *, CAST(floor(ln(ents) / ln(2.0) + 1e-9) AS BIGINT) AS stratum FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY occ DESC, gram) AS k FROM gc) WHERE k <= {K}"
key("syn_sbf_strata", sql("docs", "SELECT a, stratum, CAST(count(*) AS BIGINT) AS grams, round(avg(ents), 6) AS mean_ents FROM strata GROUP BY a, stratum", 5 * K, strata=_STRATA))(lambda s, d: sy.sbf_strata(bag(s, d), 5 * K).withColumn("mean_ents", F.round("mean_ents", 6)))
key("syn_sbf_bucket", sql("docs", "SELECT a, gram, CAST(stratum AS VARCHAR) AS elem, CAST(count(*) OVER (PARTITION BY a, stratum) AS BIGINT) AS cnt, CAST(sum(ents) OVER (PARTITION BY a, stratum) AS BIGINT) AS mass FROM strata", 5 * K, strata=_STRATA))(lambda s, d: sy.build_sbf(bag(s, d), 5 * K, mode="bucket"))
key("syn_sbf_bitmaps")(lambda s, d: sy.sbf_bitmaps(bag(s, d), 5 * K).drop("bitmap"))


@key("syn_sbf_lookup")
def _(s, d):
    """The stratum that the filters give for every word of the vocabulary, kept or not."""
    b = bag(s, d)
    return sy.sbf_lookup(sy.sbf_bitmaps(b, 5 * K), sy.gram_counts(b).select("a", "gram"))


key("syn_histogram", sql("docs", "SELECT a, gram, elem, CAST(count(*) OVER (PARTITION BY a, elem) AS BIGINT) AS cnt, CAST(sum(ents) OVER (PARTITION BY a, elem) AS BIGINT) AS mass FROM (SELECT *, CAST(ntile(50) OVER (PARTITION BY a ORDER BY gram) AS VARCHAR) AS elem FROM gc)"))(lambda s, d: sy.build_histogram(bag(s, d), 50))
_TWO = "SELECT a, gram, CAST(count(*) AS BIGINT) AS occ FROM (SELECT a, w[i] || ' ' || w[i + 1] AS gram FROM (SELECT a, w, unnest(range(1, len(w))) AS i FROM tok WHERE kind = 'text')) GROUP BY a, gram"
key("syn_markov", sql("docs", "SELECT t.a, split_part(t.gram, ' ', 1) AS w1, split_part(t.gram, ' ', 2) AS w2, round(CAST(t.occ AS DOUBLE) / o.occ, 9) AS p FROM two t JOIN gct o ON t.a = o.a AND split_part(t.gram, ' ', 1) = o.gram WHERE t.occ >= 2", two=_TWO, gct="SELECT a, gram, CAST(count(*) AS BIGINT) AS occ FROM (SELECT a, unnest(w) AS gram FROM tok WHERE kind = 'text') GROUP BY a, gram"))(
    lambda s, d: sy.build_markov(tk.gram_bag(docs(s, d).attr_edges.where("kind = 'text'"), 2)).withColumn("p", F.round("p", 9))
)
key("syn_bottom", sql("docs", "SELECT g.a, CAST(count(*) AS BIGINT) AS grams, CAST(sum(g.ents) AS BIGINT) AS mass FROM gc g LEFT JOIN topocc t ON g.a = t.a AND g.gram = t.gram WHERE t.gram IS NULL GROUP BY g.a", K))(lambda s, d: sy.bottom(bag(s, d), sy.build_topk(bag(s, d), K)))


@key("syn_sizes")
def _(s, d):
    """Grams per attribute that fit a budget, by kind of synopsis."""
    rows = [(kind, mb, sy.grams_for_budget(kind, mb * 1_000_000 // 10, parents=4)) for kind in ("sample", "topk", "sbf", "histogram", "markov") for mb in (2, 4, 20, 40)]
    return s.createDataFrame(rows, "kind string, mbytes int, grams bigint")


for _side, _cut in (("prefix", "substr(g.gram, 1, k)"), ("postfix", "right(g.gram, k)")):
    _tries = f"SELECT g.a, g.gram, k, {_cut} AS known FROM (SELECT a, gram, unnest(range(3, length(gram) + 1)) AS k FROM gc WHERE a = 'title') g"
    key(f"backoff_{_side}", sql("docs", "SELECT t.a, t.gram, arg_max(t.known, t.k) AS known, arg_max(y.mass, t.k) AS mass FROM tries t JOIN topent y ON t.a = y.a AND t.known = y.gram GROUP BY t.a, t.gram", K, tries=_tries))(
        lambda s, d, side=_side: sy.backoff(sy.gram_counts(bag(s, d)).where("a = 'title'").select("a", "gram"), sy.build_topk(bag(s, d), K, "entities"), side)
    )


@key("gamma_hist", sql("docs", "SELECT x.gram AS g1, y.gram AS g2, round(1.0 / (x.cnt * y.cnt), 12) AS gamma FROM hist x JOIN hist y ON x.a = 'lang' AND y.a = 'role'", hist="SELECT a, gram, count(*) OVER (PARTITION BY a, elem) AS cnt FROM (SELECT *, ntile(2) OVER (PARTITION BY a ORDER BY gram) AS elem FROM gc)"))
def _(s, d):
    h = sy.build_histogram(bag(s, d), 2).select("a", "gram", "cnt")
    x, y = h.where("a = 'lang'").alias("x"), h.where("a = 'role'").alias("y")
    return x.crossJoin(y).select(F.col("x.gram").alias("g1"), F.col("y.gram").alias("g2"), F.round(F.lit(1.0) / (F.col("x.cnt") * F.col("y.cnt")), 12).alias("gamma"))


def _r(*cols: str) -> str:
    return ", ".join(f"round({c}, 6) AS {c}" for c in cols)


def _rounded(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 6) for c in cols})


key("templates", sql("docs", "SELECT DISTINCT tpl, CASE WHEN kind IN ('source', 'target') THEN 'rel' ELSE kind END AS kind FROM sk"))(lambda s, d: g.skeletons(docs(s, d)).select("tpl", F.when(F.col("kind").isin("source", "target"), "rel").otherwise(F.col("kind")).alias("kind")).distinct())
key("suff_unary", sql("docs", f"SELECT t, x, m, {_r('w')} FROM m1", K))(lambda s, d: _rounded(st.unary(encoded(s, d)), "w"))
for _name, _where in (("class_attr", "t2 LIKE 'c:%' AND t1 LIKE 'a:%'"), ("attr_attr", "t1 LIKE 'a:%' AND t2 LIKE 'a:%'")):
    key(f"suff_pair_{_name}", sql("docs", f"SELECT t1, x1, t2, x2, m, {_r('w1', 'w2', 'w12')} FROM m2 WHERE {_where}", K))(lambda s, d, w=_where: _rounded(st.pairs(encoded(s, d)).where(w), "w1", "w2", "w12"))
_TRIPLE = "SELECT e.r, coalesce(a.x, '⊥absent') AS x_src, coalesce(b.x, '⊥absent') AS x_tgt, CAST(count(*) AS BIGINT) AS m, sum(coalesce(a.w, 1.0)) AS w1, sum(coalesce(b.w, 1.0)) AS w2, sum(coalesce(a.w, 1.0) * coalesce(b.w, 1.0)) AS w12 FROM re e LEFT JOIN (SELECT * FROM enc WHERE t = 'a:text') a ON e.s = a.s LEFT JOIN (SELECT * FROM enc WHERE t = 'a:text') b ON e.t = b.s WHERE e.r = 'reply_to' GROUP BY 1, 2, 3"
key("suff_triple_rel", sql("docs", f"SELECT r, x_src, x_tgt, m, {_r('w1', 'w2', 'w12')} FROM m3", K, m3=_TRIPLE))(lambda s, d: _rounded(st.triples(docs(s, d), encoded(s, d), [("reply_to", "a:text", "a:text")]), "w1", "w2", "w12"))

_CELLS = "SELECT m2.t1, m2.x1, m2.t2, m2.x2, m2.m, a.m AS ma, b.m AS mb FROM m2 JOIN m1 a ON m2.t1 = a.t AND m2.x1 = a.x JOIN m1 b ON m2.t2 = b.t AND m2.x2 = b.x WHERE m2.x1 <> '⊥dropped' AND m2.x2 <> '⊥dropped'"
_N = "(SELECT CAST(n AS DOUBLE) FROM n)"
_FALSE = f"CASE WHEN t2 LIKE 'c:%' AND ma > m THEN (ma - m) / {_N} * ln(((ma - m) / {_N}) / ((ma / {_N}) * (({_N} - mb) / {_N}))) ELSE 0 END"
_LIT = f"SELECT t1, t2, sum(m / {_N} * ln((m / {_N}) / ((ma / {_N}) * (mb / {_N}))) + {_FALSE}) AS literal FROM cells GROUP BY t1, t2"
_OCC = "SELECT c.t1, c.t2, sum(c.m / z.n * ln(c.m * z.n / (l.l * r.r))) AS occurrence FROM cells c JOIN (SELECT t1, t2, CAST(sum(m) AS DOUBLE) AS n FROM cells GROUP BY 1, 2) z ON c.t1 = z.t1 AND c.t2 = z.t2 JOIN (SELECT t1, t2, x1, CAST(sum(m) AS DOUBLE) AS l FROM cells GROUP BY 1, 2, 3) l ON c.t1 = l.t1 AND c.t2 = l.t2 AND c.x1 = l.x1 JOIN (SELECT t1, t2, x2, CAST(sum(m) AS DOUBLE) AS r FROM cells GROUP BY 1, 2, 3) r ON c.t1 = r.t1 AND c.t2 = r.t2 AND c.x2 = r.x2 GROUP BY c.t1, c.t2"


def information(s: SparkSession, d: str) -> DataFrame:
    enc = encoded(s, d)
    return st.mutual_information(st.unary(enc), st.pairs(enc), g.entities(docs(s, d)).count())


for _name, _where in (("class_attr", "t2 LIKE 'c:%' AND t1 LIKE 'a:%'"), ("attr_attr", "t1 LIKE 'a:%' AND t2 LIKE 'a:%'")):
    key(f"mi_{_name}", sql("docs", f"SELECT x.t1, x.t2, round(literal, 4) AS literal, round(occurrence, 4) AS occurrence FROM lit x JOIN occ y ON x.t1 = y.t1 AND x.t2 = y.t2 WHERE {_where.replace('t1', 'x.t1').replace('t2', 'x.t2')}", K, cells=_CELLS, lit=_LIT, occ=_OCC))(
        lambda s, d, w=_where: information(s, d).where(w).select("t1", "t2", F.round("literal", 4).alias("literal"), F.round("occurrence", 4).alias("occurrence"))
    )
_ENDS = "SELECT e.r, e.side, c.t, c.x, CAST(count(*) AS BIGINT) AS m FROM (SELECT r, 'source' AS side, s AS e FROM re UNION ALL SELECT r, 'target', t FROM re) e JOIN enc c ON e.e = c.s WHERE c.t LIKE 'a:%' GROUP BY 1, 2, 3, 4"
_NN = f"({_N} * {_N})"
_RMI = f"SELECT z.r, z.side, z.t, sum(z.m / {_NN} * ln((z.m / {_NN}) / ((a.m / {_N}) * (k.e / {_NN}))) + CASE WHEN a.m * {_N} > z.m THEN (a.m / {_N} - z.m / {_NN}) * ln((a.m / {_N} - z.m / {_NN}) / ((a.m / {_N}) * (1 - k.e / {_NN}))) ELSE 0 END) AS mi FROM ends z JOIN m1 a ON z.t = a.t AND z.x = a.x JOIN (SELECT r, CAST(count(*) AS DOUBLE) AS e FROM re GROUP BY r) k ON z.r = k.r WHERE z.x <> '⊥dropped' GROUP BY 1, 2, 3"


def relation_mi(s: SparkSession, d: str) -> DataFrame:
    graph, enc = docs(s, d), encoded(s, d)
    return st.relation_information(st.unary(enc), st.relation_pairs(graph, enc), graph.rel_edges, g.entities(graph).count())


key("mi_attr_rel", sql("docs", "SELECT r, side, t, round(mi * 1e6, 3) AS micro FROM rmi", K, ends=_ENDS, rmi=_RMI))(lambda s, d: relation_mi(s, d).select("r", "side", "t", F.round(F.col("mi") * 1e6, 3).alias("micro")))
key("candidate_edges", sql("docs", "SELECT t1, t2, shared FROM ov WHERE t1 LIKE 'a:%' AND (t2 LIKE 'a:%' OR t2 LIKE 'c:%')"))(lambda s, d: st.candidates(docs(s, d)))
key("local_edges", sql("docs", "SELECT x.t1, x.t2, round(literal, 4) AS weight FROM lit x JOIN ov o ON x.t1 = o.t1 AND x.t2 = o.t2 WHERE x.t1 LIKE 'a:%'", K, cells=_CELLS, lit=_LIT))(
    lambda s, d: information(s, d).where("t1 LIKE 'a:%'").join(st.candidates(docs(s, d)), ["t1", "t2"]).select("t1", "t2", F.round("literal", 4).alias("weight"))
)


@key("rel_parents", sql("docs", "SELECT r, side, t FROM (SELECT *, row_number() OVER (PARTITION BY r, side ORDER BY mi DESC, t) AS k FROM rmi) WHERE k = 1", K, ends=_ENDS, rmi=_RMI))
def _(s, d):
    best = relation_mi(s, d).groupBy("r", "side").agg(F.max("mi").alias("best"))
    return relation_mi(s, d).join(best, ["r", "side"]).where("mi = best").groupBy("r", "side").agg(F.min("t").alias("t"))


def _cpd(parent: str, child: str):
    a, b = min(parent, child), max(parent, child)
    flip = parent == b
    side, px, cx = ("m2.x1", "x2", "x1") if flip else ("m2.x2", "x1", "x2")
    text = f"SELECT m2.{px} AS parent, m2.{cx} AS child, round(CAST(m2.m AS DOUBLE) / p.m, 9) AS p FROM m2 JOIN m1 p ON p.t = '{parent}' AND p.x = m2.{px} WHERE m2.t1 = '{a}' AND m2.t2 = '{b}'"

    def f(s, d):
        enc = encoded(s, d)
        own = st.unary(enc).where(F.col("t") == parent).select(F.col("x").alias("_x"), F.col("m").alias("_m"))
        return st.pairs(enc, [(a, b)]).join(own, F.col(px) == F.col("_x")).select(F.col(px).alias("parent"), F.col(cx).alias("child"), F.round(F.col("m") / F.col("_m"), 9).alias("p"))

    return text, f


for _name, _parent, _child in (("cpd_attr_class", "c:Document", "a:text"), ("cpd_attr_attr", "a:lang", "a:text")):
    _text, _f = _cpd(_parent, _child)
    key(_name, sql("docs", _text, K))(_f)
key("cpd_root", sql("docs", "SELECT t, x, round(CAST(m AS DOUBLE) / (SELECT n FROM n), 9) AS p FROM m1 WHERE t LIKE 'c:%' OR t = 'a:lang'", K))(
    lambda s, d: st.unary(encoded(s, d)).where("t LIKE 'c:%' OR t = 'a:lang'").crossJoin(g.entities(docs(s, d)).agg(F.count("*").alias("n"))).select("t", "x", F.round(F.col("m") / F.col("n"), 9).alias("p"))
)


@key("cpd_rel_2", sql("docs", "SELECT x_src, x_tgt, round(CAST(m3.m AS DOUBLE) / (a.m * b.m), 12) AS p FROM m3 JOIN m1 a ON a.t = 'a:text' AND a.x = x_src JOIN m1 b ON b.t = 'a:text' AND b.x = x_tgt", K, m3=_TRIPLE))
def _(s, d):
    enc = encoded(s, d)
    own = st.unary(enc).where("t = 'a:text'")
    a, b = own.select(F.col("x").alias("xa"), F.col("m").alias("ma")), own.select(F.col("x").alias("xb"), F.col("m").alias("mb"))
    return st.triples(docs(s, d), enc, [("reply_to", "a:text", "a:text")]).join(a, F.col("x_src") == F.col("xa")).join(b, F.col("x_tgt") == F.col("xb")).select("x_src", "x_tgt", F.round(F.col("m") / (F.col("ma") * F.col("mb")), 12).alias("p"))


@key("cpd_rel_1", sql("docs", f"SELECT x AS x_src, round(CAST(z.m AS DOUBLE) / (a.m * {_N}), 12) AS p FROM (SELECT x, m FROM ends WHERE r = 'reply_to' AND side = 'source' AND t = 'a:role') z JOIN m1 a USING (x) WHERE a.t = 'a:role'", K, ends=_ENDS))
def _(s, d):
    graph, enc = docs(s, d), encoded(s, d)
    own = st.unary(enc).where("t = 'a:role'").select(F.col("x").alias("xa"), F.col("m").alias("ma")).crossJoin(g.entities(graph).agg(F.count("*").alias("n")))
    return st.triples(graph, enc, [("reply_to", "a:role", None)]).join(own, F.col("x_src") == F.col("xa")).select("x_src", F.round(F.col("m") / (F.col("ma") * F.col("n")), 12).alias("p"))


key("cpd_rel_0", sql("docs", f"SELECT r, round(count(*) / {_NN}, 12) AS p FROM re GROUP BY r"))(lambda s, d: docs(s, d).rel_edges.groupBy("r").agg(F.count("*").alias("m")).crossJoin(g.entities(docs(s, d)).agg(F.count("*").cast("double").alias("n"))).select("r", F.round(F.col("m") / (F.col("n") * F.col("n")), 12).alias("p")))
key("cell_as_query", sql("docs", "SELECT CAST(count(DISTINCT x.s) AS BIGINT) AS cnt FROM bag x JOIN bag y ON x.s = y.s WHERE x.a = 'lang' AND x.gram = 'fr' AND y.a = 'text' AND y.gram = 'les'"))(
    lambda s, d: st.pairs(encoded(s, d, 1000), [("a:lang", "a:text")]).where("x1 = 'fr' AND x2 = 'les'").select(F.col("m").alias("cnt"))
)
key("hist_class", sql("docs", "SELECT c, CAST(count(*) AS BIGINT) AS n FROM ce GROUP BY c"))(lambda s, d: docs(s, d).class_edges.groupBy("c").agg(F.count("*").alias("n")))
key("hist_rel", sql("docs", "SELECT r, CAST(count(*) AS BIGINT) AS n, CAST(count(DISTINCT s) AS BIGINT) AS n_src, CAST(count(DISTINCT t) AS BIGINT) AS n_tgt FROM re GROUP BY r"))(lambda s, d: docs(s, d).rel_edges.groupBy("r").agg(F.count("*").alias("n"), F.countDistinct("s").alias("n_src"), F.countDistinct("t").alias("n_tgt")))
key("hist_attr", sql("docs", "SELECT a, CAST(count(*) AS BIGINT) AS n, CAST(count(DISTINCT s) AS BIGINT) AS n_src, CAST(count(DISTINCT v) AS BIGINT) AS n_values FROM ae GROUP BY a"))(lambda s, d: docs(s, d).attr_edges.groupBy("a").agg(F.count("*").alias("n"), F.countDistinct("s").alias("n_src"), F.countDistinct("v").alias("n_values")))
key("space_sizes", sql("docs", "SELECT a, CAST(count(*) AS BIGINT) AS grams, CAST(sum(occ) AS BIGINT) AS occurrences FROM gc GROUP BY a"))(lambda s, d: sy.gram_counts(bag(s, d)).groupBy("a").agg(F.count("*").alias("grams"), F.sum("occ").alias("occurrences")))
