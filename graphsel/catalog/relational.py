"""Queries of the operators around the methods: scans, sinks, filters, joins, aggregates, windows, sets, functions and subqueries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsel.catalog import key
from graphsel.catalog.views import sql
from graphsel.graph import build as g
from graphsel.operators import joins as jn
from graphsel.runtime import shared_dir, table
from graphsel.sources.triples import register, write_lines
from graphsel.text.tokens import tokens

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
T = table


def q(name: str, text: str | None):
    return key(name, text)


# scans and sinks
q("scan_parquet", " UNION ALL ".join(f"SELECT '{t}' AS tbl, CAST(count(*) AS BIGINT) AS n FROM {t}" for t in TABLES))(lambda s, d: _union([T(s, d, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("tbl"), "n") for t in TABLES]))


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _back(fmt: str):
    def f(s: SparkSession, d: str) -> DataFrame:
        df, path = T(s, d, "nation"), f"{shared_dir(s)}/scan-{fmt}"
        df.write.mode("overwrite").format(fmt).save(path)
        return s.read.schema(df.schema).format(fmt).load(path)

    return f


for _fmt in ("csv", "json", "orc"):
    q(f"scan_{_fmt}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")(_back(_fmt))


@q("scan_triples_text", "SELECT 'Nation/' || n_nationkey AS s, 'in_region' AS p, 'Region/' || n_regionkey AS o FROM nation UNION ALL SELECT 'Nation/' || n_nationkey, 'name', n_name FROM nation")
def _(s, d):
    path = f"{shared_dir(s)}/triples-text"
    write_lines(_nation_triples(s, d), path)
    return s.read.text(path).select(*[F.regexp_extract("value", r"^(\S+) (\S+) (.*)$", k).alias(c) for k, c in ((1, "s"), (2, "p"), (3, "o"))])


def _nation_triples(s: SparkSession, d: str) -> DataFrame:
    n = T(s, d, "nation")
    key_ = F.concat(F.lit("Nation/"), F.col("n_nationkey").cast("string"))
    return n.select(key_.alias("s"), F.lit("in_region").alias("p"), F.concat(F.lit("Region/"), F.col("n_regionkey").cast("string")).alias("o")).union(n.select(key_, F.lit("name"), "n_name"))


@q("scan_triples_source", "SELECT 'Nation/' || n_nationkey AS s, 'name' AS p, n_name AS o FROM nation")
def _(s, d):
    path = f"{shared_dir(s)}/triples-source"
    write_lines(_nation_triples(s, d), path)
    register(s)
    return s.read.format("triples").option("path", path).load().where("p = 'name'")


def _attr(s, d):
    return g.star_graph(s, d).attr_edges.where("s LIKE 'Nation/%' OR s LIKE 'Region/%'")


_SMALL = sql("star", "SELECT s, a, v, kind FROM ae WHERE s LIKE 'Nation/%' OR s LIKE 'Region/%'")


@q("sink_partitioned", _SMALL)
def _(s, d):
    path = f"{shared_dir(s)}/sink-partitioned"
    _attr(s, d).write.mode("overwrite").partitionBy("a").parquet(path)
    return s.read.parquet(path).select("s", F.col("a").cast("string").alias("a"), "v", "kind")


@q("sink_bucketed", _SMALL)
def _(s, d):
    _attr(s, d).write.mode("overwrite").bucketBy(4, "s").sortBy("s").option("path", f"{shared_dir(s)}/sink-bucketed").saveAsTable("graphsel_bucketed")
    return s.table("graphsel_bucketed")


@q("sink_json", _SMALL)
def _(s, d):
    path = f"{shared_dir(s)}/sink-json"
    _attr(s, d).write.mode("overwrite").json(path)
    return s.read.schema("s string, a string, v string, kind string").json(path)


# filters and projections
q("filter_compound", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity < 10 AND (l_discount > 0.05 OR l_returnflag = 'R')")(lambda s, d: T(s, d, "lineitem").where((F.col("l_quantity") < 10) & ((F.col("l_discount") > 0.05) | (F.col("l_returnflag") == "R"))).select("l_orderkey", "l_linenumber"))
q("filter_in", "SELECT p_partkey FROM part WHERE p_type IN ('PROMO', 'ECONOMY')")(lambda s, d: T(s, d, "part").where(F.col("p_type").isin("PROMO", "ECONOMY")).select("p_partkey"))
q("filter_between", "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 50000")(lambda s, d: T(s, d, "orders").where(F.col("o_totalprice").between(1000, 50000)).select("o_orderkey"))
q("filter_like", "SELECT p_partkey FROM part WHERE p_name LIKE '%red%'")(lambda s, d: T(s, d, "part").where(F.col("p_name").like("%red%")).select("p_partkey"))
q("filter_rlike", "SELECT doc_id FROM documents WHERE regexp_matches(text, '[0-9]{4}')")(lambda s, d: T(s, d, "documents").where(F.col("text").rlike("[0-9]{4}")).select("doc_id"))
q("filter_null_safe", "SELECT d.doc_id FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE l.quality IS NOT DISTINCT FROM NULL")(lambda s, d: T(s, d, "documents").select("doc_id").join(T(s, d, "labels"), "doc_id", "left").where(F.col("quality").eqNullSafe(F.lit(None))).select("doc_id"))
q("filter_case", "SELECT o_orderkey, CASE WHEN o_totalprice > 100000 THEN 'high' WHEN o_totalprice > 50000 THEN 'mid' ELSE 'low' END AS band FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.when(F.col("o_totalprice") > 100000, "high").when(F.col("o_totalprice") > 50000, "mid").otherwise("low").alias("band")))
q("proj_columns", "SELECT l_orderkey, l_partkey FROM lineitem")(lambda s, d: T(s, d, "lineitem").select("l_orderkey", "l_partkey"))
q("proj_computed", "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net FROM lineitem")(lambda s, d: T(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("net")))

# joins
_LO = "SELECT l_orderkey, l_linenumber, o_orderstatus FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
for _name, _hint in (("smj", "merge"), ("shj", "shuffle_hash")):
    q(f"join_inner_{_name}", _LO)(lambda s, d, h=_hint: T(s, d, "lineitem").join(T(s, d, "orders").hint(h), F.col("l_orderkey") == F.col("o_orderkey")).select("l_orderkey", "l_linenumber", "o_orderstatus"))
q("join_broadcast", "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")(lambda s, d: jn.small_join(T(s, d, "supplier"), T(s, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name"))
for _how in ("left", "right", "full"):
    q(f"join_{_how}", f"SELECT d.doc_id AS did, l.doc_id AS lid, l.toxic FROM (SELECT * FROM documents WHERE lang = 'en') d {_how.upper()} JOIN labels l ON d.doc_id = l.doc_id")(
        lambda s, d, h=_how: T(s, d, "documents").where("lang = 'en'").select(F.col("doc_id").alias("did")).join(T(s, d, "labels").select(F.col("doc_id").alias("lid"), "toxic"), F.col("did") == F.col("lid"), h)
    )
q("join_semi", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")(lambda s, d: T(s, d, "documents").join(T(s, d, "labels"), "doc_id", "left_semi").select("doc_id"))
q("join_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(lambda s, d: T(s, d, "documents").join(T(s, d, "labels"), "doc_id", "left_anti").select("doc_id"))
q("join_cross", "SELECT n_nationkey, r_regionkey FROM nation, region")(lambda s, d: T(s, d, "nation").crossJoin(T(s, d, "region")).select("n_nationkey", "r_regionkey"))
q("join_theta", "SELECT a.p_brand, CAST(count(*) AS BIGINT) AS n FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_retailprice < b.p_retailprice GROUP BY a.p_brand")(lambda s, d: jn.dearer_pairs(T(s, d, "part")))
q("join_range", "SELECT p_partkey, band FROM part JOIN (VALUES (1, 0.0, 1000.0), (2, 1000.0, 1500.0), (3, 1500.0, 1e9)) b(band, lo, hi) ON p_retailprice >= lo AND p_retailprice < hi")(lambda s, d: jn.range_join(T(s, d, "part").select("p_partkey", "p_retailprice"), "p_retailprice", [(1, 0.0, 1000.0), (2, 1000.0, 1500.0), (3, 1500.0, 1e9)]).select("p_partkey", "band"))
q("join_asof", "SELECT p.event_id, (SELECT max(c.ts) FROM events c WHERE c.user_id = p.user_id AND c.event_type = 'click' AND c.ts <= p.ts) AS click_ts FROM events p WHERE p.event_type = 'purchase'")(lambda s, d: jn.asof(T(s, d, "events"), "purchase", "click"))
q("join_interval", "SELECT p.event_id, c.event_id AS click_id FROM events p JOIN events c ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND c.ts <= p.ts AND c.ts >= p.ts - INTERVAL 1 HOUR")(lambda s, d: jn.interval(T(s, d, "events"), "purchase", "click", 3600))
q("join_self_pairs", sql("docs", "SELECT x.gram AS w1, y.gram AS w2, CAST(count(*) AS BIGINT) AS n FROM grams x JOIN grams y ON x.a = 'title' AND y.a = 'title' AND x.s = y.s AND x.gram < y.gram GROUP BY 1, 2"))(lambda s, d: jn.word_pairs(g.docs_graph(s, d).attr_edges.where("a = 'title'")))
q("join_lateral", "SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM customer JOIN orders ON c_custkey = o_custkey) WHERE k <= 2")(lambda s, d: jn.lateral_top(T(s, d, "customer"), T(s, d, "orders"), 2))
q("join_star4", "SELECT o_orderpriority, CAST(count(*) AS BIGINT) AS n FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE p_name LIKE '%red%' AND c_mktsegment = 'BUILDING' GROUP BY o_orderpriority")(
    lambda s, d: T(s, d, "lineitem").join(T(s, d, "part").where("p_name LIKE '%red%'"), F.col("l_partkey") == F.col("p_partkey")).join(T(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(T(s, d, "customer").where("c_mktsegment = 'BUILDING'"), F.col("o_custkey") == F.col("c_custkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"))
)
_W = "SELECT DISTINCT turn_id, w FROM (SELECT conv_id * 1000 + turn AS turn_id, unnest(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')) AS w FROM conversations)"
q("simjoin_jaccard", f"WITH w AS ({_W}), z AS (SELECT turn_id, count(*) AS n FROM w GROUP BY 1), p AS (SELECT a.turn_id AS a, b.turn_id AS b, count(*) AS c FROM w a JOIN w b ON a.w = b.w AND a.turn_id < b.turn_id GROUP BY 1, 2) SELECT a, b, round(CAST(c AS DOUBLE) / (x.n + y.n - c), 6) AS jaccard FROM p JOIN z x ON a = x.turn_id JOIN z y ON b = y.turn_id WHERE CAST(c AS DOUBLE) / (x.n + y.n - c) >= 0.8")(
    lambda s, d: jn.jaccard_join(T(s, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("id"), F.array_distinct(tokens(F.col("text"))).alias("w")), 0.8)
)
q("simjoin_vectors", None)(lambda s, d: jn.nearest(T(s, d, "embeddings"), 3))

# aggregates
_LI = "lineitem"
q("agg_basic", "SELECT l_returnflag, CAST(count(*) AS BIGINT) AS n, round(sum(l_quantity), 2) AS total, round(avg(l_discount), 6) AS mean, min(l_tax) AS lo, max(l_tax) AS hi FROM lineitem GROUP BY l_returnflag")(lambda s, d: T(s, d, _LI).groupBy("l_returnflag").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("total"), F.round(F.avg("l_discount"), 6).alias("mean"), F.min("l_tax").alias("lo"), F.max("l_tax").alias("hi")))
q("agg_distinct", "SELECT o_orderstatus, CAST(count(DISTINCT o_custkey) AS BIGINT) AS customers FROM orders GROUP BY o_orderstatus")(lambda s, d: T(s, d, "orders").groupBy("o_orderstatus").agg(F.countDistinct("o_custkey").alias("customers")))
q("agg_filter", "SELECT user_id, CAST(count(*) FILTER (WHERE event_type = 'click') AS BIGINT) AS clicks FROM events GROUP BY user_id")(lambda s, d: T(s, d, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "click").alias("clicks")))
q("agg_having", "SELECT o_custkey, CAST(count(*) AS BIGINT) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 12")(lambda s, d: T(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 12"))
q("agg_stddev", "SELECT c_mktsegment, round(stddev_samp(c_acctbal), 4) AS sd, round(var_pop(c_acctbal), 2) AS var FROM customer GROUP BY c_mktsegment")(lambda s, d: T(s, d, "customer").groupBy("c_mktsegment").agg(F.round(F.stddev_samp("c_acctbal"), 4).alias("sd"), F.round(F.var_pop("c_acctbal"), 2).alias("var")))
q("agg_percentile", "SELECT c_mktsegment, round(quantile_cont(c_acctbal, 0.5), 4) AS median FROM customer GROUP BY c_mktsegment")(lambda s, d: T(s, d, "customer").groupBy("c_mktsegment").agg(F.round(F.percentile("c_acctbal", F.lit(0.5)), 4).alias("median")))
q("agg_minby", "SELECT p_brand, arg_min(p_partkey, p_retailprice * 1000000 + p_partkey) AS cheapest FROM part GROUP BY p_brand")(lambda s, d: T(s, d, "part").groupBy("p_brand").agg(F.min_by("p_partkey", F.col("p_retailprice") * 1000000 + F.col("p_partkey")).alias("cheapest")))
q("agg_collect", "SELECT user_id, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS types FROM events GROUP BY user_id")(lambda s, d: T(s, d, "events").groupBy("user_id").agg(F.array_join(F.sort_array(F.collect_set("event_type")), ",").alias("types")))
q("agg_sort_based", "SELECT user_id, max(event_type) AS last_type FROM events GROUP BY user_id")(lambda s, d: T(s, d, "events").groupBy("user_id").agg(F.max("event_type").alias("last_type")))
_OS = "o_orderstatus, o_orderpriority, CAST(count(*) AS BIGINT) AS n FROM orders GROUP BY"
q("agg_rollup", f"SELECT {_OS} ROLLUP (o_orderstatus, o_orderpriority)")(lambda s, d: T(s, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
q("agg_cube", f"SELECT {_OS} CUBE (o_orderstatus, o_orderpriority)")(lambda s, d: T(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
q("agg_grouping_sets", f"SELECT {_OS} GROUPING SETS ((o_orderstatus), (o_orderpriority))")(lambda s, d: T(s, d, "orders").groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")]], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
q("agg_pivot", "SELECT o_orderpriority, CAST(count(*) FILTER (WHERE o_orderstatus = 'F') AS BIGINT) AS F, CAST(count(*) FILTER (WHERE o_orderstatus = 'O') AS BIGINT) AS O FROM orders GROUP BY o_orderpriority")(lambda s, d: T(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count(F.lit(1))).fillna(0))


def _words(s: SparkSession, d: str) -> DataFrame:
    return T(s, d, "documents").select(F.explode(tokens(F.col("text"))).alias("w"))


q("agg_approx_distinct", None)(lambda s, d: _words(s, d).agg(F.approx_count_distinct("w").alias("approx"), F.countDistinct("w").alias("exact")))
q("agg_hll", None)(lambda s, d: _words(s, d).agg(F.hll_sketch_estimate(F.hll_sketch_agg("w")).alias("approx"), F.countDistinct("w").alias("exact")))
q("agg_theta", None)(lambda s, d: _words(s, d).agg(F.call_function("theta_sketch_estimate", F.call_function("theta_sketch_agg", F.col("w"))).alias("approx"), F.countDistinct("w").alias("exact")))
q("agg_approx_topk", None)(lambda s, d: _words(s, d).agg(F.call_function("approx_top_k", F.col("w"), F.lit(10)).alias("t")).select(F.explode("t").alias("t")).select("t.*"))
q("agg_kll", None)(lambda s, d: T(s, d, "orders").agg(F.call_function("kll_sketch_get_quantile_double", F.call_function("kll_sketch_agg_double", F.col("o_totalprice")), F.lit(0.5)).alias("approx"), F.percentile("o_totalprice", F.lit(0.5)).alias("exact")))
q("agg_cms", None)(lambda s, d: _words(s, d).agg(F.length(F.count_min_sketch("w", F.lit(0.001), F.lit(0.99), F.lit(1))).alias("sketch_bytes"), F.count("*").alias("words")))
q("agg_approx_percentile", None)(lambda s, d: T(s, d, "orders").agg(F.percentile_approx("o_totalprice", 0.5, 10000).alias("approx"), F.percentile("o_totalprice", F.lit(0.5)).alias("exact")))

# windows
def _by():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


_OB = "OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey"
for _name, _sqlf, _make in (
    ("row_number", "CAST(row_number() {} AS INTEGER)", lambda: F.row_number().over(_by())), ("ntile", "CAST(ntile(3) {} AS INTEGER)", lambda: F.ntile(3).over(_by())), ("percent_rank", "percent_rank() {}", lambda: F.percent_rank().over(_by())), ("cume_dist", "cume_dist() {}", lambda: F.cume_dist().over(_by())),
    ("running_sum", "round(sum(o_totalprice) {}, 2)", lambda: F.round(F.sum("o_totalprice").over(_by()), 2)),
):
    q(f"win_{_name}", f"SELECT o_orderkey, {_sqlf.format(_OB + ')')} AS x FROM orders")(lambda s, d, c=_make: T(s, d, "orders").select("o_orderkey", c().alias("x")))
for _name in ("rank", "dense_rank"):
    q(f"win_{_name}", f"SELECT o_orderkey, CAST({_name}() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus) AS INTEGER) AS x FROM orders")(lambda s, d, c=_name: T(s, d, "orders").select("o_orderkey", getattr(F, c)().over(Window.partitionBy("o_custkey").orderBy("o_orderstatus")).alias("x")))
q("win_lag_lead", f"SELECT o_orderkey, lag(o_orderkey) {_OB}) AS before, lead(o_orderkey) {_OB}) AS after FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(_by()).alias("before"), F.lead("o_orderkey").over(_by()).alias("after")))
q("win_first_last", f"SELECT o_orderkey, first_value(o_orderkey) {_OB}) AS first, last_value(o_orderkey) {_OB} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.first("o_orderkey").over(_by()).alias("first"), F.last("o_orderkey").over(_by().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("last")))
q("win_rows_frame", f"SELECT o_orderkey, round(avg(o_totalprice) {_OB} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS x FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.round(F.avg("o_totalprice").over(_by().rowsBetween(-2, 0)), 4).alias("x")))
q("win_range_frame", "SELECT p_partkey, CAST(count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS BIGINT) AS x FROM part")(lambda s, d: T(s, d, "part").select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 5)).alias("x")))

# sorts, limits, sets
q("sort_multi", "SELECT o_orderkey, o_orderpriority FROM orders ORDER BY o_orderpriority, o_totalprice DESC, o_orderkey")(lambda s, d: T(s, d, "orders").orderBy("o_orderpriority", F.desc("o_totalprice"), "o_orderkey").select("o_orderkey", "o_orderpriority"))
q("limit_offset", "SELECT p_partkey FROM part ORDER BY p_retailprice, p_partkey LIMIT 20 OFFSET 10")(lambda s, d: T(s, d, "part").orderBy("p_retailprice", "p_partkey").offset(10).limit(20).select("p_partkey"))
q("topk_global", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")(lambda s, d: T(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey"))
q("topk_per_group", "SELECT p_brand, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS k FROM part) WHERE k <= 3")(lambda s, d: T(s, d, "part").withColumn("k", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))).where("k <= 3").select("p_brand", "p_partkey"))
_U, _O = "SELECT user_id AS k FROM events", "SELECT o_custkey AS k FROM orders"
for _name, _op, _f in (("union_all", "UNION ALL", DataFrame.union), ("union", "UNION", lambda a, b: a.union(b).distinct()), ("intersect", "INTERSECT", DataFrame.intersect), ("intersect_all", "INTERSECT ALL", DataFrame.intersectAll), ("except", "EXCEPT", DataFrame.subtract), ("except_all", "EXCEPT ALL", DataFrame.exceptAll)):
    q(f"set_{_name}", f"{_U} {_op} {_O}")(lambda s, d, f=_f: f(T(s, d, "events").select(F.col("user_id").alias("k")), T(s, d, "orders").select(F.col("o_custkey").alias("k"))))

# functions
q("fn_string", "SELECT p_partkey, upper(p_name) AS up, length(p_name) AS n, replace(p_name, ' ', '_') AS us, left(p_brand, 3) AS l3, reverse(p_type) AS rev FROM part")(lambda s, d: T(s, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.length("p_name").cast("bigint").alias("n"), F.replace(F.col("p_name"), F.lit(" "), F.lit("_")).alias("us"), F.left(F.col("p_brand"), F.lit(3)).alias("l3"), F.reverse("p_type").alias("rev")))
q("fn_regexp", "SELECT c_custkey, regexp_extract(c_name, '([0-9]+)', 1) AS num, regexp_replace(c_name, '[^0-9]', '', 'g') AS digits FROM customer")(lambda s, d: T(s, d, "customer").select("c_custkey", F.regexp_extract("c_name", "([0-9]+)", 1).alias("num"), F.regexp_replace("c_name", "[^0-9]", "").alias("digits")))
q("fn_levenshtein", "SELECT p_partkey, CAST(levenshtein(p_type, 'PROMO') AS INTEGER) AS dist FROM part")(lambda s, d: T(s, d, "part").select("p_partkey", F.levenshtein("p_type", F.lit("PROMO")).alias("dist")))
q("fn_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS qr, strftime(o_orderdate, '%Y-%m') AS ym FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("qr"), F.date_format("o_orderdate", "yyyy-MM").alias("ym")))
q("fn_interval", "SELECT o_orderkey, o_orderdate + INTERVAL 7 DAY AS week_on, CAST(date_diff('day', TIMESTAMP '1990-01-01', o_orderdate) AS INTEGER) AS days FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.expr("o_orderdate + INTERVAL 7 DAYS").alias("week_on"), F.datediff("o_orderdate", F.lit("1990-01-01").cast("date")).alias("days")))
q("fn_math", "SELECT p_partkey, round(sqrt(p_retailprice), 6) AS r, round(ln(p_retailprice), 6) AS l, floor(p_retailprice / 7) AS f, CAST(p_size % 7 AS INTEGER) AS m, abs(p_size - 25) AS a FROM part")(lambda s, d: T(s, d, "part").select("p_partkey", F.round(F.sqrt("p_retailprice"), 6).alias("r"), F.round(F.log("p_retailprice"), 6).alias("l"), F.floor(F.col("p_retailprice") / 7).cast("double").alias("f"), (F.col("p_size") % 7).alias("m"), F.abs(F.col("p_size") - 25).alias("a")))
q("fn_decimal", "SELECT o_orderstatus, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DOUBLE) AS total FROM orders GROUP BY o_orderstatus")(lambda s, d: T(s, d, "orders").groupBy("o_orderstatus").agg(F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("double").alias("total")))
q("fn_conditional", "SELECT l_orderkey, l_linenumber, coalesce(nullif(l_returnflag, 'N'), 'none') AS flag, greatest(l_tax, l_discount) AS hi FROM lineitem")(lambda s, d: T(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.coalesce(F.nullif("l_returnflag", F.lit("N")), F.lit("none")).alias("flag"), F.greatest("l_tax", "l_discount").alias("hi")))
q("fn_cast", "SELECT o_orderkey, CAST(o_orderkey AS VARCHAR) AS k, CAST(floor(o_totalprice) AS BIGINT) AS whole, CAST(o_orderdate AS DATE) AS day FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.col("o_orderkey").cast("string").alias("k"), F.floor("o_totalprice").cast("bigint").alias("whole"), F.col("o_orderdate").cast("date").alias("day")))
q("fn_hash_md5", "SELECT doc_id, md5(text) AS h, sha256(text) AS sha FROM documents")(lambda s, d: T(s, d, "documents").select("doc_id", F.md5(F.col("text").cast("binary")).alias("h"), F.sha2("text", 256).alias("sha")))
_TOK = "regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')"
q("fn_array_hof", f"SELECT item_id, CAST(len(list_filter(w, lambda x: length(x) > 5)) AS INTEGER) AS long_words, array_to_string(list_transform(w[1:3], lambda x: left(x, 2)), ' ') AS head FROM (SELECT item_id, {_TOK} AS w FROM benchmark)")(
    lambda s, d: T(s, d, "benchmark").select("item_id", tokens(F.col("text")).alias("w")).select("item_id", F.size(F.filter("w", lambda x: F.length(x) > 5)).alias("long_words"), F.array_join(F.transform(F.slice("w", 1, 3), lambda x: F.left(x, F.lit(2))), " ").alias("head"))
)
q("fn_array_setops", f"SELECT item_id, array_to_string(list_sort(list_distinct(list_intersect(w, ['the', 'of', 'and']))), ',') AS common FROM (SELECT item_id, {_TOK} AS w FROM benchmark)")(lambda s, d: T(s, d, "benchmark").select("item_id", F.array_join(F.sort_array(F.array_intersect(tokens(F.col("text")), F.array(F.lit("the"), F.lit("of"), F.lit("and")))), ",").alias("common")))
q("fn_explode", f"SELECT item_id, unnest({_TOK}) AS w FROM benchmark")(lambda s, d: T(s, d, "benchmark").select("item_id", F.explode(tokens(F.col("text"))).alias("w")))
q("fn_map", "SELECT user_id, CAST(count(*) FILTER (WHERE event_type = 'click') AS BIGINT) AS clicks FROM events GROUP BY user_id HAVING count(*) FILTER (WHERE event_type = 'click') > 0")(
    lambda s, d: T(s, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.col("m")["click"].alias("clicks")).where("clicks IS NOT NULL")
)
q("fn_struct", "SELECT r_regionkey, r_name || ':' || r_regionkey AS x FROM region")(lambda s, d: T(s, d, "region").select("r_regionkey", F.struct("r_name", "r_regionkey").alias("st")).select("r_regionkey", F.concat_ws(":", "st.r_name", "st.r_regionkey").alias("x")))
q("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")(lambda s, d: T(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))


# subqueries
def _sqlq(name: str, text: str, spark_text: str | None = None):
    def f(s: SparkSession, d: str) -> DataFrame:
        for t in ("orders", "customer", "lineitem", "nation", "region", "conversations"):
            T(s, d, t).createOrReplaceTempView(t)
        return s.sql(spark_text or text)

    q(name, text)(f)


_sqlq("sub_scalar", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)")
_sqlq("sub_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)")
_sqlq("sub_in", "SELECT o_orderkey FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING')")
_sqlq("sub_correlated", "SELECT o_orderkey FROM orders o WHERE o_totalprice = (SELECT max(i.o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")
_sqlq("cte", "WITH big AS (SELECT o_custkey, sum(o_totalprice) AS total FROM orders GROUP BY o_custkey) SELECT c_mktsegment, CAST(count(*) AS BIGINT) AS n FROM big JOIN customer ON o_custkey = c_custkey WHERE total > 1000000 GROUP BY c_mktsegment")
_REC = "WITH RECURSIVE chain(conv_id, turn, depth) AS (SELECT conv_id, turn, 0 FROM conversations WHERE turn = 0 UNION ALL SELECT n.conv_id, n.turn, depth + 1 FROM chain c JOIN conversations n ON n.conv_id = c.conv_id AND n.turn = c.turn + 1) SELECT depth, CAST(count(*) AS BIGINT) AS n FROM chain GROUP BY depth"
_sqlq("cte_recursive", _REC)
