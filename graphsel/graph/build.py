"""Tables to labelled graphs: three narrow edge tables, one row per edge, labels are data."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsel.functions.bind import let
from graphsel.runtime import table


@dataclass(frozen=True)
class Graph:
    """``class_edges(s, c)``, ``rel_edges(s, r, t)``, ``attr_edges(s, a, v, kind)``; kind is ``text`` or ``exact``."""

    class_edges: DataFrame
    rel_edges: DataFrame
    attr_edges: DataFrame

    def map(self, f) -> Graph:
        return Graph(*(f(df) for df in (self.class_edges, self.rel_edges, self.attr_edges)))


def ident(label: str, key: Column | str) -> Column:
    return F.concat(F.lit(f"{label}/"), (F.col(key) if isinstance(key, str) else key).cast("string"))


def _members(df: DataFrame, subject: Column, label: str) -> DataFrame:
    return df.select(subject.alias("s"), F.lit(label).alias("c"))


def _edges(df: DataFrame, subject: Column, relation: str, target: Column) -> DataFrame:
    return df.select(subject.alias("s"), F.lit(relation).alias("r"), target.alias("t")).where("t is not null")


def _values(df: DataFrame, subject: Column, attributes: dict[str, tuple[Column, str]]) -> DataFrame:
    """All attributes of a table in one pass over it."""
    rows = F.array(*[F.struct(F.lit(a).alias("a"), v.cast("string").alias("v"), F.lit(kind).alias("kind")) for a, (v, kind) in attributes.items()])
    return df.select(subject.alias("s"), F.explode(rows).alias("x")).select("s", "x.*").where("v is not null")


def _all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def band(value: Column, width: float) -> Column:
    """Number of the band of equal width that holds a number, as text."""
    return F.floor(value / F.lit(width)).cast("string")


#: Most words of an anchor, and fewest of a passage that has one.
ANCHOR, ANCHORED = 4, 3


def quotes(docs: DataFrame, passages: DataFrame) -> DataFrame:
    """(doc_id, item_id) where a document's text contains a passage's text.

    Words from inside the passage, ``ANCHOR`` at most, are its anchor: a containing document must have them
    as whole words. Documents send (id, anchor) only, those meet the passages by equal anchors, and texts
    come back for the pairs that are left. Passages of less than ``ANCHORED`` words have no whole word
    that is sure to be met, and are compared with every document.
    """
    from graphsel.operators.joins import small_join
    from graphsel.text.tokens import tokens

    def windows(words: Column, n: int) -> Column:
        many = let(words, lambda w: F.transform(F.sequence(F.lit(1), F.size(w) - (n - 1)), lambda i: F.xxhash64(F.slice(w, i, F.lit(n)))))
        return F.when(F.size(words) >= n, F.array_distinct(many)).otherwise(F.array().cast("array<bigint>"))

    p = passages.select("item_id", F.col("text").alias("passage"), tokens(F.col("text")).alias("w"))
    wide = F.least(F.lit(ANCHOR), F.size("w") - 2)
    anchored = p.where(F.size("w") >= ANCHORED).select("item_id", wide.alias("wide"), F.xxhash64(F.slice("w", F.lit(2), wide)).alias("anchor"))
    sizes = sorted(r[0] for r in anchored.select("wide").distinct().collect())  # at most ANCHOR rows
    worded = docs.select("doc_id", tokens(F.col("text")).alias("w"))

    def spots_of(n: int) -> Column:
        return F.transform(windows(F.col("w"), n), lambda h: F.struct(F.lit(n).alias("n"), h.alias("h")))

    own = F.flatten(F.array(*map(spots_of, sizes)))
    pairs = docs.select("doc_id").join(anchored.select("item_id"), F.lit(False))
    if sizes:
        spots = worded.select("doc_id", F.explode(own).alias("at")).select("doc_id", "at.n", "at.h")
        pairs = small_join(spots, anchored, (F.col("n") == F.col("wide")) & (F.col("h") == F.col("anchor"))).select("doc_id", "item_id").distinct()
    texts = docs.select(F.col("doc_id").alias("of"), "text")
    found = pairs.join(texts, F.col("doc_id") == F.col("of")).join(p.select(F.col("item_id").alias("item"), "passage"), F.col("item_id") == F.col("item")).where(F.contains("text", "passage"))
    short = docs.select("doc_id", "text").join(p.where(F.size("w") < ANCHORED).select("item_id", "passage"), F.contains("text", "passage"))
    return found.select("doc_id", "item_id").union(short.select("doc_id", "item_id")).distinct()


def docs_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Documents, judgements, sources, passages, turns, conversations and web pages: attributes depend strongly on each other."""
    docs, labels, bench, conv, pages = (table(spark, sf_dir, t) for t in ("documents", "labels", "benchmark", "conversations", "pages"))
    doc, judge, turn, page, item = ident("Document", "doc_id"), ident("Judgement", "doc_id"), F.concat(F.lit("Turn/"), F.col("conv_id").cast("string"), F.lit(":"), F.col("turn").cast("string")), ident("WebPage", "page_id"), ident("Passage", "item_id")
    before = F.concat(F.lit("Turn/"), F.col("conv_id").cast("string"), F.lit(":"), (F.col("turn") - 1).cast("string"))
    turns = conv.select(turn.alias("k"))
    classes = [
        _members(docs, doc, "Document"),
        _members(labels.where("quality = 1"), doc, "GoodDocument"),
        _members(labels.where("toxic = 1"), doc, "ToxicDocument"),
        _members(labels, judge, "Judgement"),
        _members(docs.select("source").distinct(), ident("Source", "source"), "Source"),
        _members(bench, item, "Passage"),
        _members(conv, turn, "Turn"),
        _members(conv.select("conv_id").distinct(), ident("Conversation", "conv_id"), "Conversation"),
        _members(pages, page, "WebPage"),
    ]
    first = docs.groupBy(F.sha2("text", 256).alias("d")).agg(F.min("doc_id").alias("first"), F.count("*").alias("n")).where("n > 1")
    copies = docs.select("doc_id", F.sha2("text", 256).alias("own")).join(first, F.col("own") == F.col("d")).where("doc_id > first")
    replies = conv.select(turn.alias("s"), before.alias("b")).join(turns, F.col("b") == F.col("k"))
    relations = [
        _edges(docs, doc, "from_source", ident("Source", "source")),
        _edges(quotes(docs, bench), doc, "quotes", item),
        _edges(copies, doc, "copy_of", ident("Document", "first")),
        _edges(labels, judge, "judges", doc),
        _edges(conv, turn, "in_conversation", ident("Conversation", "conv_id")),
        _edges(replies, F.col("s"), "reply_to", F.col("b")),
    ]
    title = F.regexp_extract("html", "<title>(.*?)</title>", 1)
    host, lang = F.regexp_extract("url", "^https?://([^/]+)", 1), F.regexp_extract("url", "^https?://[^/]+/([a-z][a-z])/", 1)
    attributes = [
        _values(docs, doc, {"text": (F.col("text"), "text"), "lang": (F.col("lang"), "exact"), "len_band": (F.floor(F.log2(F.greatest("n_chars", F.lit(1)))), "exact")}),
        _values(labels, judge, {"quality": (F.col("quality"), "exact"), "toxic": (F.col("toxic"), "exact")}),
        _values(docs.select("source").distinct(), ident("Source", "source"), {"name": (F.col("source"), "exact")}),
        _values(bench, item, {"text": (F.col("text"), "text")}),
        _values(conv, turn, {"text": (F.col("text"), "text"), "role": (F.col("role"), "exact"), "turn_no": (F.col("turn"), "exact")}),
        _values(pages, page, {"title": (title, "text"), "url_host": (host, "exact"), "lang": (F.nullif(lang, F.lit("")), "exact")}),
    ]
    return Graph(_all(classes), _all(relations), _all(attributes)).map(DataFrame.dropDuplicates)


#: Columns that tell lines of one order apart; whole rows are distinct.
LINE_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def _star_tables(spark: SparkSession, sf_dir: str) -> tuple[list[tuple], DataFrame]:
    """Each table but the lines with its subjects, class, relations and attributes; and the lines."""
    customer, supplier, part, orders, lines, nation, region, events, vectors = (table(spark, sf_dir, t) for t in ("customer", "supplier", "part", "orders", "lineitem", "nation", "region", "events", "embeddings"))
    tables = [
        (customer, ident("Customer", "c_custkey"), "Customer", {"in_nation": ident("Nation", "c_nationkey")}, {"name": (F.col("c_name"), "text"), "segment": (F.col("c_mktsegment"), "exact"), "acct_band": (band(F.col("c_acctbal"), 1000), "exact")}),
        (supplier, ident("Supplier", "s_suppkey"), "Supplier", {"in_nation": ident("Nation", "s_nationkey")}, {"name": (F.col("s_name"), "text"), "acct_band": (band(F.col("s_acctbal"), 1000), "exact")}),
        (part, ident("Part", "p_partkey"), "Part", {}, {"name": (F.col("p_name"), "text"), "brand": (F.col("p_brand"), "exact"), "ptype": (F.col("p_type"), "exact"), "size": (F.col("p_size"), "exact"), "price_band": (band(F.col("p_retailprice"), 100), "exact")}),
        (orders, ident("Order", "o_orderkey"), "Order", {"placed_by": ident("Customer", "o_custkey")}, {"status": (F.col("o_orderstatus"), "exact"), "priority": (F.col("o_orderpriority"), "exact"), "order_year": (F.year("o_orderdate"), "exact"), "order_month": (F.month("o_orderdate"), "exact"), "price_band": (band(F.col("o_totalprice"), 50000), "exact")}),
        (nation, ident("Nation", "n_nationkey"), "Nation", {"in_region": ident("Region", "n_regionkey")}, {"name": (F.col("n_name"), "text")}),
        (region, ident("Region", "r_regionkey"), "Region", {}, {"name": (F.col("r_name"), "text")}),
        (events, ident("Event", "event_id"), "Event", {"by_user": ident("Customer", "user_id")}, {"event_type": (F.col("event_type"), "exact"), "event_day": (F.date_format("ts", "yyyy-MM-dd"), "exact"), "prop_k": (F.get_json_object("props", "$.k"), "exact")}),
        (vectors, ident("Vector", "vec_id"), "Vector", {}, {"label": (F.col("label"), "exact")}),
    ]
    return tables, lines


def _line_table(lines: DataFrame, number: str) -> tuple:
    """Lines as a table of :func:`_star_tables`; a column tells those of one order apart."""

    def num(col: str) -> Column:
        return F.col(col).cast("decimal(18,2)").cast("string")

    line = F.concat(F.lit("Line/"), F.col("l_orderkey").cast("string"), F.lit(":"), F.col(number).cast("string"))
    ends = {"line_of": ident("Order", "l_orderkey"), "of_part": ident("Part", "l_partkey"), "from_supplier": ident("Supplier", "l_suppkey")}
    values = {"quantity": (num("l_quantity"), "exact"), "discount": (num("l_discount"), "exact"), "tax": (num("l_tax"), "exact"), "returnflag": (F.col("l_returnflag"), "exact"), "linestatus": (F.col("l_linestatus"), "exact"), "ship_year": (F.year("l_shipdate"), "exact")}
    return lines, line, "Line", ends, values


def star_graph(spark: SparkSession, sf_dir: str, cut: Callable[[DataFrame, str], DataFrame] = lambda df, _: df) -> Graph:
    """Customers, suppliers, parts, orders, lines, nations, regions, events and vectors: attributes are almost independent.

    ``cut`` may write the numbered lines, which all three edge tables are made from.
    """
    tables, lines = _star_tables(spark, sf_dir)
    lines = lines.withColumn("rn", F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*LINE_ORDER)))
    lines = cut(lines.select("l_orderkey", "rn", "l_partkey", "l_suppkey", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"), "lines")

    def edges(tables: list[tuple]) -> tuple[DataFrame, DataFrame, DataFrame]:
        return (
            _all([_members(df, s, label) for df, s, label, _, _ in tables]),
            _all([_edges(df, s, r, t) for df, s, _, ends, _ in tables for r, t in ends.items()]),
            _all([_values(df, s, values) for df, s, _, _, values in tables]),
        )

    # a line of an order has a number of its own, so its rows are distinct as they are; those without an order have none
    rest = edges([*tables, _line_table(lines.where("l_orderkey is null"), "rn")])
    own = edges([_line_table(lines.where("l_orderkey is not null"), "rn")])
    return Graph(*(a.dropDuplicates().unionByName(b) for a, b in zip(rest, own, strict=True)))


def _rows(df: DataFrame, subject: Column, label: str, ends: dict[str, Column], values: dict[str, tuple[Column, str]]) -> DataFrame:
    """All that a table's row says of its subject, as one row."""
    own = df.select(subject.alias("s"), *[v.cast("string").alias(f"v_{a}") for a, (v, _) in values.items()], *[t.alias(f"t_{r}") for r, t in ends.items()])

    def filled(names: list[str], items: list[Column], part: str) -> Column:
        """Those that are there; rows in which all are need no look at each."""
        if not items:
            return F.array().cast("array<struct<r: string, t: string>>")
        whole = F.array(*items)
        return F.when(reduce(lambda x, y: x & y, [F.col(c).isNotNull() for c in names]), whole).otherwise(F.filter(whole, lambda x: x.getField(part).isNotNull()))

    vs = filled([f"v_{a}" for a in values], [F.struct(F.lit(a).alias("a"), F.col(f"v_{a}").alias("v"), F.lit(kind).alias("kind")) for a, (_, kind) in values.items()], "v")
    out = filled([f"t_{r}" for r in ends], [F.struct(F.lit(r).alias("r"), F.col(f"t_{r}").alias("t")) for r in ends], "t")
    return own.select("s", F.array(F.lit(label)).alias("cs"), vs.alias("vs"), out.alias("out"))


def star_rows(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """``s, cs, vs, out``: :func:`star_graph` with one row for each entity, its classes, values and relations; and lines apart, which no relation leads to.

    Lines bear other names than there, as unique: they are told apart by their place in the table, so none are sorted.
    """
    tables, lines = _star_tables(spark, sf_dir)
    lines = lines.withColumn("at", F.monotonically_increasing_id())
    rest = _all([_rows(*t) for t in [*tables, _line_table(lines.where("l_orderkey is null"), "at")]])
    return by_subject(rest), _rows(*_line_table(lines.where("l_orderkey is not null"), "at"))


def by_subject(rows: DataFrame) -> DataFrame:
    """What rows ``s, cs, vs, out`` say of one subject as one row; where each has a row of its own, they stay as they are."""
    if rows.groupBy("s").agg(F.count("*").alias("n")).where("n > 1 or s is null").isEmpty():
        return rows
    parts = ("cs", "vs", "out")
    named = rows.where("s is not null").repartition("s").groupBy("s").agg(*[F.sort_array(F.array_distinct(F.flatten(F.collect_list(c)))).alias(c) for c in parts])
    lost = rows.where("s is null")  # one entity, of as many rows as there are keys missing: what they say is made distinct first
    cs, vs, out = (lost.select(F.explode(c).alias("x")).agg(F.sort_array(F.collect_set("x")).alias(c)) for c in parts)
    none = cs.where(F.size("cs") > 0).crossJoin(vs).crossJoin(out).select(F.lit(None).cast("string").alias("s"), *parts)  # one row
    return named.unionByName(none)


@dataclass(frozen=True)
class Folded:
    """A graph in which entities with the same classes and values are one, named by two hashes of these."""

    #: ``s, p, cs, vs, out`` of entities that relations may lead to, and of those that none leads to; ``p`` is the name they fall under.
    named: DataFrame
    leaves: DataFrame
    #: ``p, cs, vs, n``, and ``s, r, t, n`` with names at both ends (null: an entity without a key, or none): how often there are such.
    kinds: DataFrame
    links: DataFrame

    @property
    def every(self) -> DataFrame:
        return self.named.unionByName(self.leaves)

    @property
    def rel_edges(self) -> DataFrame:
        """The relations between entities as they are."""
        return self.every.select("s", F.explode("out").alias("x")).select("s", "x.r", "x.t")

    def graph(self) -> Graph:
        """Over the names, with their number inside them; relations have theirs in ``n``."""
        at = F.struct("p.p1", "p.p2", "n").alias("s")
        values = self.kinds.select(at, F.explode("vs").alias("x")).select("s", "x.a", "x.v", "x.kind")
        return Graph(self.kinds.select(at, F.explode("cs").alias("c")), self.links, values)


def fold(named: DataFrame, leaves: DataFrame, cut: Callable[[DataFrame, str], DataFrame]) -> Folded:
    """Rows of entities (as of :func:`star_rows`) to the graph of those that differ; ``cut`` writes what is read more than once."""
    p = F.struct(F.xxhash64("cs", "vs").alias("p1"), F.xxhash64(F.lit(1), "cs", "vs").alias("p2"))
    with ThreadPoolExecutor(2) as pool:
        named, leaves = pool.map(lambda df: cut(df.withColumn("p", p), "rows"), (named, leaves))
        every = named.unionByName(leaves)
        kinds = pool.submit(cut, every.groupBy("p", "cs", "vs").agg(F.count("*").alias("n")).select("p", "cs", "vs", "n"), "kinds")
        ends = every.select(F.when(F.col("s").isNotNull(), F.col("p")).alias("p"), F.explode("out").alias("x")).select("p", "x.r", "x.t")
        met = ends.join(named.select("s", F.col("p").alias("q")).hint("shuffle_hash"), F.col("t") == F.col("s"), "left")
        links = cut(met.groupBy(F.col("p").alias("s"), "r", F.col("q").alias("t")).agg(F.count("*").alias("n")), "links")
        return Folded(named, leaves, kinds.result(), links)


def graph_from_triples(triples: DataFrame, type_label: str = "type", text_attributes: tuple[str, ...] = ()) -> Graph:
    """A graph from ``triples(s, p, o)``: an object that is itself a subject is an entity, any other a value."""
    rest = triples.where(F.col("p") != type_label)
    entities = triples.select(F.col("s").alias("e")).distinct()
    kind = F.when(F.col("p").isin(list(text_attributes)), "text").otherwise("exact") if text_attributes else F.lit("exact")
    return Graph(
        triples.where(F.col("p") == type_label).select("s", F.col("o").alias("c")),
        rest.join(entities, F.col("o") == F.col("e"), "left_semi").select("s", F.col("p").alias("r"), F.col("o").alias("t")),
        rest.join(entities, F.col("o") == F.col("e"), "left_anti").select("s", F.col("p").alias("a"), F.col("o").alias("v"), kind.alias("kind")),
    ).map(DataFrame.dropDuplicates)


def to_triples(graph: Graph, type_label: str = "type") -> DataFrame:
    parts = [graph.class_edges.select("s", F.lit(type_label).alias("p"), F.col("c").alias("o")), graph.rel_edges.select("s", F.col("r").alias("p"), F.col("t").alias("o")), graph.attr_edges.select("s", F.col("a").alias("p"), F.col("v").alias("o"))]
    return _all(parts)


def to_vertical(graph: Graph, path: str) -> None:
    """One folder per predicate."""
    to_triples(graph).write.mode("overwrite").partitionBy("p").parquet(path)


def to_class_tables(graph: Graph, c: str) -> DataFrame:
    """The entities of a class with one column per attribute; several values are sorted and joined by a bar."""
    own = graph.attr_edges.join(graph.class_edges.where(F.col("c") == c).select("s"), "s", "left_semi")
    return own.groupBy("s").pivot("a").agg(F.array_join(F.sort_array(F.collect_list("v")), "|"))


def entities(graph: Graph) -> DataFrame:
    """All entities: subjects of any edge and targets of relations."""
    parts = [graph.class_edges.select("s"), graph.rel_edges.select("s"), graph.rel_edges.select(F.col("t").alias("s")), graph.attr_edges.select("s")]
    return _all(parts).distinct()


def graph_stats(graph: Graph) -> DataFrame:
    """Triples, entities, one-grams, attributes, relations and classes."""
    from graphsel.text.tokens import gram_bag

    return (
        entities(graph).agg(F.count("*").alias("entities"))
        .crossJoin(to_triples(graph).agg(F.count("*").alias("triples")))
        .crossJoin(gram_bag(graph.attr_edges).agg(F.sum("tf").alias("one_grams")))
        .crossJoin(graph.attr_edges.agg(F.countDistinct("a").alias("attributes")))
        .crossJoin(graph.rel_edges.agg(F.countDistinct("r").alias("relations")))
        .crossJoin(graph.class_edges.agg(F.countDistinct("c").alias("classes")))
    )


def skeletons(graph: Graph) -> DataFrame:
    """``tpl, kind, e``: the entities of each class and attribute template, and the source and target sets of relations."""
    parts = [
        graph.class_edges.select(F.concat(F.lit("c:"), "c").alias("tpl"), F.lit("class").alias("kind"), F.col("s").alias("e")),
        graph.attr_edges.select(F.concat(F.lit("a:"), "a").alias("tpl"), F.lit("attr").alias("kind"), F.col("s").alias("e")),
        graph.rel_edges.select(F.concat(F.lit("r:"), "r").alias("tpl"), F.lit("source").alias("kind"), F.col("s").alias("e")),
        graph.rel_edges.select(F.concat(F.lit("r:"), "r").alias("tpl"), F.lit("target").alias("kind"), F.col("t").alias("e")),
    ]
    return _all(parts).distinct()


def overlaps(graph: Graph) -> DataFrame:
    """``t1, t2, shared``: entities that two templates share, all pairs in one pass (a relation counts both its ends)."""
    own = skeletons(graph).groupBy("e").agg(F.sort_array(F.collect_set("tpl")).alias("t"))
    pairs = own.select(F.posexplode("t").alias("i", "t1"), "t").select("t1", F.explode(F.slice("t", F.col("i") + 2, F.size("t"))).alias("t2"))
    return pairs.groupBy("t1", "t2").agg(F.count("*").alias("shared"))
