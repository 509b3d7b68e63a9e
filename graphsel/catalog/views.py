"""The two graphs and their statistics once more, in DuckDB SQL, as the other side of the comparison."""

from __future__ import annotations

import re

_ID = "'{0}/' || CAST({1} AS VARCHAR)"


def _id(label: str, col: str) -> str:
    return _ID.format(label, col)


_DOC, _JUDGE, _ITEM, _PAGE = _id("Document", "doc_id"), _id("Judgement", "doc_id"), _id("Passage", "item_id"), _id("WebPage", "page_id")
_TURN = "'Turn/' || CAST(conv_id AS VARCHAR) || ':' || CAST(turn AS VARCHAR)"
_BEFORE = "'Turn/' || CAST(conv_id AS VARCHAR) || ':' || CAST(turn - 1 AS VARCHAR)"
_LINE = "'Line/' || CAST(l_orderkey AS VARCHAR) || ':' || CAST(rn AS VARCHAR)"
_BAND = "CAST(CAST(floor({0} / {1}) AS BIGINT) AS VARCHAR)"


def _v(subject: str, attribute: str, value: str, kind: str, source: str, where: str = "") -> str:
    return f"SELECT {subject} AS s, '{attribute}' AS a, CAST({value} AS VARCHAR) AS v, '{kind}' AS kind FROM {source}{' WHERE ' + where if where else ''}"


_LINES = "(SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS rn FROM lineitem)"
_DOCS = {
    "ce": " UNION ".join(
        [
            f"SELECT {_DOC} AS s, 'Document' AS c FROM documents", f"SELECT {_DOC}, 'GoodDocument' FROM labels WHERE quality = 1", f"SELECT {_DOC}, 'ToxicDocument' FROM labels WHERE toxic = 1", f"SELECT {_JUDGE}, 'Judgement' FROM labels",
            f"SELECT {_id('Source', 'source')}, 'Source' FROM documents", f"SELECT {_ITEM}, 'Passage' FROM benchmark", f"SELECT {_TURN}, 'Turn' FROM conversations", f"SELECT {_id('Conversation', 'conv_id')}, 'Conversation' FROM conversations", f"SELECT {_PAGE}, 'WebPage' FROM pages",
        ]
    ),
    "re": " UNION ".join(
        [
            f"SELECT {_DOC} AS s, 'from_source' AS r, {_id('Source', 'source')} AS t FROM documents",
            f"SELECT {_id('Document', 'd.doc_id')}, 'quotes', {_id('Passage', 'b.item_id')} FROM documents d JOIN benchmark b ON contains(d.text, b.text)",
            f"SELECT {_DOC}, 'copy_of', {_id('Document', 'first')} FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS first FROM documents) WHERE first < doc_id",
            f"SELECT {_JUDGE}, 'judges', {_DOC} FROM labels",
            f"SELECT {_TURN}, 'in_conversation', {_id('Conversation', 'conv_id')} FROM conversations",
            f"SELECT {_TURN}, 'reply_to', {_BEFORE} FROM conversations WHERE {_BEFORE} IN (SELECT {_TURN} FROM conversations)",
        ]
    ),
    "ae": " UNION ".join(
        [
            _v(_DOC, "text", "text", "text", "documents"), _v(_DOC, "lang", "lang", "exact", "documents"), _v(_DOC, "len_band", "CAST(floor(log2(greatest(n_chars, 1))) AS BIGINT)", "exact", "documents"),
            _v(_JUDGE, "quality", "quality", "exact", "labels"), _v(_JUDGE, "toxic", "toxic", "exact", "labels"), _v(_id("Source", "source"), "name", "source", "exact", "documents"), _v(_ITEM, "text", "text", "text", "benchmark"),
            _v(_TURN, "text", "text", "text", "conversations"), _v(_TURN, "role", "role", "exact", "conversations"), _v(_TURN, "turn_no", "turn", "exact", "conversations"),
            _v(_PAGE, "title", "regexp_extract(html, '<title>(.*?)</title>', 1)", "text", "pages"), _v(_PAGE, "url_host", "regexp_extract(url, '^https?://([^/]+)', 1)", "exact", "pages"),
            _v(_PAGE, "lang", "regexp_extract(url, '^https?://[^/]+/([a-z][a-z])/', 1)", "exact", "pages", "regexp_extract(url, '^https?://[^/]+/([a-z][a-z])/', 1) <> ''"),
        ]
    ),
}
_TABLES = {"Customer": ("customer", "c_custkey"), "Supplier": ("supplier", "s_suppkey"), "Part": ("part", "p_partkey"), "Order": ("orders", "o_orderkey"), "Nation": ("nation", "n_nationkey"), "Region": ("region", "r_regionkey"), "Event": ("events", "event_id"), "Vector": ("embeddings", "vec_id")}
_RELS = [("Customer", "in_nation", "Nation", "c_nationkey"), ("Supplier", "in_nation", "Nation", "s_nationkey"), ("Order", "placed_by", "Customer", "o_custkey"), ("Nation", "in_region", "Region", "n_regionkey"), ("Event", "by_user", "Customer", "user_id")]
_STAR = {
    "ce": " UNION ".join([*(f"SELECT {_id(c, k)} AS s, '{c}' AS c FROM {t}" for c, (t, k) in _TABLES.items()), f"SELECT {_LINE}, 'Line' FROM {_LINES}"]),
    "re": " UNION ".join([*(f"SELECT {_id(c, _TABLES[c][1])} AS s, '{r}' AS r, {_id(o, fk)} AS t FROM {_TABLES[c][0]}" for c, r, o, fk in _RELS), *(f"SELECT {_LINE}, '{r}', {_id(o, fk)} FROM {_LINES}" for r, o, fk in (("line_of", "Order", "l_orderkey"), ("of_part", "Part", "l_partkey"), ("from_supplier", "Supplier", "l_suppkey")))]),
    "ae": " UNION ".join(
        [
            _v(_id("Customer", "c_custkey"), "name", "c_name", "text", "customer"), _v(_id("Customer", "c_custkey"), "segment", "c_mktsegment", "exact", "customer"), _v(_id("Customer", "c_custkey"), "acct_band", _BAND.format("c_acctbal", 1000), "exact", "customer"),
            _v(_id("Supplier", "s_suppkey"), "name", "s_name", "text", "supplier"), _v(_id("Supplier", "s_suppkey"), "acct_band", _BAND.format("s_acctbal", 1000), "exact", "supplier"),
            *(_v(_id("Part", "p_partkey"), a, v, k, "part") for a, v, k in (("name", "p_name", "text"), ("brand", "p_brand", "exact"), ("ptype", "p_type", "exact"), ("size", "p_size", "exact"), ("price_band", _BAND.format("p_retailprice", 100), "exact"))),
            *(_v(_id("Order", "o_orderkey"), a, v, "exact", "orders") for a, v in (("status", "o_orderstatus"), ("priority", "o_orderpriority"), ("order_year", "year(o_orderdate)"), ("order_month", "month(o_orderdate)"), ("price_band", _BAND.format("o_totalprice", 50000)))),
            *(_v(_LINE, a, v, "exact", _LINES) for a, v in (("quantity", "CAST(l_quantity AS DECIMAL(18,2))"), ("discount", "CAST(l_discount AS DECIMAL(18,2))"), ("tax", "CAST(l_tax AS DECIMAL(18,2))"), ("returnflag", "l_returnflag"), ("linestatus", "l_linestatus"), ("ship_year", "year(l_shipdate)"))),
            _v(_id("Nation", "n_nationkey"), "name", "n_name", "text", "nation"), _v(_id("Region", "r_regionkey"), "name", "r_name", "text", "region"),
            *(_v(_id("Event", "event_id"), a, v, "exact", "events") for a, v in (("event_type", "event_type"), ("event_day", "strftime(ts, '%Y-%m-%d')"), ("prop_k", "json_extract_string(props, '$.k')"))),
            _v(_id("Vector", "vec_id"), "label", "label", "exact", "embeddings"),
        ]
    ),
}
TOKENS = "regexp_extract_all(lower({0}), '[\\p{{L}}\\p{{N}}]+')"
_COMMON = {
    "tok": f"SELECT a, s, CASE WHEN kind = 'text' THEN {TOKENS.format('v')} ELSE [v] END AS w, kind FROM ae",
    "bag": "SELECT a, s, gram, CAST(count(*) AS BIGINT) AS tf FROM (SELECT a, s, unnest(w) AS gram FROM tok) GROUP BY a, s, gram",
    "grams": "SELECT a, s, gram FROM bag",
    "gc": "SELECT a, gram, CAST(sum(tf) AS BIGINT) AS occ, CAST(count(*) AS BIGINT) AS ents FROM bag GROUP BY a, gram",
    "ent": "SELECT s FROM ce UNION SELECT s FROM re UNION SELECT t FROM re UNION SELECT s FROM ae",
    "n": "SELECT CAST(count(*) AS BIGINT) AS n FROM ent",
    "sk": "SELECT 'c:' || c AS tpl, 'class' AS kind, s AS e FROM ce UNION SELECT 'a:' || a, 'attr', s FROM ae UNION SELECT 'r:' || r, 'source', s FROM re UNION SELECT 'r:' || r, 'target', t FROM re",
    "ov": "SELECT x.tpl AS t1, y.tpl AS t2, CAST(count(*) AS BIGINT) AS shared FROM (SELECT DISTINCT tpl, e FROM sk) x JOIN (SELECT DISTINCT tpl, e FROM sk) y ON x.e = y.e AND x.tpl < y.tpl GROUP BY 1, 2",
    "topocc": "SELECT a, gram, gram AS elem, CAST(1 AS BIGINT) AS cnt, occ AS mass FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY occ DESC, gram) AS k FROM gc) WHERE k <= {K}",
    "topent": "SELECT a, gram, gram AS elem, CAST(1 AS BIGINT) AS cnt, ents AS mass FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY ents DESC, gram) AS k FROM gc) WHERE k <= {K}",
    "smp": "SELECT a, gram, gram AS elem, CAST(1 AS BIGINT) AS cnt, ents AS mass FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY md5('42:' || gram), gram) AS k FROM gc) WHERE k <= {K}",
    "bsize": "SELECT a, s, count(*) AS b FROM bag GROUP BY a, s",
    "enc": "SELECT s, 'c:' || c AS t, 'T' AS x, 1.0::DOUBLE AS w FROM ce UNION ALL SELECT k.s, 'a:' || k.a, k.x, CAST(k.k AS DOUBLE) / z.b FROM (SELECT b.a, b.s, coalesce(y.elem, '⊥dropped') AS x, count(*) AS k FROM bag b LEFT JOIN topent y ON b.a = y.a AND b.gram = y.gram GROUP BY 1, 2, 3) k JOIN bsize z ON k.a = z.a AND k.s = z.s",
    "m1": "SELECT t, x, CAST(count(*) AS BIGINT) AS m, sum(w) AS w FROM enc GROUP BY t, x",
    "m2": "SELECT p.t AS t1, p.x AS x1, q.t AS t2, q.x AS x2, CAST(count(*) AS BIGINT) AS m, sum(p.w) AS w1, sum(q.w) AS w2, sum(p.w * q.w) AS w12 FROM enc p JOIN enc q ON p.s = q.s AND p.t < q.t GROUP BY 1, 2, 3, 4",
}


def sql(graph: str, final: str, k: int = 100, **more: str) -> str:
    """``final`` after the views it needs, directly or through others; ``graph`` is docs or star."""
    views = {**(_DOCS if graph == "docs" else _STAR), **_COMMON, **more}
    names = list(views)
    need: set[str] = set()

    def visit(text: str) -> None:
        for name in names:
            if name not in need and re.search(rf"\b(FROM|JOIN|,)\s+\(?{name}\b", text):
                need.add(name)
                visit(views[name])

    visit(final)
    order: list[str] = []

    def put(name: str) -> None:
        if name in order:
            return
        for other in names:
            if other != name and other in need and re.search(rf"\b(FROM|JOIN|,)\s+\(?{other}\b", views[name]):
                put(other)
        order.append(name)

    for name in names:
        if name in need:
            put(name)
    heads = ", ".join(f"{n} AS ({views[n].replace('{K}', str(k))})" for n in order)
    return f"WITH {heads} {final}" if heads else final
