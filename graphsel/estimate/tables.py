"""Table-bound baselines: statistics kept per class or per predicate table, join samples, and the optimiser's own row estimate."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsel.graph.build import Graph
from graphsel.query.exact import matches
from graphsel.query.model import ClassP, Query, RelP, StrP


def table_class(graph: Graph, attr: str, word: str) -> DataFrame:
    """``c, members, hits``: entities of each class table that contain the word; the estimate without a class sums over the tables."""
    found = graph.attr_edges.where((F.col("a") == attr) & matches(StrP("x", attr, word))).select("s").distinct().withColumn("hit", F.lit(1))
    return graph.class_edges.join(found, "s", "left").groupBy("c").agg(F.count("*").alias("members"), F.count("hit").alias("hits"))


def table_vertical(graph: Graph, q: Query) -> float:
    """Every predicate is a table of its own, so nothing joins two of them but the subject's share of all entities; all tables are counted in one job."""
    from graphsel.graph.build import entities

    parts = [entities(graph).agg(F.count("*").alias("n")).select(F.lit(-1).alias("k"), "n")]
    for k, p in enumerate(q.preds):
        if isinstance(p, ClassP):
            found = graph.class_edges.where(F.col("c") == p.cls)
        elif isinstance(p, RelP):
            found = graph.rel_edges.where(F.col("r") == p.rel)
        else:
            found = graph.attr_edges.where(F.col("a") == p.attr) if p.word is None else graph.attr_edges.where((F.col("a") == p.attr) & matches(p)).select("s").distinct()
        parts.append(found.agg(F.count("*").alias("n")).select(F.lit(k).alias("k"), "n"))
    counts = {r["k"]: r["n"] for r in reduce(DataFrame.union, parts).collect()}  # one row per predicate
    n = counts.pop(-1)
    out = float(n) ** len(q.variables)
    for k, m in counts.items():
        out *= m / (float(n) * n) if isinstance(q.preds[k], RelP) else m / n
    return out


def join_synopsis(graph: Graph, rel: str, source: StrP, target: StrP, fraction: float, seed: int = 42) -> DataFrame:
    """``sampled, hits, sel``: a hash sample of a relation's edges with both ends' values, scaled up."""
    edges = graph.rel_edges.where(F.col("r") == rel).where(F.pmod(F.xxhash64(F.lit(seed), "s", "t"), F.lit(1_000_000)) < int(fraction * 1_000_000))
    hit = lambda p: graph.attr_edges.where((F.col("a") == p.attr) & matches(p)).select("s").distinct()
    left, right = hit(source).select(F.col("s").alias("ls"), F.lit(1).alias("l")), hit(target).select(F.col("s").alias("rs"), F.lit(1).alias("h"))
    both = edges.join(left, F.col("s") == F.col("ls"), "left").join(right, F.col("t") == F.col("rs"), "left")
    hits = F.count(F.when(F.col("l").isNotNull() & F.col("h").isNotNull(), 1))
    return both.agg(F.count("*").alias("sampled"), hits.alias("hits"), (hits / F.lit(fraction)).alias("sel"))


def catalyst_rows(df: DataFrame) -> float | None:
    """The optimiser's own estimate of the rows of a plan, where it has one (after ANALYZE with cost-based optimisation)."""
    rows = df._jdf.queryExecution().optimizedPlan().stats().rowCount()
    return float(str(rows.get())) if rows.isDefined() else None


def optimiser_estimates(setting: tuple[Graph, DataFrame], queries: dict[str, Query]) -> list[tuple[str, float | None]]:
    """The optimiser's row estimate of each query in SQL, from analysed tables and with cost-based optimisation on."""
    from graphsel.query.exact import to_sql

    graph, bag = setting
    spark = bag.sparkSession
    names = {"class_edges": graph.class_edges, "rel_edges": graph.rel_edges, "attr_edges": graph.attr_edges, "grams": bag.select("a", "s", "gram")}
    prefix = f"analysed_{uuid.uuid4().hex[:8]}_"
    was = {c: spark.conf.get(c) for c in ("spark.sql.cbo.enabled", "spark.sql.cbo.planStats.enabled")}
    try:
        for name, df in names.items():
            df.write.saveAsTable(prefix + name)
            spark.sql(f"ANALYZE TABLE {prefix}{name} COMPUTE STATISTICS FOR ALL COLUMNS")
        for c in was:
            spark.conf.set(c, "true")
        out = []
        for qid, q in queries.items():
            text = to_sql(q).replace("SELECT CAST(count(*) AS BIGINT) AS cnt", "SELECT *")
            for name in names:
                text = text.replace(f"{name} ", f"{prefix}{name} ")
            out.append((qid, catalyst_rows(spark.sql(text))))
        return out
    finally:
        for c, v in was.items():
            spark.conf.set(c, v)
        for name in names:
            spark.sql(f"DROP TABLE IF EXISTS {prefix}{name}")
