"""Queries of streams, stateful functions, grouped Python aggregates and join advice."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.functions import PandasUDFType
from pyspark.sql.streaming import StatefulProcessor

from graphsel.catalog import key
from graphsel.catalog.estimates import FIRST
from graphsel.catalog.views import sql
from graphsel.graph.build import Graph
from graphsel.maintain.delta import apply_delta
from graphsel.measures import experiments as ex
from graphsel.model import statistics as st
from graphsel.plans.advice import advise_order, advised
from graphsel.runtime import shared_dir, table
from graphsel.streaming.run import counts, finish, maintain_stream, stream, timed
from graphsel.synopsis.build import build_identity
from graphsel.text.tokens import gram_bag, tokens

_WIN = "SELECT time_bucket(INTERVAL '{0}', ts) AS start, time_bucket(INTERVAL '{0}', ts) + INTERVAL '{0}' AS \"end\", event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1, 2, 3"


def _plain(df):
    return df.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "end")})


key("stream_tumbling", _WIN.format("1 day"))(lambda s, d: _plain(finish(counts(timed(stream(s, d, "events")), F.window("at", "1 day"), ["event_type"]), "tumbling", "complete")))
key("stream_sliding", "SELECT start, start + INTERVAL 2 DAY AS \"end\", CAST(count(*) AS BIGINT) AS n FROM (SELECT time_bucket(INTERVAL '1 day', ts) - o * INTERVAL 1 DAY AS start FROM events, (VALUES (0), (1)) v(o)) GROUP BY start")(
    lambda s, d: _plain(finish(counts(timed(stream(s, d, "events")), F.window("at", "2 days", "1 day"), []), "sliding", "complete"))
)
key("stream_session", "SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 6 HOUR AS \"end\", CAST(count(*) AS BIGINT) AS n FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g")(
    lambda s, d: _plain(finish(counts(timed(stream(s, d, "events")), F.session_window("at", "6 hours"), ["user_id"]), "session", "complete"))
)


@key("stream_watermark_late")
def _(s, d):
    """Windows that the watermark has closed; the last ones stay open and are not written."""
    return finish(counts(timed(stream(s, d, "events"), "1 hour"), F.window("at", "1 day"), []), "late")


@key("stream_dedup", "SELECT DISTINCT user_id, event_type FROM events")
def _(s, d):
    """Repeated (user, type) triples removed while they stream."""
    return finish(timed(stream(s, d, "events"), "60 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type"), "dedup")


key("stream_static_join", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")(lambda s, d: finish(stream(s, d, "events").join(table(s, d, "customer"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment"), "static"))


@key("stream_stream_join", "SELECT p.event_id, c.event_id AS click_id FROM events p JOIN events c ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND c.ts <= p.ts AND c.ts >= p.ts - INTERVAL 1 HOUR")
def _(s, d):
    e = stream(s, d, "events").withColumn("at", F.col("ts").cast("timestamp"))
    p = e.where("event_type = 'purchase'").select("event_id", "user_id", F.col("at").alias("pt")).withWatermark("pt", "2 hours")
    c = stream(s, d, "events").withColumn("ct", F.col("ts").cast("timestamp")).where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("cu"), "ct").withWatermark("ct", "2 hours")
    return finish(p.join(c, F.expr("user_id = cu AND ct <= pt AND ct >= pt - INTERVAL 1 HOUR")).select("event_id", "click_id"), "pairs")


class RunningGrams(StatefulProcessor):
    """Per gram, how many values have held it so far."""

    def init(self, handle) -> None:
        self.total = handle.getValueState("total", "n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer) -> Iterator[pd.DataFrame]:
        n = (self.total.get()[0] if self.total.exists() else 0) + sum(len(r) for r in rows)
        self.total.update((n,))
        yield pd.DataFrame({"gram": [key[0]], "n": [n]})

    def close(self) -> None:
        pass


def _parts(s, d, files: int = 4):
    """The conversations as a stream of several files, each conversation in one of them."""
    path = f"{shared_dir(s)}/turns-{uuid.uuid4().hex[:8]}"
    turns = table(s, d, "conversations")
    turns.repartition(files, "conv_id").write.parquet(path)
    return s.readStream.schema(turns.schema).option("maxFilesPerTrigger", 1).parquet(path)


@key("stream_stateful_grams", "SELECT gram, CAST(count(*) AS BIGINT) AS n FROM (SELECT DISTINCT conv_id, turn, text, unnest(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')) AS gram FROM conversations) GROUP BY gram")
def _(s, d):
    """Running counts of the grams of turns in a custom stateful operator, the last of each gram; the state store is RocksDB."""
    name = "spark.sql.streaming.stateStore.providerClass"
    was = s.conf.get(name)
    s.conf.set(name, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        grams = _parts(s, d).select(F.explode(F.array_distinct(tokens(F.col("text")))).alias("gram"))
        out = finish(grams.groupBy("gram").transformWithStateInPandas(RunningGrams(), "gram string, n long", "Append", "None"), "stateful")
    finally:
        s.conf.set(name, was)
    return out.groupBy("gram").agg(F.max("n").alias("n"))


@key("stream_maint", sql("docs", "SELECT x1 AS role, x2 AS gram, m, round(w1, 6) AS w1, round(w2, 6) AS w2, round(w12, 6) AS w12 FROM m2 WHERE t1 = 'a:role' AND t2 = 'a:text'", 10**9))
def _(s, d):
    """Cells of the model's table of roles and words kept up to date by a stream of turns: each micro-batch counts the cells of its own
    entities and is a table of its own, so a repeated batch overwrites itself; the table is their sum."""
    path = f"{shared_dir(s)}/maint-{uuid.uuid4().hex[:8]}"

    def apply(turns, number) -> None:
        turn = F.concat(F.lit("Turn/"), F.col("conv_id").cast("string"), F.lit(":"), F.col("turn").cast("string"))
        values = F.array(F.struct(F.lit("role").alias("a"), F.col("role").alias("v"), F.lit("exact").alias("kind")), F.struct(F.lit("text").alias("a"), F.col("text").alias("v"), F.lit("text").alias("kind")))
        edges = turns.select(turn.alias("s"), F.explode(values).alias("e")).select("s", "e.*").dropDuplicates()
        bag = gram_bag(edges)
        graph = Graph(edges.select("s", F.lit("Turn").alias("c")).limit(0), edges.select("s", F.lit("").alias("r"), F.col("s").alias("t")).limit(0), edges)
        st.pairs(st.encode(graph, bag, build_identity(bag))).write.mode("overwrite").parquet(f"{path}/batch={number}")

    maintain_stream(_parts(s, d), apply, "maint")
    sums = s.read.parquet(path).drop("batch")
    out = apply_delta(sums.limit(0), sums)
    return out.select(F.col("x1").alias("role"), F.col("x2").alias("gram"), "m", *[F.round(c, 6).alias(c) for c in ("w1", "w2", "w12")])


@key("udf_grouped_agg", "SELECT o_orderstatus, round(exp(avg(ln(greatest(o_totalprice, 1.0)))), 4) AS geometric_mean FROM orders GROUP BY o_orderstatus")
def _(s, d):
    """Geometric mean per group in a grouped pandas aggregate."""

    def geometric(v):
        import numpy as np

        return float(np.exp(np.log(v.clip(lower=1.0)).mean()))

    return table(s, d, "orders").groupBy("o_orderstatus").agg(F.round(F.pandas_udf(geometric, "double", PandasUDFType.GROUPED_AGG)("o_totalprice"), 4).alias("geometric_mean"))


@key("advise_order")
def _(s, d):
    """Costs of the join orders of a four-way query by estimated intermediate sizes."""
    rows = [(k, " > ".join(r.rel for r in order), cost) for k, (order, cost) in enumerate(advise_order(FIRST["u5"][1], ex.model(s, d, "star", "topk", 100)))]
    return s.createDataFrame(rows, "rank int, relations string, cost double")


@key("advised_result", sql("star", "SELECT CAST(count(*) AS BIGINT) AS cnt FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE list_contains(regexp_extract_all(lower(p_name), '[\\p{L}\\p{N}]+'), 'red') AND c_mktsegment = 'BUILDING'"))
def _(s, d):
    return advised(ex.setting(s, d, "star")[0], FIRST["u5"][1], ex.model(s, d, "star", "topk", 100))


