"""Estimates for many queries at once: the model goes to each executor once, queries are spread over tasks."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import PandasUDFType, udtf

from graphsel.estimate.systems import ESTIMATORS
from graphsel.model.network import Network
from graphsel.query.model import parse

#: Most bytes of a model that is sent to all executors.
MODEL_BYTES = 512 << 20
SCHEMA = "qid string, estimator string, bound double, prob double, sel double, missed int, steps bigint"


def estimate_many(queries: DataFrame, net: Network, estimators: tuple[str, ...] = ("independence", "network")) -> DataFrame:
    """``queries(qid, text)`` to one row per query and estimator. The model goes to every executor, so its size is checked; a smaller synopsis bounds it."""
    size = sum(net.size_bytes().values())
    if size > MODEL_BYTES:
        raise ValueError(f"a model of {size} bytes is too large to send to every executor; learn it with fewer grams per attribute")
    shared = queries.sparkSession.sparkContext.broadcast(net)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for qid, text in zip(batch.column("qid").to_pylist(), batch.column("text").to_pylist(), strict=True):
                q = parse(text, qid)
                for name in estimators:
                    e = ESTIMATORS[name](q, shared.value)
                    out.append({"qid": qid, "estimator": name, "bound": e.bound, "prob": e.prob, "sel": e.sel, "missed": e.missed, "steps": e.steps})
            yield pa.RecordBatch.from_pylist(out, pa.schema([("qid", pa.string()), ("estimator", pa.string()), ("bound", pa.float64()), ("prob", pa.float64()), ("sel", pa.float64()), ("missed", pa.int32()), ("steps", pa.int64())]))

    return queries.select("qid", "text").mapInArrow(rows, SCHEMA)


def register_estimator(spark: SparkSession, net: Network, name: str = "estimate_selectivity") -> None:
    """SQL table function: ``SELECT * FROM estimate_selectivity('<?x, type, C> ...')``."""
    blob = pickle.dumps(net)

    @udtf(returnType="estimator string, bound double, prob double, sel double")
    class EstimateSelectivity:
        def __init__(self):
            self.net = pickle.loads(blob)

        def eval(self, text: str):
            q = parse(text)
            for estimator in ("independence", "network"):
                e = ESTIMATORS[estimator](q, self.net)
                yield estimator, e.bound, e.prob, e.sel

    spark.udtf.register(name, EstimateSelectivity)


def pandas_me(exact, estimate):
    """The multiplicative error as a pandas UDF, for columns that are already in pandas pipelines."""
    def error(a, b):
        a, b = a.clip(lower=1.0), b.clip(lower=1.0)
        return pd.concat([a, b], axis=1).max(axis=1) / pd.concat([a, b], axis=1).min(axis=1)

    return F.pandas_udf(error, "double", PandasUDFType.SCALAR)(exact, estimate)
