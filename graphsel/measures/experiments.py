"""The experiments: models by synopsis and size, exact answers of the workload, errors and times of all systems."""

from __future__ import annotations

import os
import threading
import time
from collections import defaultdict
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from math import exp, log
from statistics import mean

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsel.estimate.systems import ESTIMATORS
from graphsel.graph.build import Folded, Graph, docs_graph, fold, star_graph, star_rows
from graphsel.infer.ground import missing_split, tables
from graphsel.measures.error import me, me_value
from graphsel.measures.workload import workload
from graphsel.model.network import PARTS, Facts, Network, facts, folded_facts, learn_many
from graphsel.query.exact import exact_counts, to_sql
from graphsel.query.model import ClassP, Query, RelP, StrP, query, split_phrases
from graphsel.runtime import materialize
from graphsel.synopsis import build as sy
from graphsel.synopsis.filters import load_filters
from graphsel.text.tokens import gram_bag

#: Grams per attribute, for graphs below and from LARGE entities on; the stratified filters take five times as many, which is what
#: fits in the bytes of a list of words with their counts (`synopsis.build.size_bytes`).
SIZES, LARGE_SIZES, LARGE = (50, 100, 500, 1000), (500, 1000, 5000, 10_000), 400_000
SYNOPSES = ("sample", "topk", "sbf")
KINDS = ("docs", "star")
WIDER = 5
#: Models that are learnt of both graphs at once, at most.
FEW = 3
#: The part up to which a model must be learnt for an estimator; the baselines read no more of it.
READS = {"uniform": "values", "independence": "values", "join_independence": "forest", "network": "relations"}
_KEPT: dict[tuple, object] = {}
_MAKING: defaultdict[tuple, threading.Lock] = defaultdict(threading.Lock)


def _once(at: tuple, make):
    """Made by whichever thread asks first; others that ask meanwhile wait for it."""
    with _MAKING[at]:
        if at not in _KEPT:
            _KEPT[at] = make()
        return _KEPT[at]


def together(*makes: Callable[[], object]) -> list:
    """What each of some independent steps gives, all begun at once: their jobs fill the cores that a job with few tasks leaves idle."""
    with ThreadPoolExecutor(len(makes)) as pool:
        return [f.result() for f in [pool.submit(make) for make in makes]]


def _at(spark: SparkSession, sf_dir: str, *more) -> tuple:
    return spark.sparkContext.applicationId, sf_dir, *more


def setting(spark: SparkSession, sf_dir: str, kind: str) -> tuple[Graph, DataFrame]:
    """The graph and the bag of words of its texts, written once per session; values that are one gram each are read from the graph."""

    def make() -> tuple[Graph, DataFrame]:
        made = docs_graph(spark, sf_dir) if kind == "docs" else star_graph(spark, sf_dir, materialize)
        with ThreadPoolExecutor(3) as pool:
            graph = Graph(*pool.map(lambda df: materialize(df, f"graph-{kind}"), (made.class_edges, made.rel_edges, made.attr_edges)))
        whole = graph.attr_edges.where("kind <> 'text'").select("a", "s", F.col("v").alias("gram"), F.lit(1).cast("long").alias("tf"))  # edges are distinct, so these need no count
        return graph, materialize(gram_bag(graph.attr_edges.where("kind = 'text'")), f"bag-{kind}").unionByName(whole)

    return _once(_at(spark, sf_dir, kind, "graph"), make)


def folded_of(spark: SparkSession, sf_dir: str, kind: str) -> Folded | None:
    """The star graph with the entities alike as one, written once per session; texts of documents differ, so these stay as they are."""
    return _once(_at(spark, sf_dir, kind, "folded"), lambda: fold(*star_rows(spark, sf_dir), materialize)) if kind == "star" else None


def learning(spark: SparkSession, sf_dir: str, kind: str) -> tuple[Graph, DataFrame]:
    """The graph and the bag that models are learnt from: folded where that pays."""
    folded = folded_of(spark, sf_dir, kind)
    if folded is None:
        return setting(spark, sf_dir, kind)

    def make() -> tuple[Graph, DataFrame]:
        graph = folded.graph()
        whole = graph.attr_edges.where("kind <> 'text'").select("a", "s", F.col("v").alias("gram"), F.lit(1).cast("long").alias("tf"))
        return graph, materialize(gram_bag(graph.attr_edges.where("kind = 'text'")), "bag-folded").unionByName(whole)

    return _once(_at(spark, sf_dir, kind, "learning"), make)


def counts_of(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """Occurrences and entities of each gram, which all synopses are chosen by, written once per session."""

    def make() -> DataFrame:
        bag = learning(spark, sf_dir, kind)[1]
        if kind == "docs":
            return materialize(sy.gram_counts(bag), f"counts-{kind}")
        return materialize(bag.groupBy("a", "gram").agg(F.sum(F.col("tf") * F.col("s.n")).alias("occ"), F.sum("s.n").alias("ents")), f"counts-{kind}")

    return _once(_at(spark, sf_dir, kind, "counts"), make)


def facts_of(spark: SparkSession, sf_dir: str, kind: str) -> Facts:
    """What all models of the graph share, counted once per session."""

    def make() -> Facts:
        if kind == "docs" or _at(spark, sf_dir, kind, "graph") in _KEPT:
            return facts(setting(spark, sf_dir, kind)[0])
        return folded_facts(folded_of(spark, sf_dir, kind))

    return _once(_at(spark, sf_dir, kind, "facts"), make)


def sizes_of(spark: SparkSession, sf_dir: str, kind: str) -> tuple[int, ...]:
    return SIZES if facts_of(spark, sf_dir, kind).n < LARGE else LARGE_SIZES


def scales(sf_dir: str) -> list[str]:
    """The given folder, and those of smaller scale factors beside it where they are local."""
    base, name = os.path.split(sf_dir.rstrip("/"))
    if not name.startswith("sf") or "://" in sf_dir:
        return [sf_dir]
    smaller = [n for n in os.listdir(base) if n.startswith("sf") and float(n[2:]) < float(name[2:])]
    return [*(os.path.join(base, n) for n in sorted(smaller, key=lambda n: float(n[2:]))), sf_dir]


def synopsis_of(bag: DataFrame, synopsis: str, size: int) -> DataFrame:
    if synopsis == "sample":
        return sy.build_sample(bag, size)
    if synopsis == "topk":
        return sy.build_topk(bag, size)
    if synopsis == "sbf":
        return sy.build_sbf(bag, WIDER * size, mode="print")
    return sy.build_identity(bag)


def models(spark: SparkSession, sf_dir: str, kind: str, wanted: list[tuple[str, int]], upto: str = PARTS[-1]) -> dict[tuple[str, int], Network]:
    """A model for each synopsis and size, learnt up to a part at least; those that the session has not learnt so far yet are learnt together."""
    fuller = PARTS[PARTS.index(upto) :]

    def known(w: tuple[str, int]) -> Network | None:
        return next((_KEPT[at] for at in (_at(spark, sf_dir, kind, *w, part) for part in fuller) if at in _KEPT), None)

    new = [w for w in wanted if known(w) is None]
    if new:
        graph, bag = learning(spark, sf_dir, kind)
        counts, known_facts = together(lambda: counts_of(spark, sf_dir, kind), lambda: facts_of(spark, sf_dir, kind))
        nets = learn_many(graph, bag, {f"{name}-{size}": synopsis_of(counts, name, size) for name, size in new}, known=known_facts, counts=counts, upto=upto)
        for name, size in new:
            net = nets[f"{name}-{size}"]
            if name == "sbf":
                t = time.perf_counter()
                net.filters, net.elements = load_filters(counts, WIDER * size), {}
                net.seconds["synopsis"] += time.perf_counter() - t
            _KEPT[_at(spark, sf_dir, kind, name, size, upto)] = net
    return {w: known(w) for w in wanted}


def model(spark: SparkSession, sf_dir: str, kind: str, synopsis: str, size: int) -> Network:
    return models(spark, sf_dir, kind, [(synopsis, size)])[synopsis, size]


def queries_of(spark: SparkSession, sf_dir: str, kind: str) -> list[Query]:
    return _once(_at(spark, sf_dir, kind, "workload"), lambda: workload(counts_of(spark, sf_dir, kind), kind))


def exact_answers(spark: SparkSession, sf_dir: str, kind: str, threads: int = 8) -> dict[str, int]:
    """Exact counts of the workload over the written graph: queries of one shape together, any others as SQL, several at a time."""

    def make() -> dict[str, int]:
        folded = folded_of(spark, sf_dir, kind)
        graph, bag = learning(spark, sf_dir, kind)
        if folded is not None:
            graph = Graph(graph.class_edges, materialize(folded.rel_edges, f"graph-{kind}"), graph.attr_edges)
        counts, rest = exact_counts(graph, bag, queries_of(spark, sf_dir, kind), names=None if folded is None else folded.every)
        if not rest:
            return counts
        graph, bag = setting(spark, sf_dir, kind)  # SQL has no folded names
        names = {f"{n}_{kind}": df for n, df in (("class_edges", graph.class_edges), ("rel_edges", graph.rel_edges), ("attr_edges", graph.attr_edges), ("grams", bag))}
        for n, df in names.items():
            df.createOrReplaceTempView(n)

        def count(q: Query) -> tuple[str, int]:
            text = to_sql(q)
            for n in names:
                text = text.replace(f"{n.removesuffix(f'_{kind}')} ", f"{n} ")
            return q.name, spark.sql(text).first()[0]

        with ThreadPoolExecutor(threads) as pool:
            return counts | dict(pool.map(count, rest))

    return _once(_at(spark, sf_dir, kind, "exact"), make)


def estimates(spark: SparkSession, sf_dir: str, kinds: tuple[str, ...] = KINDS, synopses: tuple[str, ...] = SYNOPSES, sizes: tuple[int, ...] | None = None, estimators: tuple[str, ...] = ("independence", "network"), runs: int = 1, errors: bool = True) -> DataFrame:
    """One row per graph, estimator, synopsis, size and query: exact answer, estimate, error, missed keywords, steps, mean milliseconds.

    Every run of a query starts with what the model keeps of earlier ones forgotten. Without ``errors`` no exact answers are counted (null).
    """
    rows = _once(_at(spark, sf_dir, kinds, synopses, sizes, estimators, runs, errors), lambda: _rows(spark, sf_dir, kinds, synopses, sizes, estimators, runs, errors))
    out = spark.createDataFrame(rows, "graph string, estimator string, synopsis string, size int, qid string, n_preds int, exact bigint, bound double, prob double, sel double, missed int, steps bigint, ms double")
    return out.withColumn("me", me(F.col("exact"), F.col("sel")))


def _rows(spark: SparkSession, sf_dir: str, kinds: tuple[str, ...], synopses: tuple[str, ...], sizes: tuple[int, ...] | None, estimators: tuple[str, ...], runs: int, errors: bool = True) -> list[tuple]:
    rows, upto = [], max((READS[name] for name in estimators), key=PARTS.index)

    def learnt(kind: str) -> dict[tuple[str, int], Network]:
        return models(spark, sf_dir, kind, [(s, k) for s in synopses for k in sizes or sizes_of(spark, sf_dir, kind)], upto)

    def steps(kind: str) -> list[Callable[[], object]]:
        return [lambda: learnt(kind), *[lambda: exact_answers(spark, sf_dir, kind)] * errors, lambda: queries_of(spark, sf_dir, kind)]

    # all that takes jobs comes first, so that no job runs while an estimate is timed; both graphs at once unless the models are
    # many, since plans that run beside each other are all in the driver's memory
    many = len(synopses) * len(sizes or SIZES) > FEW
    made = [[step() for step in steps(kind)] for kind in kinds] if many else together(*[lambda kind=kind: together(*steps(kind)) for kind in kinds])
    for kind, (nets, *found) in zip(kinds, made, strict=True):
        exact = found[0] if errors else {}
        for (synopsis, size), net in nets.items():
            if upto == "relations":  # cells that lie in files are fetched before
                for rel in sorted({p.rel for q in queries_of(spark, sf_dir, kind) for p in q.preds if isinstance(p, RelP) and not p.const}):
                    tables(net).relation(rel)
            for name in estimators:
                for q in queries_of(spark, sf_dir, kind):
                    times = []
                    for _ in range(runs):
                        net.forget()
                        t = time.perf_counter()
                        e = ESTIMATORS[name](q, net)
                        times.append(time.perf_counter() - t)
                    rows.append((kind, name, synopsis, size, q.name, len(q.preds), exact.get(q.name), e.bound, e.prob, e.sel, e.missed, e.steps, 1000 * mean(times)))
            net.release()  # the next model's arrays take its place
    return rows


def missed_keywords(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``graph, synopsis, size, missed, n_preds`` of every query of the grid, by both estimators: its keywords that the synopsis lacks.

    Nothing but synopses and filters is made; that a filter is wrong only the network sees.
    """
    rows = []
    for kind in KINDS:
        grid = [(s, k) for s in SYNOPSES for k in sizes_of(spark, sf_dir, kind)]
        for (synopsis, size), net in models(spark, sf_dir, kind, grid, "synopsis").items():
            for q in queries_of(spark, sf_dir, kind):
                words = [(p.attr, p.word.lower() if p.attr in net.text else p.word) for p in q.preds if isinstance(p, StrP) and p.word is not None]
                rows += [(kind, synopsis, size, n, len(q.preds)) for n in (sum(net.find(*w) is None for w in words), len(missing_split(q, net)[1]))]
    return spark.createDataFrame(rows, "graph string, synopsis string, size int, missed int, n_preds int")


def single_queries(spark: SparkSession, sf_dir: str, family: str, kind: str = "star", size: int = 100) -> DataFrame:
    """Error of both estimators on each query of a family, and by how much the network's estimate is nearer."""
    net, exact = together(lambda: model(spark, sf_dir, kind, "topk", size), lambda: exact_answers(spark, sf_dir, kind))
    rows = []
    for q in queries_of(spark, sf_dir, kind):
        if q.name.startswith(family):
            i, n = (me_value(exact[q.name], ESTIMATORS[e](q, net).sel) for e in ("independence", "network"))
            rows.append((q.name, exact[q.name], i, n, 1 - n / i))
    return spark.createDataFrame(rows, "qid string, exact bigint, me_independence double, me_network double, gain double")


def keyword_times(spark: SparkSession, sf_dir: str, size: int = 100, runs: int = 5) -> DataFrame:
    """Milliseconds and steps of the queries with seven keywords on one variable: independence, the network with its keywords
    joined to one value, and the network with one table per keyword; caches forgotten, mean of the runs."""
    net, rows = model(spark, sf_dir, "docs", "topk", size), []
    ways = {"independence": lambda q: ESTIMATORS["independence"](q, net), "network_joined": lambda q: ESTIMATORS["network"](q, net, "mixture"), "network_each": lambda q: ESTIMATORS["network"](q, net, "product")}
    for q in queries_of(spark, sf_dir, "docs"):
        if q.name.startswith("C8"):
            for name, f in ways.items():
                times = []
                for _ in range(runs):
                    net.forget()
                    t = time.perf_counter()
                    e = f(q)
                    times.append(1000 * (time.perf_counter() - t))
                rows.append((q.name, name, mean(times), e.steps))
    return spark.createDataFrame(rows, "qid string, way string, ms double, steps bigint")


def phrase_errors(spark: SparkSession, sf_dir: str, size: int = 500, each: int = 12) -> DataFrame:
    """Longer grams: for n of 1, 2 and 3 the size of the word space over all text attributes and the error on phrases of two
    and three words of documents, which a model of n-grams reads in parts of n words at most."""
    graph, _ = setting(spark, sf_dir, "docs")
    text = graph.attr_edges.where("kind = 'text'")
    rest = graph.attr_edges.where("kind <> 'text'")
    known, *made = together(lambda: facts_of(spark, sf_dir, "docs"), *[lambda n=n: materialize(gram_bag(text, n).unionByName(gram_bag(rest)), f"bag-{n}") for n in (1, 2, 3)])
    bags = dict(zip((1, 2, 3), made, strict=True))
    counts = sy.gram_counts(bags[3].where("a = 'text' AND s LIKE 'Document/%'")).withColumn("n", F.size(F.split("gram", " "))).where("n > 1")
    rank = F.row_number().over(Window.partitionBy("n").orderBy(F.desc("ents"), "gram"))
    phrases = [(r["gram"], r["ents"]) for r in counts.withColumn("k", rank).where(F.col("k") <= each).orderBy("n", "k").collect()]  # 2 * each rows

    def learnt(bag: DataFrame) -> tuple[tuple, Network]:
        own = materialize(sy.gram_counts(bag), "counts-n")
        space = own.where("gram is not null").agg(F.count("*").alias("grams"), F.sum("occ").alias("occurrences")).first()
        return space, learn_many(graph, bag, {"": sy.build_topk(own, size)}, known=known, counts=own)[""]

    rows = []
    for n, (space, net) in zip(bags, together(*[lambda bag=bag: learnt(bag) for bag in bags.values()]), strict=True):
        bytes_ = sum(net.size_bytes().values())
        for name in ("independence", "network"):
            errors = [me_value(exact, ESTIMATORS[name](split_phrases(query(ClassP("x", "Document"), StrP("x", "text", w)), n), net).sel) for w, exact in phrases]
            rows.append((n, name, space["grams"], space["occurrences"], bytes_, len(phrases), exp(mean(map(log, errors)))))
    return spark.createDataFrame(rows, "n int, estimator string, grams bigint, occurrences bigint, model_bytes bigint, phrases int, geometric_mean double")
