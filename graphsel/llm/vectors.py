"""Embedding near-dedup: one hierarchical navigable small-world graph per shard, every shard queried.

Vectors are dealt to shards by hash, a graph is built per shard and written to a file of the shared folder,
and each pair of shards is one step of a task, which reads the two files, so that no shard is sent once per
shard: both search the other's graph, so a link that either side finds counts for both. A query whose beam
is full of links is asked again with a beam twice as wide. An audit draws queries from both shards by
hash, whatever was found for them, and compares them with all of the other shard: more are drawn until
``AUDIT`` of them have true links, or ``AUDIT_MOST`` are drawn. While the mean share of its links that an
audited query got is below ``RECALL``, the beam of the task doubles. An audit that meets no true link
decides nothing: the beam stays and the recall is null. Found links are verified by cosine in double precision and leave the task as counts and as one edge per vector to the smallest id
it is connected to there, never as pairs, so a large group of copies costs a row per vector and task.

A shard holds ``SHARD_MOST`` vectors at most, which bounds a task's memory; more rows make more
shards, and the tasks grow with the square of their number, as the method asks for every shard.

Edge cases: vectors that are null, empty, zero or hold null or non-finite components link with nothing
and stay; vectors of different lengths don't link; exact repeats of a row are one vector; rows that
repeat an id with another vector are vectors of their own and one node of the components; a null id
has no component (null) and no edge, but its links count.
"""

from __future__ import annotations

import pickle
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.llm.components import connected_components
from graphsel.llm.warc import _store
from graphsel.llm.worker import held, small_batches
from graphsel.runtime import materialize, shared_dir, table

LEAST = 0.95
SHARDS_LEAST, SHARD_MOST = 8, 8192
#: Neighbours kept per node and layer (twice as many in the lowest), beams while building and at first while searching.
NEIGHBOURS, BUILD_BEAM, BEAM = 12, 40, 24
AUDIT, AUDIT_FIRST, AUDIT_MOST, RECALL = 24, 64, 1024, 0.98
QUERIES_AT_ONCE = 512
#: Beam entries opened in one step of the search.
OPEN = 4
#: Pairs of shards in a task, about.
TASK_PAIRS = 3


class Graph:
    """A navigable small-world graph with layers, built in growing batches and searched for many queries at a time."""

    def __init__(self, vectors: np.ndarray):
        self.v = vectors
        n = len(vectors)
        u = (np.random.default_rng(7).random(n) + 1e-12).clip(max=1.0)
        self.level = np.floor(-np.log(u) / np.log(NEIGHBOURS)).astype(int)
        order = np.argsort(-self.level, kind="stable")
        self.order = order
        top = int(self.level[order[0]]) if n else 0
        self.next = [np.full((n, NEIGHBOURS * (2 if layer == 0 else 1)), -1, np.int32) for layer in range(top + 1)]
        self.start = int(order[0]) if n else -1
        done, size = 1, 1
        while done < n:
            batch = order[done : done + size]
            self._insert(batch, done)
            done += len(batch)
            size = min(QUERIES_AT_ONCE, done)

    def packed(self) -> tuple:
        """The graph without its vectors: of each layer the nodes that are in it, and their neighbours in as few bytes as will do."""
        kind = np.int16 if len(self.v) <= np.iinfo(np.int16).max else np.int32
        nodes = [np.flatnonzero(self.level >= layer).astype(np.int32) for layer in range(1, len(self.next))]
        return self.start, self.next[0].astype(kind), [(own, links[own].astype(kind)) for own, links in zip(nodes, self.next[1:], strict=True)]

    @classmethod
    def unpacked(cls, vectors: np.ndarray, state: tuple) -> Graph:
        """A graph to search, from :meth:`packed` and its vectors."""
        out = cls.__new__(cls)
        out.v = vectors
        out.start, lowest, upper = state
        out.next = [lowest.astype(np.int32)]
        for own, links in upper:
            out.next.append(np.full((len(vectors), NEIGHBOURS), -1, np.int32))
            out.next[-1][own] = links
        return out

    def _insert(self, batch: np.ndarray, done: int) -> None:
        q = self.v[batch]
        entry = np.full((len(batch), 1), self.start)
        inner = q @ q.T
        np.fill_diagonal(inner, -2)
        for layer in range(len(self.next) - 1, -1, -1):
            own = self.level[batch] >= layer
            ids, sims = self.search_layer(q, entry, layer, BUILD_BEAM if own.any() else 1)
            entry = ids[:, :1]
            if not own.any():
                continue
            rows = np.flatnonzero(own)
            mates = np.where(own[None, :], inner, -2)[rows]
            k = min(BUILD_BEAM, mates.shape[1])
            near = np.argpartition(-mates, k - 1, axis=1)[:, :k]
            mate_sims = np.take_along_axis(mates, near, 1)
            ids = np.concatenate([ids[rows], np.where(mate_sims > -2, batch[near], -1)], 1)
            sims = np.concatenate([sims[rows], mate_sims], 1)
            wide = self.next[layer].shape[1]
            chosen = self._diverse(ids, sims, NEIGHBOURS)
            self.next[layer][batch[rows], :NEIGHBOURS] = chosen
            src = np.repeat(batch[rows], NEIGHBOURS)
            dst = chosen.reshape(-1)
            src, dst = src[dst >= 0], dst[dst >= 0]
            self._back(layer, dst, src, wide)

    def _back(self, layer: int, at: np.ndarray, new: np.ndarray, wide: int) -> None:
        """Add ``new`` to the neighbours of ``at``; rows that overflow keep a diverse choice."""
        order = np.argsort(at, kind="stable")
        at, new = at[order], new[order]
        nodes, first, count = np.unique(at, return_index=True, return_counts=True)
        most = int(min(count.max(), 4 * wide))
        grid = np.full((len(nodes), most), -1, np.int64)
        place = np.arange(len(at)) - np.repeat(first, count)
        fits = place < most
        grid[np.repeat(np.arange(len(nodes)), count)[fits], place[fits]] = new[fits]
        grid = np.concatenate([self.next[layer][nodes], grid], 1)
        grid.sort(axis=1)
        grid[:, 1:][grid[:, 1:] == grid[:, :-1]] = -1
        for k in range(0, len(nodes), 256):
            part, own = grid[k : k + 256], nodes[k : k + 256]
            sims = np.einsum("nd,nkd->nk", self.v[own], self.v[part])
            sims[part < 0] = -2
            free = (part >= 0).sum(1) <= wide
            best = np.argsort(-sims, axis=1, kind="stable")[:, :wide]
            plain = np.where(np.take_along_axis(sims, best, 1) > -2, np.take_along_axis(part, best, 1), -1)
            out = np.full((len(own), wide), -1, np.int64)
            out[:, : plain.shape[1]] = plain
            if (~free).any():
                out[~free] = self._diverse(part[~free], sims[~free], wide)
            self.next[layer][own] = out

    def _diverse(self, ids: np.ndarray, sims: np.ndarray, most: int) -> np.ndarray:
        """Of each row's candidates: those nearer to the row's node than to any chosen before, then the nearest others."""
        order = np.argsort(-sims, axis=1, kind="stable")[:, : 2 * BUILD_BEAM]
        ids, sims = np.take_along_axis(ids, order, 1), np.take_along_axis(sims, order, 1)
        x = self.v[ids]
        between = np.einsum("nad,nbd->nab", x, x)
        ok = sims > -2
        chosen = np.zeros(ids.shape, bool)
        closest = np.full(ids.shape, -2.0, np.float32)
        number = np.zeros(len(ids), int)
        for k in range(ids.shape[1]):
            take = ok[:, k] & (number < most) & (sims[:, k] > closest[:, k])
            chosen[:, k] = take
            number += take
            closest = np.where(take[:, None], np.maximum(closest, between[:, k]), closest)
        rank = np.where(chosen, 0, np.where(ok, 1, 2)) * ids.shape[1] + np.arange(ids.shape[1])
        best = np.argsort(rank, axis=1)[:, :most]
        out = np.full((len(ids), most), -1, np.int64)
        out[:, : best.shape[1]] = np.where(np.take_along_axis(ok, best, 1), np.take_along_axis(ids, best, 1), -1)
        return out

    def search_layer(self, q: np.ndarray, entry: np.ndarray, layer: int, beam: int) -> tuple[np.ndarray, np.ndarray]:
        """Best ``beam`` nodes per query by similarity, best first (-1 and -2 where there are fewer)."""
        n, links = len(q), self.next[layer]
        seen = np.zeros((n, len(self.v) + 1), bool)
        ids = np.full((n, beam), -1, np.int64)
        sims = np.full((n, beam), -2.0, np.float32)
        opened = np.ones((n, beam), bool)
        e = entry[:, :beam]
        ids[:, : e.shape[1]] = e
        sims[:, : e.shape[1]] = np.where(e >= 0, np.einsum("nd,nkd->nk", q, self.v[e]), -2)
        opened[:, : e.shape[1]] = e < 0
        seen[np.arange(n)[:, None], e] = True
        open_at_once = min(OPEN, beam)
        live = np.arange(n)
        while len(live):
            s, o, i = sims[live], opened[live], ids[live]
            pick = np.argsort(np.where(o, np.inf, -s), axis=1, kind="stable")[:, :open_at_once]
            fresh = ~np.take_along_axis(o, pick, 1)
            going = fresh.any(1)
            if not going.all():
                live = live[going]
                continue
            nodes = np.where(fresh, np.take_along_axis(i, pick, 1), -1)
            np.put_along_axis(o, pick, True, 1)
            near = np.where(nodes[:, :, None] >= 0, links[nodes], -1).reshape(len(live), -1)
            near.sort(axis=1)
            twice = np.zeros(near.shape, bool)
            twice[:, 1:] = near[:, 1:] == near[:, :-1]
            known = seen[live[:, None], near] | (near < 0) | twice
            seen[live[:, None], near] = True
            sim = np.einsum("nd,nkd->nk", q[live], self.v[near])
            sim[known] = -2
            all_s = np.concatenate([s, sim], 1)
            best = np.argsort(-all_s, axis=1, kind="stable")[:, :beam]
            sims[live] = np.take_along_axis(all_s, best, 1)
            ids[live] = np.take_along_axis(np.concatenate([i, np.where(known, -1, near)], 1), best, 1)
            opened[live] = np.take_along_axis(np.concatenate([o, known], 1), best, 1)
        return ids, sims

    def search(self, q: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
        entry = np.full((len(q), 1), self.start)
        for layer in range(len(self.next) - 1, 0, -1):
            entry = self.search_layer(q, entry, layer, 1)[0]
        return self.search_layer(q, entry, 0, min(beam, len(self.v)))


def _find(graph: Graph, exact: np.ndarray, queries: np.ndarray, beam: int, links: np.ndarray) -> None:
    """Set ``links[q, x]`` for what the graph finds at LEAST or above; ``queries`` and ``exact`` are unit rows in double precision."""
    q32, n = queries.astype(np.float32), len(graph.v)
    todo, beam = np.arange(len(queries)), min(beam, n)
    while len(todo):
        again = []
        at_once = max(16, min(QUERIES_AT_ONCE, QUERIES_AT_ONCE * 64 // beam))
        for k in range(0, len(todo), at_once):
            own = todo[k : k + at_once]
            ids, sims = graph.search(q32[own], beam)
            r, c = np.nonzero(sims >= LEAST - 1e-5)
            x = ids[r, c]
            for m in range(0, len(r), 200_000):
                a, b = own[r[m : m + 200_000]], x[m : m + 200_000]
                ok = np.einsum("nd,nd->n", queries[a], exact[b]) >= LEAST
                links[a[ok], b[ok]] = True
            if beam < n:
                again.append(own[sims[:, -1] >= LEAST - 1e-5])
        todo = np.concatenate(again) if again else np.zeros(0, int)
        beam = min(2 * beam, n)


def _audit(va: np.ndarray, vb: np.ndarray, same: bool, first: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows of ``va`` drawn evenly (rows lie in hash order), with their true links to all of ``vb``."""
    order = np.argsort((np.arange(first, first + len(va)) * 0.6180339887498949) % 1, kind="stable")
    rows, links, number = [], [], AUDIT_FIRST
    at = hits = 0
    while at < min(len(va), AUDIT_MOST) and hits < AUDIT:
        own = order[at : min(at + number, AUDIT_MOST)]
        true = va[own] @ vb.T >= LEAST
        if same:
            true[np.arange(len(own)), own] = False
        rows.append(own)
        links.append(true)
        hits += int(true.any(1).sum())
        at, number = at + len(own), 2 * number
    return np.concatenate(rows), np.concatenate(links)


def search_pair(a: tuple[Graph, np.ndarray], b: tuple[Graph, np.ndarray], same: bool) -> tuple[np.ndarray, float | None, int]:
    """Links between two shards (rows of a by rows of b), the recall of the last audit (None if it met no link), and its beam."""
    (ga, va), (gb, vb) = a, b
    beam = BEAM
    rows, in_rows = _audit(va, vb, same, 1)
    cols, in_cols = _audit(vb, va, same, 2)
    while True:
        links = np.zeros((len(va), len(vb)), bool)
        _find(gb, vb, va, beam, links)
        if not same:
            other = np.zeros((len(vb), len(va)), bool)
            _find(ga, va, vb, beam, other)
            links |= other.T
        else:
            links |= links.T
            np.fill_diagonal(links, False)
        true = np.concatenate([in_rows.sum(1), in_cols.sum(1)])
        got = np.concatenate([(in_rows & links[rows]).sum(1), (in_cols & links[:, cols].T).sum(1)])
        share = got[true > 0] / true[true > 0]
        recall = float(share.mean()) if len(share) else None
        if recall is None or recall >= RECALL or beam >= max(len(va), len(vb)):
            return links, recall, beam
        beam *= 2


def _local_roots(links: np.ndarray, ia: np.ndarray, ib: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Smallest id that each row and column is connected to."""
    la, lb = ia.copy(), ib.copy()
    big = np.iinfo(np.int64).max
    rows, cols = np.flatnonzero(links.any(1)), np.flatnonzero(links.any(0))
    m = links[np.ix_(rows, cols)]
    while len(rows):
        was = la[rows].sum(dtype=object), lb[cols].sum(dtype=object)
        for k in range(0, len(rows), 256):
            own = rows[k : k + 256]
            la[own] = np.minimum(la[own], np.where(m[k : k + 256], lb[cols], big).min(1))
        for k in range(0, len(cols), 256):
            own = cols[k : k + 256]
            lb[own] = np.minimum(lb[own], np.where(m[:, k : k + 256].T, la[rows], big).min(1))
        if was == (la[rows].sum(dtype=object), lb[cols].sum(dtype=object)):
            break
    return la, lb


def _unit(v: np.ndarray) -> np.ndarray:
    v = v.astype(np.float64)
    v = v / np.abs(v).max(1, keepdims=True)
    return v / np.sqrt(np.einsum("nd,nd->n", v, v))[:, None]


def _build(folder: str) -> Callable[[tuple, pd.DataFrame], pd.DataFrame]:
    """One shard's vectors as they came and its graph, to a file; attempts write files of their own, and the one that is told of counts."""

    def shard(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["h", "id"], kind="stable")
        raw = np.array(rows["v"].tolist())
        graph = Graph(_unit(raw).astype(np.float32))
        ids = rows["id"]
        store, base = _store(folder)
        store.create_dir(base, recursive=True)
        name = f"{key[0]}-{key[1]}-{uuid.uuid4().hex[:12]}"
        with store.open_output_stream(f"{base}/{name}") as out:
            out.write(pickle.dumps((raw, graph.packed(), ids.fillna(0).to_numpy(np.int64), ids.isna().to_numpy(), rows["h"].to_numpy(np.int64))))
        return pd.DataFrame({"dim": [key[0]], "shard": [key[1]], "file": [name]})

    return shard


def _load(folder: str, name: str) -> tuple:
    """Unit vectors in double precision, graph, ids, which of them are null, hashes."""
    store, base = _store(folder)
    with store.open_input_stream(f"{base}/{name}") as file:
        raw, state, *rest = pickle.loads(file.read())
    exact = _unit(raw)
    return exact, Graph.unpacked(exact.astype(np.float32), state), *rest


def _pair(a: tuple, b: tuple, same: bool) -> pd.DataFrame:
    links, recall, beam = search_pair((a[1], a[0]), (b[1], b[0]), same)
    roots = _local_roots(links, np.where(a[3], np.iinfo(np.int64).max, a[2]), np.where(b[3], np.iinfo(np.int64).max, b[2]))
    out = []
    for side, count, root in ((a, links.sum(1), roots[0]), (b, links.sum(0), roots[1]))[: 1 if same else 2]:
        on = count > 0
        out.append(pd.DataFrame({"id": pd.array(np.where(side[3], 0, side[2])[on], "Int64"), "h": side[4][on], "n": count[on], "root": root[on], "none": side[3][on]}))
    out = pd.concat(out)
    out.loc[out["none"].to_numpy(bool), "id"] = pd.NA
    return out.drop(columns="none").assign(recall=np.nan if recall is None else recall, beam=beam)


def _pairs(folder: str) -> Callable[[Iterator[pd.DataFrame]], Iterator[pd.DataFrame]]:
    """Pairs of files; those of a task lie by their first, which is kept until another comes."""

    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for first, second in sorted(zip(batch["file"], batch["other"], strict=True)):
                a = held((folder, first), lambda name=first: _load(folder, name))
                yield _pair(a, a if first == second else _load(folder, second), first == second)

    return rows


def usable(v: Column) -> Column:
    """Not null, not empty, all components finite, and not all zero."""
    d = v.cast("array<double>")
    fine = F.forall(d, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(v.isNotNull() & (F.size(v) > 0) & fine & F.exists(d, lambda x: x != 0), F.lit(False))


def near_vectors(table_: DataFrame, vec_id: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """``id, n_links, component_id`` of every vector; ``recall`` and ``beam`` of the worst task it had links in."""
    spark = table_.sparkSession
    small_batches(spark)
    kind = table_.schema[vector].dataType
    stays = kind.typeName() == "array" and kind.elementType.typeName() == "float"  # a float goes to double and back unchanged
    v = F.col(vector).cast("array<double>")
    rows = table_.select(F.col(vec_id).cast("long").alias("id"), F.xxhash64(F.col(vec_id).cast("long").alias("id"), v.alias("v")).alias("h"), (F.col(vector) if stays else v).alias("v"))
    fine = rows.where(usable(F.col("v")))
    n = fine.count()
    shards = max(SHARDS_LEAST, -(-n // (SHARD_MOST * 7 // 8)))
    dealt = fine.dropDuplicates(["id", "h"]).select("id", "h", "v", F.size("v").alias("dim"), F.pmod("h", F.lit(shards)).cast("int").alias("shard"))
    folder = f"{shared_dir(spark)}/vector-shards-{uuid.uuid4().hex[:12]}"
    files = materialize(dealt.groupBy("dim", "shard").applyInPandas(_build(folder), "dim int, shard int, file string"), "vector-graphs")
    other = files.select(F.col("dim").alias("d"), F.col("shard").alias("s"), F.col("file").alias("other"))
    pairs = files.join(other, (F.col("dim") == F.col("d")) & (F.col("shard") <= F.col("s"))).select("dim", "shard", "s", "file", "other")
    number = files.groupBy("dim").agg(F.count("*").alias("k")).agg(F.sum(F.expr("k * (k + 1) div 2"))).first()[0] or 0
    dealt_pairs = pairs.repartitionByRange(max(1, number // TASK_PAIRS), "dim", "shard", "s").select("file", "other")
    found = materialize(dealt_pairs.mapInPandas(_pairs(folder), "id bigint, h bigint, n bigint, root bigint, recall double, beam bigint"), "vector-links")
    counts = found.groupBy(F.col("id").alias("ci"), F.col("h").alias("ch")).agg(F.sum("n").alias("n"), F.min(F.nanvl("recall", F.lit(None).cast("double"))).alias("recall"), F.max("beam").alias("beam"))
    nodes = connected_components(found.where(F.col("id").isNotNull() & (F.col("root") != F.lit((1 << 63) - 1))).select(F.col("id").alias("a"), F.col("root").alias("b")))
    nodes = nodes.select(F.col("node").alias("node_id"), "component")
    out = rows.select("id", "h").distinct().join(counts, F.col("id").eqNullSafe(F.col("ci")) & (F.col("h") == F.col("ch")), "left").join(nodes, F.col("id") == F.col("node_id"), "left")
    return out.select("id", F.coalesce("n", F.lit(0).cast("long")).alias("n_links"), F.coalesce("component", "id").alias("component_id"), "recall", "beam")


def op2_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_vectors(table(spark, sf_dir, "embeddings"))
    return out.select(F.col("id").alias("vec_id"), "n_links", "component_id", (F.col("id") == F.col("component_id")).alias("kept"), "recall", "beam")
