"""MinHash near-dedup with dart signatures of weighted shingle bags.

A document is the bag of its five-word shingles, a shingle's weight being how often it occurs. Darts
come from a Poisson process that depends on the shingle alone: each unit of weight is a region in
which darts arrive at increasing heights, with gaps and coordinates drawn from hashes of (shingle,
unit, number). A document of total weight w takes the darts below the height ``DARTS / w`` in its
regions, and keeps the lowest of each of ``COORDINATES`` coordinates; where one stays bare the height
is doubled. Two documents agree in a coordinate with a probability that is their weighted Jaccard
similarity. Work is about one step per shingle plus ``DARTS`` per document, whatever its length.

``BANDS`` bands of ``ROWS`` coordinates are joined. In a bucket every text meets the smallest id
(a star, never all pairs); pairs are verified by the exact weighted similarity of the whole texts.
Texts of buckets that still hold several components are settled in blocks: two blocks of a cluster
are one task, which measures all pairs between them exactly and returns only the edges of components. Exact copies are one class from the start, and only its smallest id is signed and joined.

Edge cases: a null text counts as empty; texts without words are alike only if they are equal; texts
of one to four words have one shingle; rows that repeat an id are told apart by their text for
signing and share a class; a null id has a class of its own unless it is a copy, and is the smallest
then (its class is null).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.llm.columns import word_list
from graphsel.llm.components import connected_components
from graphsel.llm.sieve import sieve
from graphsel.llm.worker import small_batches
from graphsel.runtime import materialize, table

SHINGLE, LEAST = 5, 0.8
BANDS, ROWS = 26, 5
COORDINATES = BANDS * ROWS
DARTS = COORDINATES * (float(np.log(COORDINATES)) + 2)
_U = np.uint64
#: Words handled at once in a Python worker.
PIECE = 100_000
#: Words and texts in a block of a cluster that stars leave open, at most; items, and texts of the first block, compared at once.
BLOCK, BLOCK_TEXTS, ITEMS, TILE = 200_000, 2048, 4096, 512
#: A cluster is cut into this many blocks at least, if they hold BLOCK_FEW texts, so that its pairs of blocks occupy many tasks.
BLOCKS_LEAST, BLOCK_FEW = 128, 64


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser with good avalanche (shift, multiply, shift)."""
    with np.errstate(over="ignore"):
        x = x ^ (x >> _U(32))
        x = x * _U(0xD6E8FEB86659FD93)
        x = x ^ (x >> _U(32))
        x = x * _U(0xD6E8FEB86659FD93)
        return x ^ (x >> _U(32))


def shingle_bags(words: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``doc, shingle, weight`` of documents whose word hashes are ``words[starts[d]:starts[d + 1]]``, sorted by document and shingle."""
    n = np.diff(starts)
    w = np.concatenate([words.astype(np.int64).view(_U), np.zeros(SHINGLE - 1, _U)])
    h = np.zeros(len(words), _U)
    left = np.repeat(starts[1:], n) - np.arange(len(words))
    with np.errstate(over="ignore"):
        for k in range(SHINGLE):
            part = np.where(left > k, w[k : k + len(words)], _U(0))
            h = _mix(h * _U(0x9E3779B97F4A7C15) + part + _U(k + 1))
    doc = np.repeat(np.arange(len(n)), n)
    place = np.arange(len(words)) - np.repeat(starts[:-1], n)
    whole = (left >= SHINGLE) | (place == 0)
    doc, h = doc[whole], h[whole]
    order = np.lexsort((h, doc))
    doc, h = doc[order], h[order]
    new = np.ones(len(h), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (h[1:] != h[:-1])
    at = np.flatnonzero(new)
    return doc[at], h[at], np.diff(np.append(at, len(h)))


def dart_signatures(doc: np.ndarray, item: np.ndarray, weight: np.ndarray, n_docs: int) -> tuple[np.ndarray, np.ndarray]:
    """Lowest dart of each coordinate, as 64-bit names (n_docs x COORDINATES), and which documents have any."""
    out = np.zeros((n_docs, COORDINATES), _U)
    total = np.bincount(doc, weight, n_docs)
    todo, height = total > 0, np.divide(DARTS, total, out=np.zeros(n_docs), where=total > 0)
    signed = todo.copy()
    while todo.any():
        own = todo[doc]
        d, x, w = doc[own], item[own], weight[own]
        units = np.ceil(w).astype(np.int64)
        region = np.repeat(np.arange(len(d)), units)
        unit = np.arange(len(region)) - np.repeat(np.cumsum(units) - units, units)
        with np.errstate(over="ignore"):
            seed = _mix(x[region] + unit.astype(_U) * _U(0xA0761D6478BD642F))
        part = w[region] - unit
        rd, y, limit, number = d[region], np.zeros(len(region)), height[d[region]], 0
        found: list[tuple[np.ndarray, ...]] = []
        while len(rd):
            number += 1
            with np.errstate(over="ignore"):
                dart = _mix(seed + _U(number) * _U(0xE7037ED1A0B428DB))
            y = y - np.log(((dart >> _U(11)).astype(np.float64) + 0.5) * 2.0**-53)
            low = y < limit
            seed, part, rd, y, limit, dart = seed[low], part[low], rd[low], y[low], limit[low], dart[low]
            name = _mix(dart ^ _U(0x8EBC6AF09C88C6E3))
            hit = ((name >> _U(40)).astype(np.float64) * 2.0**-24) < part
            found.append((rd[hit] * COORDINATES + (name[hit] & _U(0xFFFFF)).astype(np.int64) % COORDINATES, y[hit], name[hit]))
        cell, y, name = (np.concatenate(c) for c in zip(*found, strict=True))
        order = np.lexsort((y, cell))
        cell, name = cell[order], name[order]
        first = np.ones(len(cell), bool)
        first[1:] = cell[1:] != cell[:-1]
        cell, name = cell[first], name[first]
        full = np.bincount(cell // COORDINATES, minlength=n_docs) == COORDINATES
        ready = full[cell // COORDINATES]
        out.reshape(-1)[cell[ready]] = name[ready]
        todo &= ~full
        height *= 2
    return out, signed


def band_keys(signatures: np.ndarray) -> np.ndarray:
    """One 64-bit key per band, the band's number included."""
    s = signatures.reshape(len(signatures), BANDS, ROWS)
    h = np.broadcast_to(np.arange(1, BANDS + 1).astype(_U), s.shape[:2]).copy()
    with np.errstate(over="ignore"):
        for k in range(ROWS):
            h = _mix(h * _U(0x9E3779B97F4A7C15) + s[:, :, k])
    return h.view(np.int64)


def _pieces(starts: np.ndarray) -> Iterator[tuple[int, int]]:
    """Runs of documents with about PIECE words."""
    at, n = 0, len(starts) - 1
    while at < n:
        to = max(at + 1, min(n, int(np.searchsorted(starts, starts[at] + PIECE, "right")) - 1))
        yield at, to
        at = to


def _flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    starts = column.offsets.to_numpy(zero_copy_only=False).astype(np.int64)
    return column.values.to_numpy(zero_copy_only=False), starts


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        words, starts = _flat(batch.column("words"))
        for at, to in _pieces(starts):
            cut = starts[at : to + 1]
            doc, item, weight = shingle_bags(words[cut[0] : cut[-1]], cut - cut[0])
            signatures, signed = dart_signatures(doc, item, weight.astype(np.float64), to - at)
            keys = band_keys(signatures)
            size = np.where(signed, BANDS, 0)
            lists = pa.ListArray.from_arrays(np.concatenate([[0], np.cumsum(size)]).astype(np.int32), keys[signed].reshape(-1))
            part = batch.slice(at, to - at)
            yield pa.RecordBatch.from_arrays([part.column("id"), part.column("digest"), lists], ["id", "digest", "bands"])


def _similarity(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Exact weighted Jaccard similarity of the two texts of each row."""
    for batch in batches:
        (wa, sa), (wb, sb) = _flat(batch.column("words_a")), _flat(batch.column("words_b"))
        out = np.zeros(batch.num_rows)
        for at, to in _pieces(sa + sb):
            bags = []
            for w, s in ((wa, sa), (wb, sb)):
                cut = s[at : to + 1]
                bags.append(shingle_bags(w[cut[0] : cut[-1]], cut - cut[0]))
            doc, item = (np.concatenate([x[k] for x in bags]) for k in (0, 1))
            weight = np.concatenate([x[2] for x in bags])
            order = np.lexsort((item, doc))
            doc, item, weight = doc[order], item[order], weight[order]
            both = np.flatnonzero((doc[1:] == doc[:-1]) & (item[1:] == item[:-1]))
            shared = np.bincount(doc[both], np.minimum(weight[both], weight[both + 1]), to - at)
            whole = np.bincount(doc, weight, to - at) - shared
            out[at:to] = np.divide(shared, whole, out=np.zeros(to - at), where=whole > 0)
        yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b"), pa.array(out)], ["a", "b", "similarity"])


def _word_hashes(text: str):
    return F.transform(word_list(F.col(text)), lambda w: F.xxhash64(w))


def _verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """``a, b, similarity`` of the pairs at or above LEAST; the texts of both sides are joined and measured as rows pass."""
    words = texts.select("id", _word_hashes("text").alias("words"))
    of_a, of_b = words.toDF("ia", "words_a"), words.toDF("ib", "words_b")
    rows = pairs.join(of_b, F.col("b") == F.col("ib")).select("a", "b", "words_b").join(of_a, F.col("a") == F.col("ia")).select("a", "b", "words_a", "words_b")
    kind = dict(pairs.dtypes)["a"]
    return rows.mapInArrow(_similarity, f"a {kind}, b {kind}, similarity double").where(F.col("similarity") >= LEAST)


def _near(doc: np.ndarray, item: np.ndarray, in_first: np.ndarray, place: np.ndarray, size: np.ndarray, left: np.ndarray, right: np.ndarray, same: bool) -> np.ndarray:
    """Which of the texts ``left`` (a run of the first block) and ``right`` are alike; items are sorted, and only ITEMS of them are laid out at once."""
    both = np.zeros((len(left), len(right)), np.float32)
    low = place[left[0]]
    for at in range(0, int(item[-1]) + 1 if len(item) else 0, ITEMS):
        lo, hi = np.searchsorted(item, [at, at + ITEMS])
        d, c, a = doc[lo:hi], item[lo:hi] - at, in_first[lo:hi]
        row = place[d] - low
        own = a & (row >= 0) & (row < len(left))
        if not own.any():
            continue
        x = np.zeros((len(left), ITEMS), np.float32)
        x[row[own], c[own]] = 1
        y = np.zeros((len(right), ITEMS), np.float32)
        other = a if same else ~a
        y[place[d[other]], c[other]] = 1
        both += x @ y.T
    near = both >= LEAST * (size[left][:, None] + size[right][None, :] - both)
    near &= both > 0
    near[left[:, None] == right[None, :]] = False
    return near


def _compare(key: tuple, rows: pa.Table) -> pa.Table:
    """All links between the texts of two blocks of a cluster, as edges to the smallest id they lead to.

    The k-th occurrence of a shingle is an item of its own, so the weighted similarity of two bags is
    the plain one of two sets of items, and their intersections are a product of 0-1 matrices.
    """
    _, first, second = (k.as_py() for k in key)
    rows = rows.combine_chunks()
    words, starts = _flat(rows.column("words").chunk(0))
    doc, shingle, weight = shingle_bags(words, starts - starts[0])
    size = np.bincount(doc, weight, rows.num_rows)
    again = np.arange(weight.sum()) - np.repeat(np.cumsum(weight) - weight, weight)
    with np.errstate(over="ignore"):
        item = _mix(np.repeat(shingle, weight) + again.astype(_U) * _U(0xA0761D6478BD642F))
    doc = np.repeat(doc, weight)
    _, item, number = np.unique(item, return_inverse=True, return_counts=True)
    shared = number[item] > 1
    doc, item = doc[shared], (np.cumsum(number > 1) - 1)[item[shared]]
    order = np.argsort(item, kind="stable")
    doc, item = doc[order], item[order]
    block = rows.column("block").to_numpy()
    left, right = np.flatnonzero(block == first), np.flatnonzero(block == second)
    place = np.zeros(rows.num_rows, np.int64)
    place[left] = np.arange(len(left))
    place[right] = np.arange(len(right))
    near = np.zeros((len(left), len(right)), bool)
    for top in range(0, len(left), TILE):
        near[top : top + TILE] = _near(doc, item, block[doc] == first, place, size, left[top : top + TILE], right, first == second)
    ids = rows.column("id").to_numpy()
    ends = [np.flatnonzero(near.any(1)), np.flatnonzero(near.any(0))]
    near = near[np.ix_(*ends)]
    labels = [ids[left[ends[0]]].copy(), ids[right[ends[1]]].copy()]
    if near.size:
        top = ids.max()
        while True:
            a = np.minimum(labels[0], np.where(near, labels[1][None, :], top).min(1))
            b = np.minimum(labels[1], np.where(near, a[:, None], top).min(0))
            if (a == labels[0]).all() and (b == labels[1]).all():
                break
            labels = [a, b]
    return pa.table({"a": np.concatenate(labels), "b": np.concatenate([ids[left[ends[0]]], ids[right[ends[1]]]])})


def _settled(links: DataFrame, rows: DataFrame, texts: DataFrame) -> DataFrame:
    """Links between texts that share a bucket but not a component of ``links``; ``rows`` is (band, id).

    Texts that open buckets connect are a cluster, cut into blocks of about ``BLOCK`` words and
    ``BLOCK_TEXTS`` texts. Blocks meet in pairs, but for those of the cluster's largest component among
    themselves. Pairs of blocks are dealt out one by one, so a large cluster is many tasks, and a task
    sees two blocks at a time. Only edges leave it, never pairs.
    """
    kind = dict(texts.dtypes)["id"]
    comp = connected_components(links).select(F.col("node").alias("of"), "component")
    placed = materialize(rows.join(comp, F.col("id") == F.col("of"), "left").select("band", "id", F.coalesce("component", "id").alias("component")), "dart-placed")
    mixed = placed.groupBy("band").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.min("id").alias("head")).where("low < high").select(F.col("band").alias("mixed"), "head")
    open_rows = materialize(placed.join(mixed, F.col("band") == F.col("mixed")).select("id", "component", "head"), "dart-open")
    cluster = connected_components(open_rows.select(F.col("head").alias("a"), F.col("id").alias("b"))).select(F.col("node").alias("cn"), F.col("component").alias("cluster"))
    members = open_rows.select("id", "component").distinct().join(cluster, F.col("id") == F.col("cn")).select("id", "component", "cluster")
    worded = texts.select(F.col("id").alias("wi"), _word_hashes("text").alias("words"))
    members = materialize(members.join(worded, F.col("id") == F.col("wi")).select("id", "component", "cluster", "words"), "dart-clusters")
    sums = members.groupBy("cluster", "component").agg(F.sum(F.size("words")).alias("n"), F.count("*").alias("texts"))
    giant = sums.groupBy(F.col("cluster").alias("gc")).agg(F.max(F.struct("n", "component", "texts")).alias("giant"), F.sum("n").alias("all"), F.sum("texts").alias("all_texts"))

    texts_each = F.least(F.lit(BLOCK_TEXTS), F.greatest(F.lit(min(BLOCK_FEW, BLOCK_TEXTS)), F.ceil(F.col("all_texts") / BLOCKS_LEAST)))

    def blocks(words: Column, count: Column) -> Column:
        return F.ceil(F.greatest(words / BLOCK, count / texts_each)).cast("int")

    g, o = blocks(F.col("giant.n"), F.col("giant.texts")), blocks(F.col("all") - F.col("giant.n"), F.col("all_texts") - F.col("giant.texts"))
    giant = giant.select("gc", F.col("giant.component").alias("giant"), g.alias("g"), o.alias("o"))
    dealt = members.join(giant, F.col("cluster") == F.col("gc"))
    in_giant = F.col("component") == F.col("giant")
    spread = F.xxhash64("id", F.lit("block"))
    dealt = dealt.withColumn("block", F.when(in_giant, F.pmod(spread, F.greatest("g", F.lit(1)))).otherwise(F.col("g") + F.pmod(spread, F.greatest("o", F.lit(1)))).cast("int"))
    partners = F.when(in_giant, F.sequence(F.col("g"), F.col("g") + F.greatest("o", F.lit(1)) - 1)).otherwise(F.sequence(F.lit(0), F.col("g") + F.greatest("o", F.lit(1)) - 1))
    dealt = dealt.select("id", "cluster", "block", "words", F.explode(partners).alias("with")).select("cluster", F.least("block", "with").alias("i"), F.greatest("block", "with").alias("j"), "block", "id", "words")
    edges = dealt.repartition("cluster", "i", "j").groupBy("cluster", "i", "j").applyInArrow(_compare, f"a {kind}, b {kind}")
    return materialize(edges.where("a <> b").distinct(), "dart-settled")


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``id, digest, copy_of, class_id`` for each distinct (id, text): the smallest id with this very text, and the smallest of its class."""
    small_batches(docs.sparkSession)
    members, links = _classes(docs, doc_id, text)
    comp = connected_components(links).select(F.col("node").alias("of"), "component")
    out = members.join(comp, F.col("copy_of") == F.col("of"), "left")
    return out.select("id", "digest", "copy_of", F.coalesce("component", "copy_of").alias("class_id"))


def _classes(docs: DataFrame, doc_id: str, text: str) -> tuple[DataFrame, DataFrame]:
    """Members (id, digest, copy_of), and links between texts that differ."""
    kind = dict(docs.dtypes)[doc_id]
    body = docs.select(F.col(doc_id).alias("id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    hashed = body.select("id", F.unhex(F.sha2("text", 256)).alias("digest"), _word_hashes("text").alias("words"))
    signed = materialize(hashed.mapInArrow(_sign, f"id {kind}, digest binary, bands array<bigint>"), "dart-signed")
    classes = signed.select("id", "digest").distinct()
    own = classes.groupBy(F.col("digest").alias("d")).agg(F.min("id").alias("copy_of"))
    members = materialize(classes.join(own, F.col("digest") == F.col("d"), "left").select("id", "digest", "copy_of"), "dart-copies")
    heads = members.where("id = copy_of").select(F.col("id").alias("hi"), F.col("digest").alias("hd"))
    heads = materialize(signed.join(heads, (F.col("id") == F.col("hi")) & (F.col("digest") == F.col("hd")), "left_semi").select("id", "bands"), "dart-heads")
    bands = heads.select("id", F.explode("bands").alias("band"))
    buckets = bands.groupBy("band").agg(F.count("*").alias("n"), F.min("id").alias("head"), F.max("id").alias("tail")).where("head < tail").select(F.col("band").alias("in_band"), "head")
    linked = materialize(bands.join(buckets, F.col("band") == F.col("in_band")).select("band", "id", "head"), "dart-buckets")
    pairs = materialize(linked.where("id <> head").select(F.col("head").alias("a"), F.col("id").alias("b")).distinct(), "dart-stars")
    named = linked.select(F.col("id").alias("n")).distinct()
    maybe, _ = sieve(body, F.col("id"), named, F.col("n"))
    texts = materialize(maybe.join(named, F.col("id") == F.col("n"), "left_semi").distinct(), "dart-texts")
    links = materialize(_verified(pairs, texts), "dart-links").select("a", "b")
    return members, links.union(_settled(links, linked.select("band", "id").distinct(), texts))


def op7_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select(F.col("id").alias("doc_id"), "copy_of", "class_id", (F.col("id") == F.col("class_id")).alias("kept"))
