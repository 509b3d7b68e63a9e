"""Byte-level BPE encoding and decoding with a hierarchical-bitmap rank queue.

The pending merges are kept in buckets, one per rank, holding positions of a linked list of tokens.
A bitmap of two levels says which buckets hold anything; the lowest set bit of each level leads to the
next rank. A position whose token has changed since it was queued is stale and is skipped. A merge
queues at most two new positions, so a pre-token of n bytes takes O(n) steps however long it is.
The pre-tokens of a batch share one queue: lists end where a pre-token ends, so no pair spans two.

Ranks come from a file in the format of base-64 token, blank, rank; its path is a parameter and its
bytes travel with the tasks. Pre-tokens met before are kept in two generations of bounded size.

Edge cases: a null or empty text has no tokens; text that is no valid token sequence can't arise, as
every byte is a token (a file without that is refused); special tokens are ordinary text.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Callable, Iterator
from itertools import chain

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.llm.worker import held, small_batches
from graphsel.runtime import table

#: Pre-tokens kept per generation in a Python worker, looked up together, and characters of those that are not kept.
GENERATION, PIECES, LONG = 400_000, 20_000, 64
#: Rows of a batch that are turned into Python objects at once.
ROWS = 256
_LOW = 8
_MASK = (1 << _LOW) - 1


class Codec:
    """Encoder and decoder of one rank file."""

    def __init__(self, ranks_file: bytes, pattern: str):
        self.ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in ranks_file.splitlines() if line)}
        if any(bytes([b]) not in self.ranks for b in range(256)):
            raise ValueError("the rank file lacks single bytes")
        self.tokens = {r: t for t, r in self.ranks.items()}
        self.names = {r: str(r) for r in self.tokens}
        self.single = [bytes([b]) for b in range(256)]
        self.double = [self.ranks.get(bytes([a, b]), -1) for a in range(256) for b in range(256)]
        self.groups = (max(self.tokens) >> _LOW) + 1
        self.pieces = regex.compile(pattern).findall
        self.young: dict[str, tuple[int, ...]] = {}
        self.old: dict[str, tuple[int, ...]] = {}

    def merge(self, pieces: list[bytes]) -> list[tuple[int, ...]]:
        """Token ids of each pre-token; all of them share one queue, as no pair spans two."""
        ranks, single, double = self.ranks, self.single, self.double
        get = ranks.get
        text = b"".join(pieces)
        size = len(text)
        parts: list[bytes | None] = [single[b] for b in text]
        after, before = list(range(1, size + 1)), list(range(-1, size - 1))
        buckets: dict[int, list[int]] = {}
        bucket_of = buckets.get
        lower = [0] * self.groups
        upper = 0
        starts, at = [], 0
        for piece in pieces:
            starts.append(at)
            end = at + len(piece)
            before[at] = after[end - 1] = -1
            if piece in ranks:  # a token as it is
                parts[at] = piece
                after[at] = -1
            else:
                x = piece[0]
                k = at
                for y in piece[1:]:
                    r = double[x << 8 | y]
                    if r >= 0:
                        bucket = bucket_of(r)
                        if bucket is None:
                            buckets[r] = [k]
                        else:
                            bucket.append(k)
                    x = y
                    k += 1
            at = end
        for r in buckets:
            lower[r >> _LOW] |= 1 << (r & _MASK)
        for b, bits in enumerate(lower):
            if bits:
                upper |= 1 << b
        while upper:
            b = (upper & -upper).bit_length() - 1
            bits = lower[b]
            rank = (b << _LOW) | ((bits & -bits).bit_length() - 1)
            bucket = buckets.pop(rank)
            lower[b] = bits = bits & (bits - 1)
            if not bits:
                upper &= upper - 1
            if len(bucket) > 1:
                bucket.sort()
            least = rank
            for turn, k in enumerate(bucket):
                left, j = parts[k], after[k]
                if left is None or j < 0:
                    continue
                joined = left + parts[j]
                if get(joined) != rank:
                    continue
                parts[k], parts[j] = joined, None
                j = after[k] = after[j]
                if j >= 0:
                    before[j] = k
                    r = get(joined + parts[j])
                    if r is not None:
                        found = bucket_of(r)
                        if found is None:
                            buckets[r] = [k]
                            b = r >> _LOW
                            lower[b] |= 1 << (r & _MASK)
                            upper |= 1 << b
                        else:
                            found.append(k)
                        if r < least:
                            least = r
                i = before[k]
                if i >= 0:
                    r = get(parts[i] + joined)
                    if r is not None:
                        found = bucket_of(r)
                        if found is None:
                            buckets[r] = [i]
                            b = r >> _LOW
                            lower[b] |= 1 << (r & _MASK)
                            upper |= 1 << b
                        else:
                            found.append(i)
                        if r < least:
                            least = r
                if least < rank:  # a lower rank has come up: it goes first
                    if turn + 1 < len(bucket):
                        buckets[rank] = bucket[turn + 1 :]
                        b = rank >> _LOW
                        lower[b] |= 1 << (rank & _MASK)
                        upper |= 1 << b
                    break
        out = []
        for k in starts:
            ids = []
            while k >= 0:
                ids.append(ranks[parts[k]])
                k = after[k]
            out.append(tuple(ids))
        return out

    def _learn(self, pieces: set[str]) -> list[str]:
        """Have the ids of all ``pieces`` in the young generation; returns those that are too long to stay there."""
        if len(self.young) >= GENERATION:
            self.old, self.young = self.young, {}
        young, old, new = self.young, self.old, []
        for piece in pieces.difference(young):
            ids = old.get(piece)
            if ids is None:
                new.append(piece)
            else:
                young[piece] = ids
        young.update(zip(new, self.merge([p.encode() for p in new]), strict=True))
        return [p for p in new if len(p) > LONG]

    def encode_all(self, texts: list[str]) -> Iterator[list[int]]:
        """Token ids of each text; about PIECES pre-tokens are looked up together."""
        held: list[list[str]] = []
        number = 0

        def flush() -> Iterator[list[int]]:
            long = self._learn(set().union(*held))
            find = self.young.__getitem__
            for pieces in held:
                yield list(chain.from_iterable(map(find, pieces)))
            for piece in long:
                del self.young[piece]

        for text in texts:
            held.append(self.pieces(text))
            number += len(held[-1])
            if number >= PIECES:
                yield from flush()
                held, number = [], 0
        yield from flush()

    def encode(self, text: str) -> list[int]:
        return next(self.encode_all([text]))

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))

    def joined(self, ids: list[int]) -> str:
        return ",".join(map(self.names.__getitem__, ids))


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for k in range(0, batch.num_rows, ROWS):
            yield batch.slice(k, ROWS)


def _codec(ranks_file: bytes, pattern: str) -> Codec:
    """One per worker process and rank file."""
    return held(("codec", hashlib.sha256(ranks_file + pattern.encode()).hexdigest()), lambda: Codec(ranks_file, pattern))


def _digest_rows(shared, pattern: str) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = None
        for batch in _slices(batches):
            codec = codec or _codec(shared.value, pattern)
            n, ids_sha, back_sha = [], [], []
            for ids in codec.encode_all([t or "" for t in batch.column("text").to_pylist()]):
                n.append(len(ids))
                ids_sha.append(hashlib.sha256(codec.joined(ids).encode()).hexdigest())
                back_sha.append(hashlib.sha256(codec.decode(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(back_sha, pa.string())], ["id", "n", "ids", "back"])

    return rows


def _id_rows(shared, pattern: str) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = None
        for batch in _slices(batches):
            codec = codec or _codec(shared.value, pattern)
            ids = pa.array(codec.encode_all([t or "" for t in batch.column("text").to_pylist()]), pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(batch.num_columns - 1)), ids], [*batch.schema.names[:-1], "ids"])

    return rows


def _text_rows(shared, pattern: str) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _slices(batches):
            codec = _codec(shared.value, pattern)
            text = pa.array([codec.decode(ids.as_py() or []).decode("utf-8", "replace") for ids in batch.column("ids")], pa.string())
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(batch.num_columns - 1)), text], [*batch.schema.names[:-1], "text"])

    return rows


def read_ranks(path: str) -> bytes:
    with open(path, "rb") as f:
        return f.read()


def _share(df: DataFrame, ranks_path: str):
    """The rank file (under a megabyte, fixed) as a broadcast."""
    small_batches(df.sparkSession)
    return df.sparkSession.sparkContext.broadcast(read_ranks(ranks_path))


def _plain(df: DataFrame, out: str, *, names: list[str]) -> str:
    kinds = dict(df.dtypes)
    return ", ".join([*(f"`{c}` {kinds[c]}" for c in names), out])


def encode(docs: DataFrame, ranks_path: str, pattern: str, text: str = "text", name: str = "token_ids") -> DataFrame:
    """``docs`` with column ``name``: array<int> of token ids of the whole text."""
    keep = [c for c in docs.columns if c != name]
    inner = docs.select(*[F.col(c).alias(f"c{k}") for k, c in enumerate(keep)], F.col(text).alias("text"))
    out = inner.mapInArrow(_id_rows(_share(docs, ranks_path), pattern), _plain(inner, "ids array<int>", names=inner.columns[:-1]))
    return out.toDF(*keep, name)


def decode(df: DataFrame, ranks_path: str, pattern: str, ids: str = "token_ids", name: str = "decoded") -> DataFrame:
    """``df`` with column ``name``: the text that the token ids stand for."""
    keep = [c for c in df.columns if c != name]
    inner = df.select(*[F.col(c).alias(f"c{k}") for k, c in enumerate(keep)], F.col(ids).alias("ids"))
    out = inner.mapInArrow(_text_rows(_share(df, ranks_path), pattern), _plain(inner, "text string", names=inner.columns[:-1]))
    return out.toDF(*keep, name)


def token_digests(docs: DataFrame, ranks_path: str, pattern: str, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id, n_tokens, ids_sha256, decoded_sha256`` of every whole text, encoded and decoded again."""
    rows = docs.select(F.col(doc_id).alias("id"), F.col(text).alias("text"))
    kind = dict(rows.dtypes)["id"]
    out = rows.mapInArrow(_digest_rows(_share(docs, ranks_path), pattern), f"id {kind}, n bigint, ids string, back string")
    return out.toDF("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")


def op8_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from graphsel import _tokenizer_assets

    return token_digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)
