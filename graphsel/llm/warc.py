"""WARC archives: a deterministic sharded writer and the reader of its files.

Records are dealt to shards by ranges of the page id and sorted inside a shard; a shard rolls to its
next file when the compressed size of the present one has reached ``ROLL``. The cuts of the ranges come
from the ids whose hash lies below a bound that follows from the number of rows, so they depend on the
rows alone and not on how they are partitioned, and few more ids than are wanted reach the driver. Headers and digests are made anew, each record is a gzip member of its own without a
time stamp, and record ids are made from page id and digest, so the same rows give the same bytes.

A file is written under a temporary name that no other attempt shares. Attempts report their files,
and only the reported ones are renamed and listed in the manifest, so a task that is repeated or lost
leaves nothing that a reader sees. The reader goes by the manifest alone, so files of an earlier write to
the same folder are not read, and parses files as streams.

Edge cases: a null html is an empty payload; a null url is an empty target; with equal payloads of at
least ``least_bytes``, the smallest page id is the response (a null id only if there is no other);
exact repeats of a row are written each, as what the first is. An empty table writes a manifest of no
files.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Callable, Iterator
from itertools import chain

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.llm.sieve import sieve
from graphsel.llm.worker import small_batches
from graphsel.runtime import materialize, shared_dir, table

ROLL = 32 << 20
#: Payload bytes of a shard up to SHARDS_EVEN shards; from there on both shards and their bytes grow with the root of the input.
SHARD_BYTES, SHARDS_EVEN = 8 << 20, 4096
#: Ids sampled per shard, and at least, for the cuts between shards.
CUTS_EACH, CUTS_LEAST = 24, 50_000
LEVEL = 6
#: Records that a writer turns into Python objects at once.
ROWS = 128
DATE = "1970-01-01T00:00:00Z"
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def _store(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def _bare(digest: bytes) -> str:
    return base64.b32encode(digest).decode()


def record(page_id: int | None, url: str, payload: bytes, refers_to: int | None, revisit: bool) -> bytes:
    """One record as bytes, not compressed."""
    digest = _bare(hashlib.sha1(payload).digest())
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload

    def name(i: int | None) -> str:
        return f"<urn:page:{'' if i is None else i}:{digest}>"

    fields = [
        ("WARC-Type", "revisit" if revisit else "response"),
        ("WARC-Record-ID", name(page_id)),
        ("WARC-Target-URI", re.sub(r"\s", lambda m: f"%{ord(m[0]):02X}", url)),
        ("WARC-Date", DATE),
        ("WARC-Payload-Digest", f"sha1:{digest}"),
        ("WARC-Block-Digest", f"sha1:{_bare(hashlib.sha1(block).digest())}"),
    ]
    if revisit:
        fields += [("WARC-Profile", _PROFILE), ("WARC-Refers-To", name(refers_to))]
    fields += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    return b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields).encode() + b"\r\n" + block + b"\r\n\r\n"


def _member(data: bytes, level: int) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def parse(chunks: Iterator[bytes]) -> Iterator[tuple[dict[str, str], bytes]]:
    """Header fields and block of each record of a compressed archive, one gzip member at a time."""

    def fields_of(raw: bytes) -> tuple[dict[str, str], bytes]:
        head, _, rest = raw.partition(b"\r\n\r\n")
        fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
        return fields, rest[: int(fields["Content-Length"])]

    z, parts = zlib.decompressobj(31), []
    for data in chunks:
        while data:
            parts.append(z.decompress(data))
            data = z.unused_data
            if z.eof:
                yield fields_of(b"".join(parts))
                z, parts = zlib.decompressobj(31), []
    if any(parts):
        raise ValueError("the archive ends inside a record")


def _write(folder: str, roll: int, level: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = _store(folder)
        store.create_dir(f"{base}/_temporary", recursive=True)
        done: list[tuple] = []
        shard, number, out, temp, size, count = None, 0, None, "", 0, 0

        def close() -> None:
            out.close()
            done.append((shard, number, temp, f"part-{shard:05d}-{number:05d}.warc.gz", size, count))

        for batch in batches:
            for r in chain.from_iterable(batch.slice(k, ROWS).to_pylist() for k in range(0, batch.num_rows, ROWS)):
                if out and (r["shard"] != shard or size >= roll):
                    close()
                    out = None
                if r["shard"] != shard:
                    shard, number = r["shard"], -1
                if out is None:
                    number, size, count, temp = number + 1, 0, 0, uuid.uuid4().hex
                    out = store.open_output_stream(f"{base}/_temporary/{temp}")
                member = _member(record(r["page_id"], r["url"], r["payload"], r["first"], r["revisit"]), level)
                out.write(member)
                size += len(member)
                count += 1
        if out:
            close()
        yield pa.RecordBatch.from_pylist([dict(zip(("shard", "number", "temp", "file", "bytes", "records"), d, strict=True)) for d in done], pa.schema([("shard", pa.int32()), ("number", pa.int32()), ("temp", pa.string()), ("file", pa.string()), ("bytes", pa.int64()), ("records", pa.int64())]))

    return rows


def _commit(folder: str) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = _store(folder)
        for batch in batches:
            for temp, file in zip(batch.column("temp").to_pylist(), batch.column("file").to_pylist(), strict=True):
                if store.get_file_info(f"{base}/_temporary/{temp}").type != fs.FileType.NotFound:  # else an attempt before has renamed it
                    store.move(f"{base}/_temporary/{temp}", f"{base}/{file}")
            yield batch.drop_columns(["temp"])

    return rows


def _shards(total: int) -> int:
    even = max(1, -(-total // SHARD_BYTES))
    return even if even <= SHARDS_EVEN else int(SHARDS_EVEN * (even / SHARDS_EVEN) ** 0.5)


def _cuts(pages: DataFrame, rows: int, shards: int) -> list[int]:
    """Cuts between shards from about ``CUTS_EACH`` ids a shard (all of them where there are few)."""
    share = min(1.0, max(CUTS_LEAST, CUTS_EACH * shards) / max(1, rows))
    chosen = F.shiftrightunsigned(F.xxhash64("page_id"), 12) <= int(share * (1 << 52))
    ids = sorted(r[0] for r in pages.where(F.col("page_id").isNotNull()).select("page_id").where(chosen).distinct().collect())
    return sorted({ids[len(ids) * k // shards] for k in range(1, shards)}) if ids and shards > 1 else []


def _shard(cuts: list[int]) -> Column:
    """Number of cuts at or below the page id, by two levels."""
    wide = max(1, int(len(cuts) ** 0.5))
    groups = [cuts[k : k + wide] for k in range(0, len(cuts), wide)]
    if not groups:
        return F.lit(0)
    firsts = F.split(F.lit(",".join(str(g[0]) for g in groups)), ",").cast("array<bigint>")
    inner = F.split(F.lit("|".join(",".join(map(str, g)) for g in groups)), "\\|")
    group = F.size(F.filter(firsts, lambda c: c <= F.col("page_id"))) - 1
    inside = F.size(F.filter(F.split(F.get(inner, group), ",").cast("array<bigint>"), lambda c: c <= F.col("page_id")))
    return F.when(F.col("page_id").isNull() | (F.col("page_id") < cuts[0]), F.lit(0)).otherwise(group * wide + inside)


def write_archives(pages: DataFrame, folder: str, least_bytes: int = 0, roll: int = ROLL, level: int = LEVEL, page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Write ``pages`` to ``folder``; returns the manifest (also at ``folder/_manifest``): shard, number, file, bytes, records."""
    small_batches(pages.sparkSession)
    rows = pages.select(F.col(page_id).cast("long").alias("page_id"), F.coalesce(F.col(url), F.lit("")).alias("url"), F.coalesce(F.col(html).cast("binary"), F.lit("").cast("binary")).alias("payload"))
    keyed = rows.select("page_id", F.unhex(F.sha2("payload", 256)).alias("key"), F.length("payload").alias("size"))
    total, number = keyed.agg(F.coalesce(F.sum("size"), F.lit(0)), F.count("*")).first()
    cuts = _cuts(rows, number, _shards(total))
    first = keyed.where(F.col("size") >= least_bytes).groupBy("key").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select(F.col("key").alias("of"), "first")
    first = materialize(first, "warc-first")
    maybe, others = sieve(rows.withColumn("key", F.unhex(F.sha2("payload", 256))), F.col("key"), first, F.col("of"))
    rows = maybe.join(first, F.col("key") == F.col("of"), "left").drop("of").unionByName(others.withColumn("first", F.lit(None).cast("long")))
    revisit = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    rows = rows.select(_shard(cuts).alias("shard"), "page_id", "url", F.when(revisit, F.col("first")).alias("first"), revisit.alias("revisit"), "payload")
    rows = rows.repartition(len(cuts) + 1, "shard").sortWithinPartitions("shard", F.col("page_id").asc_nulls_last(), "url", "payload")
    written = materialize(rows.mapInArrow(_write(folder, roll, level), "shard int, number int, temp string, file string, bytes bigint, records bigint"), "warc-written")
    committed = written.repartition(max(1, len(cuts) // 64 + 1)).mapInArrow(_commit(folder), "shard int, number int, file string, bytes bigint, records bigint")
    committed.write.mode("overwrite").parquet(f"{folder}/_manifest")
    store, base = _store(folder)
    if store.get_file_info(f"{base}/_temporary").type != fs.FileType.NotFound:
        store.delete_dir(f"{base}/_temporary")
    return pages.sparkSession.read.schema(committed.schema).parquet(f"{folder}/_manifest")


#: Bytes read at once from a file, and of blocks held before they are handed on.
READ, HELD = 1 << 20, 8 << 20


def _chunks(stream) -> Iterator[bytes]:
    while data := stream.read(READ):
        yield data


def _read(folder: str) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("record_type", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())])

    def made(out: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), schema.types, strict=True)], schema=schema)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = _store(folder)
        for file in chain.from_iterable(b.column("file").to_pylist() for b in batches):
            out, held = [], 0
            with store.open_input_stream(f"{base}/{file}", compression=None) as stream:
                for fields, block in parse(_chunks(stream)):
                    http, _, payload = block.partition(b"\r\n\r\n")
                    revisit = fields["WARC-Type"] == "revisit"
                    digest = fields["WARC-Payload-Digest"].removeprefix("sha1:")
                    if _bare(hashlib.sha1(block).digest()) != fields["WARC-Block-Digest"].removeprefix("sha1:") or not revisit and _bare(hashlib.sha1(payload).digest()) != digest:
                        raise ValueError(f"digest of {fields['WARC-Record-ID']} differs")
                    of = [fields.get(k, "<urn:page::>").split(":")[2] for k in ("WARC-Record-ID", "WARC-Refers-To")]
                    size = int(re.search(rb"Content-Length: (\d+)", http)[1])
                    out.append((int(of[0]) if of[0] else None, fields["WARC-Target-URI"], fields["WARC-Type"], size, digest, int(of[1]) if of[1] else None, None if revisit else payload))
                    held += len(block)
                    if held > HELD:
                        yield made(out)
                        out, held = [], 0
            if out:
                yield made(out)

    return rows


def read_archives(spark: SparkSession, folder: str) -> DataFrame:
    """Records of the archives that the manifest in ``folder`` lists; digests are checked while reading."""
    files = spark.read.schema("file string").parquet(f"{folder}/_manifest")
    files = files.repartition(max(1, files.count()), "file")
    return files.mapInArrow(_read(folder), "page_id bigint, url string, record_type string, payload_bytes bigint, payload_digest string, refers_to bigint, payload binary")


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex[:12]}"
    write_archives(table(spark, sf_dir, "pages"), folder)
    return read_archives(spark, folder).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
