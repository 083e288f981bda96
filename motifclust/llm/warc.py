"""Deterministic sharded WARC writer and reader.

Records are sorted by page_id, then by digest, and a shard ends wherever its bytes
are full: running sums over the sorted digests fix the borders, so they depend on
the data alone, not on partitions or on how ids are spread. A task writes its shard in order, one gzip member
a record, and rolls to the next file when the compressed size is reached. Files
are written under temporary names, renamed when complete, and listed in a
manifest that is itself renamed into place at the end: a reader follows the
manifest only, and a repeated task writes the same bytes under the same name.

Of records with equal payloads of at least ``least_shared`` bytes the one with
the smallest page_id carries the payload and the others are revisits of it.

Defined results: null html is an empty payload; a null url leaves out the target
header; rows that repeat a page_id are written one by one (the first in url order
is the response if the payload is shared); a null page_id is always a response;
an empty table gives an empty manifest. Extra columns are not written.

Files go through pyarrow's file systems (file:, hdfs:, s3:, gs:).
"""

from __future__ import annotations

import gzip
import hashlib
import json
import re
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType
from pyspark.sql.window import Window

from ..scratch import discard, materialize
from .common import slices

LEAST_SHARED = 100
SHARD_BYTES = 256 << 20
ROLL_BYTES = 64 << 20
RECORD_OVERHEAD = 600
DATE = "2000-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
MANIFEST = "manifest.json"
ENTRY = "shard long, part long, file string, records long, bytes long, sha256 string"


def record_id(page_id: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.UUID(bytes=hashlib.sha256(f'{page_id}:{digest}'.encode()).digest()[:16])}>"


def _printable(url: str) -> str:
    return re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url)


def build_record(page_id: int | None, url: str | None, payload: bytes, digest: str, first: int | None) -> bytes:
    """One record, headers and digests made anew; ``first`` is the page that a revisit refers to."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if first is not None else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'response' if first is None else 'revisit'}", f"WARC-Record-ID: {record_id(page_id, digest)}", f"WARC-Date: {DATE}"]
    if url is not None:
        head.append(f"WARC-Target-URI: {_printable(url)}")
    head += [f"WARC-Payload-Digest: sha256:{digest}", f"WARC-Block-Digest: sha256:{hashlib.sha256(block).hexdigest()}"]
    if first is not None:
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {record_id(first, digest)}", f"X-Refers-To-Page: {first}"]
    if page_id is not None:
        head.append(f"X-Page-Id: {page_id}")
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> dict:
    """Headers and payload of one record; digests are checked."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    if "sha256:" + hashlib.sha256(block).hexdigest() != fields["WARC-Block-Digest"]:
        raise ValueError(f"block digest differs in {fields['WARC-Record-ID']}")
    http, _, payload = block.partition(b"\r\n\r\n")
    digest = fields["WARC-Payload-Digest"].removeprefix("sha256:")
    size = int(re.search(rb"Content-Length: (\d+)", http)[1])
    if fields["WARC-Type"] == "response" and (len(payload) != size or hashlib.sha256(payload).hexdigest() != digest):
        raise ValueError(f"payload digest differs in {fields['WARC-Record-ID']}")
    number = lambda name: int(fields[name]) if name in fields else None
    return {
        "page_id": number("X-Page-Id"),
        "url": fields.get("WARC-Target-URI"),
        "record_type": fields["WARC-Type"],
        "payload_digest": digest,
        "payload_bytes": size,
        "refers_to": number("X-Refers-To-Page"),
        "payload": payload if fields["WARC-Type"] == "response" else None,
    }


class _Roll:
    """Writes one shard's records, closing a file at ``roll_bytes``."""

    def __init__(self, folder: str, shard: int, roll_bytes: int):
        self.store, self.root = fs.FileSystem.from_uri(folder)
        self.shard, self.roll, self.part, self.out = shard, roll_bytes, 0, None

    def add(self, record: bytes) -> Iterator[tuple]:
        member = gzip.compress(record, 6, mtime=0)
        if self.out is not None and self.size + len(member) > self.roll:
            yield self.close()
        if self.out is None:
            self.name = f"shard-{self.shard:06d}-{self.part:05d}.warc.gz"
            self.temp = f"{self.root}/{self.name}.{uuid.uuid4().hex}.tmp"
            self.out, self.size, self.records, self.hash = self.store.open_output_stream(self.temp, compression=None), 0, 0, hashlib.sha256()
        self.out.write(member)
        self.hash.update(member)
        self.size += len(member)
        self.records += 1

    def close(self) -> tuple:
        self.out.close()
        self.store.move(self.temp, f"{self.root}/{self.name}")
        entry = (self.shard, self.part, self.name, self.records, self.size, self.hash.hexdigest())
        self.out, self.part = None, self.part + 1
        return entry


def _entries(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string())
    names = [c.split()[0] for c in ENTRY.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)


def _sort_keys(pages: list[int | None], digests: list[str]) -> np.ndarray:
    """Bytes that sort as (page, digest), pages without an id first."""
    return np.array([b"\0" * 9 + d[:32].encode() if p is None else b"\1" + (p + (1 << 63)).to_bytes(8) + d[:32].encode() for p, d in zip(pages, digests, strict=True)], "S41")


def _borders(slim: DataFrame, shard_bytes: int) -> np.ndarray:
    """The first sort key of each shard: records in order, cut wherever ``shard_bytes`` are full.

    Sums run over the sorted records whatever partitions they lie in, so the same
    records give the same shards, and ids need not be spread evenly.
    """
    weighed = slim.select("page_id", "digest", (F.col("size") + RECORD_OVERHEAD).alias("w"))
    ranged = materialize(weighed.repartitionByRange("page_id", "digest").withColumn("part", F.spark_partition_id()), "ranged")
    before, offsets = 0, []
    for r in ranged.groupBy("part").agg(F.sum("w").alias("w")).orderBy("part").collect():  # a row for each partition
        offsets.append((r["part"], before))
        before += r["w"]
    offsets = F.broadcast(slim.sparkSession.createDataFrame(offsets, "part int, before long"))
    order = Window.partitionBy("part").orderBy(F.asc_nulls_first("page_id"), "digest").rowsBetween(Window.unboundedPreceding, -1)
    at = ranged.withColumn("within", F.coalesce(F.sum("w").over(order), F.lit(0))).join(offsets, "part")
    at = at.withColumn("shard", F.floor((F.col("before") + F.col("within")) / shard_bytes))
    least = F.min(F.struct(F.col("page_id").isNotNull().alias("known"), "page_id", "digest")).alias("k")
    rows = at.groupBy("shard").agg(least).orderBy("shard").collect()  # a row for each shard
    discard(ranged)
    keys = _sort_keys([r["k"]["page_id"] for r in rows], [r["k"]["digest"] for r in rows])
    return np.unique(keys) if len(keys) else np.array([b""], "S41")


def _in_shards(rows: DataFrame, borders: np.ndarray) -> DataFrame:
    """``rows`` with the number of their shard."""

    def tag(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = _sort_keys(batch.column("page_id").to_pylist(), batch.column("digest").to_pylist())
            shard = np.maximum(np.searchsorted(borders, keys, "right") - 1, 0)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(shard.astype(np.int32))], [*batch.schema.names, "shard"])

    return rows.mapInArrow(tag, StructType([*rows.schema.fields, StructField("shard", IntegerType())]))


def write_warc(
    pages: DataFrame,
    folder: str,
    *,
    id_col: str = "page_id",
    url_col: str = "url",
    html_col: str = "html",
    least_shared: int = LEAST_SHARED,
    shard_bytes: int = SHARD_BYTES,
    roll_bytes: int = ROLL_BYTES,
) -> list[dict]:
    """Write ``pages`` below ``folder`` (a URI) and commit the manifest, which is returned."""
    spark = pages.sparkSession
    body = F.encode(F.coalesce(F.col(html_col), F.lit("")), "UTF-8")
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), body.alias("body"))
    slim = materialize(rows.select("page_id", F.sha2("body", 256).alias("digest"), F.octet_length("body").cast("long").alias("size")), "slim")
    borders = _borders(slim, shard_bytes)
    count = len(borders)

    again = slim.filter((F.col("size") >= least_shared) & F.col("page_id").isNotNull())
    firsts = again.groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("c")).filter("c > 1").drop("c")
    refs = again.select("page_id", "digest").join(firsts, "digest").distinct()
    content = rows.select("page_id", F.sha2("body", 256).alias("digest"), F.lit(1).alias("tag"), "url", "body", F.lit(None).cast("long").alias("first"))
    notes = refs.select("page_id", "digest", F.lit(0).alias("tag"), F.lit(None).cast("string").alias("url"), F.lit(None).cast("binary").alias("body"), "first")
    placed = _in_shards(content.unionByName(notes), borders)
    dealt = placed.repartitionById(count, F.col("shard")).sortWithinPartitions("shard", "page_id", "digest", "tag", "url")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        roll, note, seen = None, None, None
        for part in slices(batches, "body"):
            done: list[tuple] = []
            for shard, page, digest, tag, url, payload, first in zip(*(part.column(c).to_pylist() for c in ("shard", "page_id", "digest", "tag", "url", "body", "first")), strict=True):
                if roll is None or roll.shard != shard:
                    if roll is not None and roll.out is not None:
                        done.append(roll.close())
                    roll = _Roll(folder, shard, roll_bytes)
                if tag == 0:
                    note = (page, digest, first)
                    continue
                first = note[2] if note is not None and note[:2] == (page, digest) else None
                if first == page and seen != (page, digest):
                    first = None
                seen = (page, digest)
                done += roll.add(build_record(page, url, payload, digest, first))
            if done:
                yield _entries(done)
        if roll is not None and roll.out is not None:
            yield _entries([roll.close()])

    store, root = fs.FileSystem.from_uri(folder)
    store.create_dir(root, recursive=True)
    manifest = sorted((r.asDict() for r in dealt.mapInArrow(write, ENTRY).collect()), key=lambda e: (e["shard"], e["part"]))
    for info in store.get_file_info(fs.FileSelector(root)):
        if info.path.endswith(".tmp"):  # left by attempts that were lost
            store.delete_file(info.path)
    with store.open_output_stream(f"{root}/{MANIFEST}.tmp") as out:
        out.write("".join(json.dumps(e, sort_keys=True) + "\n" for e in manifest).encode())
    store.move(f"{root}/{MANIFEST}.tmp", f"{root}/{MANIFEST}")
    return manifest


def members(store: fs.FileSystem, path: str, chunk: int = 1 << 20) -> Iterator[bytes]:
    """The gzip members of a file, one after the other, read in chunks."""
    with store.open_input_stream(path, compression=None) as source:
        data = b""
        while True:
            data = data or source.read(chunk)
            if not data:
                return
            open_, out = zlib.decompressobj(31), []
            while not open_.eof:
                if not data and not (data := source.read(chunk)):
                    raise ValueError(f"{path} ends inside a record")
                out.append(open_.decompress(data))
                data = open_.unused_data
            yield b"".join(out)


READ = "page_id long, url string, record_type string, payload_digest string, payload_bytes long, refers_to long, payload binary"


def read_warc(spark: SparkSession, folder: str, *, with_payload: bool = True, batch_bytes: int = 4 << 20) -> DataFrame:
    """Records of the files that the manifest lists; every digest is checked on the way."""
    store, root = fs.FileSystem.from_uri(folder)
    with store.open_input_stream(f"{root}/{MANIFEST}") as source:
        manifest = [json.loads(line) for line in source.read().decode().splitlines()]
    files = spark.createDataFrame([(e["file"], e["records"]) for e in manifest], "file string, records long")
    schema = READ if with_payload else READ.rpartition(", ")[0]
    names = [c.split()[0] for c in schema.split(", ")]
    kinds = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary()}
    arrow = pa.schema([(c.split()[0], kinds[c.split()[1]]) for c in schema.split(", ")])

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        here, base = fs.FileSystem.from_uri(folder)
        for batch in batches:
            for file, records in zip(*(batch.column(c).to_pylist() for c in ("file", "records")), strict=True):
                held, size, n = [], 0, 0
                for raw in members(here, f"{base}/{file}"):
                    held.append({k: v for k, v in parse_record(raw).items() if k in names})
                    size, n = size + len(raw), n + 1
                    if size > batch_bytes:
                        yield pa.RecordBatch.from_pylist(held, arrow)
                        held, size = [], 0
                if n != records:
                    raise ValueError(f"{file} holds {n} records, the manifest says {records}")
                if held:
                    yield pa.RecordBatch.from_pylist(held, arrow)

    return files.repartition(max(1, len(manifest))).mapInArrow(read, schema)
