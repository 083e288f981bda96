"""URL filter: a sorted array of 64-bit digests, memory-mapped and probed by binary search.

A rule is a host and a path prefix. It fits a url when the host is the rule's or
below it and the path starts with the rule's; of several the longest text wins.
Rules become keys ``host + path``; their xxhash64 digests are sorted into one
file, beside the stored texts. A url gives one candidate key for each of its host
suffixes and each path length that rules have; all candidates of a batch are
hashed, searched in the mapped array at once, and a digest that is met counts
only if the stored text equals the candidate.

The files travel with ``SparkContext.addFile``, so executors map their own copy;
a list of more than ``max_mapped_bytes`` is joined by its keys instead.

Defined results: a null url, or one without ``://``, has empty host and path and
fits no rule but one of an empty host; a url that no rule fits gets the default
verdict; repeated rows are judged one by one; an empty rule list is allowed, and
of rules given twice for one key ``block`` counts.
"""

from __future__ import annotations

import atexit
import hashlib
import os
import shutil
import tempfile
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import SparkFiles
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER_ASCII, slices

#: (verdict, host and path) of the rules that the query applies; fixed values.
RULES = (
    ("allow", "com/"),
    ("block", "example.com/en/"),
    ("allow", "www.example.com/en/"),
    ("block", "net/es/"),
    ("block", "net/fr/"),
)
MAX_MAPPED_BYTES = 1 << 30


def _served_folder(held: list[str] = []) -> str:  # noqa: B006
    """The driver's folder that addFile serves files from; it must outlive the jobs."""
    if not held:
        held.append(tempfile.mkdtemp(prefix="motifclust-urls-"))
        atexit.register(shutil.rmtree, held[0], ignore_errors=True)
    return held[0]


def split_url(url: str | None) -> tuple[str, str]:
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    for mark in "?#":
        rest = rest.split(mark, 1)[0]
    host, slash, path = rest.partition("/")
    return host.encode().translate(LOWER_ASCII).decode(), slash + path


def host_suffixes(host: str) -> list[str]:
    """The host and its parents, longest first."""
    out = [host]
    while (dot := host.find(".")) >= 0:
        host = host[dot + 1 :]
        out.append(host)
    return out


@dataclass(frozen=True)
class DigestArray:
    """Where the parts of the sorted digest array lie, and the path lengths that rules have."""

    name: str
    count: int
    path_lengths: tuple[int, ...]

    def open(self, folder: str) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        if not self.count:
            return np.empty(0, np.uint64), np.zeros(1, np.int64), np.empty(0, np.uint8), np.empty(0, np.uint8)
        part = lambda ext, kind: np.memmap(os.path.join(folder, self.name + ext), kind, "r")
        return part(".digests", np.uint64), part(".offsets", np.int64), part(".texts", np.uint8), part(".verdicts", np.uint8)


def normalised(rules: Iterable[tuple[str, str]]) -> dict[str, str]:
    """Verdict by rule: hosts in lower case, a slash after each, and a block wins over an allow of the same rule."""
    held: dict[str, str] = {}
    for verdict, text in rules:
        host, _, path = text.partition("/")
        key = host.encode().translate(LOWER_ASCII).decode() + "/" + path
        held[key] = "block" if "block" in (verdict, held.get(key)) else "allow"
    return held


def path_lengths(keys: Iterable[str]) -> tuple[int, ...]:
    """Lengths in bytes that the paths of rules have, longest first."""
    return tuple(sorted({len(k.encode()) - k.encode().index(b"/") for k in keys}, reverse=True))


def write_array(held: dict[str, str], folder: str) -> DigestArray:
    """Write the sorted digests, texts and verdicts of ``normalised`` rules."""
    keys = sorted((k.encode() for k in held), key=lambda k: (xxhash.xxh64_intdigest(k), k))
    name = "urls-" + hashlib.sha256(b"\n".join(k + held[k.decode()].encode() for k in keys)).hexdigest()[:24]
    np.array([xxhash.xxh64_intdigest(k) for k in keys], np.uint64).tofile(os.path.join(folder, name + ".digests"))
    np.cumsum([0, *map(len, keys)]).astype(np.int64).tofile(os.path.join(folder, name + ".offsets"))
    np.frombuffer(b"".join(keys), np.uint8).tofile(os.path.join(folder, name + ".texts"))
    np.array([held[k.decode()] == "block" for k in keys], np.uint8).tofile(os.path.join(folder, name + ".verdicts"))
    return DigestArray(name, len(keys), path_lengths(held))


def candidates(host: str, path: str, path_lengths: tuple[int, ...]) -> list[bytes]:
    """Keys that may be rules for this url."""
    raw = path.encode() or b"/"
    return [h.encode() + raw[:n] for h in host_suffixes(host) for n in path_lengths if n <= len(raw)]


def probe(keys: list[bytes], array: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]) -> np.ndarray:
    """Index of each key in the array, or -1; equal digests are told apart by the stored texts."""
    digests, offsets, texts, _ = array
    out = np.full(len(keys), -1, np.int64)
    if not len(digests) or not keys:
        return out
    wanted = np.fromiter(map(xxhash.xxh64_intdigest, keys), np.uint64, len(keys))
    low, high = np.searchsorted(digests, wanted, "left"), np.searchsorted(digests, wanted, "right")
    for k in np.flatnonzero(low < high).tolist():
        for at in range(int(low[k]), int(high[k])):
            if texts[offsets[at] : offsets[at + 1]].tobytes() == keys[k]:
                out[k] = at
                break
    return out


def judge_urls(
    pages: DataFrame,
    rules: Iterable[tuple[str, str]] = RULES,
    *,
    id_col: str = "page_id",
    url_col: str = "url",
    default: str = "allow",
    max_mapped_bytes: int = MAX_MAPPED_BYTES,
) -> DataFrame:
    """One row per page: page_id, host, path, rule, verdict."""
    held = normalised(rules)
    spark = pages.sparkSession
    rows = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"))
    kind = rows.schema["page_id"].dataType.simpleString()
    if sum(len(k.encode()) + 17 for k in held) > max_mapped_bytes:
        return _judge_by_join(rows, held, default)
    folder = _served_folder()
    array = write_array(held, folder)
    for ext in (".digests", ".offsets", ".texts", ".verdicts"):
        if array.count:
            spark.sparkContext.addFile(os.path.join(folder, array.name + ext))

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        opened = array.open(SparkFiles.getRootDirectory())
        _, offsets, texts, verdicts = opened
        for part in slices(batches, "url"):
            split = [split_url(u) for u in part.column("url").to_pylist()]
            keys = [candidates(h, p, array.path_lengths) for h, p in split]
            flat = list(dict.fromkeys(k for ks in keys for k in ks))
            found = dict(zip(flat, probe(flat, opened).tolist(), strict=True))
            rule: list[str | None] = []
            verdict: list[str] = []
            for ks in keys:
                hits = [k for k in ks if found[k] >= 0]
                best = max(hits, key=len) if hits else None
                rule.append(None if best is None else texts[offsets[found[best]] : offsets[found[best] + 1]].tobytes().decode())
                verdict.append(default if best is None else "block" if verdicts[found[best]] else "allow")
            yield pa.RecordBatch.from_arrays(
                [part.column("page_id"), pa.array([h for h, _ in split]), pa.array([p for _, p in split]), pa.array(rule, pa.string()), pa.array(verdict)],
                ["page_id", "host", "path", "rule", "verdict"],
            )

    return rows.mapInArrow(judge, f"page_id {kind}, host string, path string, rule string, verdict string")


def _judge_by_join(rows: DataFrame, held: dict[str, str], default: str) -> DataFrame:
    """The same verdicts for a list too long to be mapped by every executor."""
    rules = rows.sparkSession.createDataFrame([(k.encode(), v) for k, v in held.items()], "rule binary, verdict string")
    lengths = path_lengths(held)
    kind = rows.schema["page_id"].dataType.simpleString()

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "url"):
            split = [split_url(u) for u in part.column("url").to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [
                    part.column("page_id"),
                    pa.array([h for h, _ in split]),
                    pa.array([p for _, p in split]),
                    pa.array([candidates(h, p, lengths) for h, p in split], pa.list_(pa.binary())),
                ],
                ["page_id", "host", "path", "keys"],
            )

    wide = rows.mapInArrow(spread, f"page_id {kind}, host string, path string, keys array<binary>")
    keyed = wide.select("host", "path", "keys").dropDuplicates(["host", "path"])
    met = keyed.select("host", "path", F.explode("keys").alias("rule")).join(rules, "rule")
    best = met.groupBy("host", "path").agg(F.max(F.struct(F.octet_length("rule"), "rule", "verdict")).alias("b"))
    out = wide.join(best, ["host", "path"], "left")
    return out.select("page_id", "host", "path", F.col("b.rule").cast("string").alias("rule"), F.coalesce("b.verdict", F.lit(default)).alias("verdict"))
