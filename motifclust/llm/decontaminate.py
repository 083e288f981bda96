"""Benchmark decontamination by Wu-Manber multi-pattern search.

A document and a benchmark item are reduced to lower-cased words joined by
single spaces. Every run of ``window`` item words (a shorter item as a whole) is
a pattern. Patterns of similar length share a block shift table: the last bytes
of the current window tell how far the search may jump; where the jump is zero
the suffix-hash bucket names the patterns to compare byte by byte. Many
stretches of text advance in lock step, so that one numpy call moves them all.

A benchmark whose patterns exceed ``block_bytes`` is cut into blocks, and each block
is a pass of its own over the texts, so a task holds one block however long the
benchmark is. A pass yields the places hit in each text, named by the text's digest;
places of all passes are merged by digest and joined with the documents.

Defined results: null or wordless documents have no words and are clean; null or
wordless items give no pattern; repeated document rows are judged one by one;
repeated item ids count once; an empty benchmark leaves everything clean. Extra
columns, whatever their names, pass through ``drop_contaminated`` untouched.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ALNUM_OR_SPACE, slices

WINDOW = 10
BLOCK = 8
TABLE_BITS = 20
LANE = 4096
#: Pattern text held by a task at one time; a larger benchmark is searched block by block.
PATTERN_BLOCK_BYTES = 32 << 20
#: Patterns of one table have lengths within one of these ranges, so short ones do not shorten every jump.
LENGTH_CLASSES = (1, 8, 16, 32, 48, 64, 96)


def words_of(text: bytes | None) -> list[bytes]:
    return (text or b"").translate(ALNUM_OR_SPACE).split()


def block_hash(window_tail: np.ndarray, block: int) -> np.ndarray:
    tail = window_tail >> np.uint64(8 * (8 - block))
    return ((tail * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - TABLE_BITS)).astype(np.int64)


class PatternTable:
    """Shift table, suffix-hash buckets and the patterns of one length class."""

    def __init__(self, patterns: dict[bytes, tuple[int, tuple[str, ...]]]):
        self.patterns = list(patterns)
        self.owners = [patterns[p] for p in self.patterns]
        self.least = min(map(len, self.patterns))
        self.block = min(BLOCK, self.least)
        most = self.least - self.block + 1
        self.shift = np.full(1 << TABLE_BITS, most, np.int32)
        heads = np.frombuffer(b"".join(p[: self.least] for p in self.patterns), np.uint8).reshape(-1, self.least)
        padded = np.concatenate([np.zeros((len(heads), 8), np.uint8), heads], axis=1)
        for end in range(self.block, self.least + 1):
            tail = np.ascontiguousarray(padded[:, end : end + 8]).view("<u8").ravel()
            np.minimum.at(self.shift, block_hash(tail, self.block), self.least - end)
        self.bucket: dict[int, list[int]] = {}
        last = np.ascontiguousarray(padded[:, self.least : self.least + 8]).view("<u8").ravel()
        for k, h in enumerate(block_hash(last, self.block).tolist()):
            self.bucket.setdefault(h, []).append(k)
        prefixes = np.ascontiguousarray(padded[:, 8 : 8 + self.block])
        self.prefixes = np.unique(self._prefix_hash(prefixes))

    @staticmethod
    def _prefix_hash(rows: np.ndarray) -> np.ndarray:
        out = np.zeros(len(rows), np.uint64)
        for column in rows.T:
            out = out * np.uint64(0x100000001B3) + column
        return out

    def find(self, data: np.ndarray, raw: bytes) -> list[tuple[int, int]]:
        """(offset, pattern number) of every occurrence in ``data`` (padded by 8 bytes in front)."""
        m, n = self.least, len(data)
        if n < m + 8:
            return []
        wide = np.ndarray((n - 7,), "<u8", data, strides=(1,))
        at = np.arange(m + 7, n, LANE)
        stop = np.minimum(at + LANE, n)
        met: list[np.ndarray] = []
        while len(at):
            h = block_hash(wide[at - 7], self.block)
            jump = self.shift[h]
            zero = jump == 0
            if zero.any():
                met.append(at[zero])
                jump = np.maximum(jump, 1)
            at = at + jump
            live = at < stop
            if not live.all():
                at, stop = at[live], stop[live]
        if not met:
            return []
        ends = np.concatenate(met)
        begins = ends - (m - 1)
        head = data[begins[:, None] + np.arange(self.block)]
        keep = np.isin(self._prefix_hash(head), self.prefixes)
        begins, ends = begins[keep], ends[keep]
        found = []
        for begin, h in zip(begins.tolist(), block_hash(wide[ends - 7], self.block).tolist(), strict=True):
            for k in self.bucket.get(h, ()):
                if raw.startswith(self.patterns[k], begin):
                    found.append((begin, k))
        return found


def pattern_tables(items: list[tuple[str, bytes | None]], window: int = WINDOW) -> list[PatternTable]:
    classes: dict[int, dict[bytes, tuple[int, set[str]]]] = {}
    for item_id, text in items:
        words = words_of(text)
        size = min(window, len(words))
        for k in range(len(words) - size + 1 if words else 0):
            pattern = b" " + b" ".join(words[k : k + size]) + b" "
            kind = max(c for c in LENGTH_CLASSES if c <= len(pattern))
            classes.setdefault(kind, {}).setdefault(pattern, (size, set()))[1].add(item_id)
    return [
        PatternTable({p: (size, tuple(sorted(ids))) for p, (size, ids) in group.items()})
        for _, group in sorted(classes.items())
    ]


def places(texts: list[bytes | None], tables: list[PatternTable]) -> tuple[list[int], dict[int, list[tuple[int, int, tuple[str, ...]]]]]:
    """(words of each text, for each text hit: the first word, the one after the last, the items, of every occurrence)."""
    split = [words_of(t) for t in texts]
    raw = bytes(8) + b"\n".join(b" " + b" ".join(w) + b" " if w else b"" for w in split) + b"\n"
    data = np.frombuffer(raw, np.uint8)
    found = [(begin, t.owners[k]) for t in tables for begin, k in t.find(data, raw)]
    marks: dict[int, list[tuple[int, int, tuple[str, ...]]]] = {}
    if found:
        text_start = np.concatenate([[8], np.flatnonzero(data == 10) + 1])
        blanks = np.cumsum(data == 32)
        begins = np.array([b for b, _ in found])
        which = np.searchsorted(text_start, begins, "right") - 1
        first = blanks[begins] - blanks[text_start[which]]
        for k, word, (_, (size, ids)) in zip(which.tolist(), first.tolist(), found, strict=True):
            marks.setdefault(k, []).append((word, word + size, ids))
    return [len(w) for w in split], marks


def search(texts: list[bytes | None], tables: list[PatternTable]) -> list[tuple[int, int, set[str]]]:
    """Per text: words, words hit, and the items whose windows occur."""
    n_words, marks = places(texts, tables)
    out = [(n, 0, set()) for n in n_words]
    for k, spans in marks.items():
        edge = np.zeros(n_words[k] + 1, np.int32)
        np.add.at(edge, [a for a, _, _ in spans], 1)
        np.add.at(edge, [b for _, b, _ in spans], -1)
        out[k] = (n_words[k], int((np.cumsum(edge) > 0).sum()), set().union(*(ids for _, _, ids in spans)))
    return out


def _blocks(benchmark: DataFrame, id_col: str, text_col: str, window: int, block_bytes: int) -> list[Broadcast]:
    """The benchmark as pattern tables of bounded size, each broadcast on its own."""
    context = benchmark.sparkSession.sparkContext
    out: list[Broadcast] = []
    held: list[tuple[str, bytes | None]] = []
    size = 0
    rows = benchmark.select(benchmark[id_col].cast("string").alias("i"), benchmark[text_col].cast("binary").alias("t"))
    for row in rows.filter("i IS NOT NULL AND t IS NOT NULL").toLocalIterator():
        held.append((row["i"], bytes(row["t"])))
        size += len(row["t"])
        if size * window > block_bytes:
            out.append(context.broadcast(pattern_tables(held, window)))
            held, size = [], 0
    if held:
        out.append(context.broadcast(pattern_tables(held, window)))
    return out


def _encoded(batch: pa.RecordBatch, text_col: str) -> list[bytes | None]:
    return [None if t is None else t.encode() for t in batch.column(text_col).to_pylist()]


def _tables(blocks: list[Broadcast]) -> list[PatternTable]:
    """The tables of the only block, none for an empty benchmark."""
    return [t for b in blocks for t in b.value]


def _block_places(rows: DataFrame, block: Broadcast) -> DataFrame:
    """(key, spans, items) of each text of ``rows`` (key, text) in which a pattern of ``block`` occurs."""

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text"):
            marks = places(_encoded(part, "text"), block.value)[1]
            keys = part.column("key").to_pylist()
            out = [
                {"key": keys[k], "spans": [{"a": a, "b": b} for a, b in sorted({m[:2] for m in found})], "items": sorted({i for m in found for i in m[2]})}
                for k, found in marks.items()
            ]
            yield pa.RecordBatch.from_pylist(out, _PLACES)

    return rows.mapInArrow(find, "key string, spans array<struct<a: int, b: int>>, items array<string>")


_PLACES = pa.schema(
    [("key", pa.string()), ("spans", pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())]))), ("items", pa.list_(pa.string()))]
)


def _text_key(text: Column) -> Column:
    """What a text is called between passes: equal texts are judged alike."""
    return F.sha2(text, 256)


def _hit_texts(docs: DataFrame, text_col: str, blocks: list[Broadcast]) -> DataFrame:
    """(key, n_hit, items) of every text hit by any of several blocks, one pass a block; ``items`` sorted."""
    rows = docs.select(_text_key(docs[text_col]).alias("key"), docs[text_col].alias("text")).filter("key IS NOT NULL")
    passes = [_block_places(rows, b).groupBy("key").agg(F.first("spans").alias("spans"), F.first("items").alias("items")) for b in blocks]
    found = reduce(DataFrame.unionAll, passes).groupBy("key").agg(F.flatten(F.collect_list("spans")).alias("spans"), F.flatten(F.collect_list("items")).alias("items"))
    # words covered by spans in order of their begins
    start = F.struct(F.lit(0).alias("n"), F.lit(0).alias("end"))
    grow = lambda t, x: F.struct(
        (t["n"] + F.greatest(F.lit(0), x["b"] - F.greatest(t["end"], x["a"]))).alias("n"), F.greatest(t["end"], x["b"]).alias("end")
    )
    covered = F.aggregate(F.array_sort("spans"), start, grow, lambda t: t["n"])
    return found.select("key", covered.cast("long").alias("n_hit"), F.array_sort(F.array_distinct("items")).alias("items"))


def contamination(
    docs: DataFrame,
    benchmark: DataFrame,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_col: str = "item_id",
    item_text_col: str = "text",
    window: int = WINDOW,
    block_bytes: int = PATTERN_BLOCK_BYTES,
) -> DataFrame:
    """One row per document: words, words hit, items hit and their digest."""
    blocks = _blocks(benchmark, item_col, item_text_col, window, block_bytes)
    rows = docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()

    if len(blocks) > 1:

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part in slices(batches, "text"):
                n = pa.array([len(words_of(t)) for t in _encoded(part, "text")], pa.int64())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("key"), n], ["doc_id", "key", "n_words"])

        counted = rows.withColumn("key", _text_key(F.col("text"))).mapInArrow(count, f"doc_id {kind}, key string, n_words long")
        return counted.join(_hit_texts(rows, "text", blocks), "key", "left").select(
            "doc_id",
            "n_words",
            F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"),
            F.coalesce(F.size("items"), F.lit(0)).cast("long").alias("n_items"),
            F.sha2(F.coalesce(F.array_join("items", ","), F.lit("")), 256).alias("items_sha256"),
            F.col("n_hit").isNotNull().alias("contaminated"),
        )

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text"):
            judged = search(_encoded(part, "text"), _tables(blocks))
            yield pa.RecordBatch.from_pydict(
                {
                    "doc_id": part.column("doc_id"),
                    "n_words": pa.array([w for w, _, _ in judged], pa.int64()),
                    "n_hit": pa.array([h for _, h, _ in judged], pa.int64()),
                    "n_items": pa.array([len(i) for _, _, i in judged], pa.int64()),
                    "items_sha256": pa.array([hashlib.sha256(",".join(sorted(i)).encode()).hexdigest() for _, _, i in judged]),
                    "contaminated": pa.array([h > 0 for _, h, _ in judged]),
                }
            )

    return rows.mapInArrow(
        judge,
        f"doc_id {kind}, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean",
    )


def drop_contaminated(
    docs: DataFrame,
    benchmark: DataFrame,
    *,
    text_col: str = "text",
    item_col: str = "item_id",
    item_text_col: str = "text",
    window: int = WINDOW,
    block_bytes: int = PATTERN_BLOCK_BYTES,
) -> DataFrame:
    """The documents, all columns, in which no window of an item occurs."""
    blocks = _blocks(benchmark, item_col, item_text_col, window, block_bytes)
    if len(blocks) > 1:
        hit = _hit_texts(docs, text_col, blocks)
        return docs.join(hit, _text_key(docs[text_col]) == hit["key"], "left_anti")

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, text_col):
            yield part.filter(pa.array([h == 0 for _, h, _ in search(_encoded(part, text_col), _tables(blocks))], pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)
