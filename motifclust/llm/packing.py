"""Best-fit packing into bins of several permitted lengths.

Texts become pieces of at most the longest permitted length. Pieces are packed
shard by shard (a shard is a fixed number of tokens, so it holds a bounded number
of bins): in falling order of length each goes to the open bin that it fills
best; if none has room, a bin of the least-cost size opens. The cost of a size is
the padding it would leave if filled with what is still to come, a piece and the
remaining short ones, plus a fixed price for a sequence. At the end each bin
shrinks to the smallest permitted length that holds its contents.

Defined results: null and empty texts have no tokens and no row; every piece is
in one bin; rows that repeat a doc_id are packed one by one (``row``, a hash of id
and text, tells them apart unless they are equal, and then either may stand for the
other); the same rows give the same bins, however they are dealt; an empty table
gives no bins. Extra columns do not matter.
"""

from __future__ import annotations

import base64
import re
from bisect import bisect_left, insort
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import materialize
from .common import slices

SIZES = (512, 1024, 2048, 4096)
SEQUENCE_PRICE = 16
SHARD_TOKENS = 4_000_000
VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: The splitting rule that belongs to the vocabulary (a fixed value).
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: White space as the splitting rule understands it; a split never joins what stands on both sides of its start.
_SPACE = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
SPACES = "".join(c for c in map(chr, range(0x3001)) if re.match(f"[{_SPACE}]", c))
SEGMENT = re.compile(f"[{_SPACE}]*[^{_SPACE}]+|[{_SPACE}]+")
MEMORY = 300_000


class SegmentIds(dict):
    """Token ids by segment (white space and the word after it); a bounded memory of those seen."""

    def __init__(self, vocabulary: str):
        import tiktoken

        with open(vocabulary, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.encode = tiktoken.Encoding("local", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self.size = len(ranks)
        self.lengths = np.zeros(1 + max(ranks.values(), default=0), np.int64)  # in bytes
        for token, rank in ranks.items():
            self.lengths[rank] = len(token)

    def __missing__(self, segment: str) -> list[int]:
        if len(self) > MEMORY:
            self.clear()
        ids = self[segment] = self.encode(segment)
        return ids

    def of(self, text: str | None) -> list[int]:
        return [i for s in SEGMENT.findall(text or "") for i in self[s]]


class SegmentCounts(dict):
    """Numbers of tokens by segment."""

    def __init__(self, ids: SegmentIds):
        self.encode = ids.encode

    def __missing__(self, segment: str) -> int:
        if len(self) > MEMORY:
            self.clear()
        n = self[segment] = len(self.encode(segment))
        return n

    def of(self, text: str | None) -> int:
        return sum(map(self.__getitem__, SEGMENT.findall(text or "")))


def token_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = VOCABULARY) -> DataFrame:
    """(row, doc_id, n_tokens) of every document row."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = SegmentCounts(SegmentIds(vocabulary))
        for part in slices(batches, "text"):
            n = [counts.of(t) for t in part.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("row"), part.column("doc_id"), pa.array(n, pa.int64())], ["row", "doc_id", "n_tokens"])

    rows = docs.select(F.xxhash64(F.col(id_col), F.col(text_col)).alias("row"), F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(count, f"row long, doc_id {kind}, n_tokens long")


def least_cost_size(length: int, shorter: Sequence[int], sizes: Sequence[int], price: int) -> int:
    """The permitted size to open for a piece: padding per token held, were the rest filled from ``shorter`` (ascending)."""
    best, cost = sizes[-1], float("inf")
    for size in sizes:
        if size < length:
            continue
        room, k = size - length, len(shorter)
        while room and k:
            k = min(k, bisect_left(shorter, room + 1))
            if not k:
                break
            k -= 1
            room -= shorter[k]
        held = size - room
        now = (room + price) / held
        if now < cost - 1e-12:
            best, cost = size, now
    return best


def pack(lengths: Sequence[int], sizes: Sequence[int] = SIZES, price: int = SEQUENCE_PRICE) -> tuple[list[int], list[int]]:
    """Bin of each piece (in the order given) and the final size of each bin."""
    sizes = sorted(sizes)
    order = sorted(range(len(lengths)), key=lambda k: (-lengths[k], k))
    waiting = sorted(lengths)
    rooms: list[tuple[int, int]] = []
    bins: list[int] = [0] * len(lengths)
    used: list[int] = []
    for k in order:
        n = lengths[k]
        waiting.pop()
        at = bisect_left(rooms, (n, -1))
        if at < len(rooms):
            room, b = rooms.pop(at)
        else:
            b, room = len(used), least_cost_size(n, waiting, sizes, price)
            used.append(0)
        bins[k] = b
        used[b] += n
        if room > n:
            insort(rooms, (room - n, b))
    return bins, [next(s for s in sizes if s >= u) for u in used]


def pack_documents(
    docs: DataFrame,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    sizes: Sequence[int] = SIZES,
    price: int = SEQUENCE_PRICE,
    shard_tokens: int = SHARD_TOKENS,
    vocabulary: str = VOCABULARY,
) -> DataFrame:
    """One row per piece: doc_id, row, piece, begin, n_tokens, shard, bin, bin_size, bin_begin."""
    longest = max(sizes)
    counted = materialize(token_counts(docs, id_col, text_col, vocabulary), "tokens")
    total = counted.agg(F.sum("n_tokens").alias("t")).first()["t"] or 0
    shards = max(1, -(-total // shard_tokens))
    pieces = counted.filter("n_tokens > 0").select(
        "doc_id", "row", "n_tokens", F.explode(F.sequence(F.lit(0), F.floor((F.col("n_tokens") - 1) / longest).cast("int"))).alias("piece")
    )
    begin = F.col("piece").cast("long") * longest
    pieces = pieces.select("doc_id", "row", "piece", begin.alias("begin"), F.least(F.col("n_tokens") - begin, F.lit(longest)).alias("n_tokens"))
    # every piece is dealt on its own, so a very long text or a hot id spreads over all shards
    pieces = pieces.withColumn("shard", F.pmod(F.xxhash64("row", "piece"), F.lit(shards)).cast("int"))
    kind = pieces.schema["doc_id"].dataType.simpleString()

    def close(shard: int, held: list[pa.RecordBatch]) -> pa.RecordBatch:
        t = pa.Table.from_batches(held).combine_chunks()
        lengths = t.column("n_tokens").to_pylist()
        bins, size = pack(lengths, sizes, price)
        fill = [0] * len(size)
        begins = []
        for b, n in zip(bins, lengths, strict=True):
            begins.append(fill[b])
            fill[b] += n
        cols = [*t.columns, pa.array(bins, pa.int32()), pa.array([size[b] for b in bins], pa.int32()), pa.array(begins, pa.int32())]
        return pa.Table.from_arrays(cols, [*t.column_names, "bin", "bin_size", "bin_begin"]).to_batches()[0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, held = None, []
        for batch in batches:
            ids = batch.column("shard").to_pylist()
            begin = 0
            for k in range(len(ids) + 1):
                if k == len(ids) or ids[k] != shard:
                    if k > begin:
                        held.append(batch.slice(begin, k - begin))
                        begin = k
                    if k < len(ids):
                        if held:
                            yield close(shard, held)
                        shard, held = ids[k], []
        if held:
            yield close(shard, held)

    dealt = pieces.repartitionById(shards, F.col("shard")).sortWithinPartitions("shard", "row", "piece")
    return dealt.mapInArrow(run, f"doc_id {kind}, row long, piece int, begin long, n_tokens long, shard int, bin int, bin_size int, bin_begin int")
