"""Removal of repeated substrings by suffix arrays over shards of candidate text.

A 400-byte string that starts at two places falls, at both, to the same anchor:
of its 200-byte grams the one with the least hash, a choice made by the string
alone. So only anchors whose gram occurs twice need a closer look. Where all
surroundings (the strings that fall to the anchor) are equal they settle at once;
where neither the text just before nor just after the gram has company, nothing
is common. The others give one snippet for each different surrounding; all snippets
of an anchor go to one shard, whose suffix array, sorted to a depth of 400 bytes,
tells which 400-byte strings start at two places. Spans go back to every occurrence
of the surrounding. Texts that are not asked for, and anchors whose gram occurs once,
are left out by marks of a bounded size before anything is shuffled.

An anchor with more than ``most_snippets`` different surroundings does not go to
one task: its 400-byte strings are hashed and grouped over the cluster instead.

A passage of over 50 words can be shorter than 400 bytes, so no byte of it goes;
``passage`` tells which documents hold one that another document row holds too.
It is found by the same anchors over words instead of bytes.

Defined results: null text is empty; texts shorter than ``length`` lose nothing;
rows that repeat a document are different places, so their common strings go;
null and repeated ids are allowed. Extra columns do not matter.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..scratch import discard, materialize
from .common import marked, perhaps_in, slices
from .suffix_array import sort_to_depth

LENGTH = 400
GRAM = 200
#: Words of a passage that is noted where another document has it, and of the grams that lead to it.
PASSAGE, WORD_GRAM = 51, 17
SHARD_BYTES = 1 << 20
MOST_SNIPPETS = 20_000
_BASE = 0x9E3779B97F4A7C15
_SPAN = "struct<a:int,b:int>"
#: The bits of a key that hold a place in a text.
_PLACE = np.uint64((1 << 31) - 1)
#: The longest strings that ``place`` has room for: pos * 2^32 + left * 2^16 + right.
MOST_LENGTH = (1 << 16) - 1


class AnchorFinder:
    """Anchors of a sequence: for every window of grams the leftmost with the least hash, with the strings that fall to it."""

    def __init__(self, length: int = LENGTH, gram: int = GRAM):
        self.length, self.gram, self.window = length, gram, length - gram + 1
        rng = np.random.default_rng(20240229)
        self.value = rng.integers(1, 1 << 63, 256, np.uint64) | np.uint64(1)
        self.power = np.ones(1, np.uint64)
        self.inverse = np.ones(1, np.uint64)

    def _powers(self, n: int) -> None:
        if len(self.power) < n:
            size = max(n, 1 << 16)
            steps = lambda b: np.multiply.accumulate(np.concatenate([[np.uint64(1)], np.full(size - 1, b, np.uint64)]))
            self.power, self.inverse = steps(_BASE), steps(pow(_BASE, -1, 1 << 64))

    def sum_up(self, values: np.ndarray) -> None:
        """Make ``values`` the sequence that ``spans`` hashes parts of."""
        n = len(values)
        self._powers(n + 1)
        self.total = np.zeros(n + 1, np.uint64)
        np.cumsum(values * self.power[:n], out=self.total[1:])

    def spans(self, begin: np.ndarray, size: int | np.ndarray) -> np.ndarray:
        """Hashes of the parts that begin there and are so long."""
        return self._mixed((self.total[begin + size] - self.total[begin]) * self.inverse[begin])

    @staticmethod
    def _mixed(h: np.ndarray) -> np.ndarray:
        h ^= h >> np.uint64(31)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(29)
        return h

    def find(self, raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        return self.find_in(self.value[np.frombuffer(raw, np.uint8)])

    def find_in(self, values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(position, gram hash, begin, end): all strings of the wanted length inside [begin, end) belong to the anchor.

        The least of a window comes from leasts of shorter windows, doubled. The low bits of a
        key count from the text's begin: among grams whose other bits are equal the leftmost
        is taken, which depends on the string alone, never on where it stands.
        """
        n, none = len(values), np.empty(0, np.int64)
        if n < self.length:
            return none, none, none, none
        self.sum_up(values)
        m, w = n - self.gram + 1, self.window
        h = self._mixed((self.total[self.gram :] - self.total[:m]) * self.inverse[:m])
        least, reach = (h & ~_PLACE) | np.arange(m, dtype=np.uint64), 1
        while 2 * reach <= w:
            least = np.minimum(least[:-reach], least[reach:])
            reach *= 2
        count = m - w + 1  # windows
        place = (np.minimum(least[:count], least[w - reach : w - reach + count]) & _PLACE).astype(np.int64)
        begin = np.concatenate([[0], np.flatnonzero(place[1:] != place[:-1]) + 1])
        end = np.append(begin[1:] - 1, count - 1) + self.length
        return place[begin], h[place[begin]].view(np.int64), begin, end


def _anchors(rows: DataFrame, length: int, gram: int) -> DataFrame:
    """(gram, rid, place, around, sides): hashes of the surroundings and (32 bits each) of what lies before and after the gram."""
    near = (length - gram) // 2

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        finder = AnchorFinder(length, gram)
        digest, short = xxhash.xxh64_intdigest, xxhash.xxh32_intdigest
        for part in slices(batches, "text"):
            cols: list[list[np.ndarray]] = [[] for _ in range(5)]
            for rid, text in zip(part.column("rid").to_pylist(), part.column("text").to_pylist(), strict=True):
                raw = (text or "").encode()
                at, h, begin, end = finder.find(raw)
                if not len(at):
                    continue
                around = [digest(raw[b:e], p - b) for p, b, e in zip(at.tolist(), begin.tolist(), end.tolist(), strict=True)]
                sides = [short(raw[max(p - near, 0) : p], 1) << 32 | short(raw[p + gram : p + gram + near], 2) for p in at.tolist()]
                place = at << 32 | (at - begin) << 16 | (end - at)
                for col, x in zip(cols, (h, np.full(len(at), rid, np.int64), place, np.array(around, np.uint64).view(np.int64), np.array(sides, np.uint64).view(np.int64)), strict=True):
                    col.append(x)
            if cols[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in cols], ["gram", "rid", "place", "around", "sides"])

    return rows.mapInArrow(find, "gram long, rid long, place long, around long, sides long")


def _parts(place: str = "place") -> list[Column]:
    """pos, left and right of a place."""
    low = F.lit(0xFFFF).cast("long")
    return [
        F.shiftright(place, 32).cast("int").alias("pos"),
        F.shiftright(place, 16).bitwiseAND(low).cast("int").alias("left"),
        F.col(place).bitwiseAND(low).cast("int").alias("right"),
    ]


def _snippets(rows: DataFrame, reps: DataFrame) -> DataFrame:
    """(gram, around, copies, left, rid, pos, piece): the text around the places in ``reps``."""
    places = F.collect_list(F.struct("gram", "around", "copies", "left", "right", "pos"))
    wanted = reps.groupBy("rid").agg(places.alias("places"))
    text = perhaps_in(rows, reps, "rid", bits=True).join(wanted, "rid")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.binary())
        names = ["gram", "around", "copies", "left", "rid", "pos", "piece"]
        for part in slices(batches, "text"):
            out: list[tuple] = []
            for rid, text, places in zip(*(part.column(c).to_pylist() for c in ("rid", "text", "places")), strict=True):
                raw = text.encode()
                for p in places:
                    piece = raw[p["pos"] - p["left"] : p["pos"] + p["right"]]
                    out.append((p["gram"], p["around"], p["copies"], p["left"], rid, p["pos"], piece))
                    if len(out) >= 4096:
                        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names)
                        out = []
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names)

    return text.select("rid", "text", "places").mapInArrow(
        cut, "gram long, around long, copies long, left int, rid long, pos int, piece binary"
    )


def merged(begins: np.ndarray, ends: np.ndarray) -> list[tuple[int, int]]:
    """Union of half-open spans."""
    if not len(begins):
        return []
    order = np.argsort(begins, kind="stable")
    begins, ends = begins[order], np.maximum.accumulate(ends[order])
    new = np.concatenate([[True], begins[1:] > ends[:-1]])
    first = np.flatnonzero(new)
    return list(zip(begins[first].tolist(), ends[np.append(first[1:] - 1, len(ends) - 1)].tolist(), strict=True))


def repeated_in_shard(shard: list[dict], length: int) -> list[tuple[int, int, list[tuple[int, int]]]]:
    """For each snippet: (gram, around, spans relative to the anchor) that hold strings starting at two places."""
    pieces = [s["piece"] for s in shard]
    size = np.array([len(p) for p in pieces])
    start = np.concatenate([[0], np.cumsum(size + 1)[:-1]])
    raw = np.frombuffer(b"\xff".join(pieces) + b"\xff", np.uint8)
    owner = np.repeat(np.arange(len(pieces)), size + 1)
    offset = np.arange(len(raw)) - start[owner]
    ranked, group = sort_to_depth(raw, size[owner] - offset, length)
    whose = owner[ranked]
    rid = np.array([s["rid"] for s in shard])[whose]
    place = np.array([s["pos"] - s["left"] for s in shard])[whose] + offset[ranked]
    copies = np.array([s["copies"] for s in shard])[whose]
    met = np.zeros(int(group[-1]) + 1 if len(group) else 0, bool)
    if len(ranked):
        first = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
        differs = (rid != rid[first][group]) | (place != place[first][group]) | (copies > 1)
        np.logical_or.at(met, group, differs)
    hit = met[group] if len(group) else np.zeros(0, bool)
    begins, whose = offset[ranked][hit], whose[hit]
    order = np.argsort(whose, kind="stable")
    begins, whose = begins[order], whose[order]
    cut = np.searchsorted(whose, np.arange(len(shard) + 1))
    out = []
    for k, s in enumerate(shard):
        if cut[k] < cut[k + 1]:
            b = begins[cut[k] : cut[k + 1]] - s["left"]
            out.append((s["gram"], s["around"], merged(b, b + length)))
    return out


_MARKS = f"gram long, around long, spans array<{_SPAN}>"


def _marks(rows: list[tuple[int, int, list[tuple[int, int]]]]) -> pa.RecordBatch:
    kind = pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())]))
    return pa.RecordBatch.from_arrays(
        [pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array([[{"a": a, "b": b} for a, b in r[2]] for r in rows], kind)],
        ["gram", "around", "spans"],
    )


def _by_suffix_arrays(snippets: DataFrame, length: int, shard_bytes: int, shards: int) -> DataFrame:
    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict] = []
        size = 0
        for batch in batches:
            for row in batch.to_pylist():
                if held and size > shard_bytes and row["gram"] != held[-1]["gram"]:
                    yield _marks(repeated_in_shard(held, length))
                    held, size = [], 0
                held.append(row)
                size += len(row["piece"])
        if held:
            yield _marks(repeated_in_shard(held, length))

    return snippets.repartition(shards, "gram").sortWithinPartitions("gram", "around").mapInArrow(solve, _MARKS)


def _by_grouping(snippets: DataFrame, length: int) -> DataFrame:
    """The same marks for anchors with very many surroundings: every string hashed, grouped over the cluster."""

    def strings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for s in batch.to_pylist():
                n = len(s["piece"]) - length + 1
                if n <= 0:
                    continue
                h = [hashlib.blake2b(s["piece"][k : k + length], digest_size=16).digest() for k in range(n)]
                same = lambda x, kind: pa.array(np.full(n, x), kind)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(h, pa.binary()), same(s["gram"], pa.int64()), same(s["around"], pa.int64()), same(s["copies"], pa.int64()), same(s["rid"], pa.int64()),
                     pa.array(np.arange(n) - s["left"], pa.int32()), pa.array(np.arange(n) + s["pos"] - s["left"], pa.int32())],
                    ["h", "gram", "around", "copies", "rid", "a", "place"],
                )

    every = materialize(snippets.mapInArrow(strings, "h binary, gram long, around long, copies long, rid long, a int, place int"), "strings")
    twice = every.groupBy("h").agg(F.min(F.struct("rid", "place")).alias("x"), F.max(F.struct("rid", "place")).alias("y"), F.max("copies").alias("c"))
    twice = twice.filter("x != y OR c > 1").select("h")
    hit = every.join(twice, "h").select("gram", "around", F.struct("a", (F.col("a") + length).cast("int").alias("b")).alias("s"))
    return hit.groupBy("gram", "around").agg(F.collect_set("s").alias("spans"))


def repeated_spans(rows: DataFrame, *, length: int = LENGTH, gram: int = GRAM, shard_bytes: int = SHARD_BYTES, most_snippets: int = MOST_SNIPPETS) -> DataFrame:
    """(rid, spans) of the rows (rid, text) that hold strings starting at two places; spans may overlap."""
    if length > MOST_LENGTH:
        raise ValueError(f"length is at most {MOST_LENGTH}")
    every = materialize(_anchors(rows, length, gram), "anchors")
    # a gram that occurs once shares nothing: only the gram itself travels to tell
    grams = materialize(every.groupBy("gram").agg(F.count("*").alias("c")).filter("c > 1").select("gram"), "grams")
    anchors = materialize(perhaps_in(every, grams, "gram", bits=True), "repeated")
    discard(every, grams)
    # equal surroundings become one row before grams meet, so a passage that very many texts share costs a row a task
    groups = anchors.groupBy("gram", "around").agg(F.count("*").alias("copies"), F.min(F.struct("rid", "place", "sides")).alias("r"))
    groups = materialize(groups.select("gram", "around", "copies", "r.rid", *_parts("r.place"), "r.sides"), "groups")
    # surroundings that occur twice are common throughout, whatever else the anchor's group holds
    doubles = groups.filter("copies > 1").select("gram", "around", F.array(F.struct((-F.col("left")).alias("a"), F.col("right").alias("b"))).alias("spans"))
    mixed = materialize(groups.groupBy("gram").agg(F.count("*").alias("kinds")).filter("kinds > 1").select("gram"), "mixed")
    reps = materialize(groups.join(mixed, "gram"), "alternatives")
    # a common string reaches over half of what a gram leaves free, before it or after it: without company there, nothing is common
    sides = reps.select("gram", "around", F.explode(F.array(F.shiftright("sides", 32) * 2, F.col("sides").bitwiseAND(F.lit(0xFFFFFFFF)) * 2 + 1)).alias("side"))
    shared = materialize(sides.groupBy("gram", "side").agg(F.count("*").alias("c")).filter("c > 1").select("gram", "side"), "shared")
    company = sides.join(shared, ["gram", "side"]).select("gram", "around").distinct()
    reps = materialize(reps.join(company, ["gram", "around"], "left_semi").drop("sides"), "reps")
    many = materialize(reps.groupBy("gram").agg(F.count("*").alias("c")).filter(F.col("c") > most_snippets).select("gram"), "many")
    size = reps.agg(F.sum(F.col("left") + F.col("right")).alias("n")).first()["n"] or 0
    shards = max(1, -(-size // (2 * shard_bytes)))
    snippets = materialize(_snippets(rows, reps), "snippets")
    if many.isEmpty():
        marks = _by_suffix_arrays(snippets, length, shard_bytes, shards)
    else:
        marks = _by_suffix_arrays(snippets.join(F.broadcast(many), "gram", "left_anti"), length, shard_bytes, shards).unionByName(
            _by_grouping(snippets.join(F.broadcast(many), "gram", "left_semi"), length)
        )  # at most one gram in ``many`` for each ``most_snippets`` anchors
    marks = materialize(marks.unionByName(doubles), "marks")
    discard(groups, mixed, reps, shared, many, snippets)
    placed = anchors.select("gram", "around", "rid", F.shiftright("place", 32).cast("int").alias("p")).join(marks, ["gram", "around"]).select("rid", F.explode("spans").alias("s"), "p")
    placed = placed.select("rid", F.struct((F.col("p") + F.col("s.a")).alias("a"), (F.col("p") + F.col("s.b")).alias("b")).alias("s"))
    found = materialize(placed.groupBy("rid").agg(F.collect_set("s").alias("spans")), "spans")
    discard(anchors, marks)
    return found


def _word_hashes(text: str | None, seed: int = 0) -> np.ndarray:
    word = (text or "").encode().split()
    return np.fromiter((xxhash.xxh64_intdigest(w, seed) for w in word) if seed else map(xxhash.xxh64_intdigest, word), np.uint64, len(word))


def _word_anchors(rows: DataFrame, words: int, gram: int) -> DataFrame:
    """(gram, rid, around): anchors over words, and a hash of the strings that fall to each."""

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        finder = AnchorFinder(words, gram)
        for part in slices(batches, "text"):
            cols: list[list[np.ndarray]] = [[], [], []]
            for rid, text in zip(part.column("rid").to_pylist(), part.column("text").to_pylist(), strict=True):
                at, h, begin, end = finder.find_in(_word_hashes(text))
                if len(at):
                    around = finder.spans(begin, end - begin) + (at - begin).astype(np.uint64)
                    for col, x in zip(cols, (h, np.full(len(at), rid, np.int64), around.view(np.int64)), strict=True):
                        col.append(x)
            if cols[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in cols], ["gram", "rid", "around"])

    return rows.mapInArrow(find, "gram long, rid long, around long")


def _windows(rows: DataFrame, wanted: DataFrame, words: int, gram: int) -> DataFrame:
    """(h, g, rid): two hashes of all strings of ``words`` words that fall to the anchors ``wanted`` (rid, gram)."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        finder = AnchorFinder(words, gram)
        for part in slices(batches, "text"):
            cols: list[list[np.ndarray]] = [[], [], []]
            for rid, text, grams in zip(*(part.column(c).to_pylist() for c in ("rid", "text", "grams")), strict=True):
                _, h, begin, end = finder.find_in(_word_hashes(text))
                held = np.isin(h, np.array(grams, np.int64))
                begin, count = begin[held], end[held] - begin[held] - words + 1
                starts = np.arange(int(count.sum())) + np.repeat(begin - np.cumsum(count) + count, count)
                cols[0].append(finder.spans(starts, words))
                finder.sum_up(_word_hashes(text, 1))
                cols[1].append(finder.spans(starts, words))
                cols[2].append(np.full(len(starts), rid, np.int64))
            if cols[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c).view(np.int64)) for c in cols], ["h", "g", "rid"])

    grams = wanted.groupBy("rid").agg(F.collect_set("gram").alias("grams"))
    return perhaps_in(rows, wanted, "rid", bits=True).join(grams, "rid").select("rid", "text", "grams").mapInArrow(emit, "h long, g long, rid long")


def _elsewhere(table: DataFrame, *keys: str) -> DataFrame:
    """The keys that rows of two different ``rid`` have."""
    return table.groupBy(*keys).agg(F.min("rid").alias("lo"), F.max("rid").alias("hi")).filter("lo < hi").select(*keys)


def rows_with_passages(rows: DataFrame, *, words: int = PASSAGE, gram: int = WORD_GRAM) -> DataFrame:
    """(rid) of the rows (rid, text) that hold ``words`` words in a row which another row holds too."""
    anchors = materialize(_word_anchors(rows, words, gram), "word_anchors")
    grams = materialize(_elsewhere(anchors, "gram"), "word_grams")
    common = materialize(perhaps_in(anchors, grams, "gram", bits=True).join(grams, "gram"), "common")
    alike = materialize(_elsewhere(common, "gram", "around"), "alike")
    sure = materialize(common.join(alike, ["gram", "around"]).select("rid").distinct(), "sure")
    # the others are known by their single strings, which only anchors that one of them holds can share
    open_grams = materialize(common.join(sure, "rid", "left_anti").select("gram").distinct(), "open_grams")
    wanted = materialize(common.join(open_grams, "gram").select("rid", "gram").distinct(), "wanted")
    strings = materialize(_windows(rows, wanted, words, gram), "windows")
    twice = materialize(_elsewhere(strings, "h", "g"), "twice")
    found = materialize(strings.join(twice, ["h", "g"]).select("rid").union(sure).distinct(), "passages")
    discard(anchors, grams, common, alike, sure, open_grams, wanted, strings, twice)
    return found


def _numbered(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(rid, doc_id, text) with a row number that is the id where ids are unique."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    ids = rows.groupBy("doc_id").agg(F.count("*").alias("c")).agg(F.max("c").alias("m"), F.max(F.col("doc_id").isNull().cast("int")).alias("z")).first()
    if (ids["m"] or 0) <= 1 and not ids["z"] and rows.schema["doc_id"].dataType.simpleString() in ("bigint", "int"):
        return rows.select(F.col("doc_id").cast("long").alias("rid"), "doc_id", "text")
    return materialize(rows.select(F.monotonically_increasing_id().alias("rid"), "doc_id", "text"), "numbered")


def remove_repeats(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, gram: int = GRAM, most_snippets: int = MOST_SNIPPETS, with_bytes: bool = False) -> DataFrame:
    """One row per document row: doc_id, n_bytes, n_removed, n_spans, kept_sha256, passage (and ``kept``, the bytes)."""
    rows = _numbered(docs, id_col, text_col)
    spans = repeated_spans(rows.select("rid", "text"), length=length, gram=gram, most_snippets=most_snippets)
    passages = rows_with_passages(rows.select("rid", "text")).withColumn("passage", F.lit(True))
    # only texts that lose something travel, to their spans; the digests of all then meet the flags
    split = marked(rows, spans, "rid")
    lose = split.filter("met").select("rid", "doc_id", "text").join(spans, "rid", "left")
    whole = split.filter("NOT met").select("rid", "doc_id", "text", F.lit(None).cast(spans.schema["spans"].dataType).alias("spans"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    schema = f"rid long, doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept binary" if with_bytes else "")

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text"):
            out: list[tuple] = []
            for text, spans in zip(part.column("text").to_pylist(), part.column("spans").to_pylist(), strict=True):
                raw = (text or "").encode()
                gone = merged(np.array([s["a"] for s in spans or ()]), np.array([s["b"] for s in spans or ()]))
                kept, at = [], 0
                for a, b in gone:
                    kept.append(raw[at:a])
                    at = b
                rest = b"".join(kept) + raw[at:]
                out.append((len(raw), len(raw) - len(rest), len(gone), hashlib.sha256(rest).hexdigest(), rest))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
            *cols, kept = [pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)]
            names = ["rid", "doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
            cols = [part.column("rid"), part.column("doc_id"), *cols]
            yield pa.RecordBatch.from_arrays([*cols, kept], [*names, "kept"]) if with_bytes else pa.RecordBatch.from_arrays(cols, names)

    digests = whole.mapInArrow(remove, schema).union(lose.mapInArrow(remove, schema)).join(passages, "rid", "left")
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
    return digests.select(*names, F.coalesce("passage", F.lit(False)).alias("passage"), *(["kept"] if with_bytes else []))
