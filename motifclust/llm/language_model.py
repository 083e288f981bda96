"""Language-model scores: a causal self-attention model over subword ids, in numpy.

A text is its words (A-Z lower-cased) and one end. Words are spelled in subwords
of a public vocabulary, a blank in front, so a sequence of ids says where words
begin. Ids are cut into overlapping windows: the first ``CONTEXT`` ids of a window
are context that the window before has scored, the others are scored there, so
every id is scored once. A window attends causally within itself, in one masked
batch of many windows. Where onnxruntime is installed, it runs the passes (graphs of
``attention_graph``); the numpy form beside them is the same function.

The next id is predicted in two steps: one of ``HEAD_IDS`` frequent ids or one of
``CLUSTERS`` groups of the other ids, then the id within its group. The logits of
the first step are what the last id says (log counts of what follows it) plus what
attention adds; the second step is by counts. So the model is a distribution over
all sequences of ids, and its score is the log10 probability of the text's.

Counts come from every training document: word counts are summed over all training
texts, and each distinct word is spelled once and weighs as often as it occurs.
Attention weights are learned from every training document, too: trainers, one for
each ``TRAINER_CHARS`` of training text, take every window of theirs, and what they
moved is averaged, a row that belongs to an id by how often each trainer met the id,
the rest by windows.

The base score is that of a smoothed word model. The ``head`` commonest words, a
bounded table, travel to the tasks; every other word of every text is joined with
its count by a shuffle, so the score does not depend on ``head``. The end is kept
apart from the words: a word of control characters is a word like any other.
Texts are spelled once; trainers and scores read the ids.

Defined results: null text is empty and has one token, its end; rows that repeat
a doc_id are scored one by one; a null doc_id hashes as the text "null"; without
training texts all counts are 0, the base score is log10(0.1 / 0.1) = 0 a token
and the model is uniform. Extra columns do not matter.
"""

from __future__ import annotations

import math
import re
from array import array
from collections import Counter
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field
from functools import cache
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..scratch import discard, materialize
from .common import LOWER_ASCII, slices
from .packing import SPACES, SegmentIds

try:
    from . import attention_graph
except ImportError:  # no onnxruntime: numpy runs the passes
    attention_graph = None

FOLDS = 10
HEAD = 200_000
#: A public vocabulary of many languages.
VOCABULARY = "/opt/tokenizers/byte_bpe_multi_50k.tiktoken"
MAX_HELD = 400_000
#: Ids that are predicted at once, groups of the others, ids that have a row of followers of their own.
HEAD_IDS, CLUSTERS, ROWS = 96, 16, 2048
WINDOW, CONTEXT, DIM, HIDDEN = 32, 8, 16, 32
#: Characters of training text that one trainer goes through, about.
TRAINER_CHARS, BLOCK_ROWS = 16 << 20, 256
BATCH, RATE, CHUNK = 256, 0.03, 64
#: Windows of a batch that go through a graph at once, so that what it holds stays near the core.
PART = 32
#: Weight of what any id is followed by, in counts, beside what follows the last id.
PRIOR = 4.0


def held_out(doc_id: Column, folds: int = FOLDS) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("null"))) % folds == 0


def lowered(text: str | None) -> bytes:
    return (text or "").encode().translate(LOWER_ASCII)


def words_of(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """(words of all texts, one after the other, number of words of each text)."""
    split = pc.ascii_split_whitespace(pc.ascii_lower(pc.fill_null(texts, "")))
    flat, n = split.flatten(), pc.list_value_length(split).to_numpy(zero_copy_only=False).astype(np.int64)
    real = pc.not_equal(pc.binary_length(flat), 0)
    if pc.all(real).as_py() is not False:
        return flat, n
    after = np.concatenate([[0], np.cumsum(real.to_numpy(zero_copy_only=False))])  # blanks at the ends of a text stand beside empty words
    ends = np.cumsum(n)
    return flat.filter(real), after[ends] - after[ends - n]


_OTHER_SPACE = re.compile(f"[{SPACES.replace(' ', '')}]")


@cache
def _segments(vocabulary: str) -> SegmentIds:
    """One for a worker: it is bounded and slow to load."""
    return SegmentIds(vocabulary)


def listed(words: pa.Array) -> list[str]:
    return words.to_numpy(zero_copy_only=False).tolist()


class Spelling:
    """Ids of words, a bounded memory of those seen; the index of a word stands for it in arrays."""

    def __init__(self, vocabulary: str, value: dict[str, float] | None = None, unknown: float = math.nan):
        self.ids = _segments(vocabulary)
        self.end, self.start = self.ids.size, self.ids.size + 1
        self.value, self.unknown = value or {}, unknown
        self.forget()

    def forget(self) -> None:
        self.index: dict[str, int] = {}
        self.flat, self.begin, self.base = array("i"), array("q", [0]), array("d")

    def _learn(self, words: list[str], together: bool) -> None:
        """A blank begins a segment of its own unless other white space stands beside it, so words without it are spelled ``together``."""
        if together:
            ids = np.array(self.ids.encode(" ".join(["", *words])), np.int32)
            stop = np.cumsum(pc.binary_length(pa.array(words, pa.string())).to_numpy() + 1)
            ends = np.searchsorted(np.cumsum(self.ids.lengths[ids]), stop) + 1
        else:
            each = [self.ids.encode(" " + w) for w in words]
            ids, ends = np.array([i for e in each for i in e], np.int32), np.cumsum([len(e) for e in each])
        first, k = len(self.flat), len(self.index)
        self.flat.frombytes(ids.tobytes())
        self.begin.frombytes((first + ends).astype(np.int64).tobytes())
        self.index.update(zip(words, range(k, k + len(words)), strict=True))
        self.base.extend([self.value.get(w, self.unknown) for w in words])

    def of(self, words: list[str]) -> np.ndarray:
        """Index of each word."""
        if len(self.index) > MAX_HELD:
            self.forget()
        out = np.array(list(map(self.index.get, words, repeat(-1))), np.int64)
        if len(at := np.flatnonzero(out < 0)):
            new = list(dict.fromkeys(words[k] for k in at.tolist()))
            odd = {w for w in new if _OTHER_SPACE.search(w)} if _OTHER_SPACE.search("".join(new)) else set()
            known = len(self.index)
            for part, together in ([w for w in new if w not in odd] if odd else new, True), ([w for w in new if w in odd] if odd else [], False):
                if part:
                    self._learn(part, together)
            out[at] = np.arange(known, len(self.index)) if len(new) == len(at) and not odd else [self.index[words[k]] for k in at.tolist()]
        return out

    def spelled(self, index: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(all ids, number of ids of each word)."""
        begin = np.frombuffer(self.begin, np.int64)
        first = begin[index]
        size = begin[index + 1] - first
        ends = np.cumsum(size)
        at = np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(first - ends + size, size)
        return np.frombuffer(self.flat, np.int32)[at] if len(at) else np.empty(0, np.int32), size

    def column(self, texts: pa.Array) -> tuple[pa.DictionaryArray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(words of all texts, number of words of each text, index of all words, all ids with an end after each text, number of ids of each text)."""
        flat, n = words_of(texts)
        words = flat.dictionary_encode()
        index = self.of(listed(words.dictionary))[words.indices.to_numpy()] if len(flat) else np.empty(0, np.int64)
        ids, size = self.spelled(index)
        after = np.concatenate([[0], np.cumsum(size)])
        cut = after[np.concatenate([[0], np.cumsum(n)])]
        return words, n, index, np.insert(ids, cut[1:], self.end), np.diff(cut) + 1

    def texts(self, raws: list[bytes]) -> tuple[pa.DictionaryArray, np.ndarray, np.ndarray, np.ndarray]:
        """(all words, index of all words, all ids with an end after each text, number of ids of each text)."""
        words, _, index, ids, sizes = self.column(pa.array([raw.decode() for raw in raws], pa.string()))
        return words, index, ids, sizes


@dataclass
class Classes:
    """Frequent ids and groups of the others, and the rows of what follows an id."""

    of_id: np.ndarray  # class of each id and the end
    row_of: np.ndarray  # row of each id, the end and the start
    within: np.ndarray  # natural log probability of an id within its class

    @staticmethod
    def of(counts: np.ndarray) -> Classes:
        """From how often each id and the end occur."""
        order = np.argsort(-counts, kind="stable")
        of_id = np.empty(len(counts), np.int64)
        of_id[order[:HEAD_IDS]] = np.arange(min(HEAD_IDS, len(counts)))
        tail = order[HEAD_IDS:]
        mass = np.cumsum(counts[tail] + 0.05)
        of_id[tail] = HEAD_IDS + np.minimum((mass - counts[tail] / 2) / (mass[-1] if len(mass) else 1) * CLUSTERS, CLUSTERS - 1).astype(np.int64)
        smooth = counts + 0.05
        within = np.log(smooth) - np.log(np.bincount(of_id, smooth, HEAD_IDS + CLUSTERS))[of_id]
        row_of = np.full(len(counts) + 1, ROWS - 2, np.int64)
        row_of[order[: ROWS - 2]] = np.arange(min(ROWS - 2, len(counts)))
        row_of[-2:] = ROWS - 1  # the end and the start
        return Classes(of_id, row_of, within)


@dataclass
class AttentionModel:
    """Weights ``p``; ``follow`` has log counts of the classes that follow the ids of a row."""

    p: dict[str, np.ndarray]
    classes: Classes
    follow: np.ndarray
    mask: np.ndarray = field(default_factory=lambda: np.tril(np.ones((WINDOW, WINDOW), np.float32)))

    @staticmethod
    def fresh(classes: Classes, follow: np.ndarray, seed: int = 7) -> AttentionModel:
        rng = np.random.default_rng(seed)
        normal = lambda *shape, s: (rng.standard_normal(shape) * s).astype(np.float32)
        p = {
            "emb": normal(len(classes.row_of), DIM, s=0.3), "pos": normal(WINDOW, DIM, s=0.1),
            "q": normal(DIM, DIM, s=0.25), "k": normal(DIM, DIM, s=0.25), "v": normal(DIM, DIM, s=0.25), "o": normal(DIM, DIM, s=0.25),
            "h": normal(DIM, HIDDEN, s=0.25), "hb": np.zeros(HIDDEN, np.float32), "g": normal(HIDDEN, DIM, s=0.2),
            "w": np.zeros((DIM, HEAD_IDS + CLUSTERS), np.float32),
        }
        return AttentionModel(p, classes, follow.astype(np.float32))

    def encode(self, ids: np.ndarray, skip: int) -> dict[str, np.ndarray]:
        """States of windows ``ids`` (n x WINDOW) from position ``skip`` on."""
        p = self.p
        x = p["emb"][ids]
        x += p["pos"]
        each = x.reshape(-1, DIM) @ np.concatenate([p["q"] * np.float32(DIM**-0.5), p["k"], p["v"]], 1)
        each = each.reshape(*ids.shape, 3 * DIM)
        q, k, v = each[:, skip:, :DIM], each[:, :, DIM : 2 * DIM], each[:, :, 2 * DIM :]
        a = q @ k.transpose(0, 2, 1)
        np.minimum(a, 60, out=a)
        np.exp(a, out=a)
        a *= self.mask[skip:]
        a /= a.sum(-1, keepdims=True)
        m = a @ v
        y = (m.reshape(-1, DIM) @ p["o"]).reshape(m.shape)
        y += x[:, skip:]
        h = y.reshape(-1, DIM) @ p["h"]
        h += p["hb"]
        np.maximum(h, 0, out=h)
        z = (h @ p["g"]).reshape(y.shape)
        z += y
        h = h.reshape(*y.shape[:2], HIDDEN)
        return {"x": x, "q": q, "k": k, "v": v, "a": a, "m": m, "y": y, "h": h, "z": z}

    def _logits(self, z: np.ndarray, last: np.ndarray) -> np.ndarray:
        out = z @ self.p["w"]
        out += self.follow[self.classes.row_of[last]]
        return out

    def _likely(self, window: np.ndarray) -> np.ndarray:
        """Natural log probabilities of the classes after each id of windows from CONTEXT on, by numpy."""
        z = self.encode(window, CONTEXT)["z"].reshape(-1, DIM)
        logits = self._logits(z, window[:, CONTEXT:].ravel())
        logits -= logits.max(-1, keepdims=True)
        logits -= np.log(np.exp(logits).sum(-1, keepdims=True))
        return logits

    def scorer(self) -> Callable[[np.ndarray, np.ndarray], np.ndarray]:
        """``log_probabilities`` of the weights as they are now."""
        likely = self._likely
        if attention_graph:
            session, row_of = attention_graph.scorer(self.p, self.follow, CONTEXT), self.classes.row_of.astype(np.int32)
            likely = lambda w: session.run(None, {"ids": w, "rows": row_of[w[:, CONTEXT:].ravel()]})[0]
        return lambda ids, sizes: self._summed(ids, sizes, likely)

    def log_probabilities(self, ids: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Natural log probability of each text of ``ids`` (one after the other, ``sizes`` of them)."""
        return self.scorer()(ids, sizes)

    def _summed(self, ids: np.ndarray, sizes: np.ndarray, likely: Callable[[np.ndarray], np.ndarray]) -> np.ndarray:
        start, step = len(self.classes.row_of) - 1, WINDOW - CONTEXT
        blocks = -(-sizes // step)
        room = np.concatenate([[0], np.cumsum(blocks * step + CONTEXT)])  # CONTEXT start ids, then what stands before each id
        place = np.arange(len(ids)) + np.repeat(room[:-1] + CONTEXT - (np.cumsum(sizes) - sizes), sizes)
        before = np.full(int(room[-1]) + 1, start, np.int32)
        goal = np.full(int(room[-1]), -1, np.int32)
        before[place + 1], goal[place] = ids, ids
        before[np.concatenate([room[:-1], room[:-1] + CONTEXT])] = start  # an end before them belongs to another text
        first = np.repeat(room[:-1], blocks) + (np.arange(int(blocks.sum())) - np.repeat(np.cumsum(blocks) - blocks, blocks)) * step
        whose = np.repeat(np.arange(len(sizes)), blocks)
        out = np.zeros(len(first))
        reach = np.arange(WINDOW)
        each = np.arange(CHUNK * step)
        for b in range(0, len(first), CHUNK):
            at = first[b : b + CHUNK, None] + reach
            target = goal[at[:, CONTEXT:]].ravel()
            lp = likely(before[at])[each[: len(target)], self.classes.of_id[target]] + self.classes.within[target]
            lp *= target >= 0
            out[b : b + CHUNK] = lp.reshape(len(at), -1).sum(1)
        return np.bincount(whose, out, len(sizes))

    def step(self, ids: np.ndarray, target: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean loss of the classes of windows and its gradients (``emb``: of the places of ``ids``)."""
        p, f = self.p, self.encode(ids, 0)
        goal = self.classes.of_id[target.ravel()]
        z = f["z"].reshape(-1, DIM)
        e = self._logits(z, ids.ravel())
        e -= e.max(-1, keepdims=True)
        np.exp(e, out=e)
        each, n = np.arange(len(goal)), len(goal)
        total = e @ np.ones(e.shape[1], e.dtype)
        loss = -float(np.log(e[each, goal] / total + 1e-12).mean())
        e *= (1 / (n * total))[:, None]
        e[each, goal] -= np.float32(1 / n)
        g = {"w": z.T @ e}
        flat = lambda d: d.reshape(-1, d.shape[-1])
        dz = (e @ p["w"].T).reshape(f["z"].shape)
        g["g"] = flat(f["h"]).T @ flat(dz)
        dh = (dz @ p["g"].T) * (f["h"] > 0)
        g["h"], g["hb"] = flat(f["y"]).T @ flat(dh), dh.sum((0, 1))
        dy = dz + dh @ p["h"].T
        g["o"] = flat(f["m"]).T @ flat(dy)
        dm = dy @ p["o"].T
        da = dm @ f["v"].transpose(0, 2, 1)
        dv = f["a"].transpose(0, 2, 1) @ dm
        ds = f["a"] * (da - (da * f["a"]).sum(-1, keepdims=True))
        scale = np.float32(DIM**-0.5)
        dq, dk = (ds @ f["k"]) * scale, ds.transpose(0, 2, 1) @ f["q"]
        dx = dy.copy()
        for name, d in (("q", dq), ("k", dk), ("v", dv)):
            g[name] = flat(f["x"]).T @ flat(d)
            dx += d @ p[name].T
        g["pos"] = dx.sum(0)
        g["emb"] = flat(dx)
        return loss, g


class Trainer:
    """A model under Adagrad steps, and how often it met each id."""

    def __init__(self, model: AttentionModel):
        self.model = model
        self.square = {k: np.full(v.shape, 1e-6, np.float32) for k, v in model.p.items()}
        self.met = np.zeros(len(model.p["emb"]), np.int64)
        self.here, self.place = np.zeros(len(self.met), bool), np.zeros(len(self.met), np.int64)
        self.windows = 0
        self.session = attention_graph.learner(model.p, model.follow) if attention_graph else None
        self.row_of = model.classes.row_of.astype(np.int32)
        self.minus = np.full((PART * WINDOW, 1), -1, np.float32)

    def gradients(self, window: np.ndarray) -> dict[str, np.ndarray]:
        """As of ``AttentionModel.step``, of windows of WINDOW ids and the one that follows."""
        goal = np.minimum(window[:, 1:], len(self.model.classes.of_id) - 1)  # a start id inside a window is taken as an end
        if not self.session:
            return self.model.step(window[:, :-1], goal)[1]
        p, g = self.model.p, {}
        weights = {k: p[k] for k in ("pos", "h", "hb", "g", "w")} | dict(zip("AB", attention_graph.joined(p), strict=True))
        moved = np.empty((len(window) * WINDOW, DIM), np.float32)
        for b in range(0, len(window), PART):
            ids = window[b : b + PART, :-1]
            goals = self.model.classes.of_id[goal[b : b + PART].reshape(-1, 1)]
            fed = {"ids": p["emb"].take(ids, 0), "rows": self.row_of[ids.ravel()], "goals": goals, "minus": self.minus[: len(goals)]}
            *sums, moved[b * WINDOW : (b + PART) * WINDOW] = self.session.run(attention_graph.OUTPUTS, fed | weights)
            for k, v in zip(attention_graph.GRADIENTS, sums, strict=True):
                g[k] = g[k] + v if b else v
        g["pos"], g["emb"] = moved.reshape(len(window), -1).sum(0).reshape(WINDOW, DIM), moved
        for v in g.values():
            v /= moved.shape[0]
        return attention_graph.parted(p, g)

    def step(self, window: np.ndarray, rate: float = RATE) -> None:
        """One step on windows of WINDOW ids and the one that follows."""
        p, square, g = self.model.p, self.square, self.gradients(window)
        self.windows += len(window)
        at = window[:, :-1].ravel()
        self.here[at] = True
        rows = np.flatnonzero(self.here)
        self.here[rows] = False
        self.place[rows] = np.arange(len(rows))
        cells = (self.place[at] * DIM)[:, None] + np.arange(DIM)
        moved = np.bincount(cells.ravel(), g.pop("emb").ravel(), len(rows) * DIM).reshape(-1, DIM).astype(np.float32)
        self.met[rows] += np.bincount(cells[:, 0] // DIM, minlength=len(rows))
        square["emb"][rows] += moved**2
        p["emb"][rows] -= rate * moved / np.sqrt(square["emb"][rows])
        for k, v in g.items():
            square[k] += v**2
            p[k] -= 0.3 * rate * v / np.sqrt(square[k])

    def learn(self, streams: Iterable[np.ndarray], *, stride: int = 1, batch: int = BATCH, seed: int = 7) -> None:
        """Every ``stride``-th window of the ids in ``streams`` (arrays in which each text follows a start id) is a goal once."""
        rng, held, skipped, ready = np.random.default_rng(seed), [], 0, 0
        rest = np.empty(0, np.int32)

        def take() -> None:
            windows = np.concatenate(held)
            for part in np.array_split(rng.permutation(len(windows)), -(-len(windows) // batch)):
                self.step(windows[part])
            held.clear()

        for ids in streams:
            ids = np.concatenate([rest, ids])
            at = np.arange(0, len(ids) - WINDOW, WINDOW)
            rest = ids[len(at) * WINDOW :]
            mine = at[(skipped + np.arange(len(at))) % stride == 0]
            skipped += len(at)
            held.append(ids[mine[:, None] + np.arange(WINDOW + 1)])
            ready += len(mine)
            if ready >= 16 * batch:
                take()
                ready = 0
        if len(rest) > 1:  # what fills no window, with start ids before it
            held.append(np.concatenate([np.full(WINDOW + 1 - len(rest), len(self.met) - 1), rest])[None])
            ready += 1
        if ready:
            take()


def packed(ids: np.ndarray, sizes: np.ndarray, most: int) -> pa.Array:
    """The ids of each text as bytes: two each where ``most`` fits, else four."""
    data = ids.astype(np.uint16 if most < 1 << 16 else np.int32)
    ends = np.concatenate([[0], np.cumsum(sizes)]) * data.itemsize
    return pa.Array.from_buffers(pa.binary(), len(sizes), [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(data)])


def unpacked(texts: pa.Array, most: int) -> tuple[np.ndarray, np.ndarray]:
    """(all ids, number of ids of each text)."""
    texts, kind = texts.cast(pa.binary()), np.dtype(np.uint16 if most < 1 << 16 else np.int32)
    ends = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    data = np.frombuffer(texts.buffers()[2], np.uint8)[ends[0] : ends[-1]]
    return data.view(kind).astype(np.int32), np.diff(ends) // kind.itemsize


def _streams(batches: Iterator[pa.RecordBatch], start: int) -> Iterator[np.ndarray]:
    """Ids of the texts of each slice, a start id before each text."""
    for part in slices(batches, "ids", 1 << 20):
        ids, sizes = unpacked(part.column("ids"), start)
        yield np.insert(ids, np.cumsum(sizes) - sizes, start)


def _spelled(rows: DataFrame, vocabulary: str) -> DataFrame:
    """(ids) of rows (text)."""

    def spell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        spelling = Spelling(vocabulary)
        for part in slices(batches, "text"):
            *_, ids, sizes = spelling.column(part.column("text"))
            yield pa.RecordBatch.from_arrays([packed(ids, sizes, spelling.start)], ["ids"])

    return rows.select("text").mapInArrow(spell, "ids binary")


_MOVED = pa.schema([("name", pa.string()), ("block", pa.int32()), ("at", pa.binary()), ("met", pa.binary()), ("moved", pa.binary())])


def _attend(rows: DataFrame, model: AttentionModel, trainers: int) -> AttentionModel:
    """The model after trainers that all start from it learned from every row (ids)."""
    sent = rows.sparkSession.sparkContext.broadcast(model)  # weights of fixed size

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begun = sent.value
        own = Trainer(AttentionModel({k: v.copy() for k, v in begun.p.items()}, begun.classes, begun.follow))
        own.learn(_streams(batches, len(begun.classes.row_of) - 1))
        if not own.windows:
            return
        for k, v in begun.p.items():
            met = own.met if k == "emb" else np.full(len(v), own.windows)
            for b in range(0, len(v), BLOCK_ROWS):
                at = b + np.flatnonzero(met[b : b + BLOCK_ROWS])
                if len(at):
                    moved = (own.model.p[k][at] - v[at]).reshape(len(at), -1) * met[at][:, None]
                    cells = (at.astype(np.int32).tobytes(), met[at].tobytes(), moved.astype(np.float32).tobytes())
                    yield pa.RecordBatch.from_pylist([dict(zip(("name", "block", "at", "met", "moved"), (k, b, *cells), strict=True))], _MOVED)

    def average(parts: pa.Table) -> pa.Table:
        name, block = parts.column("name")[0].as_py(), parts.column("block")[0].as_py()
        width = int(np.prod(sent.value.p[name].shape[1:]))
        met, moved = np.zeros(BLOCK_ROWS, np.int64), np.zeros((BLOCK_ROWS, width))
        for a, m, d in zip(*(parts.column(c) for c in ("at", "met", "moved")), strict=True):
            at = np.frombuffer(a.as_buffer(), np.int32) - block
            met[at] += np.frombuffer(m.as_buffer(), np.int64)
            moved[at] += np.frombuffer(d.as_buffer(), np.float32).reshape(-1, width)
        at = np.flatnonzero(met)
        mean = (moved[at] / met[at][:, None]).astype(np.float32)
        return pa.Table.from_pylist([{"name": name, "block": block, "at": (at + block).astype(np.int32).tobytes(), "met": met[at].tobytes(), "moved": mean.tobytes()}], _MOVED)

    kind = "name string, block int, at binary, met binary, moved binary"
    means = rows.select("ids").coalesce(trainers).mapInArrow(learn, kind).groupBy("name", "block").applyInArrow(average, kind)
    out = {k: v.copy() for k, v in model.p.items()}
    for r in means.select("name", "at", "moved").toLocalIterator():
        at = np.frombuffer(r["at"], np.int32)
        out[r["name"]][at] += np.frombuffer(r["moved"], np.float32).reshape(out[r["name"]][at].shape)
    sent.destroy()
    return AttentionModel(out, model.classes, model.follow)


def _counts(rows: DataFrame) -> DataFrame:
    """(word, c) over all rows (text); the ends of texts are the row without a word."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter[str | None] = Counter()

        def out() -> pa.RecordBatch:
            batch = pa.RecordBatch.from_arrays([pa.array(list(held.keys()), pa.string()), pa.array(list(held.values()), pa.int64())], ["word", "c"])
            held.clear()
            return batch

        for part in slices(batches, "text"):
            found = words_of(part.column("text"))[0].value_counts()
            for w, c in zip(listed(found.field("values")), found.field("counts").to_numpy().tolist(), strict=True):
                held[w] += c
            held[None] += part.num_rows
            if len(held) > MAX_HELD:
                yield out()
        yield out()

    return rows.mapInArrow(count, "word string, c long").groupBy("word").agg(F.sum("c").alias("c"))


def _least_count(counts: DataFrame, head: int) -> int:
    """The least count that at most ``head`` words reach."""
    reached, least = 0, None
    for r in counts.filter("word IS NOT NULL").groupBy("c").agg(F.count("*").alias("n")).orderBy(F.desc("c")).toLocalIterator():
        reached += r["n"]
        if reached > head:
            return r["c"] + 1 if least is None else least
        least = r["c"]
    return least or 1


def _spelled_counts(batches: Iterator[pa.RecordBatch], spelling: Spelling) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(ids, number of ids of each word, count of each word) for slices of rows (word, c)."""
    for batch in batches:
        for b in range(0, batch.num_rows, 1 << 16):
            part = batch.slice(b, 1 << 16)
            yield *spelling.spelled(spelling.of(listed(part.column("word")))), part.column("c").to_numpy()


def fit_counts(counts: DataFrame, vocabulary: str = VOCABULARY) -> tuple[Classes, np.ndarray]:
    """(classes, log probability of the classes after each row) from the counts (word, c) of all training words; no word: ends of texts."""
    size, width = Spelling(vocabulary).end, HEAD_IDS + CLUSTERS
    words = counts.filter("word IS NOT NULL AND c > 0")
    ends = counts.filter("word IS NULL").agg(F.sum("c").alias("c")).first()["c"] or 0
    table = lambda key, c: pa.RecordBatch.from_arrays([pa.array(key.astype(np.int64)), pa.array(c.astype(np.int64))], ["key", "c"])
    summed = lambda t: t.groupBy("key").agg(F.sum("c").alias("c"))

    def single(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size)
        for ids, sizes, c in _spelled_counts(batches, Spelling(vocabulary)):
            total += np.bincount(ids, np.repeat(c, sizes), size)
        at = np.flatnonzero(total)
        yield table(at, total[at])

    found = np.zeros(size + 1)
    for r in summed(words.mapInArrow(single, "key long, c long")).collect():  # at most one for each id
        found[r["key"]] = r["c"]
    found[size] = ends
    classes = Classes.of(found)

    def pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Counts of (row, class after it); the last class of a row: a word ends here."""
        total = np.zeros(ROWS * (width + 1))
        for ids, sizes, c in _spelled_counts(batches, Spelling(vocabulary)):
            weight, kind, row, stop = np.repeat(c, sizes), classes.of_id[ids], classes.row_of[ids], np.cumsum(sizes)
            initial, final = np.zeros(len(ids), bool), np.zeros(len(ids), bool)
            initial[(stop - sizes)[sizes > 0]] = final[(stop - 1)[sizes > 0]] = True
            total += np.bincount(np.where(initial, ROWS - 1, np.roll(row, 1)) * (width + 1) + kind, weight, len(total))
            total += np.bincount(row[final] * (width + 1) + width, weight[final], len(total))
        at = np.flatnonzero(total)
        yield table(at, total[at])

    cells = np.zeros((ROWS, width + 1))
    for r in summed(words.mapInArrow(pairs, "key long, c long")).toLocalIterator():  # at most one for each row and class
        cells.flat[r["key"]] = r["c"]
    initial = cells[ROWS - 1, :width].copy()
    initial[classes.of_id[size]] += ends  # after a word stands another or the end
    initial = (initial + 1e-3) / (initial + 1e-3).sum()
    every = np.bincount(classes.of_id, found + 0.05, width)
    follow = cells[:, :width] + cells[:, width:] * initial
    follow[ROWS - 1] = initial * max(1.0, found.sum())
    follow += PRIOR * every / every.sum()
    return classes, np.log(follow / follow.sum(1, keepdims=True))


def _trainers(rows: DataFrame) -> int:
    n = rows.agg(F.sum(F.length(F.coalesce("text", F.lit("")))).alias("n")).first()["n"] or 0
    return max(1, -(-n // TRAINER_CHARS))


def fit_model(rows: DataFrame, counts: DataFrame, *, vocabulary: str = VOCABULARY) -> AttentionModel:
    """The model of training rows (text) whose words have ``counts``."""
    return _attend(_spelled(rows, vocabulary), AttentionModel.fresh(*fit_counts(counts, vocabulary)), _trainers(rows))


def score_documents(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", folds: int = FOLDS, vocabulary: str = VOCABULARY, head: int = HEAD
) -> DataFrame:
    """One row per document row: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    training = rows.filter(~held_out(F.col("doc_id"), folds)).select("text")
    counts = materialize(_counts(training), "counts")
    total, distinct, ends = counts.filter("c > 0").agg(F.sum("c"), F.count("*"), F.sum(F.when(F.col("word").isNull(), F.col("c")))).first()
    total, ends = total or 0, ends or 0
    log_base = math.log10(total + 0.1 * (distinct + 1)) if total else math.log10(0.1)
    whole = distinct <= head  # then a word not in the table has count 0
    least = 1 if whole else _least_count(counts, head)
    common = {r["word"]: r["c"] for r in counts.filter(F.col("word").isNotNull() & (F.col("c") >= least)).collect()}  # at most ``head``
    sent = docs.sparkSession.sparkContext.broadcast(common)  # at most ``head`` words
    unseen = math.log10(0.1)
    end_value = math.log10(ends + 0.1)

    def spell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["rid", "doc_id", "word", "n", "known", "base", "ids"]
        spelling = Spelling(vocabulary, {w: math.log10(c + 0.1) for w, c in sent.value.items()})
        for part in slices(batches, "text"):
            words, n_words, index, ids, sizes = spelling.column(part.column("text"))
            m, kind = part.num_rows, part.schema.field("doc_id").type
            owner = np.repeat(np.arange(m), n_words)
            value = np.frombuffer(spelling.base, np.float64)[index] if len(index) else np.empty(0)
            here = ~np.isnan(value)
            n_known = np.bincount(owner, here, m).astype(np.int64) + (ends > 0)
            base = np.bincount(owner, np.where(here, value, unseen if whole else 0.0), m) + end_value
            cells = [pa.nulls(m, pa.string()), pa.array(n_words + 1), pa.array(n_known), pa.array(base), packed(ids, sizes, spelling.start)]
            yield pa.RecordBatch.from_arrays([part.column("rid"), part.column("doc_id"), *cells], names)
            if not whole and not here.all():
                at = np.flatnonzero(~here)
                tail, n = np.unique(owner[at] * len(words.dictionary) + words.indices.to_numpy()[at], return_counts=True)
                k = len(tail)
                rids, their = part.column("rid").take(pa.array(tail // len(words.dictionary))), words.dictionary.take(pa.array(tail % len(words.dictionary)))
                yield pa.RecordBatch.from_arrays([rids, pa.nulls(k, kind), their, pa.array(n, pa.int64()), pa.nulls(k, pa.int64()), pa.nulls(k, pa.float64()), pa.nulls(k, pa.binary())], names)

    kind = rows.schema["doc_id"].dataType.simpleString()
    numbered = rows.select(F.monotonically_increasing_id().alias("rid"), "doc_id", "text")
    # kept by partition, not as files, which would be dealt by size: trainers get the same texts in the same order for any ``head``
    spelled = numbered.mapInArrow(spell, f"rid long, doc_id {kind}, word string, n long, known long, base double, ids binary").persist(StorageLevel.DISK_ONLY)
    whole_texts = spelled.filter("word IS NULL").drop("word")
    learned = _attend(whole_texts.filter(~held_out(F.col("doc_id"), folds)), AttentionModel.fresh(*fit_counts(counts, vocabulary)), _trainers(training))
    model = docs.sparkSession.sparkContext.broadcast(learned)  # weights of fixed size

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer, start = model.value.scorer(), len(model.value.classes.row_of) - 1
        for part in slices(batches, "ids", 1 << 20):
            yield part.drop_columns(["ids"]).append_column("score", pa.array(scorer(*unpacked(part.column("ids"), start))))

    out = materialize(whole_texts.mapInArrow(score, f"rid long, doc_id {kind}, n long, known long, base double, score double"), "scored")
    rest = None if whole else materialize(spelled.filter("word IS NOT NULL").select("rid", "word", "n"), "tail")
    spelled.unpersist()
    if not whole:
        rest = rest.join(counts.filter("word IS NOT NULL"), "word", "left").withColumn("c", F.coalesce("c", F.lit(0)))
        summed = rest.groupBy("rid").agg(
            F.sum(F.when(F.col("c") > 0, F.col("n")).otherwise(0)).alias("more"),
            F.sum(F.col("n") * F.when(F.col("c") > 0, F.log10(F.col("c") + 0.1)).otherwise(unseen)).alias("part"),
        )
        out = out.join(summed, "rid", "left")
    else:
        discard(counts)
        out = out.withColumns({"more": F.lit(0), "part": F.lit(0.0)})
    return out.select(
        "doc_id",
        held_out(F.col("doc_id"), folds).alias("held_out"),
        F.col("n").alias("n_tokens"),
        (F.col("known") + F.coalesce("more", F.lit(0))).cast("long").alias("n_known"),
        F.lit(total).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("part", F.lit(0.0)) - F.col("n") * log_base).alias("base_score"),
        (F.col("score") / math.log(10)).alias("score"),
    )
