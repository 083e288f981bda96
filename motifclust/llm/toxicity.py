"""Toxicity by weak supervision: many voters, a generative label model, a linear classifier.

Candidate lexicon words and word-beginning patterns are counted in a bounded
sample of labelled documents of the training fold. The precise ones become
voters, joined by one that votes "clean" when all others keep silent. The label
model estimates by expectation maximisation how often each voter speaks in
either class, and how voters go together within a class; correlated voters share
their weight. Its posterior, not the labels, is what the linear classifier learns
over all candidates. Every text is then scored whole.

Only the text enters a score. Defined results: null and empty texts get the
classifier's score for no hit; without labels of both classes every score is the
share of toxic labels (0 if there are none); rows that repeat a doc_id are scored
one by one, and of repeated labels the larger counts; null labels are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import slices

#: Labelled documents that voters and classifier are learnt from at most, taken in hash order of doc_id.
MAX_LABELLED = 30_000
MAX_FEATURES = 4096
MAX_VOTERS = 512
#: Toxic documents that must show a candidate: this many, and this share of all toxic ones.
LEAST_DOCS, LEAST_SHARE = 4, 0.01
VOTER_PRECISION = 0.85
#: Times as often in toxic texts as in clean ones, for a candidate to become a feature.
LEAST_LEAN = 40
FOLDS = 5
PATTERN_LENGTHS = (4, 5, 6)
WORD = re.compile(r"\w+")
#: Counts that a task holds before it hands them on.
MAX_HELD = 400_000


def held_out(doc_id: Column, folds: int = FOLDS) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("null"))) % folds == 0


def candidates(word: str) -> list[str]:
    """The word itself and the patterns (beginnings) it shows."""
    return [word, *(word[:k] + "*" for k in PATTERN_LENGTHS if len(word) >= k)]


class Features:
    """Known candidates by number; words seen before are answered from a bounded memory."""

    def __init__(self, names: list[str]):
        self.number = {n: k for k, n in enumerate(names)}
        self.memory: dict[str, tuple[int, ...]] = {}

    def of(self, text: str | None) -> list[int]:
        words = set(WORD.findall((text or "").lower()))
        known = self.memory
        if len(known) > MAX_HELD:
            known.clear()
        out: set[int] = set()
        for w in words:
            hit = known.get(w)
            if hit is None:
                hit = known[w] = tuple(self.number[c] for c in candidates(w) if c in self.number)
            if hit:
                out.update(hit)
        return sorted(out)


@dataclass
class LabelModel:
    """Class share, rates of speaking by class and the weight that correlation leaves to each voter."""

    share: float
    toxic_rate: np.ndarray
    clean_rate: np.ndarray
    correlation: np.ndarray
    weight: np.ndarray

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        spoken = np.log(self.toxic_rate / self.clean_rate)
        silent = np.log((1 - self.toxic_rate) / (1 - self.clean_rate))
        z = np.log(self.share / (1 - self.share)) + votes @ (self.weight * (spoken - silent)) + (self.weight * silent).sum()
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def fit_label_model(votes: np.ndarray, start: np.ndarray, rounds: int = 15) -> LabelModel:
    """EM over a 0/1 vote matrix (documents x voters), begun from ``start`` (1: taken as toxic)."""
    q = np.clip(start.astype(float), 0.02, 0.98)
    n = len(q)
    model = None
    for _ in range(rounds):
        share = float(np.clip(q.mean(), 0.001, 0.999))
        a = (votes.T @ q + 0.1) / (q.sum() + 0.2)
        b = (votes.T @ (1 - q) + 0.1) / (n - q.sum() + 0.2)
        rest = votes - (np.outer(q, a) + np.outer(1 - q, b))
        sd = np.sqrt((rest**2).mean(0)) + 1e-6
        corr = (rest.T @ rest) / n / np.outer(sd, sd)
        weight = 1 / np.clip(np.maximum(corr - 0.1, 0).sum(0), 1, None)
        model = LabelModel(share, np.clip(a, 1e-5, 1 - 1e-5), np.clip(b, 1e-5, 1 - 1e-5), corr, weight)
        q = model.posterior(votes)
    return model


def fit_linear(hits: list[list[int]], target: np.ndarray, n_features: int, rounds: int = 500, rate: float = 0.5, decay: float = 1e-5) -> tuple[np.ndarray, float]:
    """Logistic regression on soft targets over present/absent features."""
    rows = np.repeat(np.arange(len(hits)), [len(h) for h in hits])
    cols = np.fromiter((c for h in hits for c in h), np.int64, len(rows))
    w, bias = np.zeros(n_features), float(np.log((target.mean() + 1e-3) / (1 - target.mean() + 1e-3)))
    g2, gb2 = np.full(n_features, 1e-8), 1e-8
    for _ in range(rounds):
        z = bias + np.bincount(rows, w[cols], len(hits))
        err = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - target) / len(hits)
        g, gb = np.bincount(cols, err[rows], n_features) + decay * w, err.sum()
        g2, gb2 = g2 + g * g, gb2 + gb * gb
        w, bias = w - rate * g / np.sqrt(g2), bias - rate * gb / np.sqrt(gb2)
    return w, bias


@dataclass
class ToxicityModel:
    names: list[str] = field(default_factory=list)
    weights: np.ndarray = field(default_factory=lambda: np.zeros(0))
    bias: float = -30.0
    voters: list[str] = field(default_factory=list)
    labels: LabelModel | None = None

    def scores(self, texts: list[str | None], features: Features) -> np.ndarray:
        z = np.array([self.bias + self.weights[f].sum() if (f := features.of(t)) else self.bias for t in texts], float)
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    count: tuple[Counter, Counter] = (Counter(), Counter())

    def out() -> pa.RecordBatch:
        names = list(count[0].keys() | count[1].keys())
        rows = [names, [count[1][n] for n in names], [count[0][n] for n in names]]
        for c in count:
            c.clear()
        return pa.RecordBatch.from_arrays([pa.array(rows[0], pa.string()), pa.array(rows[1], pa.int64()), pa.array(rows[2], pa.int64())], ["name", "toxic", "clean"])

    for part in slices(batches, "text"):
        for text, y in zip(part.column("text").to_pylist(), part.column("y").to_pylist(), strict=True):
            found = {c for w in set(WORD.findall((text or "").lower())) for c in candidates(w)}
            count[y].update(found)
        if len(count[0]) + len(count[1]) > MAX_HELD:
            yield out()
    yield out()


def learn(
    docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", max_labelled: int = MAX_LABELLED, folds: int = FOLDS
) -> ToxicityModel:
    chosen = (
        labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("y"))
        .filter(F.col("id").isNotNull() & F.col("y").isin(0, 1) & ~held_out(F.col("id"), folds))
        .groupBy("id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("id"), "id").limit(max_labelled)
    )
    text = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    # the labelled side is bounded by max_labelled rows of two numbers, whatever the corpus
    every = text.join(F.broadcast(chosen), "id").select("id", "text", "y")
    # copies of a text count once, else every word of a copied toxic text would look like a sign of it
    once = every.groupBy(F.xxhash64("text").alias("h")).agg(F.min("id").alias("id"), F.max("y").alias("y")).select("id", "y").distinct().collect()
    kept = docs.sparkSession.createDataFrame([(r["id"], r["y"]) for r in once], chosen.schema)
    sample = text.join(F.broadcast(kept), "id").select("id", "text", "y")
    sizes = {r["y"]: r["n"] for r in sample.groupBy("y").agg(F.count("*").alias("n")).collect()}
    toxic, clean = sizes.get(1, 0), sizes.get(0, 0)
    if not toxic or not clean:
        share = toxic / max(1, toxic + clean)
        return ToxicityModel(bias=float(np.clip(np.log((share + 1e-12) / (1 - share + 1e-12)), -30, 30)))
    counted = sample.select("text", "y").mapInArrow(_counted, "name string, toxic long, clean long")
    counted = counted.groupBy("name").agg(F.sum("toxic").alias("t"), F.sum("clean").alias("c"))
    least = max(LEAST_DOCS, LEAST_SHARE * toxic)
    counted = counted.filter(F.col("t") >= least)
    a, b = (F.col("t") + 0.5) / (toxic + 1.0), (F.col("c") + 0.5) / (clean + 1.0)
    lean = (F.col("t") + 0.5) * F.log(a / b) + (toxic - F.col("t") + 0.5) * F.log((1 - a + 1e-9) / (1 - b + 1e-9))
    # only what leans clearly: weaker signs would be learnt from the language or length of toxic texts
    best = counted.filter(a >= LEAST_LEAN * b).select("name", "t", "c", lean.alias("lean")).orderBy(F.desc("lean"), "name").limit(MAX_FEATURES).collect()
    names = [r["name"] for r in best]
    voters = [k for k, r in enumerate(best) if r["t"] / (r["t"] + r["c"]) >= VOTER_PRECISION][:MAX_VOTERS]
    known = docs.sparkSession.sparkContext.broadcast(names)

    def hits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        features = Features(known.value)
        for part in slices(batches, "text"):
            found = [features.of(t) for t in part.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("id"), part.column("y"), pa.array(found, pa.list_(pa.int32()))], ["id", "y", "hits"])

    kind = sample.schema["id"].dataType.simpleString()
    rows = sample.mapInArrow(hits, f"id {kind}, y int, hits array<int>").orderBy(F.xxhash64("id"), "id").limit(max_labelled).collect()
    found = [list(r["hits"]) for r in rows]
    place = {f: k for k, f in enumerate(voters)}
    votes = np.zeros((len(rows), len(voters) + 1), np.float32)
    for k, h in enumerate(found):
        votes[k, [place[f] for f in h if f in place]] = 1
    votes[:, -1] = votes[:, :-1].sum(1) == 0  # the voter for "clean"
    model = fit_label_model(votes, np.array([r["y"] for r in rows]))
    weights, bias = fit_linear(found, model.posterior(votes), len(names))
    return ToxicityModel(names, weights, bias, [names[v] for v in voters], model)


def _scorer(model: Broadcast, text_col: str, batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, np.ndarray]]:
    features = Features(model.value.names)
    for part in slices(batches, text_col):
        yield part, model.value.scores(part.column(text_col).to_pylist(), features)


def score(docs: DataFrame, model: ToxicityModel, *, id_col: str = "doc_id", text_col: str = "text", folds: int = FOLDS) -> DataFrame:
    """One row per document row: doc_id, held_out, score, predicted."""
    sent = docs.sparkSession.sparkContext.broadcast(model)  # at most MAX_FEATURES weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, s in _scorer(sent, "text", batches):
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("held_out"), pa.array(s)], ["doc_id", "held_out", "score"])

    rows = docs.select(F.col(id_col).alias("doc_id"), held_out(F.col(id_col), folds).alias("held_out"), F.col(text_col).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    scored = rows.mapInArrow(run, f"doc_id {kind}, held_out boolean, score double")
    return scored.select("doc_id", "held_out", "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, model: ToxicityModel, *, text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """The documents, all columns, scored below ``threshold``."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, s in _scorer(sent, text_col, batches):
            yield part.filter(pa.array(s < threshold))

    return docs.mapInArrow(run, docs.schema)
