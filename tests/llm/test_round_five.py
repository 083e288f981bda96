"""The language model's graphs and its spelling are those of the plain forms."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pytest

from motifclust.llm import language_model as lm


def model_of(rng: np.random.Generator) -> lm.AttentionModel:
    counts = rng.integers(1, 50, 301).astype(float)
    model = lm.AttentionModel.fresh(lm.Classes.of(counts), rng.standard_normal((lm.ROWS, lm.HEAD_IDS + lm.CLUSTERS)))
    for k in ("w", "hb"):
        model.p[k] = (rng.standard_normal(model.p[k].shape) * 0.3).astype(np.float32)
    return model


@pytest.mark.parametrize("n", [1, lm.PART, lm.PART + 5])
def test_graph_of_gradients_is_the_plain_step(n):
    rng = np.random.default_rng(3)
    model = model_of(rng)
    window = rng.integers(0, 302, (n, lm.WINDOW + 1)).astype(np.int32)  # with start ids
    trainer = lm.Trainer(model)
    assert trainer.session is not None
    got, want = trainer.gradients(window), model.step(window[:, :-1], np.minimum(window[:, 1:], 300))[1]
    assert got.keys() == want.keys()
    for k in want:
        assert np.allclose(got[k], want[k], rtol=1e-3, atol=1e-5 * abs(want[k]).max()), k


def test_graph_trains_and_scores_as_numpy_does(monkeypatch):
    rng = np.random.default_rng(4)
    stream = rng.integers(0, 302, 300 * lm.WINDOW + 7).astype(np.int32)
    ids, sizes = rng.integers(0, 301, 500), np.array([1, 23, 24, 25, 127, 300])
    found = []
    for plain in (False, True):
        if plain:
            monkeypatch.setattr(lm, "attention_graph", None)
        trainer = lm.Trainer(model_of(np.random.default_rng(5)))
        trainer.learn(iter([stream[:4000], stream[4000:]]))
        found.append((trainer.met.copy(), trainer.model.p, trainer.model.log_probabilities(ids, sizes)))
    assert (found[0][0] == found[1][0]).all() and found[0][0].sum() == trainer.windows * lm.WINDOW
    assert found[0][2] == pytest.approx(found[1][2], rel=1e-4)
    assert all(np.allclose(found[0][1][k], found[1][1][k], atol=2e-3) for k in found[0][1])


def test_spelling_together_is_spelling_one_by_one():
    texts = ["", None, "  A b  It's\t\x0bX \n", "a\xa0b \x85  x y  z", "\x1c \x00 don't 12ab été ÉTÉ", "z" * 3000 + " \U0001f600\U0001f600 b\xa0"]
    spelling = lm.Spelling(lm.VOCABULARY)
    words, n, index, ids, sizes = spelling.column(pa.array(texts, pa.string()))
    cut = [lm.lowered(t).split() for t in texts]
    assert n.tolist() == [len(c) for c in cut]
    assert [w.encode() for w in words.to_pylist()] == [w for c in cut for w in c]
    want = [[i for w in c for i in spelling.ids.encode(" " + w.decode())] + [spelling.end] for c in cut]
    assert sizes.tolist() == [len(w) for w in want] and ids.tolist() == [i for w in want for i in w]
    # again, when all are known, and a part of the column
    assert spelling.column(pa.array(texts, pa.string())[2:5])[3].tolist() == [i for w in want[2:5] for i in w]
    for most in (spelling.start, 1 << 20):
        back, each = lm.unpacked(lm.packed(ids, sizes, most)[1:5], most)
        assert back.tolist() == [i for w in want[1:5] for i in w] and each.tolist() == sizes[1:5].tolist()
