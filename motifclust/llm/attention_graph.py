"""The attention model's two passes as ONNX graphs, run by onnxruntime on one core.

The graphs are written as protocol buffers here, since only the runtime is a dependency.
Products of weights are taken first: with A = q k' / sqrt(DIM) and B = v o the attention
scores are x A x' and what attention adds is (a x) B, the same function and gradients.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import onnxruntime

_FLOAT, _INT32, _INT64, OPSET, IR = 1, 6, 7, 18, 8
_TYPES = {np.dtype(np.float32): _FLOAT, np.dtype(np.int32): _INT32, np.dtype(np.int64): _INT64}


def _varint(n: int) -> bytes:
    out = bytearray()
    n &= (1 << 64) - 1
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    return bytes([*out, n])


def _number(field: int, n: int) -> bytes:
    return _varint(field << 3) + _varint(n)


def _bytes(field: int, value: bytes | str) -> bytes:
    value = value.encode() if isinstance(value, str) else value
    return _varint(field << 3 | 2) + _varint(len(value)) + value


def _attribute(name: str, value: int | str | Sequence[int]) -> bytes:
    head = _bytes(1, name)
    if isinstance(value, int):
        return head + _number(3, value) + _number(20, 2)
    if isinstance(value, str):
        return head + _bytes(4, value) + _number(20, 3)
    return head + b"".join(_number(8, v) for v in value) + _number(20, 7)


class Graph:
    """Nodes in the order they are added; ``const`` and ``feed`` give names to use as their inputs."""

    def __init__(self) -> None:
        self.body, self.count = b"", 0

    def const(self, name: str, x: np.ndarray) -> str:
        dims = b"".join(_number(1, d) for d in x.shape)
        self.body += _bytes(5, dims + _number(2, _TYPES[x.dtype]) + _bytes(8, name) + _bytes(9, np.ascontiguousarray(x).tobytes()))
        return name

    def _value(self, field: int, name: str, kind: int, shape: Sequence[int | str]) -> None:
        dims = b"".join(_bytes(1, _number(1, d) if isinstance(d, int) else _bytes(2, d)) for d in shape)
        self.body += _bytes(field, _bytes(1, name) + _bytes(2, _bytes(1, _number(1, kind) + _bytes(2, dims))))

    def feed(self, name: str, shape: Sequence[int | str], kind: int = _FLOAT) -> str:
        self._value(11, name, kind, shape)
        return name

    def give(self, name: str, shape: Sequence[int | str]) -> None:
        self._value(12, name, _FLOAT, shape)

    def __call__(self, op: str, *inputs: str, name: str = "", **attributes: int | str | Sequence[int]) -> str:
        self.count += 1
        out = name or f"_{self.count}"
        parts = [*(_bytes(1, i) for i in inputs), _bytes(2, out), _bytes(4, op), *(_bytes(5, _attribute(k, v)) for k, v in attributes.items())]
        self.body += _bytes(1, b"".join(parts))
        return out

    def session(self) -> onnxruntime.InferenceSession:
        model = _number(1, IR) + _bytes(8, _bytes(1, "") + _number(2, OPSET)) + _bytes(7, _bytes(2, "attention") + self.body)
        options = onnxruntime.SessionOptions()
        options.intra_op_num_threads = options.inter_op_num_threads = 1
        options.log_severity_level = 3
        options.add_session_config_entry("session.set_denormal_as_zero", "1")
        return onnxruntime.InferenceSession(model, options, providers=["CPUExecutionProvider"])


def joined(p: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The products A and B of the weights."""
    return p["q"] @ p["k"].T * np.float32(p["q"].shape[1] ** -0.5), p["v"] @ p["o"]


def _unseen(window: int, skip: int) -> np.ndarray:
    """What is added to the scores of keys behind a query."""
    return np.where(np.tril(np.ones((window, window), bool)), 0, -1e9).astype(np.float32)[skip:]


def _layers(g: Graph, x: str, flat: str, rows: str, skip: int, like: str, dim: int) -> dict[str, str]:
    """From states ``x`` (of windows) on; ``flat``: the places of queries as rows."""
    u = g("Reshape", g("MatMul", flat, "A"), like)
    a = g("Softmax", g("Add", g("MatMul", u, g("Transpose", x, perm=(0, 2, 1))), "unseen"), axis=-1)
    m3 = g("MatMul", a, x)
    m = g("Reshape", m3, "rows of dim")
    y = g("Gemm", m, "B", flat)
    h = g("Relu", g("Gemm", y, "h", "hb"))
    z = g("Gemm", h, "g", y)
    logits = g("Gemm", z, "w", g("Gather", "follow", rows))
    return {"u": u, "a": a, "m3": m3, "m": m, "y": y, "h": h, "z": z, "logits": logits}


def scorer(p: dict[str, np.ndarray], follow: np.ndarray, context: int) -> onnxruntime.InferenceSession:
    """(ids n x WINDOW, rows of the queries' ids) to the log probabilities of the classes, a row for each query."""
    window, dim = p["pos"].shape
    g = Graph()
    for k, v in zip("AB", joined(p), strict=True):
        g.const(k, v)
    for k in ("emb", "pos", "h", "hb", "g", "w"):
        g.const(k, p[k])
    g.const("follow", follow)
    g.const("unseen", _unseen(window, context))
    g.const("rows of dim", np.array([-1, dim], np.int64))
    g.const("windows", np.array([-1, window - context, dim], np.int64))
    ids, rows = g.feed("ids", ("n", window), _INT32), g.feed("rows", ("m",), _INT32)
    x = g("Add", g("Gather", "emb", ids), "pos")
    late = g("Slice", x, g.const("from", np.array([context], np.int64)), g.const("to", np.array([window], np.int64)), g.const("axis", np.array([1], np.int64)))
    of = _layers(g, x, g("Reshape", late, "rows of dim"), rows, context, "windows", dim)
    g("LogSoftmax", of["logits"], name="out", axis=-1)
    g.give("out", ("m", p["w"].shape[1]))
    return g.session()


GRADIENTS = ("A", "B", "h", "hb", "g", "w")
OUTPUTS = [*(f"d_{k}" for k in GRADIENTS), "d_x"]


def parted(p: dict[str, np.ndarray], g: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    """``g`` with the gradients of the weights in the place of those of A and B."""
    a, b = g.pop("A") * np.float32(p["q"].shape[1] ** -0.5), g.pop("B")
    return g | {"q": a @ p["k"], "k": a.T @ p["q"], "v": b @ p["o"].T, "o": p["v"].T @ b}


def learner(p: dict[str, np.ndarray], follow: np.ndarray) -> onnxruntime.InferenceSession:
    """(states of ids, their rows, goals, weights) to the sums of the gradients in GRADIENTS and those of the states."""
    window, dim = p["pos"].shape
    hidden, classes = p["h"].shape[1], p["w"].shape[1]
    g = Graph()
    g.const("follow", follow)
    g.const("unseen", _unseen(window, 0))
    g.const("rows of dim", np.array([-1, dim], np.int64))
    g.const("windows", np.array([-1, window, dim], np.int64))
    g.const("zero", np.array([0], np.int64))
    g.const("most", np.array([np.finfo(np.float32).max]))
    g.const("unit", np.array([1], np.float32))
    g.const("last", np.array([-1], np.int64))
    g.feed("ids", ("n", window, dim))
    g.feed("rows", ("m",), _INT32)
    g.feed("goals", ("m", 1), _INT64)
    g.feed("minus", ("m", 1))
    for k, shape in (("pos", (window, dim)), ("A", (dim, dim)), ("B", (dim, dim)), ("h", (dim, hidden)), ("hb", (hidden,)), ("g", (hidden, dim)), ("w", (dim, classes))):
        g.feed(k, shape)
    x = g("Add", "ids", "pos")
    flat = g("Reshape", x, "rows of dim")
    of = _layers(g, x, flat, "rows", 0, "windows", dim)
    turn = lambda t: g("Transpose", t, perm=(0, 2, 1))
    likely = g("Softmax", of["logits"], axis=-1)
    e = g("ScatterElements", likely, "goals", "minus", axis=1, reduction="add")
    g("Gemm", of["z"], e, name="d_w", transA=1)
    dz = g("Gemm", e, "w", transB=1)
    g("Gemm", of["h"], dz, name="d_g", transA=1)
    over = g("Min", g("Mul", of["h"], "most"), "unit")  # 1 where h is over 0
    dh = g("Mul", g("Gemm", dz, "g", transB=1), over)
    g("Gemm", of["y"], dh, name="d_h", transA=1)
    g("ReduceSum", dh, "zero", name="d_hb", keepdims=0)
    dy = g("Gemm", dh, "h", dz, transB=1)
    g("Gemm", of["m"], dy, name="d_B", transA=1)
    dm = g("Reshape", g("Gemm", dy, "B", transB=1), "windows")
    mean = g("ReduceSum", g("Mul", dm, of["m3"]), "last", keepdims=1)
    ds = g("Mul", of["a"], g("Sub", g("MatMul", dm, turn(x)), mean))
    du = g("Reshape", g("MatMul", ds, x), "rows of dim")
    g("Gemm", flat, du, name="d_A", transA=1)
    dx = g("Add", g("MatMul", turn(of["a"]), dm), g("MatMul", turn(ds), of["u"]))
    g("Add", g("Reshape", dx, "rows of dim"), g("Gemm", du, "A", dy, transB=1), name="d_x")
    for k, shape in (("A", (dim, dim)), ("B", (dim, dim)), ("h", (dim, hidden)), ("hb", (hidden,)), ("g", (hidden, dim)), ("w", (dim, classes)), ("x", ("m", dim))):
        g.give(f"d_{k}", shape)
    return g.session()
