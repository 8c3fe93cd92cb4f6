"""The tagger's network as an ONNX graph: two scans over the characters of a batch of windows.

The graph is written field by field as the serialised form of ONNX wants it, so only its runtime is
needed. ``session`` gives None where that is missing; the tagger then uses numpy.
"""

from __future__ import annotations

import numpy as np

_KINDS = {"float32": 1, "int64": 7}
_SESSIONS: dict[bytes, object] = {}


def _varint(n: int) -> bytes:
    out = b""
    while n > 127:
        out, n = out + bytes([n & 127 | 128]), n >> 7
    return out + bytes([n])


def _int(field: int, n: int) -> bytes:
    return _varint(field << 3) + _varint(n)


def _bytes(field: int, b: bytes | str) -> bytes:
    b = b.encode() if isinstance(b, str) else b
    return _varint(field << 3 | 2) + _varint(len(b)) + b


def _node(op: str, inputs: list[str], outputs: list[str], *attributes: bytes) -> bytes:
    return _bytes(1, b"".join(_bytes(1, x) for x in inputs) + b"".join(_bytes(2, x) for x in outputs) + _bytes(4, op) + b"".join(_bytes(5, a) for a in attributes))


def _number(name: str, n: int) -> bytes:
    return _bytes(1, name) + _int(3, n) + _int(20, 2)


def _numbers(name: str, *n: int) -> bytes:
    return _bytes(1, name) + b"".join(_int(8, x) for x in n) + _int(20, 7)


def _tensor(name: str, a: np.ndarray) -> bytes:
    return _bytes(5, b"".join(_int(1, d) for d in a.shape) + _int(2, _KINDS[a.dtype.name]) + _bytes(8, name) + _bytes(9, np.ascontiguousarray(a).tobytes()))


def _value(field: int, name: str, kind: str, *dims: str | int) -> bytes:
    shape = b"".join(_bytes(1, _bytes(2, d) if isinstance(d, str) else _int(1, d)) for d in dims)
    return _bytes(field, _bytes(1, name) + _bytes(2, _bytes(1, _int(1, _KINDS[kind]) + _bytes(2, shape))))


def _cell(d: str, h: int) -> bytes:
    """One step of direction ``d``: states and the classes of a character of each window to new states."""
    out = _node("Gather", [f"{d}x", "at"], ["seen"]) + _node("MatMul", ["hid", f"{d}h"], ["kept"]) + _node("Add", ["seen", "kept"], ["z"])
    out += _node("Split", ["z", "cut"], ["zs", "zt"], _number("axis", 1)) + _node("Sigmoid", ["zs"], ["gates"]) + _node("Tanh", ["zt"], ["g"])
    out += _node("Split", ["gates"], ["i", "f", "o"], _number("axis", 1), _number("num_outputs", 3))
    out += _node("Mul", ["f", "cell"], ["old"]) + _node("Mul", ["i", "g"], ["new"]) + _node("Add", ["old", "new"], ["next_cell"])
    out += _node("Tanh", ["next_cell"], ["shown"]) + _node("Mul", ["o", "shown"], ["next_hid"]) + _node("Identity", ["next_hid"], ["out"])
    out += _bytes(2, f"step_{d}") + _value(11, "hid", "float32", "n", h) + _value(11, "cell", "float32", "n", h) + _value(11, "at", "int64", "n")
    return out + _value(12, "next_hid", "float32", "n", h) + _value(12, "next_cell", "float32", "n", h) + _value(12, "out", "float32", "n", h)


def graph(p: dict[str, np.ndarray], h: int) -> bytes:
    """The model whose input ``x`` (time, window) holds classes, ``zero`` the first states, and whose
    outputs are emissions (time, window, tag) and the most by which a tag leads "outside" in each window."""
    p = {k: v.astype(np.float32) for k, v in p.items()}
    out = b""
    for d, back in (("f", 0), ("b", 1)):
        body = _bytes(1, "body") + _bytes(6, _cell(d, h)) + _int(20, 5)
        out += _node("Scan", ["zero", "zero", "x"], [f"{d}_hid", f"{d}_cell", f"{d}_out"], body, _number("num_scan_inputs", 1), _numbers("scan_input_directions", back), _numbers("scan_output_directions", back))
    out += _node("Concat", ["f_out", "b_out"], ["states"], _number("axis", 2)) + _node("MatMul", ["states", "out_w"], ["plain"]) + _node("Add", ["plain", "out_c"], ["emissions"])
    out += _node("Split", ["emissions", "first"], ["outside", "others"], _number("axis", 2)) + _node("ReduceMax", ["others", "tags"], ["best"]) + _node("Sub", ["best", "outside"], ["ahead"])
    out += _node("ReduceMax", ["ahead", "all"], ["lead"], _number("keepdims", 0)) + _bytes(2, "tagger")
    for d in "fb":
        out += _tensor(f"{d}x", p[f"{d}x"] + p[f"{d}c"]) + _tensor(f"{d}h", p[f"{d}h"])
    out += _tensor("cut", np.array([3 * h, h], np.int64)) + _tensor("out_w", p["o"]) + _tensor("out_c", p["oc"])
    out += _tensor("first", np.array([1, len(p["oc"]) - 1], np.int64)) + _tensor("tags", np.array([2], np.int64)) + _tensor("all", np.array([0, 2], np.int64))
    out += _value(11, "x", "int64", "t", "n") + _value(11, "zero", "float32", "n", h) + _value(12, "emissions", "float32", "t", "n", len(p["oc"])) + _value(12, "lead", "float32", "n")
    return _int(1, 8) + _bytes(7, out) + _bytes(8, _bytes(1, "") + _int(2, 18))


def session(model: bytes):
    """The process's session of one thread for ``model``; None without the runtime."""
    if model not in _SESSIONS:
        try:
            import onnxruntime
        except ImportError:
            return _SESSIONS.setdefault(model, None)
        how = onnxruntime.SessionOptions()
        how.intra_op_num_threads = how.inter_op_num_threads = 1
        _SESSIONS[model] = onnxruntime.InferenceSession(model, how, providers=["CPUExecutionProvider"])
    return _SESSIONS[model]
