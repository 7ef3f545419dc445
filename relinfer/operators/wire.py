"""A writer for the binary form of computation graphs that ML runtimes load (the public ONNX schema), without its library."""

from __future__ import annotations

import numpy as np

from ..plans.models import Model
from ..plans.spec import LSTM

#: Field numbers of the public schema, as fixed values.
MODEL = {"ir_version": 1, "graph": 7, "opset_import": 8}
OPSET = {"domain": 1, "version": 2}
GRAPH = {"node": 1, "name": 2, "initializer": 5, "input": 11, "output": 12}
NODE = {"input": 1, "output": 2, "name": 3, "op_type": 4, "attribute": 5}
ATTRIBUTE = {"name": 1, "i": 3, "ints": 8, "type": 20}
TENSOR = {"dims": 1, "data_type": 2, "name": 8, "raw_data": 9}
VALUE = {"name": 1, "type": 2}
FLOAT, INT64, ATTRIBUTE_INT, ATTRIBUTE_INTS = 1, 7, 2, 7


def _varint(n: int) -> bytes:
    n &= (1 << 64) - 1
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _int(field: int, n: int) -> bytes:
    return _varint(field << 3) + _varint(n)


def _bytes(field: int, data: bytes | str) -> bytes:
    data = data.encode() if isinstance(data, str) else data
    return _varint(field << 3 | 2) + _varint(len(data)) + data


def _tensor(name: str, x: np.ndarray) -> bytes:
    kind = INT64 if x.dtype == np.int64 else FLOAT
    raw = np.ascontiguousarray(x, "<i8" if kind == INT64 else "<f4").tobytes()
    return b"".join(_int(TENSOR["dims"], d) for d in x.shape) + _int(TENSOR["data_type"], kind) + _bytes(TENSOR["name"], name) + _bytes(TENSOR["raw_data"], raw)


def _node(op: str, inputs: list[str], outputs: list[str], **attributes: int | list[int]) -> bytes:
    out = b"".join(_bytes(NODE["input"], x) for x in inputs) + b"".join(_bytes(NODE["output"], x) for x in outputs)
    out += _bytes(NODE["name"], f"{op}_{outputs[-1]}") + _bytes(NODE["op_type"], op)
    for k, v in attributes.items():
        if isinstance(v, int):
            a = _int(ATTRIBUTE["i"], v) + _int(ATTRIBUTE["type"], ATTRIBUTE_INT)
        else:
            a = b"".join(_int(ATTRIBUTE["ints"], x) for x in v) + _int(ATTRIBUTE["type"], ATTRIBUTE_INTS)
        out += _bytes(NODE["attribute"], _bytes(ATTRIBUTE["name"], k) + a)
    return out


def _value(name: str, width: int) -> bytes:
    shape = _bytes(1, _bytes(2, "rows")) + _bytes(1, _int(1, width))
    return _bytes(VALUE["name"], name) + _bytes(VALUE["type"], _bytes(1, _int(1, FLOAT) + _bytes(2, shape)))


def to_runtime_bytes(model: Model) -> bytes:
    """The model as a graph: input `x` (rows x inputs), output `y` (rows x outputs), 32-bit."""
    nodes, tensors, at = [], [], "x"
    op = {"relu": "Relu", "sigmoid": "Sigmoid", "tanh": "Tanh"}
    for k, (layer, arrays) in enumerate(zip(model.spec.layers, model.arrays, strict=True)):
        out = "y" if k == len(model.spec.layers) - 1 else f"a{k}"
        if isinstance(layer, LSTM):
            n = layer.units
            order = np.concatenate([np.arange(g * n, (g + 1) * n) for g in (0, 3, 1, 2)])  # i, o, f, c
            kernel, recurrent, b = arrays
            tensors += [
                _tensor(f"w{k}", kernel[:, order].T[None]),
                _tensor(f"r{k}", recurrent[:, order].T[None]),
                _tensor(f"b{k}", np.concatenate((b[order], np.zeros(4 * n, np.float32)))[None]),
                _tensor(f"last{k}", np.array([2])),
                _tensor(f"first{k}", np.array([0])),
            ]
            nodes += [
                _node("Transpose", [at], [f"t{k}"], perm=[1, 0]),
                _node("Unsqueeze", [f"t{k}", f"last{k}"], [f"s{k}"]),
                _node("LSTM", [f"s{k}", f"w{k}", f"r{k}", f"b{k}"], ["", f"h{k}"], hidden_size=n),
                _node("Squeeze", [f"h{k}", f"first{k}"], [out]),
            ]
        else:
            w, b = arrays
            tensors += [_tensor(f"w{k}", w), _tensor(f"b{k}", b)]
            linear = layer.activation == "linear"
            nodes.append(_node("Gemm", [at, f"w{k}", f"b{k}"], [out if linear else f"z{k}"]))
            if not linear:
                nodes.append(_node(op[layer.activation], [f"z{k}"], [out]))
        at = out
    graph = b"".join(_bytes(GRAPH["node"], n) for n in nodes) + _bytes(GRAPH["name"], "model") + b"".join(_bytes(GRAPH["initializer"], t) for t in tensors)
    graph += _bytes(GRAPH["input"], _value("x", model.spec.n_inputs)) + _bytes(GRAPH["output"], _value("y", model.spec.n_outputs))
    return _int(MODEL["ir_version"], 8) + _bytes(MODEL["opset_import"], _bytes(OPSET["domain"], "") + _int(OPSET["version"], 13)) + _bytes(MODEL["graph"], graph)
