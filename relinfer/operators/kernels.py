"""Batch arithmetic on arrays: one matrix product for each layer and batch. `xp` is NumPy or a module of the same form."""

from __future__ import annotations

import numpy as np


def _relu(x, xp=np):
    xp.maximum(x, 0, out=x)


def _sigmoid(x, xp=np):
    xp.negative(x, out=x)
    xp.clip(x, -700 if x.dtype == np.float64 else -80, 700 if x.dtype == np.float64 else 80, out=x)
    xp.exp(x, out=x)
    x += 1
    xp.divide(1, x, out=x)


def _tanh(x, xp=np):
    xp.tanh(x, out=x)


def _linear(x, xp=np):
    return None


ACT = {"linear": _linear, "relu": _relu, "sigmoid": _sigmoid, "tanh": _tanh}


def dense(x, w, b, activation, bias_mode="matrix", layout="plain", xp=np):
    """x: rows x inputs. bias_mode: `matrix` adds a bias row kept for each batch row, `vector` one row to all. layout: `transposed`
    keeps w as outputs x inputs."""
    # the product allocates the only array of this layer; bias and activation work in it
    out = xp.matmul(x, w.T if layout == "transposed" else w)
    out += b[: x.shape[0]] if bias_mode == "matrix" else b
    ACT[activation](out, xp)
    return out


def lstm(x, kernel, recurrent, b, xp=np, fuse=True):
    """x: rows x steps; kernel 1 x 4n, recurrent n x 4n, b 4n with gates i, f, c, o. The hidden state after the last step."""
    n = recurrent.shape[0]
    h = c = None
    for t in range(x.shape[1]):
        step = x[:, t : t + 1]
        if fuse:
            z = step * kernel + b
            if h is not None:
                z += xp.matmul(h, recurrent)
            gates = [z[:, g * n : (g + 1) * n] for g in range(4)]
        else:
            gates = []
            for g in range(4):
                part = slice(g * n, (g + 1) * n)
                z = step * kernel[:, part] + b[part]
                if h is not None:
                    z += xp.matmul(h, recurrent[:, part])
                gates.append(z)
        i, f, new, o = (xp.ascontiguousarray(z) for z in gates)
        for z in (i, f, o):
            _sigmoid(z, xp)
        _tanh(new, xp)
        new *= i
        if c is None:
            c = new
        else:
            c = c * f
            c += new
        h = xp.tanh(c)
        h *= o
    return h
