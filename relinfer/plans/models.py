"""Models with weights: deterministic ones for tests and benches, and import from lists of weight arrays."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from .spec import LSTM, Dense, ModelSpec


@dataclass(frozen=True)
class Model:
    """A description with its arrays, layer by layer.

    Dense: (kernel n x m, bias m). LSTM: (kernel 1 x 4n, recurrent n x 4n, bias 4n), gates in the order i, f, c, o.
    """

    spec: ModelSpec
    arrays: tuple[tuple[np.ndarray, ...], ...]

    def validate(self) -> Model:
        self.spec.validate()
        width = self.spec.n_inputs
        for k, (layer, have) in enumerate(zip(self.spec.layers, self.arrays, strict=True)):
            n = layer.units
            want = [(1, 4 * n), (n, 4 * n), (4 * n,)] if isinstance(layer, LSTM) else [(width, n), (n,)]
            if [x.shape for x in have] != want:
                raise ValueError(f"layer {k} needs arrays of shapes {want}, got {[x.shape for x in have]}")
            if not all(np.isfinite(x).all() for x in have):
                raise ValueError(f"layer {k} has weights that are not finite")
            width = n
        return self


def weight(layer: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Fixed weights that are multiples of 1/32, exact in 32-bit floats."""
    return ((7 * i + 3 * j + 5 * layer) % 17 - 8) / 32


def bias(layer: int, j: np.ndarray) -> np.ndarray:
    return ((j + layer) % 5 - 2) / 16


def dense_arrays(layer: int, n: int, m: int) -> tuple[np.ndarray, np.ndarray]:
    i, j = np.arange(n)[:, None], np.arange(m)[None, :]
    return weight(layer, i, j).astype(np.float32), bias(layer, np.arange(m)).astype(np.float32)


def make_dense(width: int, depth: int, n_inputs: int = 4, n_outputs: int = 1, activation: str = "relu", output_activation: str = "linear") -> Model:
    """depth hidden layers of the same width, and an output layer."""
    layers = tuple(Dense(width, activation) for _ in range(depth)) + (Dense(n_outputs, output_activation),)
    sizes = [n_inputs, *(x.units for x in layers)]
    return Model(ModelSpec(n_inputs, layers), tuple(dense_arrays(k + 1, sizes[k], sizes[k + 1]) for k in range(len(layers)))).validate()


def make_lstm(width: int, steps: int = 3) -> Model:
    """An LSTM layer and one linear neuron. Gate g shifts the weight formula: kernel as layer g + 1, recurrent as layer g + 6."""
    j = np.arange(width)
    kernel = np.concatenate([weight(g + 1, np.zeros(1, int)[:, None], j[None, :]) for g in range(4)], axis=1)
    recurrent = np.concatenate([weight(g + 6, j[:, None], j[None, :]) for g in range(4)], axis=1)
    b = np.concatenate([bias(g + 1, j) for g in range(4)])
    spec = ModelSpec(steps, (LSTM(width, steps), Dense(1, "linear")))
    return Model(spec, (tuple(x.astype(np.float32) for x in (kernel, recurrent, b)), dense_arrays(3, width, 1))).validate()


def from_layer_weights(weights: list[np.ndarray], activations: list[str], steps: int | None = None) -> Model:
    """From a flat list of arrays as layer libraries export them: kernel and bias of each dense layer, kernel, recurrent and bias of an
    LSTM (given `steps`), which must come first. activations: one for each dense layer."""
    rest = [np.asarray(w, np.float32) for w in weights]
    layers: list[Dense | LSTM] = []
    arrays: list[tuple[np.ndarray, ...]] = []
    n_inputs = steps or rest[0].shape[0]
    if steps:
        kernel, recurrent, b = rest[:3]
        if kernel.shape[0] != 1:
            raise ValueError("only one feature per time step is supported")
        layers.append(LSTM(recurrent.shape[0], steps))
        arrays.append((kernel, recurrent, b))
        rest = rest[3:]
    if len(rest) != 2 * len(activations):
        raise ValueError("each dense layer needs a kernel, a bias and an activation")
    for k, act in enumerate(activations):
        layers.append(Dense(rest[2 * k].shape[1], act))
        arrays.append((rest[2 * k], rest[2 * k + 1]))
    return Model(ModelSpec(n_inputs, tuple(layers)), tuple(arrays)).validate()


def perceptron(w: list[float], b: float, activation: str = "sigmoid") -> Model:
    return from_layer_weights([np.array(w)[:, None], np.array([b])], [activation])


def xor() -> Model:
    """Two hidden ReLU nodes that count inputs: y = relu(a + b) - 2 relu(a + b - 1)."""
    return from_layer_weights([np.ones((2, 2)), np.array([0.0, -1.0]), np.array([[1.0], [-2.0]]), np.array([0.0])], ["relu", "linear"])
