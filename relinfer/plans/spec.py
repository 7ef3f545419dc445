"""What a model looks like: layers, their sizes and activations, and the numbering of its nodes."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

ACTIVATION_NAMES = ("linear", "relu", "sigmoid", "tanh")


@dataclass(frozen=True)
class Dense:
    units: int
    activation: str = "relu"
    kind: str = field(default="dense", init=False)


@dataclass(frozen=True)
class LSTM:
    """A recurrent layer over a series of `steps` scalars; its output is the hidden state after the last step."""

    units: int
    steps: int = 3
    kind: str = field(default="lstm", init=False)


@dataclass(frozen=True)
class Sublayer:
    """Nodes lo to hi of the global numbering. source: the sublayer whose nodes its edges come from (-1: none)."""

    role: str  # input, dense, kernel or recurrent
    lo: int
    hi: int
    source: int
    activation: str

    @property
    def width(self) -> int:
        return self.hi - self.lo + 1


@dataclass(frozen=True)
class ModelSpec:
    """n_inputs columns feed the first layer; an LSTM reads them as its time steps."""

    n_inputs: int
    layers: tuple[Dense | LSTM, ...]

    def validate(self) -> ModelSpec:
        if self.n_inputs < 1 or not self.layers:
            raise ValueError("a model needs inputs and at least one layer")
        for k, layer in enumerate(self.layers):
            if layer.units < 1:
                raise ValueError(f"layer {k} has no units")
            if isinstance(layer, LSTM):
                if k:
                    raise ValueError("an LSTM layer must be the first one: later layers get one vector, not a series")
                if layer.steps != self.n_inputs:
                    raise ValueError(f"an LSTM over {layer.steps} steps needs {layer.steps} input columns, not {self.n_inputs}")
            elif not isinstance(layer, Dense):
                raise ValueError(f"unsupported layer {layer!r}: only dense and LSTM layers can be scored")
            elif layer.activation not in ACTIVATION_NAMES:
                raise ValueError(f"unknown activation {layer.activation!r}")
        return self

    @property
    def n_outputs(self) -> int:
        return self.layers[-1].units

    @property
    def recurrent(self) -> bool:
        return isinstance(self.layers[0], LSTM)

    def sublayers(self) -> list[Sublayer]:
        """Sublayer 0 is the input; an LSTM fills two (kernel, recurrent), a dense layer one. Node numbers run on without gaps."""
        width = 1 if self.recurrent else self.n_inputs
        out = [Sublayer("input", 0, width - 1, -1, "linear")]
        for layer in self.layers:
            lo = out[-1].hi + 1
            if isinstance(layer, LSTM):
                out.append(Sublayer("kernel", lo, lo + layer.units - 1, 0, "linear"))
                out.append(Sublayer("recurrent", lo + layer.units, lo + 2 * layer.units - 1, len(out) - 1, "linear"))
            else:
                out.append(Sublayer("dense", lo, lo + layer.units - 1, len(out) - 1, layer.activation))
        return out

    def to_json(self) -> str:
        return json.dumps({"n_inputs": self.n_inputs, "layers": [asdict(x) for x in self.layers]})

    @staticmethod
    def from_json(text: str) -> ModelSpec:
        raw = json.loads(text)
        made = tuple(LSTM(x["units"], x["steps"]) if x["kind"] == "lstm" else Dense(x["units"], x["activation"]) for x in raw["layers"])
        return ModelSpec(raw["n_inputs"], made).validate()


def param_count(spec: ModelSpec, biases: bool = False) -> int:
    """Weights of a model, without or with biases."""
    total, width = 0, spec.n_inputs
    for layer in spec.layers:
        if isinstance(layer, LSTM):
            total += 4 * (layer.units + layer.units * layer.units) + 4 * layer.units * biases
        else:
            total += width * layer.units + layer.units * biases
        width = layer.units
    return total


def edge_count(spec: ModelSpec) -> int:
    """Rows of the model's edge table, the input edges among them."""
    subs = spec.sublayers()
    return subs[0].width + sum(s.width * subs[s.source].width for s in subs[1:])
