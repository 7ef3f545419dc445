"""The runtime variant: an ML runtime's own interface is called on batches inside the engine's workers."""

from __future__ import annotations

import hashlib
from typing import Protocol

import numpy as np
from pyspark.sql import DataFrame

from ..plans.models import Model
from .native import BATCH, Conversion, map_batches, output_names
from .wire import to_runtime_bytes


class RuntimeAdapter(Protocol):
    """Any runtime: load(bytes) gives a session, run(session, matrix) its outputs."""

    def load(self, data: bytes) -> object: ...

    def run(self, session: object, x: np.ndarray) -> np.ndarray: ...


class OnnxAdapter:
    """Sessions of the installed runtime, one thread each: tasks fill the cores already."""

    def __init__(self, device: str = "cpu"):
        self.device = device

    def load(self, data: bytes) -> object:
        import onnxruntime

        provider = {"cpu": "CPUExecutionProvider", "gpu": "CUDAExecutionProvider"}[self.device]
        if provider not in onnxruntime.get_available_providers():
            raise RuntimeError(f"the runtime here has no provider for {self.device!r}")
        options = onnxruntime.SessionOptions()
        options.intra_op_num_threads = options.inter_op_num_threads = 1
        options.log_severity_level = 3
        return onnxruntime.InferenceSession(data, options, providers=[provider])

    def run(self, session: object, x: np.ndarray) -> np.ndarray:
        return session.run(["y"], {"x": np.ascontiguousarray(x, np.float32)})[0]


_sessions: dict[str, object] = {}


def session(adapter: RuntimeAdapter, data: bytes) -> object:
    """One session for each model and worker."""
    key = hashlib.sha256(data).hexdigest()
    if key not in _sessions:
        _sessions.clear()
        _sessions[key] = adapter.load(data)
    return _sessions[key]


def runtime_infer(
    df: DataFrame, model: Model | bytes, inputs: list[str], outputs: list[str] | None = None, batch_size: int = BATCH, device: str = "cpu",
    adapter: RuntimeAdapter | None = None, n_outputs: int | None = None, conversion: Conversion | None = None,
) -> DataFrame:
    """Appends predictions. model: a Model, or a graph's bytes with its number of outputs."""
    data, n = (model, n_outputs or 1) if isinstance(model, bytes) else (to_runtime_bytes(model), model.spec.n_outputs)
    adapter = adapter or OnnxAdapter(device)
    if device != "cpu" and isinstance(adapter, OnnxAdapter):
        adapter.load(data)  # says at once that there is none
    names = output_names(n, outputs)
    shared = df.sparkSession.sparkContext.broadcast(data)

    def open_():
        s = session(adapter, shared.value)
        return lambda x: adapter.run(s, x)

    return map_batches(df, inputs, names, open_, batch_size, "float32", conversion)
