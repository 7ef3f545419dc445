"""The native variant: the model side is drained once into shared matrices (build), then batches of facts stream past (probe).

The build packs edge partitions in parallel into blocks that write disjoint cells; collecting them is the only barrier. The
probe is a narrow map over Arrow batches: no shuffle, no row id, payload columns pass through untouched.
"""

from __future__ import annotations

import atexit
import hashlib
import os
import tempfile
import time
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from ..plans.models import Model
from ..plans.spec import LSTM, ModelSpec
from ..sources.edges import GATES, ModelTable, prune_columns
from . import kernels

BATCH = 1024


@dataclass
class Device:
    """Where arrays live. Counts what crosses to it and back; this one is the host itself."""

    name: str = "cpu"
    transfers: int = 0
    bytes: int = 0
    xp: object = field(default=np, repr=False)

    def to(self, x: np.ndarray) -> np.ndarray:
        self.transfers += self.name != "cpu"
        self.bytes += x.nbytes * (self.name != "cpu")
        return x

    def back(self, x: np.ndarray) -> np.ndarray:
        return self.to(x)


def device(name: str) -> Device:
    """`cpu`, or `mock`: a second device played by the host that counts transfers. There is no library for a real one here."""
    if name in ("cpu", "mock"):
        return Device(name)
    raise RuntimeError(f"no device library for {name!r} is installed; use device='cpu'")


@dataclass
class PackedModel:
    """A model as dense matrices, ready for batches."""

    spec: ModelSpec
    arrays: list[tuple[np.ndarray, ...]]
    dtype: str = "float32"
    batch_size: int = BATCH
    bias_mode: str = "vector"
    layout: str = "plain"
    fuse_gates: bool = True

    def finish(self, dev: Device | None = None, device_transfer: str = "bulk") -> PackedModel:
        """Lays matrices out for the probe: transposed weights, bias rows repeated for a batch, and one move to the device for each
        matrix (`bulk`) or for each cell (`fine`)."""
        dev, out = dev or Device(), []
        for layer, arrays in zip(self.spec.layers, self.arrays, strict=True):
            arrays = tuple(np.ascontiguousarray(a, self.dtype) for a in arrays)
            if not isinstance(layer, LSTM):
                w, b = arrays
                arrays = (np.ascontiguousarray(w.T) if self.layout == "transposed" else w, np.tile(b, (self.batch_size, 1)) if self.bias_mode == "matrix" else b)
            for a in arrays:
                if device_transfer == "fine":
                    for cell in a.reshape(-1, 1):
                        dev.to(cell)
                else:
                    dev.to(a)
            out.append(arrays)
        self.ready = out
        return self

    def predict(self, x: np.ndarray) -> np.ndarray:
        """Rows x outputs for up to batch_size rows."""
        for layer, arrays in zip(self.spec.layers, self.ready, strict=True):
            if isinstance(layer, LSTM):
                x = kernels.lstm(x, *arrays, fuse=self.fuse_gates)
            else:
                x = kernels.dense(x, *arrays, layer.activation, self.bias_mode, self.layout)
        return x


def pack(model: Model, **options) -> PackedModel:
    """From the model's own arrays, without a table."""
    return PackedModel(model.spec, [tuple(a) for a in model.arrays], **options).finish()


def parallel_pack(edges: DataFrame, spec: ModelSpec, dtype: str = "float32", **options) -> PackedModel:
    """Build phase: each partition of the edge table becomes one block of cells; blocks are put together on the driver (a model, not data).

    No two edges may write one cell: that is checked, and so is that every cell is written.
    """
    columns = prune_columns(spec)

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [b for b in batches if b.num_rows]
        if got:
            t = pa.Table.from_batches(got)
            yield pa.RecordBatch.from_arrays([pa.array([t.column(c).to_numpy().tobytes()], pa.binary()) for c in columns], names=columns)

    parts = edges.select(*columns).mapInArrow(blocks, ", ".join(f"{c} binary" for c in columns)).collect()
    joined = {c: np.concatenate([np.frombuffer(r[c], np.int32 if c.startswith("node") else np.float32) for r in parts] or [np.zeros(0)]) for c in columns}
    subs, arrays, k = spec.sublayers(), [], 1

    def block(sub: int, names: list[str]) -> list[np.ndarray]:
        s, source = subs[sub], subs[subs[sub].source]
        at = (joined["node"] >= s.lo) & (joined["node"] <= s.hi)
        i, j = joined["node_in"][at].astype(int) - source.lo, joined["node"][at].astype(int) - s.lo
        cells = i * s.width + j
        if len(np.unique(cells)) != len(cells) or len(cells) != s.width * source.width:
            raise ValueError(f"the edges into sublayer {sub} do not fill its matrix once: {len(cells)} for {s.width * source.width} cells")
        out = []
        for name in names:
            m = np.empty((source.width, s.width), dtype)
            m[i, j] = joined[name][at]
            out.append(m)
        return out

    for layer in spec.layers:
        if isinstance(layer, LSTM):
            first = block(k, [f"{c}_{g}" for c in "wb" for g in GATES])
            second = block(k + 1, [f"u_{g}" for g in GATES])
            arrays.append((np.concatenate(first[:4], axis=1), np.concatenate(second, axis=1), np.concatenate([b[0] for b in first[4:]])))
            k += 2
        else:
            w, b = block(k, ["w_i", "b_i"])
            arrays.append((w, b[0]))
            k += 1
    return PackedModel(spec, arrays, dtype, **options).finish()


def batch_to_matrix(columns: list[pa.Array], dtype: str, zero_copy: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """(rows x inputs, which rows have a null). One array column is viewed without a copy where its type allows."""
    if len(columns) == 1 and (pa.types.is_list(columns[0].type) or pa.types.is_fixed_size_list(columns[0].type)):
        c = columns[0]
        rows, bad = len(c), np.asarray(c.is_null())
        flat = c.flatten()
        if bad.any():
            whole = np.full((rows, len(flat) // max(1, int((~bad).sum()))), np.nan, dtype)
            whole[~bad] = flat.to_numpy(zero_copy_only=False).reshape(int((~bad).sum()), -1)
            return whole, bad
        x = flat.to_numpy(zero_copy_only=False).reshape(rows, -1)
        return x.astype(dtype, copy=not zero_copy), bad
    out = np.empty((len(columns[0]), len(columns)), dtype)
    bad = np.zeros(len(columns[0]), bool)
    for k, c in enumerate(columns):
        if c.null_count:
            bad |= np.asarray(c.is_null())
        out[:, k] = c.cast(pa.float64()).to_numpy(zero_copy_only=False)
    return out, bad


def matrix_to_columns(y: np.ndarray, bad: np.ndarray) -> list[pa.Array]:
    return [pa.array(np.ascontiguousarray(y[:, k]).astype(np.float64) + 0.0, mask=bad if bad.any() else None) for k in range(y.shape[1])]


def output_names(n: int, outputs: list[str] | None) -> list[str]:
    names = outputs or (["prediction"] if n == 1 else [f"prediction_{k}" for k in range(n)])
    if len(names) != n:
        raise ValueError(f"the model has {n} outputs, {len(names)} names were given")
    return names


def with_outputs(df: DataFrame, names: list[str]) -> T.StructType:
    if clash := set(names) & set(df.columns):
        raise ValueError(f"the input has columns named {sorted(clash)}; name the outputs otherwise")
    return T.StructType([*df.schema.fields, *(T.StructField(n, T.DoubleType()) for n in names)])


class Conversion:
    """What a run spends between the engine's batches and matrices: bytes and seconds of both ways, and seconds in the model itself, over
    all tasks. To be read after an action; a task that runs again counts again."""

    def __init__(self, spark: SparkSession):
        self.bytes, self.seconds, self.scoring = (spark.sparkContext.accumulator(zero) for zero in (0, 0.0, 0.0))


def map_batches(df: DataFrame, inputs: list[str], names: list[str], open_: object, batch_size: int, dtype: str, conversion: Conversion | None = None) -> DataFrame:
    """Appends columns that a function of matrices gives. open_() is called once a task and returns that function."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        predict = open_()
        for big in batches:
            for lo in range(0, big.num_rows, batch_size):
                b = big.slice(lo, batch_size)
                began = time.perf_counter()
                x, bad = batch_to_matrix([b.column(c) for c in inputs], dtype)
                ready = time.perf_counter()
                y = predict(x)
                scored = time.perf_counter()
                columns = matrix_to_columns(y, bad)
                if conversion is not None:
                    conversion.bytes.add(x.nbytes + y.nbytes)
                    conversion.seconds.add(ready - began + time.perf_counter() - scored)
                    conversion.scoring.add(scored - ready)
                yield pa.RecordBatch.from_arrays([*b.columns, *columns], names=[*b.schema.names, *names])

    return df.mapInArrow(run, with_outputs(df, names))


_models: dict[str, PackedModel] = {}


def native_infer(
    df: DataFrame, model: Model | PackedModel | ModelTable, inputs: list[str], outputs: list[str] | None = None, batch_size: int = BATCH, device_name: str = "cpu",
    dtype: str = "float32", bias_mode: str = "vector", layout: str = "plain", share: str = "worker", device_transfer: str = "bulk",
    conversion: Conversion | None = None,
) -> DataFrame:
    """Appends predictions. Null inputs give null. A model that is a table of edges is drained and packed in parallel first; the
    probe begins when its matrices are whole.

    share: `worker` (one copy of a broadcast model for each worker), `task` (a private copy for each task) or `node` (weights in a
    file that Spark ships to each machine and that its workers map into memory).
    """
    dev = device(device_name)
    options = {"dtype": dtype, "batch_size": batch_size, "bias_mode": bias_mode, "layout": layout}
    if isinstance(model, ModelTable):
        model = parallel_pack(model.edges, model.spec, dtype)
    spec, arrays = (model.spec, [tuple(a) for a in model.arrays])
    names = output_names(spec.n_outputs, outputs)
    sc = df.sparkSession.sparkContext
    if share == "node":
        flat = np.concatenate([a.reshape(-1) for layer in arrays for a in layer]).astype(dtype)
        with tempfile.NamedTemporaryFile(suffix=".npy", prefix="weights-", delete=False) as f:
            np.save(f, flat)
        sc.addFile(f.name)
        atexit.register(lambda: os.path.exists(f.name) and os.unlink(f.name))  # served from there until then
        name, shapes = f.name.rpartition("/")[2], [[a.shape for a in layer] for layer in arrays]

        def open_():
            from pyspark import SparkFiles

            if name not in _models:
                whole, at, got = np.load(SparkFiles.get(name), mmap_mode="r"), 0, []
                for layer in shapes:
                    part = []
                    for s in layer:
                        size = int(np.prod(s))
                        part.append(whole[at : at + size].reshape(s))
                        at += size
                    got.append(tuple(part))
                _models[name] = PackedModel(spec, got, **options | {"layout": "plain", "bias_mode": "vector"}).finish(dev)
            return _models[name].predict
    else:
        shared = sc.broadcast((spec, arrays))
        digest = hashlib.sha256(spec.to_json().encode())
        for layer in arrays:
            for a in layer:
                digest.update(np.ascontiguousarray(a).tobytes())
        key = f"{digest.hexdigest()}-{options}-{device_name}-{device_transfer}"

        def open_():
            if share == "task":
                return PackedModel(spec, [tuple(a.copy() for a in layer) for layer in shared.value[1]], **options).finish(dev, device_transfer).predict
            if key not in _models:
                _models.clear()
                _models[key] = PackedModel(*shared.value, **options).finish(dev, device_transfer)
            return _models[key].predict

    return map_batches(df, inputs, names, open_, batch_size, dtype, conversion)
