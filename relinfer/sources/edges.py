"""Models as tables of edges: one row for each weight, or for each four of an LSTM gate."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.models import Model
from ..plans.spec import LSTM, ModelSpec

GATES = ("i", "f", "c", "o")
WEIGHTS = [f"{k}_{g}" for k in ("w", "u", "b") for g in GATES]
#: The node from which every input node has an edge of weight one.
ARTIFICIAL = -1


def model_schema(ids: str = "unique") -> T.StructType:
    keys = ["node_in", "node"] if ids == "unique" else ["layer_in", "node_in", "layer", "node"]
    return T.StructType([*(T.StructField(k, T.IntegerType(), False) for k in keys), *(T.StructField(w, T.FloatType(), False) for w in WEIGHTS)])


def _block(sub_in: int, lo_in: int, sub: int, lo: int, n: int, m: int, values: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    """Edges of a full bipartite block, source-major. values: arrays of n*m, by weight column."""
    out = {
        "sub_in": np.full(n * m, sub_in, np.int32),
        "node_in": np.repeat(np.arange(n, dtype=np.int32) + lo_in, m),
        "sub": np.full(n * m, sub, np.int32),
        "node": np.tile(np.arange(m, dtype=np.int32) + lo, n),
    }
    return out | {k: np.ascontiguousarray(v, np.float32).reshape(-1) for k, v in values.items()}


def edges_for_input(spec: ModelSpec) -> dict[str, np.ndarray]:
    n = spec.sublayers()[0].width
    return _block(-1, ARTIFICIAL, 0, 0, 1, n, {"w_i": np.ones(n)})


def edges_from_dense(w: np.ndarray, b: np.ndarray, sub_in: int, lo_in: int, sub: int, lo: int) -> dict[str, np.ndarray]:
    """One edge a weight; the target's bias is on each of its edges."""
    n, m = w.shape
    return _block(sub_in, lo_in, sub, lo, n, m, {"w_i": w, "b_i": np.broadcast_to(b, (n, m))})


def edges_from_lstm(kernel: np.ndarray, recurrent: np.ndarray, b: np.ndarray, kernel_sub: int, kernel_lo: int) -> list[dict[str, np.ndarray]]:
    """Kernel edges (from the input node) and recurrent edges (from the kernel nodes), each once whatever the number of steps."""
    n = recurrent.shape[0]
    cut = lambda x, g: x[..., g * n : (g + 1) * n]
    first = {f"w_{g}": cut(kernel, k) for k, g in enumerate(GATES)} | {f"b_{g}": cut(b, k) for k, g in enumerate(GATES)}
    second = {f"u_{g}": cut(recurrent, k) for k, g in enumerate(GATES)}
    return [_block(0, 0, kernel_sub, kernel_lo, 1, n, first), _block(kernel_sub, kernel_lo, kernel_sub + 1, kernel_lo + n, n, n, second)]


def edge_arrays(model: Model) -> dict[str, np.ndarray]:
    """All edges of a model as columns: sub_in, node_in, sub, node (global node numbers) and twelve weights."""
    subs, blocks, k = model.spec.sublayers(), [edges_for_input(model.spec)], 1
    for layer, arrays in zip(model.spec.layers, model.arrays, strict=True):
        if isinstance(layer, LSTM):
            blocks += edges_from_lstm(*arrays, kernel_sub=k, kernel_lo=subs[k].lo)
            k += 2
        else:
            s = subs[k]
            blocks.append(edges_from_dense(*arrays, sub_in=s.source, lo_in=subs[s.source].lo, sub=k, lo=s.lo))
            k += 1
    zero = {b: np.float32(0) for b in WEIGHTS}
    size = [len(b["node"]) for b in blocks]
    return {c: np.concatenate([b[c] if c in b else np.full(n, zero[c], np.float32) for b, n in zip(blocks, size, strict=True)]) for c in ("sub_in", "node_in", "sub", "node", *WEIGHTS)}


def to_edges(spark: SparkSession, model: Model, ids: str = "unique", bias: str = "replicated", sparse: bool = False) -> DataFrame:
    """The edge table. ids: `unique` (14 columns, nodes numbered over all layers) or `pair` (16, numbered within a layer).
    bias: `replicated` on edges, or `separate` (edges without; `bias_rows` has them). sparse: edges of weight zero are left
    out, but for one a target."""
    a = edge_arrays(model)
    if bias == "separate":
        a |= {f"b_{g}": np.zeros_like(a["b_i"]) for g in GATES}
    if sparse:
        keep = np.any([a[w] != 0 for w in WEIGHTS if not w.startswith("b_")], axis=0)
        first = np.zeros(len(keep), bool)
        first[np.unique(a["node"], return_index=True)[1]] = True
        a = {k: v[keep | first] for k, v in a.items()}
    if ids == "pair":
        lo = np.array([s.lo for s in model.spec.sublayers()], np.int32)
        cols = {"layer_in": a["sub_in"], "node_in": np.where(a["sub_in"] < 0, ARTIFICIAL, a["node_in"] - lo[a["sub_in"]]).astype(np.int32), "layer": a["sub"], "node": (a["node"] - lo[a["sub"]]).astype(np.int32)}
    else:
        cols = {"node_in": a["node_in"], "node": a["node"]}
    cols |= {w: a[w] for w in WEIGHTS}
    return spark.createDataFrame(pa.table(cols), model_schema(ids))


def bias_rows(spark: SparkSession, model: Model) -> DataFrame:
    """(node, b) of the separate form: the bias of every target."""
    a = edge_arrays(model)
    node, at = np.unique(a["node"], return_index=True)
    return spark.createDataFrame(pa.table({"node": node.astype(np.int32), "b": a["b_i"][at]}), "node int not null, b float not null")


def prune_columns(spec: ModelSpec) -> list[str]:
    """Columns that a model's layers read: the rest is never scanned."""
    return ["node_in", "node", *(WEIGHTS if spec.recurrent else ["w_i", "b_i"])]


def insert_sql(model: Model, table: str, dialect: str = "spark", rows: int = 500) -> list[str]:
    """Statements that fill a table of the unique form, in text for any engine."""
    a = edge_arrays(model)
    real = {"spark": lambda v: f"CAST({v!r} AS FLOAT)", "duckdb": lambda v: f"{v!r}::FLOAT"}[dialect]
    lines = ["(" + ", ".join([str(int(a["node_in"][k])), str(int(a["node"][k])), *(real(float(a[w][k])) for w in WEIGHTS)]) + ")" for k in range(len(a["node"]))]
    return [f"INSERT INTO {table} VALUES {', '.join(lines[k : k + rows])}" for k in range(0, len(lines), rows)]


def create_sql(table: str) -> str:
    return f"CREATE TABLE {table} (node_in INTEGER, node INTEGER, {', '.join(f'{w} FLOAT' for w in WEIGHTS)})"


def check_edges(edges: DataFrame, spec: ModelSpec) -> list[str]:
    """What is wrong with an edge table of the unique form: counts for each layer, edges given twice, weights that are not finite."""
    subs = spec.sublayers()
    bad = F.lit(False)
    for w in WEIGHTS:
        bad = bad | F.isnan(w) | (F.abs(w) == float("inf")) | F.col(w).isNull()
    layer = F.lit(-1)
    for k, s in enumerate(subs):
        layer = F.when(F.col("node").between(s.lo, s.hi), k).otherwise(layer)
    got = {r["layer"]: r for r in edges.groupBy(layer.alias("layer")).agg(F.count("*").alias("n"), F.countDistinct("node_in", "node").alias("d"), F.sum(bad.cast("int")).alias("bad")).collect()}
    out = []
    for k, s in enumerate(subs):
        want, r = (s.width if s.source < 0 else s.width * subs[s.source].width), got.pop(k, None)
        if r is None or r["n"] != want:
            out.append(f"layer {k} has {r['n'] if r else 0} edges, not {want}")
        if r is not None and r["d"] != r["n"]:
            out.append(f"layer {k} has edges that are given twice")
        if r is not None and r["bad"]:
            out.append(f"layer {k} has weights that are not finite")
    return out + [f"{r['n']} edges lead to nodes outside the model" for r in got.values()]


@dataclass
class ModelTable:
    """A model held as an edge table."""

    spec: ModelSpec
    edges: DataFrame

    def slice(self, layer: int) -> DataFrame:
        """Edges into one sublayer; the range of nodes reaches the scan."""
        s = self.spec.sublayers()[layer]
        return self.edges.where(F.col("node").between(s.lo, s.hi))

    def as_tuple(self) -> DataFrame:
        """The model as one row: an array of edges in the order of their nodes."""
        return self.edges.agg(F.sort_array(F.collect_list(F.struct("node", "node_in", *WEIGHTS))).alias("edges")).withColumn("spec", F.lit(self.spec.to_json()))

    @staticmethod
    def from_tuple(row: DataFrame) -> ModelTable:
        spec = ModelSpec.from_json(row.select("spec").first()["spec"])
        return ModelTable(spec, row.select(F.explode("edges").alias("e")).select("e.node_in", "e.node", *[f"e.{w}" for w in WEIGHTS]))

    def as_model(self) -> Model:
        """The model itself, for variants that need its arrays on the driver: a model, not data."""
        return Model(self.spec, tuple(tuple(a) for a in self.as_object().arrays)).validate()

    def as_object(self, dtype: str = "float32"):
        from ..operators.native import parallel_pack

        return parallel_pack(self.edges, self.spec, dtype)


def of_model(spark: SparkSession, model: Model) -> ModelTable:
    return ModelTable(model.spec, to_edges(spark, model))
