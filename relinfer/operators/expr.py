"""The model as column expressions: no join, no shuffle, no Python worker."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.activations import ACTIVATIONS
from ..plans.models import Model
from ..plans.spec import edge_count
from .native import output_names, with_outputs

#: Edges up to which a model is unrolled into expressions.
GUARD = 2_000


def _target(act):
    """A node's value from its weights and bias and the array of inputs."""
    return lambda t: act(F.aggregate(F.zip_with(F.col("__x"), t["w"], lambda p, q: p * q), t["b"], lambda acc, v: acc + v))


def expr_infer(df: DataFrame, model: Model, inputs: list[str], outputs: list[str] | None = None, style: str = "unrolled", guard: int = GUARD) -> DataFrame:
    """Appends predictions. style: `unrolled` (one projection a layer, whole-stage code) or `hof` (array functions, interpreted).

    Dense layers only; null inputs give null.
    """
    spec = model.spec
    if spec.recurrent:
        raise ValueError("expressions are for dense layers; use another variant for an LSTM")
    if edge_count(spec) > guard:
        raise ValueError(f"{edge_count(spec)} edges are more than the {guard} that expressions are meant for")
    names = output_names(spec.n_outputs, outputs)
    with_outputs(df, names)
    keep = df.columns
    if style == "unrolled":
        out = df.select("*", *[F.col(c).cast("double").alias(f"__x0_{k}") for k, c in enumerate(inputs)])
        for n, (layer, (w, b)) in enumerate(zip(spec.layers, model.arrays, strict=True)):
            cols = []
            for j in range(w.shape[1]):
                z = F.lit(float(b[j]))
                for i in range(w.shape[0]):
                    z = z + F.col(f"__x{n}_{i}") * F.lit(float(w[i, j]))
                cols.append(ACTIVATIONS[layer.activation](z).alias(f"__x{n + 1}_{j}"))
            out = out.select(*[F.col(c) for c in keep], *cols)
        return out.select(*[F.col(c) for c in keep], *[(F.col(f"__x{len(spec.layers)}_{k}") + F.lit(0.0)).alias(n) for k, n in enumerate(names)])
    if style != "hof":
        raise ValueError(f"unknown style {style!r}")
    out = df.withColumn("__x", F.array(*[F.col(c).cast("double") for c in inputs]))
    for layer, (w, b) in zip(spec.layers, model.arrays, strict=True):
        targets = F.array(*[F.struct(F.array(*[F.lit(float(v)) for v in w[:, j]]).alias("w"), F.lit(float(b[j])).alias("b")) for j in range(w.shape[1])])
        out = out.withColumn("__x", F.transform(targets, _target(ACTIVATIONS[layer.activation])))
    return out.select(*keep, *[(F.element_at("__x", k + 1) + F.lit(0.0)).alias(n) for k, n in enumerate(names)])
