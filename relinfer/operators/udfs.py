"""Python functions called from a query: one call a row, one a batch, or one iterator a task; and SQL forms of them."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.models import Model
from .native import pack


def _matrix(columns: list[pd.Series], dtype: str) -> tuple[np.ndarray, np.ndarray]:
    x = np.column_stack([c.to_numpy(dtype=float, na_value=np.nan) for c in columns])
    return x.astype(dtype), np.column_stack([c.isna() for c in columns]).any(axis=1)


def _predict(packed, x: np.ndarray) -> np.ndarray:
    step = packed.batch_size
    return np.concatenate([packed.predict(x[lo : lo + step]) for lo in range(0, len(x), step)]) if len(x) else np.zeros((0, packed.spec.n_outputs))


def udf_infer(df: DataFrame, model: Model, inputs: list[str], outputs: list[str] | None = None, mode: str = "vector", load: str = "once", dtype: str = "float32") -> DataFrame:
    """Appends one prediction. mode: `row`, `vector` or `iterator`; load: `once` a function, or `per_call`. Null inputs give null."""
    if model.spec.n_outputs != 1:
        raise ValueError("functions here return one value; use another variant for several outputs")
    name = (outputs or ["prediction"])[0]
    shared = df.sparkSession.sparkContext.broadcast((model, dtype))
    held: dict[str, object] = {}

    def packed():
        if load == "per_call":
            return pack(shared.value[0], dtype=dtype, bias_mode="vector")
        if "m" not in held:
            held["m"] = pack(shared.value[0], dtype=dtype, bias_mode="vector")
        return held["m"]

    def finish(y: np.ndarray, bad: np.ndarray) -> pd.Series:
        return pd.Series(np.where(bad, np.nan, y[:, 0].astype(float) + 0.0)).astype("float64").where(~bad, None)

    if mode == "row":

        @F.udf(T.DoubleType())
        def score(*row: float | None) -> float | None:
            if any(v is None for v in row):
                return None
            return float(packed().predict(np.array([row], dtype))[0, 0]) + 0.0

    elif mode == "vector":

        @F.pandas_udf(T.DoubleType())
        def score(*columns: pd.Series) -> pd.Series:
            x, bad = _matrix(list(columns), dtype)
            return finish(_predict(packed(), x), bad)

    elif mode == "iterator":

        def run(batches: Iterator[tuple[pd.Series, ...]]) -> Iterator[pd.Series]:
            m = packed()
            for columns in batches:
                x, bad = _matrix(list(columns), dtype)
                yield finish(_predict(m, x), bad)

        run.__annotations__ = {"batches": Iterator[tuple[pd.Series, ...]], "return": Iterator[pd.Series]}
        score = F.pandas_udf(run, T.DoubleType())
    else:
        raise ValueError(f"unknown mode {mode!r}")
    values = [F.col(c).cast("double") for c in inputs]
    return df.select("*", score(*values).alias(name))


def udtf_class(models: dict[str, Model]):
    """A table function over a relation: `SELECT * FROM infer_join(TABLE(t), 'model', 'c1,c2')`; its columns are those of the relation and predictions."""
    packed = {k: (m, m.spec.n_outputs) for k, m in models.items()}

    @F.udtf
    class InferJoin:
        @staticmethod
        def analyze(row, model, inputs):
            from pyspark.sql.udtf import AnalyzeResult

            n = packed[model.value][1]
            extra = ["prediction"] if n == 1 else [f"prediction_{k}" for k in range(n)]
            return AnalyzeResult(T.StructType([*row.dataType.fields, *(T.StructField(x, T.DoubleType()) for x in extra)]))

        def __init__(self):
            self.models = {}

        def eval(self, row, model, inputs):
            if model not in self.models:
                self.models[model] = pack(packed[model][0], dtype="float64", bias_mode="vector")
            values = [row[c.strip()] for c in inputs.split(",")]
            if any(v is None for v in values):
                yield (*row, *[None] * packed[model][1])
            else:
                y = self.models[model].predict(np.array([values], float))[0]
                yield (*row, *[float(v) + 0.0 for v in y])

    return InferJoin


def register_functions(spark: SparkSession, models: dict[str, Model]) -> None:
    """SQL: infer_score('model', c1, ...), infer_join(TABLE(t), 'model', 'c1,...'), prediction_quantile(prediction, q)."""
    shared = spark.sparkContext.broadcast(models)
    held: dict[str, object] = {}

    @F.pandas_udf(T.DoubleType())
    def infer_score(name: pd.Series, *columns: pd.Series) -> pd.Series:
        out = pd.Series(np.full(len(name), np.nan))
        x, bad = _matrix(list(columns), "float64")
        for key in name.dropna().unique():
            if key not in held:
                held[key] = pack(shared.value[key], dtype="float64", bias_mode="vector")
            at = (name == key).to_numpy()
            out[at] = _predict(held[key], x[at])[:, 0] + 0.0
        return out.where(~bad, None)

    @F.pandas_udf(T.DoubleType())
    def prediction_quantile(p: pd.Series, q: pd.Series) -> float:
        return float(p.quantile(q.iloc[0]))

    spark.udf.register("infer_score", infer_score)
    spark.udf.register("prediction_quantile", prediction_quantile)
    spark.udtf.register("infer_join", udtf_class(models))
