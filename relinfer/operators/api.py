"""One entry point for all variants."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.cost import choose_variant
from ..plans.models import Model
from ..sources.catalog import ModelCatalog
from ..sources.edges import ModelTable
from .client import client_infer
from .expr import expr_infer
from .native import native_infer, output_names
from .relational import Relation, relational_infer
from .runtime import runtime_infer
from .udfs import udf_infer

#: Rows that the chooser assumes where it is not told.
ASSUMED_ROWS = 100_000_000


def infer(
    df: DataFrame, model: Model | ModelTable | str, inputs: list[str], *, variant: str = "auto", catalog: ModelCatalog | None = None, version: int | None = None, ids: list[str] | None = None, outputs: list[str] | None = None, where: Column | str | None = None,
    payload: list[str] | None = None, batch_size: int = 1024, partitions: int | None = None, device: str = "cpu", rows: int | None = None, dedup_inputs: bool = False, on_null: str = "propagate", **options,
) -> DataFrame:
    """Appends the model's predictions to df.

    where: filters facts before inference, so that it reaches the scan also under variants that Spark cannot see through.
    payload: columns to keep besides ids and inputs (default: all), pruned before inference. dedup_inputs: scores each distinct
    input once and joins predictions back. on_null: `propagate`, `fill` (with 0) or `error`. rows: how many facts the chooser
    should assume. ids are needed by the relational variant alone. model: a model, a table of edges, or a name in the catalog,
    by default in its latest version; its description is read from there, and native and relational work on its table of edges.
    """
    if isinstance(model, str):
        if catalog is None:
            raise ValueError(f"a catalog is needed to look up the model {model!r}")
        model = catalog.get(model, version)
    if where is not None:
        df = df.where(where)
    if payload is not None:
        df = df.select(*dict.fromkeys([*(ids or []), *inputs, *payload]))
    if on_null == "fill":
        filled = {c: F.coalesce(F.col(c), F.lit(0.0)) for c in inputs}
        df = df.withColumns(filled)
    elif on_null == "error":
        bad = F.greatest(*[F.col(c).isNull().cast("int") for c in inputs], F.lit(0)) == 1
        df = df.withColumn(inputs[0], F.when(bad, F.raise_error(F.lit("null input"))).otherwise(F.col(inputs[0])))
    elif on_null != "propagate":
        raise ValueError(f"unknown on_null {on_null!r}")
    if dedup_inputs:
        names = output_names(model.spec.n_outputs, outputs)
        keys = [f"__k{k}" for k in range(len(inputs))]
        distinct = df.select(*[F.col(c).alias(k) for c, k in zip(inputs, keys, strict=True)]).distinct()
        scored = infer(distinct, model, keys, variant=variant, ids=keys, outputs=names, batch_size=batch_size, device=device, rows=rows, **options)
        same = [F.col(c).eqNullSafe(F.col(k)) for c, k in zip(inputs, keys, strict=True)]
        on = same[0]
        for s in same[1:]:
            on = on & s
        return df.join(scored, on, "left").select(*df.columns, *names)
    if variant == "auto":
        variant = choose_variant(model.spec, rows or ASSUMED_ROWS)
    if isinstance(model, ModelTable) and variant not in ("native", "relational"):
        model = model.as_model()
    if variant == "relational":
        if not ids:
            raise ValueError("the relational variant needs id columns that tell rows apart")
        if isinstance(model, ModelTable):
            model = Relation.of_table(model, options.pop("model_filter", "node_range"))
        return relational_infer(df, model, inputs, ids, outputs, partitions, **options)
    if variant == "native":
        return native_infer(df, model, inputs, outputs, batch_size, device, **options)
    if variant == "runtime":
        return runtime_infer(df, model, inputs, outputs, batch_size, device, **options)
    if variant == "udf":
        return udf_infer(df, model, inputs, outputs, **options)
    if variant == "client":
        return client_infer(df, model, inputs, outputs, **options)
    if variant == "expr":
        return expr_infer(df, model, inputs, outputs, **options)
    raise ValueError(f"unknown variant {variant!r}")


def infer_join(model: Model, inputs: list[str], **options) -> Callable[[DataFrame], DataFrame]:
    """For DataFrame.transform."""
    return lambda df: infer(df, model, inputs, **options)


def assert_same(a: DataFrame, b: DataFrame, column: str = "prediction", digits: int = 6) -> DataFrame:
    """Rows of either side that the other lacks once predictions are rounded: empty if variants agree."""
    x, y = (d.withColumn(column, F.round(column, digits) + F.lit(0.0)) for d in (a, b))
    return x.exceptAll(y).withColumn("side", F.lit("left")).unionByName(y.exceptAll(x).withColumn("side", F.lit("right")))
