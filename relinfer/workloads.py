"""The experiment workloads on the given tables: facts as models need them, and scoring of each by any variant."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.features import minmax_apply, minmax_fit, onehot_apply, onehot_fit, series_by_window
from .operators.api import infer
from .plans.models import Model, make_dense, make_lstm
from .sources.facts import load, with_row_id

FEATURES = ["x0", "x1", "x2", "x3"]
#: Ids that a task of the blocked relational form gets, about: some 35 MB of sums of 32 targets.
IDS = 100_000
#: Exponent-two features of lineitem and orders, exact in any order of summing. The texts are valid in Spark and DuckDB.
LINEITEM_EXACT = {"x0": "l_quantity / 64", "x1": "floor(l_extendedprice / 1024) / 128", "x2": "round(l_discount * 100) / 16", "x3": "round(l_tax * 100) / 8"}
ORDERS_EXACT = {"x0": "floor(o_totalprice / 4096) / 128", "x1": "month(o_orderdate) / 16.0", "x2": "CASE WHEN o_orderstatus = 'F' THEN 1.0 ELSE 0.0 END", "x3": "length(o_orderpriority) / 16.0"}
EVENTS_MEMORY = {"x0": "value / 512", "x1": "hour(ts) / 32.0", "x2": "CAST(get_json_object(props, '$.k') AS DOUBLE) / 128", "x3": "length(event_type) / 8.0"}


def _features(df: DataFrame, exprs: dict[str, str], keep: list[str]) -> DataFrame:
    return df.select(*keep, *[F.expr(e).cast("double").alias(n) for n, e in exprs.items()])


def lineitem_exact(spark: SparkSession, sf_dir: str, keep: list[str] = ()) -> DataFrame:
    """lineitem has no key: rows are numbered in the order of all columns, where ties are equal rows."""
    return _features(with_row_id(load(spark, sf_dir, "lineitem")), LINEITEM_EXACT, ["rid", *keep])


def lineitem_minmax(spark: SparkSession, sf_dir: str) -> DataFrame:
    cols = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]
    df = load(spark, sf_dir, "lineitem").select(*cols)
    scaled = minmax_apply(df, minmax_fit(df, cols), cols)
    return scaled.select(*[F.col(c).alias(x) for c, x in zip(cols, FEATURES, strict=True)])


def orders_exact(spark: SparkSession, sf_dir: str, keep: list[str] = ()) -> DataFrame:
    return _features(load(spark, sf_dir, "orders"), ORDERS_EXACT, ["o_orderkey", *keep])


def orders_encoded(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, list[str]]:
    """Min-max price, month, one-hot status and priority; and the names of these inputs."""
    df = load(spark, sf_dir, "orders")
    df = minmax_apply(df, minmax_fit(df, ["o_totalprice"]), ["o_totalprice"], "_s").withColumn("month_s", F.month("o_orderdate") / 12.0)
    inputs = ["o_totalprice_s", "month_s"]
    for c in ("o_orderstatus", "o_orderpriority"):
        values = onehot_fit(df, c)
        df = onehot_apply(df, c, values)
        inputs += [f"{c}_{k}" for k in range(len(values))]
    return df, inputs


def sine_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three samples of a sine at each event and its two predecessors; event ids are dense."""
    e = load(spark, sf_dir, "events").where("event_id >= 2").select("event_id")
    return e.select("event_id", *[F.sin((F.col("event_id") - (2 - k)) / F.lit(10.0)).alias(f"s{k}") for k in range(3)])


def event_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three successive values of each user."""
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "value")
    s = series_by_window(e, ["user_id"], ["ts", "event_id"], "value", 3, ["v0", "v1", "v2"])
    return s.select("event_id", "user_id", *[(F.col(f"v{k}") / 512).alias(f"v{k}") for k in range(3)])


def events_memory(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Facts of the memory bench: 100,000 at sf0.1."""
    return _features(load(spark, sf_dir, "events"), EVENTS_MEMORY, ["event_id"])


def embeddings_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "embeddings").select("vec_id", "label", "embedding")


def documents_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Text-side features of labelled documents."""
    d, lab = load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels")
    digits = F.length("text") - F.length(F.regexp_replace("text", "[0-9]", ""))
    f = d.join(lab, "doc_id").select(
        "doc_id", "quality",
        F.least(F.col("n_chars") / 65536, F.lit(1.0)).alias("x0"),
        (F.least(digits, F.lit(1024)) / 1024).alias("x1"),
        (F.col("lang") == "en").cast("double").alias("x2"),
        (F.col("lang") == "de").cast("double").alias("x3"),
    )
    return f


def part_facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part").select("p_partkey", (F.col("p_size") / 64).alias("x0"), (F.floor("p_retailprice") / 1024).alias("x1"))


def customer_facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "customer")
    c = onehot_apply(c, "c_mktsegment", onehot_fit(c, "c_mktsegment"), "seg")
    return c.withColumn("bal", F.floor("c_acctbal") / 16384)


def grid_agreement(df: DataFrame, model: Model, inputs: list[str], tolerance: float = 1e-4) -> DataFrame:
    """One row: rows of df, how many have no prediction, and whether the native operator and the runtime, in 32 bits, stay within the
    tolerance of 64 bits. Differences are held against the largest prediction (or one): inner sums of a deep network are as large
    as that, whatever a single row's prediction is. Three narrow passes over the same batches, without a join."""
    for name, variant, options in (("p32", "native", {}), ("prt", "runtime", {}), ("p64", "native", {"dtype": "float64"})):
        df = infer(df, model, inputs, variant=variant, outputs=[name], **options)
    most = F.greatest(F.lit(1.0), F.max(F.abs("p64")))
    within = lambda c: F.coalesce(F.max(F.abs(F.col(c) - F.col("p64"))) <= tolerance * most, F.lit(False))
    lacking = F.count(F.lit(1)) - F.count(F.col("p32") + F.col("prt") + F.col("p64"))
    return df.agg(F.count("*").alias("rows"), lacking.alias("lacking"), within("p32").alias("native_within"), within("prt").alias("runtime_within"))


def lineitem_inputs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The four features of every row of lineitem, without a number for it."""
    return _features(load(spark, sf_dir, "lineitem"), LINEITEM_EXACT, [])


def largest(df: DataFrame, columns: list[str]) -> list[float]:
    """The largest value of each column, or one where none is above zero."""
    return [float(v) if v is not None and v > 0 else 1.0 for v in df.agg(*[F.max(c) for c in columns]).first()]


def fold_scale(model: Model, most: list[float]) -> Model:
    """A dense model for inputs divided by these, as one that takes the inputs as they are."""
    (kernel, bias), *rest = model.arrays
    return Model(model.spec, (((kernel.astype(float) / np.array(most)[:, None]).astype(np.float32), bias), *rest)).validate()


def scale_state(model: Model, unit: float) -> Model:
    """An LSTM whose recurrent weights take states in this unit."""
    (kernel, recurrent, bias), *rest = model.arrays
    return Model(model.spec, ((kernel, (recurrent.astype(float) / unit).astype(np.float32), bias), *rest)).validate()


def score(df: DataFrame, model: Model, inputs: list[str], key: str, variant: str, **options) -> DataFrame:
    """(key, prediction) of a workload."""
    return infer(df, model, inputs, variant=variant, ids=[key], **options).select(key, "prediction")


def _dealt(spark: SparkSession, variant: str, options: dict, rows: int = 0) -> dict:
    """Relational: facts are dealt by id once, before they become rows x nodes, so no layer's states are shuffled. rows: of the facts, of
    which a partition gets about IDS at most, so a task's hash tables do not grow with the table."""
    return {"partitions": max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // IDS))} | options if variant == "relational" else options


def dense(spark: SparkSession, sf_dir: str, width: int = 8, depth: int = 2, variant: str = "relational", **options) -> DataFrame:
    if variant == "relational":
        # counted from the files' footers
        options = {"aggregation": "blocks"} | _dealt(spark, variant, options, load(spark, sf_dir, "lineitem").count())
    return score(lineitem_exact(spark, sf_dir), make_dense(width, depth), FEATURES, "rid", variant, **options)


def lstm(spark: SparkSession, sf_dir: str, width: int = 4, variant: str = "relational", **options) -> DataFrame:
    return score(sine_series(spark, sf_dir), make_lstm(width), ["s0", "s1", "s2"], "event_id", variant, **_dealt(spark, variant, options))
