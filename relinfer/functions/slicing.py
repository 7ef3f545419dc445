"""Slices of an ordered column, so that no task takes a whole key: a group of key and slice has about 1 / slices of all rows at most
(rows of one and the same value stay together)."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

SLICEABLE = (T.NumericType, T.DateType, T.TimestampType, T.TimestampNTZType)


def slice_count(df: DataFrame, column: str, slices: int | None) -> int:
    """As many as shuffles have partitions unless told; one where the type of the column has no percentiles."""
    wanted = slices or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return wanted if isinstance(df.schema[column].dataType, SLICEABLE) else 1


def edges_of(values: DataFrame, column: str, slices: int) -> DataFrame:
    """One row with the array `__edges` of percentiles: it has at most some thousand values, whatever the data."""
    n = _width(slices) ** 2
    return values.agg(F.percentile_approx(column, [k / n for k in range(1, n)], 10 * n).alias("__edges"))


def _width(slices: int) -> int:
    return min(64, max(2, math.isqrt(slices - 1) + 1))


def with_slice(df: DataFrame, edges: DataFrame, column: str, slices: int, name: str) -> DataFrame:
    """Adds the number of a row's slice, which grows with the column (null: 0). A row is held against coarse edges, then against those between two."""
    w, e, x = _width(slices), F.col("__edges"), F.col(column)
    at_most = lambda some: F.coalesce(F.size(F.filter(some, lambda v: v <= x)), F.lit(0))
    coarse = F.transform(F.sequence(F.lit(1), F.lit(w - 1)), lambda k: F.get(e, k * w - 1))
    both = df.crossJoin(F.broadcast(edges)).withColumn("__coarse", F.when(e.isNotNull() & x.isNotNull(), at_most(coarse)).otherwise(0))
    fine = F.when(e.isNotNull() & x.isNotNull(), at_most(F.slice(e, F.col("__coarse") * w + 1, F.lit(w - 1)))).otherwise(0)
    return both.withColumn(name, F.col("__coarse") * w + fine).drop("__edges", "__coarse")


def exact_quantile(df: DataFrame, by: list[str], value: str, q: float, name: str = "quantile", slices: int | None = None) -> DataFrame:
    """by and the exact quantile of each group's values, between neighbours in proportion; groups without a value are left out.

    Counts of slices say where the two neighbours lie, and only the rows of those slices are sorted. df is read three
    times: write it first where it is dear to compute.
    """
    some = df.select(*by, F.col(value).cast("double").alias("__v")).where(F.col("__v").isNotNull())
    n = max(2, slice_count(some, "__v", slices))
    laid = with_slice(some, edges_of(some, "__v", n), "__v", n, "__slice").select(F.struct(*by, "__slice").alias("__k"), "__v")
    group = [F.col("__k")[c] for c in by]
    whole = Window.partitionBy(*group)
    before = F.coalesce(F.sum("__n").over(whole.orderBy(F.col("__k")["__slice"]).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    counted = laid.groupBy("__k").agg(F.count("*").alias("__n")).select("__k", "__n", before.alias("__before"), (F.lit(float(q)) * (F.sum("__n").over(whole) - 1)).alias("__at"))
    low, high = F.floor("__at"), F.ceil("__at")
    holds = lambda at: (F.col("__before") <= at) & (at < F.col("__before") + F.col("__n"))
    needed = counted.where(holds(low) | holds(high)).select("__k", "__before", "__at")
    place = F.row_number().over(Window.partitionBy("__k").orderBy("__v")) - 1 + F.col("__before")
    found = laid.join(needed, "__k").withColumn("__place", place).where((F.col("__place") == low) | (F.col("__place") == high))
    a, b = F.min("__v"), F.max("__v")
    return found.groupBy(*[g.alias(c) for g, c in zip(group, by, strict=True)]).agg((a + (b - a) * F.max(F.col("__at") - low)).alias(name))
