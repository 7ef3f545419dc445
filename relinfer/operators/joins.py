"""Joins around inference."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.slicing import edges_of, slice_count, with_slice
from ..plans.spec import ModelSpec


def asof(left: DataFrame, right: DataFrame, key: list[str], ts: str, columns: list[str], slices: int | None = None) -> DataFrame:
    """Each left row with columns of the latest right row of its key at or before its time; without a key or a time it has none.

    One sort of both sides, no range join. Time is cut into slices, so that a key with a large share of all rows is dealt to many
    tasks; what a slice begins with comes from the last right row of each slice before. slices: default as many as shuffles have
    partitions; 1 sorts whole keys. Of right rows with one time that whose columns order last counts.
    """
    names = [c for c in left.columns if c not in (*key, ts)]
    there = F.col(ts).isNotNull()
    for c in key:
        there = there & F.col(c).isNotNull()
    a = left.select(*key, ts, F.lit(1).alias("__side"), *names)
    b = right.where(there).select(*key, ts, F.lit(0).alias("__side"), *[F.lit(None).cast(left.schema[c].dataType).alias(c) for c in names], F.struct(*columns).alias("__r"))
    both = a.withColumn("__r", F.lit(None).cast(b.schema["__r"].dataType)).unionByName(b)
    n = slice_count(both, ts, slices)
    if n == 1:
        both = both.withColumn("__slice", F.lit(0))
    else:
        both = with_slice(both, edges_of(both, ts, n), ts, n, "__slice")
    laid = both.withColumn("__k", F.struct(*key, "__slice"))
    w = Window.partitionBy("__k").orderBy(ts, "__side", "__r").rowsBetween(Window.unboundedPreceding, 0)
    out = laid.withColumn("__r", F.last("__r", ignorenulls=True).over(w))
    if n > 1:
        ends = laid.groupBy("__k").agg(F.max(F.when(F.col("__side") == 0, F.struct(ts, "__r"))).alias("__end"))
        earlier = Window.partitionBy(*[F.col("__k")[c] for c in key]).orderBy(F.col("__k")["__slice"]).rowsBetween(Window.unboundedPreceding, -1)
        carried = ends.select("__k", F.last("__end", ignorenulls=True).over(earlier)["__r"].alias("__before"))
        out = out.where("__side = 1").join(carried, "__k", "left").withColumn("__r", F.coalesce("__r", "__before"))
    found = F.when(there, F.col("__r"))
    return out.where("__side = 1").select(*key, ts, *names, *[found[c].alias(c) for c in columns])


def new_rows(df: DataFrame, scored: DataFrame, ids: list[str]) -> DataFrame:
    """Rows not scored yet."""
    return df.join(scored.select(*ids).distinct(), ids, "left_anti")


def scored_rows(df: DataFrame, scored: DataFrame, ids: list[str]) -> DataFrame:
    return df.join(scored.select(*ids).distinct(), ids, "left_semi")


def layer_of(nodes: DataFrame, spec: ModelSpec, column: str = "node") -> DataFrame:
    """Adds the sublayer of each node through a range join with the sublayers' intervals (a few rows)."""
    bounds = nodes.sparkSession.createDataFrame([(k, s.role, s.lo, s.hi) for k, s in enumerate(spec.sublayers())], "layer int, role string, lo int, hi int")
    return nodes.join(F.broadcast(bounds), F.col(column).between(F.col("lo"), F.col("hi"))).drop("lo", "hi")
