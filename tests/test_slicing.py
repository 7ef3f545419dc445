"""Operators that cut keys into slices, held against plain computations: one key holds most rows, with ties, nulls and empty sides."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from relinfer.functions.features import series_by_window
from relinfer.functions.slicing import edges_of, exact_quantile, with_slice
from relinfer.operators.joins import asof


def rows(seed, n):
    r = random.Random(seed)
    return [(k, r.choice([1, 1, 1, 1, 2, None]), r.choice([None, *range(40)]), r.choice([None, round(r.random(), 6)])) for k in range(n)]


@pytest.mark.parametrize("slices", [1, 7, 30])
def test_asof(spark, slices):
    left, right = rows(1, 300), rows(2, 120)
    a = spark.createDataFrame(left, "id int, k int, t int, x double")
    b = spark.createDataFrame(right, "rid int, k int, t int, v double")
    got = {r["id"]: (r["rid"], r["v"]) for r in asof(a, b, ["k"], "t", ["rid", "v"], slices).collect()}
    assert len(got) == 300
    for n, k, t, _ in left:
        some = [(u, rid, v) for rid, j, u, v in right if None not in (k, t, j, u) and j == k and u <= t]
        assert got[n] == (max(some)[1:] if some else (None, None))
    assert asof(a, b.limit(0), ["k"], "t", ["v"], slices).where("v IS NULL").count() == 300
    assert asof(a.limit(0), b, ["k"], "t", ["v"], slices).count() == 0


@pytest.mark.parametrize("steps", [1, 2, 4])
def test_series(spark, steps):
    df = spark.createDataFrame(rows(3, 400), "id int, k int, t int, x double")
    for incomplete in ("drop", "null"):
        for key in (["k"], []):
            plain, *sliced = (sorted(map(repr, series_by_window(df, key, ["t", "id"], "x", steps, incomplete=incomplete, slices=n).collect())) for n in (1, 30))
            assert plain and all(s == plain for s in sliced)
    assert series_by_window(df.limit(0), ["k"], ["t", "id"], "x", steps).count() == 0


def test_a_hot_key_is_dealt_to_slices(spark):
    df = spark.range(10000).select(F.lit(1).alias("k"), (F.col("id") * F.col("id")).alias("t"))
    sizes = [r["count"] for r in with_slice(df, edges_of(df, "t", 16), "t", 16, "s").groupBy("s").count().collect()]
    assert len(sizes) == 16 and max(sizes) <= 10000 / 16 * 1.2  # percentiles are off by a tenth of a slice at either end


@pytest.mark.parametrize("q", [0.0, 0.25, 0.5, 0.99, 1.0])
def test_quantile(spark, q):
    data = [(k, x) for _, k, _, x in rows(4, 500)]
    df = spark.createDataFrame(data, "k int, x double")
    got = {r["k"]: r["quantile"] for r in exact_quantile(df, ["k"], "x", q, slices=9).collect()}
    want = {k: np.quantile([x for j, x in data if j == k and x is not None], q) for k in {j for j, _ in data}}
    assert got == pytest.approx(want)
    assert exact_quantile(df.limit(0), ["k"], "x", q).count() == 0
    assert exact_quantile(df.select("x"), [], "x", q).first()["quantile"] == pytest.approx(np.quantile([x for _, x in data if x is not None], q))
