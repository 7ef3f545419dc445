"""Feature encodings, time series and scalar features, all as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .slicing import edges_of, slice_count, with_slice


def select_features(df: DataFrame, cols: dict[str, str], keep: list[str] = ()) -> DataFrame:
    """keep and renamed features: {new name: column}."""
    return df.select(*keep, *[F.col(c).alias(n) for n, c in cols.items()])


def minmax_fit(df: DataFrame, cols: list[str]) -> DataFrame:
    """One row with the least and greatest value of each column."""
    return df.agg(*[f(c).alias(f"{c}_{n}") for c in cols for n, f in (("lo", F.min), ("hi", F.max))])


def minmax_apply(df: DataFrame, fitted: DataFrame, cols: list[str], suffix: str = "") -> DataFrame:
    """Columns scaled to 0..1 (0 where all values are equal). fitted is one row."""
    scaled = {f"{c}{suffix}": F.when(F.col(f"{c}_hi") > F.col(f"{c}_lo"), (F.col(c) - F.col(f"{c}_lo")) / (F.col(f"{c}_hi") - F.col(f"{c}_lo"))).otherwise(F.when(F.col(c).isNotNull(), 0.0)) for c in cols}
    return df.crossJoin(F.broadcast(fitted)).withColumns(scaled).drop(*fitted.columns)


def onehot_fit(df: DataFrame, col: str) -> list:
    """Values of a categorical column, in order. A category is a column of the model, so there are few."""
    return [r[0] for r in df.select(col).where(F.col(col).isNotNull()).distinct().orderBy(col).collect()]


def onehot_apply(df: DataFrame, col: str, values: list, prefix: str | None = None) -> DataFrame:
    return df.select("*", *[F.when(F.col(col) == v, 1.0).otherwise(0.0).alias(f"{prefix or col}_{k}") for k, v in enumerate(values)])


def series_by_window(
    df: DataFrame, key: list[str], order: list[str], value: str, steps: int, names: list[str] | None = None, incomplete: str = "drop", slices: int | None = None
) -> DataFrame:
    """Adds `steps` columns: the values of the steps - 1 predecessors, oldest first, and the row's own. Rows with too few predecessors are
    dropped, or kept with nulls.

    The first column of the order is cut into slices, so that a key with a large share of all rows is dealt to many tasks; a slice's
    first rows find their predecessors among the last steps - 1 rows of slices before. slices: default as many as shuffles have
    partitions; 1 sorts whole keys.
    """
    names = names or [f"{value}_{k}" for k in range(steps)]
    n = slice_count(df, order[0], slices) if steps > 1 else 1
    if n == 1:
        laid = df.withColumn("__k", F.struct(*key) if key else F.lit(0))
    else:
        laid = with_slice(df, edges_of(df, order[0], n), order[0], n, "__slice").withColumn("__k", F.struct(*key, "__slice")).drop("__slice")
    w = Window.partitionBy("__k").orderBy(*order)
    lags = [F.lag(value, steps - 1 - k).over(w) if k < steps - 1 else F.col(value) for k in range(steps)]
    out = laid.select("*", *[x.alias(c) for x, c in zip(lags, names, strict=True)], F.row_number().over(w).alias("__n"))
    if n > 1:
        last = laid.select("__k", F.struct(*[F.col(c).alias(f"o{k}") for k, c in enumerate(order)], F.col(value).alias("v")).alias("__row"))
        last = last.withColumn("__back", F.row_number().over(Window.partitionBy("__k").orderBy(F.desc("__row")))).where(F.col("__back") < steps)
        ends = last.groupBy("__k").agg(F.transform(F.sort_array(F.collect_list("__row")), lambda r: r["v"]).alias("__end"))
        earlier = Window.partitionBy(*[F.col("__k")[c] for c in key]).orderBy(F.col("__k")["__slice"]).rowsBetween(1 - steps, -1)
        carried = ends.select("__k", F.flatten(F.collect_list("__end").over(earlier)).alias("__before"))
        out = out.join(carried, "__k")
        back = [(c, steps - 1 - k) for k, c in enumerate(names[:-1])]
        out = out.withColumns({c: F.when(F.col("__n") > j, F.col(c)).otherwise(F.try_element_at("__before", F.col("__n") - 1 - j)) for c, j in back})
        out = out.withColumn("__n", F.col("__n") + F.size("__before")).drop("__before")
    return (out.where(F.col("__n") >= steps) if incomplete == "drop" else out).drop("__n", "__k")


def series_by_join(df: DataFrame, key: list[str], seq: str, value: str, steps: int, names: list[str] | None = None) -> DataFrame:
    """The same through steps - 1 equi-joins on key and a dense sequence number."""
    names = names or [f"{value}_{k}" for k in range(steps)]
    out = df.withColumn(names[-1], F.col(value))
    for back in range(1, steps):
        earlier = df.select(*[F.col(c).alias(f"__{c}") for c in key], (F.col(seq) + back).alias("__seq"), F.col(value).alias(names[steps - 1 - back]))
        on = F.col(seq) == F.col("__seq")
        for c in key:
            on = on & (F.col(c) == F.col(f"__{c}"))
        out = out.join(earlier, on).drop("__seq", *[f"__{c}" for c in key])
    return out.select(*df.columns, *names)


def series_within(df: DataFrame, key: str, ts: str, span: str, value: str) -> DataFrame:
    """For each row the sum and count of the key's values in the span of time up to it (an interval join on ranges)."""
    w = Window.partitionBy(key).orderBy(F.col(ts).cast("timestamp").cast("long")).rangeBetween(-int(span), 0)
    return df.select("*", F.count("*").over(w).alias("n_in_span"), F.sum(value).over(w).alias("sum_in_span"))


def text_features(df: DataFrame, col: str = "text") -> DataFrame:
    """n_chars_, n_words, n_digits and digit_ratio of a text."""
    n = F.length(col)
    digits = n - F.length(F.regexp_replace(col, "[0-9]", ""))
    words = F.size(F.filter(F.split(F.col(col), " "), lambda w: w != ""))
    return df.select("*", words.alias("n_words"), digits.alias("n_digits"), F.when(n > 0, F.round(digits / n, 6)).otherwise(0.0).alias("digit_ratio"))


def date_features(df: DataFrame, col: str) -> DataFrame:
    return df.select("*", F.month(col).alias("month"), F.dayofweek(col).alias("day_of_week"), F.hour(col).alias("hour"))


def json_feature(col: str, path: str) -> Column:
    return F.get_json_object(col, path).cast("double")


def array_inputs(df: DataFrame, col: str, n: int, prefix: str = "v") -> DataFrame:
    return df.select("*", *[F.element_at(col, k + 1).cast("double").alias(f"{prefix}{k}") for k in range(n)])


def smooth(df: DataFrame, key: list[str], order: list[str], k: int, column: str = "prediction") -> DataFrame:
    """Moving average over a row and its k predecessors."""
    w = Window.partitionBy(*key).orderBy(*order).rowsBetween(-k, 0)
    return df.select("*", F.avg(column).over(w).alias(f"{column}_avg"))


def rank_predictions(df: DataFrame, by: list[str], order: list[Column], tiles: int = 4) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    return df.select("*", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense_rank"), F.ntile(tiles).over(w).alias("tile"))


def topk(df: DataFrame, k: int, by: list[str], order: list[Column]) -> DataFrame:
    """The first k rows of each group."""
    w = Window.partitionBy(*by).orderBy(*order)
    return df.select("*", F.row_number().over(w).alias("place")).where(F.col("place") <= k)
