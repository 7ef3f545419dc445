"""Scoring of streams. Narrow variants run in append mode; the relational one runs batch by batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StreamingQuery

from ..operators.api import infer
from ..plans.models import Model

#: The narrow variants.
NARROW = ("native", "runtime", "expr", "udf")


def stream_events(spark: SparkSession, path: str, schema: T.StructType, files_per_trigger: int | None = None) -> DataFrame:
    """A stream of Parquet files with event time `ts`. Types without a zone are taken as UTC of the session."""
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def stream_rate(spark: SparkSession, rows_per_second: int, partitions: int | None = None) -> DataFrame:
    """A stream of (ts, value) at a steady rate, for tests of load: value counts from 0."""
    reader = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second)
    if partitions:
        reader = reader.option("numPartitions", partitions)
    return reader.load().withColumnRenamed("timestamp", "ts")


def late_rows(query: StreamingQuery) -> int:
    """Rows that came later than the watermark and were dropped, over the query's recent progress. Where a state operator follows a
    partial aggregation, rows of one window and task count once."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def stream_infer(sdf: DataFrame, model: Model, inputs: list[str], variant: str = "native", **options) -> DataFrame:
    if variant not in NARROW:
        raise ValueError(f"{variant!r} needs whole batches: use stream_relational")
    return infer(sdf, model, inputs, variant=variant, **options)


def windowed(sdf: DataFrame, size: str | None = None, slide: str | None = None, session: str | None = None, watermark: str = "1 hour", keys: list[str] = (), value: str = "prediction", dedup: str | None = None) -> DataFrame:
    """Count and sum of predictions in windows of event time: tumbling (size), sliding (size, slide) or by session. Rows later than the
    watermark are dropped; dedup: a column whose repetitions within the watermark are dropped."""
    out = sdf.withWatermark("ts", watermark) if sdf.isStreaming else sdf
    if dedup:
        out = out.dropDuplicatesWithinWatermark([dedup]) if sdf.isStreaming else out.dropDuplicates([dedup])
    w = F.session_window("ts", session) if session else F.window("ts", size, slide) if slide else F.window("ts", size)
    agg = out.groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n"), F.sum(value).alias("total"))
    return agg.select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), *keys, "n", "total")


def stream_series(sdf: DataFrame, key: str, order: str, event: str, value: str, steps: int) -> DataFrame:
    """The last `steps` values of each key at each event, kept as state between batches: key, event, v0 (oldest) to v<steps-1>.

    Within a batch events are taken in the order of `order` and `event`; events that arrive in a later batch than their successors
    count as newer. State is steps - 1 numbers a key.
    """
    names = [f"v{k}" for k in range(steps)]
    out = T.StructType([sdf.schema[key], sdf.schema[event], *(T.StructField(n, T.DoubleType()) for n in names)])
    state = T.StructType([T.StructField("last", T.ArrayType(T.DoubleType()))])

    def update(k: tuple, batches: Iterator[pd.DataFrame], held: Any) -> Iterator[pd.DataFrame]:
        last = list(held.get[0]) if held.exists else []
        got = pd.concat(list(batches)).sort_values([order, event])
        rows = []
        for e, v in zip(got[event], got[value], strict=True):
            last.append(float(v))
            if len(last) >= steps:
                last = last[-steps:]
                rows.append((k[0], e, *last))
        held.update((last[-(steps - 1) :] if steps > 1 else [],))
        yield pd.DataFrame(rows, columns=[key, event, *names])

    return sdf.groupBy(key).applyInPandasWithState(update, out, state, "append", "NoTimeout")


def stream_relational(sdf: DataFrame, model: Model | Callable[[], Model], inputs: list[str], ids: list[str], sink: Callable[[DataFrame, int], None], **options):
    """A writer that scores each batch by the relational variant. model may be a function, asked at each batch: a new version is taken up
    without a restart."""

    def each(batch: DataFrame, epoch: int) -> None:
        m = model() if callable(model) else model
        sink(infer(batch, m, inputs, variant="relational", ids=ids, **options), epoch)

    return sdf.writeStream.foreachBatch(each)


def drain(sdf: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over what is there into a memory table (tests and small results)."""
    w = sdf.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    q = (w.option("checkpointLocation", checkpoint) if checkpoint else w).start()
    q.awaitTermination()
    return sdf.sparkSession.table(name)


def drain_to(sdf: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there into Parquet files under a folder that all executors see, with its checkpoint beside them.

    append: the file sink, each row once. complete: each batch's whole result takes the place of the one before.
    """
    spark, out = sdf.sparkSession, f"{folder}/rows"
    w = sdf.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{folder}/checkpoint")
    if mode == "append":
        w = w.format("parquet").option("path", out)
    else:
        w = w.foreachBatch(lambda batch, epoch: batch.write.mode("overwrite").parquet(out))
    w.start().awaitTermination()
    return spark.read.schema(sdf.schema).parquet(out)
