"""Fact tables: reading, generating, replicating, numbering and laying out."""

from __future__ import annotations

import tempfile
import uuid

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sin_series(spark: SparkSession, n: int, step: float = 0.1) -> DataFrame:
    """(seq, value) of a sine sampled every `step`."""
    return spark.range(n).select(F.col("id").alias("seq"), F.sin(F.col("id") * F.lit(step)).alias("value"))


def replicate(df: DataFrame, k: int, id_col: str) -> DataFrame:
    """Every row k times, under new ids id * k + r. The second side has k rows, whatever the data."""
    r = F.broadcast(df.sparkSession.range(k).withColumnRenamed("id", "__r"))
    return df.crossJoin(r).withColumn(id_col, F.col(id_col) * k + F.col("__r")).drop("__r")


def with_row_id(df: DataFrame, name: str = "rid", mode: str = "offset", order: list[str] | None = None) -> DataFrame:
    """Adds ids 0, 1, ... `window` numbers rows in the order of columns through one task (tests and small tables only). `offset` ranges rows
    by the order instead, numbers each partition, and adds the partitions' sizes before: no task sees more than its share, and
    with a total order the ids are the same."""
    order = order or df.columns
    if mode == "window":
        return df.withColumn(name, (F.row_number().over(Window.orderBy(*order)) - 1).cast("long"))
    if mode != "offset":
        raise ValueError(f"unknown mode {mode!r}")
    ranged = df.repartitionByRange(*order).sortWithinPartitions(*order)
    part = F.shiftright(F.monotonically_increasing_id(), 33)
    inside = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
    # kept, so that counting and joining see one and the same ranging
    laid = ranged.select("*", part.alias("__part"), inside.alias("__at")).persist(StorageLevel.DISK_ONLY)
    sizes = laid.groupBy("__part").agg(F.count("*").alias("__n"))
    before = sizes.select("__part", F.coalesce(F.sum("__n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    # one row a partition
    return laid.join(F.broadcast(before), "__part").select(*df.columns, (F.col("__at") + F.col("__before")).alias(name))


def write_bucketed(df: DataFrame, table: str, buckets: int, ids: list[str]) -> DataFrame:
    """A table bucketed and sorted by ids: the one shuffle happens here, and none in any later relational inference or join on ids."""
    df.repartition(buckets, *ids).write.mode("overwrite").bucketBy(buckets, *ids).sortBy(*ids).saveAsTable(table)
    return df.sparkSession.table(table)


def save(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").parquet(path)


def discard(df: DataFrame) -> None:
    """Computes every row and keeps none."""
    df.write.format("noop").mode("overwrite").save()


def load_bytes(spark: SparkSession, path: str) -> DataFrame:
    """(path, content) of model files."""
    return spark.read.format("binaryFile").load(path).select("path", "content")


def from_rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def shared_folder(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir, which the driver and all executors see; a temporary one where all run in one process."""
    at = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not at:
        if spark.sparkContext.master.partition("[")[0] != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        at = getattr(spark.sparkContext, "_relinfer_shared", None) or f"file://{tempfile.mkdtemp(prefix='relinfer-')}"
        spark.sparkContext._relinfer_shared = at
    return at.rstrip("/")


def written(df: DataFrame, name: str) -> DataFrame:
    """df as a table in the shared folder: what follows reads it instead of computing it again, and no executor's loss undoes it."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
