"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, embedding_duplicates, language, licences, mixing, near_duplicates, revisits, substring_index, substring_trees, tokens
from .shared import table_path


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_substring_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_index.digest(table(spark, sf_dir, "documents"))


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates.groups(table(spark, sf_dir, "documents"))


def op4_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(table(spark, sf_dir, "documents"))


def op5_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    # a page that carries a notice speaks for the directory it is in
    return licences.scan(licences.of_pages(table(spark, sf_dir, "pages")), declares=F.lit(True)).withColumnRenamed("file_id", "page_id")


def op6_substring_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_trees.digest(table(spark, sf_dir, "documents"))


def op7_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from relinfer import _tokenizer_assets

    path = table_path(spark, "token-files")
    tokens.write(table(spark, sf_dir, "documents"), str(_tokenizer_assets.path("word_bpe_49k.json")), path)
    return tokens.read(spark, path)


def op8_embedding_graphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_duplicates.duplicates(table(spark, sf_dir, "embeddings"))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken")


def op10_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = revisits.resolve(revisits.captures(table(spark, sf_dir, "pages")))
    none = F.lit(-1).cast("long")
    return out.withColumns({"headers": F.coalesce(revisits.headers_text(F.col("headers")), F.lit("")), "source_id": F.coalesce("source_id", none), "n_bytes": F.coalesce("n_bytes", none), "digest": F.coalesce("digest", F.lit(""))})


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_decontaminate": op1_decontaminate,
        "op2_substring_index": op2_substring_index,
        "op3_near_duplicates": op3_near_duplicates,
        "op4_language": op4_language,
        "op5_licences": op5_licences,
        "op6_substring_trees": op6_substring_trees,
        "op7_token_files": op7_token_files,
        "op8_embedding_graphs": op8_embedding_graphs,
        "op9_mixing": op9_mixing,
        "op10_revisits": op10_revisits,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_decontaminate": decontaminate.SQL, "op9_mixing": mixing.SQL, "op10_revisits": revisits.SQL}
