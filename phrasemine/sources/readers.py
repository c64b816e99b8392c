"""Corpora from files, index tables out and in, answers out."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

_SCHEMAS = {
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "labels": "doc_id bigint, quality int, toxic int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}


def schema_of(name: str) -> StructType:
    return StructType.fromDDL(_SCHEMAS[name])


def corpus_files(spark: SparkSession, path: str, kind: str) -> DataFrame:
    """(doc_id, text) from text (one document a line), csv, json lines or orc; a text file's ids are hashes of place and line."""
    if kind == "text":
        return spark.read.text(path).select(F.xxhash64(F.col("_metadata.file_path"), "value").alias("doc_id"), F.col("value").alias("text"))
    reader = spark.read.schema("doc_id bigint, text string")
    return {"csv": lambda: reader.option("header", "true").option("multiLine", "true").option("escape", '"').csv(path), "json": lambda: reader.json(path), "orc": lambda: reader.orc(path)}[kind]()


def page_parts(pages: DataFrame) -> DataFrame:
    """page_id, host, title and body text without tags."""
    body = F.regexp_replace(F.regexp_replace("html", "(?is)<(script|style)[^>]*>.*?</\\1>", " "), "<[^>]+>", " ")
    return pages.select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.trim(F.regexp_replace(body, "\\s+", " ")).alias("body"))


def save_index(index: DataFrame, path: str, params: dict, bands: str | None = None) -> None:
    """Write an index with a manifest of its parameters; by bands of a support column when large subsets are common, so that an
    early stop leaves whole folders unread."""
    if bands:
        index = index.withColumn("band", F.floor(F.log2(F.greatest(F.col(bands), F.lit(1)))).cast("int"))
        # ranges, not hashes: a band with most of the rows is written by many tasks
        index.repartitionByRange("band", bands, F.rand(7)).sortWithinPartitions("band", bands).write.partitionBy("band").parquet(f"{path}/data")
    else:
        index.write.parquet(f"{path}/data")
    index.sparkSession.createDataFrame([(json.dumps(params, sort_keys=True),)], "params string").coalesce(1).write.json(f"{path}/manifest")


def load_index(spark: SparkSession, path: str) -> tuple[DataFrame, dict]:
    return spark.read.parquet(f"{path}/data"), json.loads(spark.read.schema("params string").json(f"{path}/manifest").first()["params"])


def save_buckets(index: DataFrame, table: str, key: str, buckets: int) -> None:
    """As a table bucketed and sorted by a key, so that joins on it need no exchange."""
    index.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def save_answers(answers: DataFrame, path: str, kind: str = "parquet") -> None:
    answers.coalesce(1).write.format(kind).save(path)  # at most k rows
