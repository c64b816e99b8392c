"""Corpora: (doc_id, tokens) from tables, dictionaries of items, profiles."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .plans.storage import stored

#: Fixed value: a token is a run of letters and digits.
TOKEN = r"[\p{L}\p{N}]+"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokens_of(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(TOKEN), F.lit(0))


def tokenize(df: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, tokens); documents without tokens are left out (they still count in sizes of D and D')."""
    return df.select(F.col(doc_id).cast("long").alias("doc_id"), tokens_of(F.col(text)).alias("tokens")).where(F.size("tokens") > 0)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokenize(read(spark, sf_dir, "documents"))


def texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same documents before they are tokenized."""
    return read(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text")


def benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokenize(read(spark, sf_dir, "benchmark"), "item_id")


def titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page titles, the stand-in for a corpus of short documents."""
    pages = read(spark, sf_dir, "pages")
    return tokenize(pages.select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title")), "page_id", "title")


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document for each conversation turn."""
    t = read(spark, sf_dir, "conversations")
    return tokenize(t.select((F.col("conv_id") * 10000 + F.col("turn")).alias("doc_id"), "text"))


def event_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document for each user: event types in order of time. A user's events are bounded by the user, not by the data."""
    e = read(spark, sf_dir, "events").groupBy(F.col("user_id").alias("doc_id")).agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("e"))
    return e.select("doc_id", F.transform("e", lambda x: x["event_type"]).alias("tokens"))


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokenize(read(spark, sf_dir, "part"), "p_partkey", "p_name")


def dense_ids(df: DataFrame, order: list[str], name: str, made: list[DataFrame] | None = None) -> DataFrame:
    """Number the rows 0, 1, ... by `order` without putting them into one partition: ranges are sorted apart, and each
    range's offset comes from a table of one row a range. The ranges are written once, with the place of each row in its
    range, and both sides read that table: a range that is worked out twice need not be cut alike. made: gets that table, which can be
    dropped once the numbered rows are stored."""
    ranged = df.repartitionByRange(*order).sortWithinPartitions(*order)
    ranged = stored(ranged.withColumn("_part", F.spark_partition_id()).withColumn("_row", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))), "ranged")
    if made is not None:
        made.append(ranged)
    sizes = ranged.groupBy("_part").count()
    offsets = sizes.select("_part", (F.sum("count").over(Window.orderBy("_part")) - F.col("count")).alias("_offset"))
    return ranged.join(F.broadcast(offsets), "_part").withColumn(name, F.col("_row") + F.col("_offset")).drop("_part", "_row", "_offset")


def build_items(phrases: DataFrame, made: list[DataFrame] | None = None) -> DataFrame:
    """(item, token, df, mds) from a phrase dictionary with mds; ids ascend with min-des-sup, so every document lists its
    items in one common order."""
    single = phrases.where("len = 1").select(F.col("phrase").alias("token"), F.col("sup_global").alias("df"), "mds")
    return dense_ids(single.withColumn("_m", F.coalesce("mds", F.lit(2**62))), ["_m", "token"], "item", made).select("item", "token", "df", "mds")


def profile(corpus: DataFrame) -> DataFrame:
    """n_docs, n_words, max_len, avg_len, avg_words of a corpus. Words are counted by a two-step aggregation, not in one task."""
    sizes = corpus.agg(F.count("*").alias("n_docs"), F.max(F.size("tokens")).cast("int").alias("max_len"), F.avg(F.size("tokens")).alias("avg_len"), F.avg(F.size(F.array_distinct("tokens"))).alias("avg_words"))
    words = corpus.select(F.explode("tokens").alias("w")).distinct().agg(F.count("*").alias("n_words"))
    return sizes.crossJoin(F.broadcast(words)).select("n_docs", "n_words", "max_len", "avg_len", "avg_words")
