"""Contiguous runs of tokens, and how many documents hold each."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def runs(min_len: int, max_len: int) -> Column:
    """array<struct<pos, len, phrase>> of a document, built inside the row so that the tokens are not copied once a run."""
    return F.expr(
        f"flatten(transform(sequence(1, size(tokens)), i -> transform(filter(sequence({min_len}, {max_len}), l -> i + l - 1 <= size(tokens)),"
        " l -> named_struct('pos', i, 'len', l, 'phrase', array_join(slice(tokens, i, l), ' ')))))"
    )


def expand(corpus: DataFrame, min_len: int = 1, max_len: int = 6) -> DataFrame:
    """(doc_id, pos, len, phrase), one row for each run in each place."""
    return corpus.select("doc_id", F.inline(runs(min_len, max_len)))


def distinct_in_doc(corpus: DataFrame, min_len: int = 1, max_len: int = 6) -> DataFrame:
    """(doc_id, len, phrase), once a document; repeats go inside the row, before any shuffle."""
    once = F.array_distinct(F.transform(runs(min_len, max_len), lambda r: r["phrase"]))  # strings hash; structs would be compared pair by pair
    return corpus.select("doc_id", F.explode(once).alias("phrase")).select("doc_id", run_length().cast("int").alias("len"), "phrase")


def run_length(phrase: str = "phrase") -> Column:
    return F.length(phrase) - F.length(F.replace(F.col(phrase), F.lit(" "), F.lit(""))) + 1


def support(grams: DataFrame, name: str = "sup") -> DataFrame:
    """(phrase, len, support) of rows that are distinct in each document."""
    return grams.groupBy("phrase", "len").agg(F.count("*").alias(name))


def windows(corpus: DataFrame, max_len: int = 6) -> DataFrame:
    """(doc_id, pos, window): the run of at most max_len tokens that starts at each place."""
    return corpus.select("doc_id", F.posexplode(F.expr(f"transform(sequence(1, size(tokens)), i -> array_join(slice(tokens, i, {max_len}), ' '))"))).select("doc_id", (F.col("pos") + 1).alias("pos"), F.col("col").alias("window"))
