"""The ad-hoc subset D': a table of distinct doc_id."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def by_predicate(table: DataFrame, where: Column | str, doc_id: str = "doc_id") -> DataFrame:
    return table.where(where).select(F.col(doc_id).cast("long").alias("doc_id")).distinct()


def by_ids(ids: DataFrame, doc_id: str = "doc_id") -> DataFrame:
    return ids.select(F.col(doc_id).cast("long").alias("doc_id")).distinct()


def with_phrase(phrase: str) -> Column:
    """Whether the tokens hold the phrase as a contiguous run; never a part of a token."""
    return F.contains(F.concat(F.lit(" "), F.array_join("tokens", " "), F.lit(" ")), F.lit(f" {phrase} "))


def by_phrase(corpus: DataFrame, phrase: str) -> DataFrame:
    return corpus.where(with_phrase(phrase)).select("doc_id").distinct()


def by_terms(corpus: DataFrame, terms: list[str], every: bool = True) -> DataFrame:
    wanted = F.array(*map(F.lit, terms))
    hit = F.size(F.array_except(wanted, "tokens")) == 0 if every else F.arrays_overlap("tokens", wanted)
    return corpus.where(hit).select("doc_id").distinct()


def first_n(subset: DataFrame, n: int) -> DataFrame:
    """The n smallest ids (the size of D' is the parameter of an experiment)."""
    return subset.orderBy("doc_id").limit(n)
