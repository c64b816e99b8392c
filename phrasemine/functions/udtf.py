"""Table functions and other functions for SQL users."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType

from ..indexes.shared import read_back, unpacked


class PhraseWindows:
    """phrase_windows(tokens, n): the run of at most n tokens from each place."""

    def eval(self, tokens: list[str], n: int) -> Iterator[tuple[int, str]]:
        for k in range(len(tokens or ())):
            yield k + 1, " ".join(tokens[k : k + n])


class PhrasePrefixes:
    """phrase_prefixes(phrase): every prefix of a phrase, by whole items."""

    def eval(self, phrase: str) -> Iterator[tuple[int, str]]:
        items = (phrase or "").split(" ")
        for n in range(1, len(items) + 1):
            yield n, " ".join(items[:n])


class DecodeIndex:
    """decode_index(packed, kind): the phrases of a packed forest or graph, as item numbers."""

    def eval(self, packed: bytes, kind: str) -> Iterator[tuple[int, list[int]]]:
        for items in sorted(read_back(unpacked(kind, packed))):
            yield len(items), [i - 1 for i in items]


class TopkPhrases:
    """topk_phrases(k, TABLE(grp, phrase, sup_local, sup_global) PARTITION BY grp): the k best of each group. No more than k rows
    of a group are held."""

    def __init__(self) -> None:
        self.best: list[tuple] = []

    def eval(self, k: int, row: Row) -> None:
        self.best.append((-row["sup_local"] / row["sup_global"], -row["sup_local"], row["phrase"], row["grp"]))
        if len(self.best) >= 4 * k + 64:
            self.best = sorted(self.best)[:k]
        self.k = k

    def terminate(self) -> Iterator[tuple[str, int, str, float]]:
        for n, (conf, _, phrase, grp) in enumerate(sorted(self.best)[: self.k] if self.best else ()):
            yield grp, n + 1, phrase, -conf


@F.pandas_udf(LongType())
def stored_items(packed: pd.Series) -> pd.Series:
    """Items that a packed prefix-maximal list stores."""
    return packed.map(lambda b: (len(b) - 1) // (8 if b[0] else 4))


@F.pandas_udf(StringType())
def merged_top(phrase: pd.Series, support: pd.Series) -> str:
    """The five with most support, ties to the smaller phrase: a grouped aggregate over partial answers."""
    return ",".join(p for _, p in sorted(zip(-support, phrase, strict=True))[:5])


def register(spark: SparkSession) -> None:
    spark.udtf.register("phrase_windows", F.udtf(PhraseWindows, returnType="pos int, run string"))
    spark.udtf.register("phrase_prefixes", F.udtf(PhrasePrefixes, returnType="len int, prefix string"))
    spark.udtf.register("decode_index", F.udtf(DecodeIndex, returnType="len int, items array<bigint>"))
    spark.udtf.register("topk_phrases", F.udtf(TopkPhrases, returnType="grp string, rank int, phrase string, conf double"))
    spark.udf.register("stored_items", stored_items)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION phrase_conf(l BIGINT, g BIGINT) RETURNS DOUBLE RETURN CASE WHEN g > 0 THEN l / g END")
