"""Ranking, and the threshold that early stops and cuts compare with."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..params import MineParams

ORDER = ("conf desc", "sup_local desc", "phrase")


@dataclass
class RunStats:
    """Work counters of one query: logical bytes of index entries read, and what explains them."""

    bytes_read: int = 0
    items: int = 0
    grown: int = 0
    pruned: int = 0
    bands: int = 0
    levels: int = 0
    path: str = ""
    notes: list[str] = field(default_factory=list)


def scored(counts: DataFrame, p: MineParams) -> DataFrame:
    """Adds the confidence; keeps what may be an answer. counts: (phrase, len, sup_local, sup_global)."""
    rows = counts.where((F.col("sup_local") >= p.min_sup_local) & F.col("len").between(p.min_len, p.max_len))
    return rows.select("phrase", F.col("len").cast("int").alias("len"), "sup_local", "sup_global", (F.col("sup_local") / F.col("sup_global")).alias("conf"))


def best(rows: DataFrame, k: int) -> DataFrame:
    return rows.orderBy(F.desc("conf"), F.desc("sup_local"), "phrase").limit(k)


def ranked(rows: DataFrame, k: int) -> DataFrame:
    """At most k answers with their rank; k bounds what the last window sees."""
    w = Window.orderBy(F.desc("conf"), F.desc("sup_local"), "phrase")
    return best(rows, k).withColumn("rank", F.row_number().over(w).cast("int")).select("rank", "phrase", "len", "sup_local", "sup_global", "conf")


def empty(df: DataFrame) -> DataFrame:
    return df.sparkSession.createDataFrame([], "rank int, phrase string, len int, sup_local long, sup_global long, conf double")


@dataclass(frozen=True)
class Threshold:
    """The k-th answer so far: confidence as a ratio, and its local support; none while there are fewer than k."""

    local: int = 0
    over: int = 1
    full: bool = False

    @staticmethod
    def of(top: list, k: int) -> Threshold:
        return Threshold(top[k - 1]["sup_local"], top[k - 1]["sup_global"], True) if len(top) >= k else Threshold()

    def beaten_by(self, local: Column, over: Column, support: Column, p: MineParams) -> Column:
        """Whether something with confidence at most local / over and support at most `support` can still enter. Ratios are
        compared by cross-multiplication, exactly."""
        if not self.full:
            return F.lit(True)
        d = lambda c: c.cast("decimal(19,0)")
        left, right = d(F.least(local, over)) * self.over, d(over) * self.local
        return (left > right) if p.ties == "any" else (left > right) | ((left == right) & (support >= self.local))

    def beaten(self, local: int, over: int, support: int, p: MineParams) -> bool:
        if not self.full:
            return True
        left, right = min(local, over) * self.over, over * self.local
        return left > right or (p.ties == "total" and left == right and support >= self.local)
