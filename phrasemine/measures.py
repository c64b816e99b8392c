"""What the experiments compare: confidence, lift, agreement. Bytes and times are in workloads."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .plans.storage import stored


def confidence(sup_local: Column, sup_global: Column) -> Column:
    return sup_local / sup_global


def lift(conf: Column, n_docs: int, n_subset: int) -> Column:
    """Confidence against the share of D that D' is: ranks alike inside one subset, and compares subsets."""
    return conf * n_docs / n_subset


def agreement(answer: DataFrame, exact: DataFrame) -> DataFrame:
    """n_answer, n_exact, n_common, recall, same_conf (whether the confidences are the same as a multiset)."""
    a, b = (stored(x.select("phrase", "conf"), "answer") for x in (answer, exact))  # each is read several times
    common = a.select("phrase").intersect(b.select("phrase")).agg(F.count("*").alias("n_common"))
    extra = a.select("conf").exceptAll(b.select("conf")).unionAll(b.select("conf").exceptAll(a.select("conf"))).agg((F.count("*") == 0).alias("same_conf"))
    sizes = a.agg(F.count("*").alias("n_answer")).crossJoin(b.agg(F.count("*").alias("n_exact"))).crossJoin(common).crossJoin(extra)  # one row each
    return sizes.select("n_answer", "n_exact", "n_common", (F.col("n_common") / F.greatest(F.col("n_exact"), F.lit(1))).alias("recall"), "same_conf")
