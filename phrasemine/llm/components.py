"""Connected components of a graph given by its edges, with DataFrame joins only."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored

#: Edges (of what contraction has left) that one task may finish; a checked bound, far below a task's memory.
FEW_EDGES = 20_000


def union_find(pairs: list[tuple]) -> dict:
    """Node to the smallest node of its component."""
    parent: dict = {}

    def root(x):  # noqa: ANN001, ANN202
        while parent.setdefault(x, x) != x:
            parent[x] = x = parent[parent[x]]
        return x

    for a, b in pairs:
        a, b = root(a), root(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
    return {x: root(x) for x in list(parent)}


def _finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    pairs = [p for b in batches for p in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)]
    found = union_find(pairs)
    yield pa.RecordBatch.from_arrays([pa.array(list(found), pa.binary()), pa.array(list(found.values()), pa.binary())], names=["node", "label"])


def components(edges: DataFrame, few: int = FEW_EDGES) -> DataFrame:
    """(node, component) for edges(a, b) of binary nodes: the smallest node that each can reach.

    Contraction: each round every node takes the label of its least neighbour's least neighbour, edges are rewritten
    between labels, and those inside a component go. Edges shrink by a factor each round and are written to the shared
    folder, so a lost executor costs one round; the driver sees a count. What is left below `few` edges ends in one task.
    """
    rest = stored(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    labels = None
    while True:
        last = rest.count() <= few
        if last:
            step = rest.coalesce(1).mapInArrow(_finish, "node binary, label binary")
        else:
            near = rest.select(F.col("a").alias("node"), F.col("b").alias("other")).union(rest.select("b", "a")).groupBy("node").agg(F.least("node", F.min("other")).alias("near"))
            far = near.select(F.col("node").alias("near"), F.col("near").alias("label"))
            step = near.join(far, "near").select("node", "label")
        step = stored(step, "labels")
        if labels is None:
            labels = step
        else:
            labels = labels.join(step.select(F.col("node").alias("label"), F.col("label").alias("new")), "label", "left").select("node", F.coalesce("new", "label").alias("label"))
            labels = labels if last else stored(labels, "labels")
        if last:
            return labels.withColumnRenamed("label", "component")
        a, b = step.select(F.col("node").alias("a"), F.col("label").alias("la")), step.select(F.col("node").alias("b"), F.col("label").alias("lb"))
        new = rest.join(a, "a").join(b, "b").where("la <> lb")
        rest = stored(new.select(F.least("la", "lb").alias("a"), F.greatest("la", "lb").alias("b")).distinct(), "edges")
