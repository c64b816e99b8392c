"""The growth miner over a forest or a graph: items by ascending min-des-sup, patterns grown item by item, with early stop
and pruning. `mine_depth_first` is the definition; `grow_bands` runs it band by band and level by level as joins, for subsets
or dictionaries beyond one task (see local)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..indexes.layout import LINK, NODE, OUTSIDE, unpack
from ..indexes.shared import Forest, Graph, Item
from ..params import MineParams
from ..plans.storage import stored
from .common import RunStats, Threshold, best, empty, ranked, scored
from .scans import bands


def mine_depth_first(docs: list[Forest | Graph], known: dict[tuple[Item, ...], tuple[int, int | None]], p: MineParams) -> tuple[list[dict], RunStats]:
    """Growth one pattern at a time over walkable indexes. known: phrase to (global support, min-des-sup)."""
    stats, top = RunStats(path="depth first"), []

    def mds(phrase: tuple[Item, ...]) -> int | None:
        return known.get(phrase, (0, None))[1]

    def can_enter(local: int, over: int) -> bool:
        return Threshold.of(top, p.k).beaten(local, over, local, p)

    def grow(phrase: tuple[Item, ...], places: dict[int, set[int]]) -> None:
        stats.grown += 1
        if p.min_len <= len(phrase) <= p.max_len and len(places) >= p.min_sup_local:
            top.append({"phrase": phrase, "sup_local": len(places), "sup_global": known[phrase][0]})
            top.sort(key=lambda r: (-r["sup_local"] / r["sup_global"], -r["sup_local"], r["phrase"]))
            del top[p.k :]
        if len(phrase) == p.max_len:
            return
        longer: dict[Item, dict[int, set[int]]] = {}
        for d, own in places.items():
            for place in own:
                for item, q, linked in docs[d].steps(place, len(phrase)):
                    stats.bytes_read += NODE + LINK * linked
                    longer.setdefault(item, {}).setdefault(d, set()).add(q)
        children = [((*phrase, i), x) for i, x in longer.items() if len(x) >= p.min_sup_local]
        for bound, child, x in sorted(((min(1.0, len(x) / mds(c)), c, x) for c, x in children if mds(c)), key=lambda c: (-c[0], c[1])):
            if p.prune and not can_enter(len(x), mds(child)):
                stats.pruned += 1
                if p.ties == "any":  # what follows has no larger bound
                    break
                continue
            grow(child, x)

    for item in sorted({i for d in docs for i in d.roots}, key=lambda i: (mds((i,)) or 1 << 62, i)):
        m = mds((item,))
        if m is None:
            continue
        if p.early_stop and not can_enter(len(docs), m):
            break
        stats.items += 1
        stats.bytes_read += sum(OUTSIDE + NODE for d in docs if item in d.roots)
        places = {k: {n} for k, d in enumerate(docs) if (n := d.start(item)) is not None}
        if len(places) < p.min_sup_local or (p.prune and not can_enter(len(places), m)):
            stats.pruned += 1
            continue
        grow((item,), places)
    return top, stats


def steps_of(index: DataFrame, kind: str) -> DataFrame:
    """(doc_id, at, to, item, lens, linked): every step that a walk can take, from -1 to the first node of an item."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for d, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                n = unpack(blob)
                on = np.flatnonzero(~n.last)
                at, to = np.concatenate([np.full(len(n.roots), -1), on, n.source]), np.concatenate([n.roots, on + 1, n.target])
                linked = np.concatenate([np.zeros(len(n.roots) + len(on), bool), np.ones(len(n.source), bool)])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), d)), pa.array(at.astype(np.int32)), pa.array(to.astype(np.int32)), pa.array(n.items[to] - 1), pa.array(n.lens[to].astype(np.int32)), pa.array(linked)], names=["doc_id", "at", "to", "item", "lens", "linked"])

    return index.select("doc_id", F.col(kind).alias("blob")).mapInArrow(run, "doc_id long, at int, to int, item long, lens int, linked boolean")


def grow_bands(index: DataFrame, kind: str, phrases: DataFrame, subset: DataFrame, p: MineParams = MineParams(), stats: RunStats | None = None) -> DataFrame:
    """The same answers by joins. Bands of items by powers of two of min-des-sup; inside a band all prefixes of one length at
    once. Each cut uses a bound that holds, so breadth in place of depth changes no answer."""
    spark, stats = index.sparkSession, stats if stats is not None else RunStats()
    stats.path = "bands"
    own = stored(steps_of(index.join(subset, "doc_id", "left_semi"), kind), "steps")
    size = subset.count()
    begin, step = own.where("at = -1 and (lens & 1) = 1").select("doc_id", "item", F.col("to").alias("at")), own.where("at >= 0")
    words = phrases.select("parent", "item", "pid", "phrase", "len", "sup_global", "mds").where("mds is not null")
    heads = stored(begin.join(words.where("parent = -1").select("item", "pid"), "item").select("doc_id", "pid", "at"), "heads")
    counts = heads.groupBy("pid").agg(F.count("*").alias("sup_local")).where(F.col("sup_local") >= p.min_sup_local)
    items = stored(counts.join(words, "pid"), "items")
    limits = items.agg(F.min("mds"), F.max("mds")).first()
    if limits[0] is None:
        return empty(index)
    top, least = None, Threshold()
    for low, high in bands(limits[0], limits[1]):
        if p.early_stop and not least.beaten(size, low, size, p):
            break
        stats.bands += 1
        level, front = items.where((F.col("mds") >= low) & (F.col("mds") < high)), heads
        for length in range(1, p.max_len + 1):
            stats.levels += 1
            if p.prune:
                level = level.where(least.beaten_by(F.col("sup_local"), F.col("mds"), F.col("sup_local"), p))
            level = stored(level, "level")
            found = scored(level, p)
            rows = best(found if top is None else found.unionByName(top), p.k).collect()  # k rows
            top = spark.createDataFrame(rows, found.schema)
            least = Threshold.of(rows, p.k)
            if length == p.max_len:
                break
            grown = level.where(least.beaten_by(F.col("sup_local"), F.col("mds"), F.col("sup_local"), p)) if p.prune else level
            if grown.isEmpty():
                break
            ways = step if kind == "forest" or length == 1 else step.where("not linked")
            front = front.join(grown.select("pid"), "pid", "left_semi").join(ways.where(F.expr(f"(shiftright(lens, {length}) & 1) = 1")), ["doc_id", "at"])
            front = front.select("doc_id", F.col("pid").alias("parent"), "item", F.col("to").alias("at")).join(words.select("parent", "item", "pid"), ["parent", "item"])
            front = stored(front.select("doc_id", "pid", "at").distinct(), "front")
            counts = front.select("doc_id", "pid").distinct().groupBy("pid").agg(F.count("*").alias("sup_local")).where(F.col("sup_local") >= p.min_sup_local)
            level = counts.join(words, "pid")
    return ranked(top, p.k)


def visit_order(phrases: DataFrame) -> DataFrame:
    """(place, phrase): phrases in the order in which growth without bounds visits them, depth first and lexicographic."""
    from ..corpus import dense_ids

    return dense_ids(phrases.select("phrase"), ["phrase"], "place")
