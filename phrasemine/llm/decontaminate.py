"""Benchmark passages in documents, by greedy string tiling.

Rolling (Karp-Rabin) hashes of `seed` consecutive words find where a document and an item touch; equal seeds on one
diagonal make maximal matches. The longest match that overlaps nothing marked is marked, the others are cut back to
what is still free, and so on until none of `seed` words is left. The share of an item's words that are marked is its
coverage: order does not matter, so passages that were reordered or cut up count in full.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, LongType, StructField, StructType

from .common import WORDLIKE, byte_codes, hashed_words, mixed, pieces, unused, utf8

_codes = byte_codes(4, lower=True)
_FILTER = 1 << 22


@dataclass(frozen=True)
class Tiling:
    """seed: words of the shortest tile; coverage: share of an item that makes a document contaminated;
    block_bytes: of benchmark text that tasks hold at a time (a larger benchmark is taken in blocks)."""

    seed: int = 5
    coverage: float = 0.5
    block_bytes: int = 8 << 20


def seeds(words: np.ndarray, rows: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each run of k words inside a row, and the word it starts at."""
    if len(words) < k:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    n = len(words) - k + 1
    h = np.zeros(n, np.uint64)
    for j in range(k):
        h = h * np.uint64(0x9E3779B97F4A7C15) + words[j : j + n]
    at = np.flatnonzero(rows[k - 1 :] == rows[:n])
    return mixed(h[at]), at


def matches(p: np.ndarray, hp: np.ndarray, q: np.ndarray, hq: np.ndarray, k: int, most: int = 1 << 22) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(length, document place, item place) of every maximal match, from the places and hashes of both sides' seeds. Pairs of
    equal seeds are made for at most about `most` at a time, shares of the document's seeds one after the other; the
    matches of a share that go on in the next are joined there."""
    order = np.argsort(hq, kind="stable")
    q, hq = q[order], hq[order]
    low, high = np.searchsorted(hq, hp, "left"), np.searchsorted(hq, hp, "right")
    count = high - low
    share = np.cumsum(count) // most
    out = [np.zeros((0, 3), np.int64)]
    for s in np.unique(share):
        at = np.flatnonzero((share == s) & (count > 0))
        if not len(at):
            continue
        total = int(count[at].sum())
        inner = np.arange(total) - np.repeat(np.cumsum(count[at]) - count[at], count[at])
        a, b = np.repeat(p[at], count[at]), q[np.repeat(low[at], count[at]) + inner]
        by = np.lexsort((a, a - b))
        a, b = a[by], b[by]
        begin = np.flatnonzero(np.concatenate([[True], (np.diff(a - b) != 0) | (np.diff(a) != 1)]))
        out.append(np.stack([np.diff(np.append(begin, total)) + k - 1, a[begin], b[begin]], 1))
    n, a, b = np.concatenate(out).T
    if len(out) > 2:  # a match that was cut between two shares
        by = np.lexsort((a, a - b))
        n, a, b = n[by], a[by], b[by]
        fresh = np.concatenate([[True], (np.diff(a - b) != 0) | (a[1:] != a[:-1] + n[:-1] - k + 1)])
        end = np.append(np.flatnonzero(fresh)[1:], len(a)) - 1
        first = np.flatnonzero(fresh)
        n, a, b = a[end] + n[end] - a[first], a[first], b[first]
    return n, a, b


def tile(n: np.ndarray, p: np.ndarray, q: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Marked places of the document and of the item, from the maximal matches: longest first, ties to the earlier place in
    the document and then in the item. A match that touches marked places is cut back to its free stretches of k words."""
    heap = list(zip((-n).tolist(), p.tolist(), q.tolist(), strict=True))
    heapq.heapify(heap)
    left, right = np.zeros(int((p + n).max(initial=0)), bool), np.zeros(int((q + n).max(initial=0)), bool)
    while heap:
        m, a, b = heapq.heappop(heap)
        m = -m
        taken = left[a : a + m] | right[b : b + m]
        if not taken.any():
            left[a : a + m] = right[b : b + m] = True
            continue
        edges = np.flatnonzero(np.diff(np.concatenate([[True], taken, [True]]).astype(np.int8)))
        for low, high in zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True):
            if high - low >= k:
                heapq.heappush(heap, (low - high, a + low, b + low))
    return left, right


class Index:
    """Seeds of a block of benchmark items."""

    def __init__(self, items: list[tuple[int, str]], tiling: Tiling) -> None:
        self.tiling, self.ids = tiling, np.array([i for i, _ in items], np.int64)
        data, offsets = utf8(pa.array([t for _, t in items], pa.string()))
        words, rows = hashed_words(data, offsets, WORDLIKE, _codes)
        self.size = np.bincount(rows, minlength=len(items))
        first = np.searchsorted(rows, np.arange(len(items)))
        h, at = seeds(words, rows, tiling.seed)
        self.by_item, self.item_place, self.item_h = rows[at], at - first[rows[at]], h
        order = np.argsort(h, kind="stable")
        self.h, self.item = h[order], rows[at][order]
        self.quick = np.zeros(_FILTER, bool)
        self.quick[(self.h & np.uint64(_FILTER - 1)).astype(np.int64)] = True

    def covered(self, words: np.ndarray, rows: np.ndarray) -> dict[int, list[tuple[int, float]]]:
        """For each row that touches items: (item number, coverage)."""
        h, at = seeds(words, rows, self.tiling.seed)
        near = np.flatnonzero(self.quick[(h & np.uint64(_FILTER - 1)).astype(np.int64)])
        near = near[self.h[np.minimum(np.searchsorted(self.h, h[near]), max(len(self.h) - 1, 0))] == h[near]] if len(self.h) else near[:0]
        h, at = h[near], at[near]
        owner, out = rows[at], {}
        cuts = np.flatnonzero(np.concatenate([[True], np.diff(owner) != 0, [True]])) if len(owner) else []
        for low, high in zip(cuts[:-1], cuts[1:], strict=True):
            p, hp, found = at[low:high] - at[low], h[low:high], []
            for i in self.touched(np.unique(hp)):
                own = slice(*np.searchsorted(self.by_item, [i, i + 1]))
                right = tile(*matches(p, hp, self.item_place[own], self.item_h[own], self.tiling.seed), self.tiling.seed)[1]
                found.append((i, int(right.sum()) / int(self.size[i])))
            out[int(owner[low])] = found
        return out

    def touched(self, h: np.ndarray) -> list[int]:
        """Items that hold one of the seeds h (distinct)."""
        low, high = np.searchsorted(self.h, h, "left"), np.searchsorted(self.h, h, "right")
        n = high - low
        return np.unique(self.item[np.repeat(low, n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)]).tolist()


def _scan(docs: DataFrame, index: Index, name: str) -> DataFrame:
    """The columns of docs, and as `name` an array of (item_id, coverage) of every item that reaches the coverage."""
    names, at = docs.columns, docs.columns.index("text")
    kind = pa.list_(pa.struct([("item_id", pa.int64()), ("coverage", pa.float64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in pieces(whole):
                data, offsets = utf8(batch.column(at))
                words, rows = hashed_words(data, offsets, WORDLIKE, _codes)
                hits: list[list[dict]] = [[] for _ in range(batch.num_rows)]
                for row, items in index.covered(words, rows).items():
                    hits[row] = sorted(({"item_id": int(index.ids[i]), "coverage": c} for i, c in items if c >= index.tiling.coverage), key=lambda x: x["item_id"])
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(hits, kind)], names=[*names, name])

    hit = StructType([StructField("item_id", LongType()), StructField("coverage", DoubleType())])
    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(name, ArrayType(hit))]))


def find_passages(docs: DataFrame, benchmark: DataFrame, tiling: Tiling = Tiling(), hits: str = "_hits") -> DataFrame:
    """All columns of docs and, under the name `hits`, the items (item_id, coverage) that each row contains. A column of docs
    that has this name raises a ValueError, so none is lost.

    Null and empty texts contain nothing. Items with a null id or fewer words than `seed` are never found. Equal
    items, or several rows of one item_id, count one by one; an empty benchmark finds nothing.
    """
    if hits.lower() in {c.lower() for c in docs.columns}:
        raise ValueError(f"a column {hits} is there already; give another name")
    columns = docs.columns
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.coalesce("text", F.lit("")).alias("text")).where("item_id is not null")
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = int(total // tiling.block_bytes) + 1
    for b in range(blocks):
        part = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b) if blocks > 1 else items
        index = Index([(r.item_id, r.text) for r in part.collect()], tiling)  # about block_bytes of text
        name = unused([*docs.columns, hits], "_part") if b else hits
        docs = _scan(docs, index, name)
        if b:
            docs = docs.withColumn(hits, F.concat(hits, name)).select(*columns, hits)
    return docs


def decontaminated(docs: DataFrame, benchmark: DataFrame, tiling: Tiling = Tiling()) -> DataFrame:
    """The rows of docs without those that contain a passage; same columns."""
    hits = unused(docs.columns, "_hits")
    return find_passages(docs, benchmark, tiling, hits).where(F.size(hits) == 0).select(*docs.columns)


def passage_report(docs: DataFrame, benchmark: DataFrame, tiling: Tiling = Tiling()) -> DataFrame:
    """doc_id, contaminated, n_items, best_coverage, items (item_id:coverage by item_id), for every row."""
    found = find_passages(docs.select("doc_id", "text"), benchmark, tiling)
    text = F.transform("_hits", lambda x: F.concat_ws(":", x["item_id"].cast("string"), F.format_string("%.4f", x["coverage"])))
    return found.select(
        "doc_id", (F.size("_hits") > 0).cast("int").alias("contaminated"), F.size("_hits").cast("long").alias("n_items"),
        F.coalesce(F.array_max(F.transform("_hits", lambda x: x["coverage"])), F.lit(0.0)).alias("best_coverage"), F.concat_ws(",", F.array_sort(text)).alias("items"),
    )
