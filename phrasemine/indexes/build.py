"""The indexes of a corpus, those that are asked for in one pass: every chunk of documents meets the frequent phrases that it holds."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..bounds import linked
from ..corpus import build_items, dense_ids
from ..encoding import NO_ID, WIDTH, Sequence, Trie, by_length, n_rows, order_of, planes, rows_from, rows_of, spread, squeezed, table_of
from ..frequent import Mined
from ..params import MineParams
from ..plans.storage import drop, stored
from .layout import pack_lists_all
from .shared import forest_blobs, graph_blobs

#: Stands for no min-des-sup.
NEVER = np.iinfo(np.int64).max
#: forward: support << 32 | pid, ascending; pm_pos, pm_pid: prefix-maximal phrases by place; and the packed indexes.
COLUMNS = {"forward": "array<long>", "pm_pos": "array<int>", "pm_pid": "array<long>", "premax": "binary", "forest": "binary", "graph": "binary"}

KINDS = {"array<long>": pa.list_(pa.int64()), "array<int>": pa.list_(pa.int32()), "binary": pa.binary()}


def number_phrases(phrases: DataFrame, made: list[DataFrame] | None = None) -> DataFrame:
    """The dictionary with `pid`, ascending by (global support, phrase)."""
    return dense_ids(phrases, ["sup_global", "phrase"], "pid", made)


@dataclass(frozen=True)
class Dictionary:
    """phrases(pid, part, key, phrase, len, sup_global, mds, parent): parent is the pid without the last item (-1 for items).
    items(item, token, df, mds): numbers ascend with min-des-sup."""

    phrases: DataFrame
    items: DataFrame

    @property
    def singles(self) -> DataFrame:
        """The items among the phrases, with their final numbers."""
        return self.phrases.where("len = 1").join(self.items.select(F.col("token").alias("phrase"), "item"), "phrase")

    @property
    def ending(self) -> DataFrame:
        """The phrases with `item`, the last item's final number."""
        ends = self.singles.select(F.col("key").alias("_last"), "item").hint("shuffle_hash")
        return self.phrases.withColumn("_last", F.expr(f"substring(key, octet_length(key) - {WIDTH - 1}, {WIDTH})")).join(ends, "_last").drop("_last")

    @cached_property
    def numbered(self) -> DataFrame:
        """`ending`, for those that read it again and again."""
        return stored(self.ending, "phrases")


def dictionary(mined: Mined, p: MineParams) -> Dictionary:
    """Drops mined.phrases, which the dictionary holds with more about each."""
    made: list[DataFrame] = [mined.phrases]
    rows = stored(linked(number_phrases(mined.phrases, made), p.min_len, mined.encoded.chunks), "linked")
    drop(*made)
    made.clear()
    items = stored(build_items(rows, made), "items")
    drop(*made)
    return Dictionary(rows.select("pid", "part", "key", "phrase", "len", "sup_global", "mds", "parent"), items)


#: Tokens of a chunk whose index rows are worked out together.
TOKENS_TOGETHER = 250_000


def _cuts(owner: np.ndarray, n: int) -> np.ndarray:
    return np.searchsorted(owner, np.arange(n + 1))


def _lists(values: np.ndarray, cuts: np.ndarray, kind: pa.DataType) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(cuts.astype(np.int32)), pa.array(values, kind))


def index_chunk(docs: pa.Table, held: pa.Table, p: MineParams, columns: tuple[str, ...]) -> pa.Table:
    if not docs.num_rows:
        return pa.schema([("doc_id", pa.int64()), ("n", pa.int32()), *((c, KINDS[COLUMNS[c]]) for c in columns)]).empty_table()
    s, base, rows = Sequence.of(docs.to_pylist()[0]), 0, {}
    pid, sup = (np.concatenate([np.zeros(0, np.int64), *(spread(b, "<i8") for _, own in by_length(held) for b in own.column(c).to_pylist())]) for c in ("pid", "sup"))
    final, last = np.zeros(0, np.int64), np.zeros(0, np.int64)
    for n, own in by_length(held):
        k = np.concatenate([rows_from(b, n) for b in own.column("keys").to_pylist()])
        rows[n] = np.arange(base, base + len(k)), k
        base += len(k)
        if n == 1:
            last = np.concatenate([spread(b, "<i8") for b in own.column("item").to_pylist()])
    n_held = base
    trie = Trie(rows)
    # each phrase as final item numbers, one to a column, and the phrase without its last item
    items, size, above = np.zeros((n_held, p.max_len + 1), np.int64), np.zeros(n_held, np.int64), np.full(n_held + 1, -1)
    for n, (at, k) in sorted(rows.items()):
        if n == 1:
            order = np.argsort(k[:, 0])
            number, final = k[order, 0], last[at[order]] + 1  # 0 is no item
        items[at, :n], size[at] = final[np.searchsorted(number, k)], n
        node = np.searchsorted(trie.edges[1], k[:, 0])
        for j in range(1, n - 1):
            node = np.searchsorted(trie.edges[j + 1], node << 32 | k[:, j])
        if n > 1:
            above[at] = trie.row[n - 1][node]
    return pa.concat_tables([_indexed(part, trie, pid, sup, items, size, above, p, columns) for part in s.shares(TOKENS_TOGETHER)])


def _indexed(s: Sequence, trie: Trie, pid: np.ndarray, sup: np.ndarray, items: np.ndarray, size: np.ndarray, above: np.ndarray, p: MineParams, columns: tuple[str, ...]) -> pa.Table:
    """The index rows of some documents of a chunk, from what the chunk holds."""
    found = [np.where(node >= 0, np.append(trie.row[n], -1)[node], -1) for n, node in enumerate(trie.walk(s, p.max_len)) if n]
    m, out = len(size) + 1, {"doc_id": pa.array(s.ids, pa.int64(), mask=s.ids == NO_ID)}
    # every phrase of a document once
    every = np.unique(np.concatenate([np.zeros(0, np.int64), *(s.doc[r >= 0] * m + r[r >= 0] for r in found[p.min_len - 1 :])]))
    doc, row = every // m, every % m
    out["n"] = pa.array(np.bincount(doc, minlength=s.n_docs).astype(np.int32))
    if "forward" in columns:  # by (support, pid)
        entry = sup[row] << 32 | pid[row]
        out["forward"] = _lists(entry[np.lexsort((entry, doc))], _cuts(doc, s.n_docs), pa.int64())
    if len(columns) > ("forward" in columns):
        # the longest at each place, once for each content, without what begins another
        best = np.full(len(s.items), -1)
        for r in found[p.min_len - 1 :]:
            best = np.where(r >= 0, r, best)
        place = np.flatnonzero(best >= 0)
        code, first = np.unique(s.doc[place] * m + best[place], return_index=True)
        begins, up = [], code
        for _ in range(p.max_len - 1):
            up = (up // m * m + above[up % m])[above[up % m] >= 0]
            begins.append(up)
        keep = ~np.isin(code, np.concatenate([np.zeros(0, np.int64), *begins]))
        order = np.argsort(place[first[keep]])
        place, row = place[first[keep]][order], (code[keep] % m)[order]
        start, doc = np.searchsorted(s.doc, np.arange(s.n_docs)), s.doc[place]
        cuts = _cuts(doc, s.n_docs)
        if "pm_pos" in columns:
            out["pm_pos"] = _lists(place - start[doc] + 1, cuts, pa.int32())
            out["pm_pid"] = _lists(pid[row], cuts, pa.int64())
        if "premax" in columns:
            by_items = np.lexsort((*items[row].T[::-1], doc))
            lcp, ordered = np.zeros(len(row), np.int64), items[row[by_items]]
            a, b = ordered[1:], ordered[:-1]
            lcp[1:] = np.where(doc[by_items][1:] == doc[by_items][:-1], ((a == b) & (a > 0)).cumprod(1).sum(1), 0)
            out["premax"] = pa.array(pack_lists_all(cuts, lcp, ordered, size[row[by_items]]), pa.binary())
        if "forest" in columns:
            out["forest"] = pa.array(forest_blobs(cuts, items[row], size[row]), pa.binary())
        if "graph" in columns:
            out["graph"] = pa.array(graph_blobs(s.n_docs, s.doc, place, items[row], size[row]), pa.binary())
    return pa.table({k: out[k] for k in ("doc_id", "n", *columns)})


HELD = "chunk long, len int, keys binary, pid binary, sup binary, item binary, above binary, mds binary, n int"
#: In place of a chunk: each phrase that any chunk of these holds, once.
ONCE = -1


def _answered(found: pa.Table, known: pa.Table, once: bool = False) -> pa.Table:
    """What chunks hold of one part of the dictionary, with its numbers; once: and what of it any of them holds."""
    out = []
    own, (pid, item, sup, above, mds) = rows_of(known.column("key")) if known.num_rows else {}, (known.column(c).to_numpy() for c in ("pid", "item", "sup_global", "parent", "mds"))
    for n, rows in by_length(found):
        at, dictionary = own[n]
        blobs = rows.column("keys").to_pylist()
        keys = np.concatenate([dictionary, *(rows_from(b, n) for b in blobs)])
        order, new = order_of(keys)  # stable: a phrase of the dictionary comes before those that ask for it
        entry = np.empty(len(order), np.int64)
        entry[order] = at[order[np.flatnonzero(new)]][np.cumsum(new) - 1]
        i = len(at)
        for chunk, blob in zip(rows.column("chunk").to_pylist(), blobs, strict=True):
            j = i + n_rows(blob, n)
            out.append((chunk, n, blob, squeezed(pid[entry[i:j]].astype("<i8")), squeezed(sup[entry[i:j]].astype("<i8")), squeezed(item[entry[i:j]].astype("<i8")) if n == 1 else None, None, None, j - i))
            i = j
        if once:
            e = np.zeros(known.num_rows, bool)
            e[entry[len(at) :]] = True
            row, e = np.flatnonzero(e[at]), at[e[at]]
            out.append((ONCE, n, planes(dictionary[row]), *(squeezed(x[e].astype("<i8")) for x in (pid, sup)), squeezed(item[e].astype("<i8")) if n == 1 else None, squeezed(above[e].astype("<i8")), squeezed(mds[e].astype("<i8")), len(e)))
    return table_of(out, HELD)


def _of_docs(docs: pa.Table, found: pa.Table) -> pa.Table:
    """Which of the frequent phrases of a chunk these documents of it hold."""
    out = []
    if docs.num_rows:
        s = Sequence.of(docs.to_pylist()[0])
        present, rows, kept, at = np.zeros(int(s.items.max(initial=0)) + 2, bool), {}, [], 0
        present[s.items] = True
        present[-1] = False  # for all larger ones
        for n, own in by_length(found):
            parts = []
            for part, keys in zip(own.column("part").to_pylist(), own.column("keys").to_pylist(), strict=True):
                k = rows_from(keys, n)
                ok = present[np.minimum(k, len(present) - 1)].all(1)
                if ok.any():
                    parts.append(k[ok])
                    kept.append((part, n, at, k[ok]))
                    at += int(ok.sum())
            if parts:
                rows[n] = np.arange(at - sum(map(len, parts)), at), np.concatenate(parts)
        trie, hit = Trie(rows), np.zeros(at + 1, bool)
        for n, node in enumerate(trie.walk(s)):
            if n:
                hit[trie.row[n][node[node >= 0]]] = True
        hit = hit[:at]  # what only begins phrases has the row -1
        chunk = docs.column("chunk")[0].as_py()
        for part, n, i, k in kept:
            ok = hit[i : i + len(k)]
            if ok.any():
                out.append((part, chunk, n, planes(k[ok])))
    return table_of(out, "part int, chunk long, len int, keys binary")


def _only(rows: pa.Table, wanted: pa.Table) -> pa.Table:
    """The documents of a chunk that are wanted, packed as they were."""
    out = []
    for r in rows.to_pylist() if wanted.num_rows else []:
        s, sizes = Sequence.of(r), spread(r["sizes"], "<i4")
        keep = np.isin(s.ids, wanted.column("doc_id").to_numpy())
        if keep.any():
            out.append((r["chunk"], squeezed(s.ids[keep]), squeezed(sizes[keep]), squeezed(s.items[keep[s.doc]].astype("<i4"))))
    return table_of(out, "chunk long, ids binary, sizes binary, items binary")


def restricted(mined: Mined, docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The documents among docs(doc_id), in their chunks, and the frequent phrases that these hold, from each chunk's."""

    def ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                own = spread(r["ids"], "<i8")
                own = own[own != NO_ID]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), r["chunk"])), pa.array(own)], names=["chunk", "doc_id"])

    all_docs = mined.encoded.docs
    wanted = all_docs.select("chunk", "ids").mapInArrow(ids, "chunk long, doc_id long").join(docs, "doc_id", "left_semi").select("chunk", "doc_id")
    own = stored(all_docs.groupBy("chunk").cogroup(wanted.groupBy("chunk")).applyInArrow(_only, "chunk long, ids binary, sizes binary, items binary"), "chosen")
    found = mined.found.select("part", "chunk", "len", "keys")
    return own, own.groupBy("chunk").cogroup(found.groupBy("chunk")).applyInArrow(_of_docs, "part int, chunk long, len int, keys binary")


def build(mined: Mined, known: Dictionary, p: MineParams = MineParams(), columns: tuple[str, ...] = tuple(COLUMNS), docs: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """One row a document, or one for each of docs(doc_id) that is one: doc_id, n (its distinct frequent phrases) and the asked columns
    (see COLUMNS); and the phrases of these documents with their numbers (HELD; for docs, each of them once more, too)."""
    once, columns_of = docs is not None, ("part", "key", "pid", "sup_global", "parent", F.coalesce("mds", F.lit(NEVER)).alias("mds"))
    numbers = known.singles.select(*columns_of, "item").unionByName(known.phrases.where("len > 1").select(*columns_of, F.lit(-1).cast("long").alias("item")))
    rows, found = (mined.encoded.docs, mined.found.select("part", "chunk", "len", "keys")) if docs is None else restricted(mined, docs)
    held = found.groupBy("part").cogroup(numbers.groupBy("part")).applyInArrow(lambda found, own: _answered(found, own, once), HELD)
    held = held if docs is None else stored(held, "held")
    asked = held.select("chunk", "len", "keys", "pid", "sup", "item").where(F.col("chunk") != ONCE)
    schema = ", ".join(["doc_id long, n int", *(f"{c} {COLUMNS[c]}" for c in columns)])
    return rows.groupBy("chunk").cogroup(asked.groupBy("chunk")).applyInArrow(lambda docs, own: index_chunk(docs, own, p, columns), schema), held
