"""Indexes that share overlapping phrases: a forest and a position graph for each document.

Both are built document by document from prefix-maximal phrases in order of place. `add_forest` and `add_graph` are the
definitions; `graph_tables` is the same graph by DataFrame operations only. A node keeps a bit for each length at which
a phrase ends in it (bit n - 1 for length n); bit 0 of a root says that some phrase starts with its item.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..params import LONGEST
from .layout import Nodes, pack, pack_all, trim, unpack, unpack_lists_all

Item = str | int


class Forest:
    """items, parents and length bits of nodes; children of a node by item; roots: the node each item is linked to from outside."""

    def __init__(self) -> None:
        self.items: list[Item] = []
        self.parents: list[int] = []
        self.lens: list[int] = []
        self.roots: dict[Item, int] = {}
        self.children: list[dict[Item, int]] = []
        self.inner = 0  # links to children that do not stand right after their parent

    def _new(self, item: Item, parent: int) -> int:
        n = len(self.items)
        self.items.append(item)
        self.parents.append(parent)
        self.lens.append(0)
        self.children.append({})
        if parent >= 0:
            self.children[parent][item] = n
        self.roots.setdefault(item, n)
        return n

    def add(self, phrase: list[Item]) -> None:
        at = self.roots.get(phrase[0])
        if at is None:
            at = self._new(phrase[0], -1)
        self.lens[at] |= 1
        for k, item in enumerate(phrase[1:], 2):
            child = self.children[at].get(item)
            at = self._new(item, at) if child is None else child
            self.lens[at] |= 1 << (k - 1)

    def child_links(self) -> int:
        return sum(max(0, len(c) - 1) for c in self.children)

    # --- walking: a place is a node; the first step leaves the node linked from outside
    def start(self, item: Item) -> int | None:
        n = self.roots.get(item)
        return n if n is not None and self.lens[n] & 1 else None

    def steps(self, place: int, length: int) -> Iterator[tuple[Item, int, bool]]:
        """(item, place, whether a stored link is followed) of the phrases one longer."""
        for k, (item, c) in enumerate(self.children[place].items()):
            if self.lens[c] >> length & 1:
                yield item, c, k > 0

    def size(self) -> tuple[int, int, int]:
        """Nodes, inner links, outside links."""
        return len(self.items), self.child_links(), len(self.roots)

    def nodes(self) -> Nodes:
        """Depth first, so that a node's first child is the next node; the other children are links."""
        order, stack = [], [k for k in range(len(self.items) - 1, -1, -1) if self.parents[k] < 0]
        while stack:
            k = stack.pop()
            order.append(k)
            stack += list(self.children[k].values())[::-1]
        number = np.empty(len(order), np.int64)
        number[order] = np.arange(len(order))
        links = [(k, c) for k, children in enumerate(self.children) if len(children) > 1 for c in list(children.values())[1:]]
        return _nodes(np.array(self.items, np.int64)[order], np.array(self.lens, np.int64)[order], np.array([not self.children[k] for k in order], bool), [(number[a], number[b]) for a, b in links], [(i, number[k]) for i, k in self.roots.items()])


class Graph:
    """items and length bits by text position; far links from start positions; roots: the first node of each item."""

    def __init__(self) -> None:
        self.items: dict[int, Item] = {}
        self.lens: dict[int, int] = {}
        self.roots: dict[Item, int] = {}
        self.far: dict[int, list[int]] = {}

    def _node(self, pos: int, item: Item) -> None:
        if pos not in self.items:
            self.items[pos] = item
            self.lens[pos] = 0
            self.roots.setdefault(item, pos)

    def add(self, pos: int, phrase: list[Item]) -> None:
        first = self.roots.get(phrase[0])
        if first is None:
            self._node(pos, phrase[0])
            first = pos
        self.lens[first] |= 1
        for k in range(1, len(phrase)):
            self._node(pos + k, phrase[k])
            self.lens[pos + k] |= 1 << k
        if len(phrase) > 1 and pos + 1 != first + 1 and pos + 1 not in self.far.setdefault(first, []):
            self.far[first].append(pos + 1)

    def start(self, item: Item) -> int | None:
        n = self.roots.get(item)
        return n if n is not None and self.lens[n] & 1 else None

    def steps(self, place: int, length: int) -> Iterator[tuple[Item, int, bool]]:
        if place + 1 in self.items and self.lens[place + 1] >> length & 1:
            yield self.items[place + 1], place + 1, False
        if length == 1:  # only a start may be left by a far link
            for q in self.far.get(place, ()):
                if self.lens[q] >> 1 & 1:
                    yield self.items[q], q, True

    def size(self) -> tuple[int, int, int]:
        return len(self.items), sum(map(len, self.far.values())), len(self.roots)

    def nodes(self) -> Nodes:
        """By place; the next node is the next place, unless the branch ends."""
        order = sorted(self.items)
        number = {q: k for k, q in enumerate(order)}
        links = [(number[a], number[b]) for a, to in self.far.items() for b in to]
        return _nodes(np.array([self.items[q] for q in order], np.int64), np.array([self.lens[q] for q in order], np.int64), np.array([q + 1 not in self.items for q in order], bool), links, [(i, number[q]) for i, q in self.roots.items()])


def _nodes(items: np.ndarray, lens: np.ndarray, last: np.ndarray, links: list[tuple[int, int]], roots: list[tuple[int, int]]) -> Nodes:
    a = np.array(sorted(links), np.int64).reshape(-1, 2)
    return Nodes(items, lens, last, a[:, 0], a[:, 1], np.array([n for _, n in sorted(roots)], np.int64))


def add_forest(phrases: list[tuple[int, str]]) -> Forest:
    f = Forest()
    for _, phrase in sorted(phrases):
        f.add(phrase.split(" "))
    return f


def add_graph(phrases: list[tuple[int, str]]) -> Graph:
    g = Graph()
    for pos, phrase in sorted(phrases):
        g.add(pos, phrase.split(" "))
    return g


def forest_blobs(cuts: np.ndarray, items: np.ndarray, size: np.ndarray) -> list[bytes]:
    """Packed forests of many documents, whose phrases, rows of items in order of place, stand between the cuts: what Forest makes of
    them, without an object a node."""
    used = np.arange(items.shape[1]) < size[:, None]
    flat, sizes = items[used].tolist(), size.tolist()
    item, above, lens, first = [], [], [], [0]
    i = n = 0
    for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        roots, children = {}, {}
        for z in sizes[a:b]:
            x = flat[i]
            at = roots.get(x)
            if at is None:
                roots[x] = at = n
                n += 1
                item.append(x)
                above.append(-1)
                lens.append(1)
            else:
                lens[at] |= 1
            if z > 1:
                bit = 1
                for x in flat[i + 1 : i + z]:
                    bit <<= 1
                    step = at << 32 | x
                    c = children.get(step)
                    if c is None:
                        children[step] = c = n
                        n += 1
                        item.append(x)
                        above.append(at)
                        lens.append(bit)
                        if x not in roots:
                            roots[x] = c
                    else:
                        lens[c] |= bit
                    at = c
            i += z
        first.append(n)
    # depth first: a node comes after what its elder siblings hold
    held = [1] * n
    for k in range(n - 1, -1, -1):
        if above[k] >= 0:
            held[above[k]] += held[k]
    place, free, top = [0] * n, [0] * n, 0
    for k in range(n):
        up = above[k]
        if up < 0:
            q = top
            top += held[k]
        else:
            q = free[up]
            free[up] = q + held[k]
        place[k] = q
        free[k] = q + 1
    place, up, held = np.array(place, np.int64), np.array(above, np.int64), np.array(held, np.int64)
    item, lens, doc = np.array(item, np.int64), np.array(lens, np.int64), np.repeat(np.arange(len(cuts) - 1), np.diff(first))
    order = np.empty(n, np.int64)
    order[place] = np.arange(n)
    linked = np.flatnonzero((up >= 0) & (place != place[up] + 1))
    source, target = place[up[linked]], place[linked]
    by = np.lexsort((target, source))
    roots = np.unique(doc * (int(item.max(initial=0)) + 1) + item, return_index=True)[1]
    return pack_all(len(cuts) - 1, doc, Nodes(item[order], lens[order], held[order] == 1, source[by], target[by], place[roots]))


def graph_blobs(n_docs: int, doc: np.ndarray, place: np.ndarray, items: np.ndarray, size: np.ndarray) -> list[bytes]:
    """Packed graphs of many documents that stand one after the other; doc: the document of each place; place: where each phrase
    begins. See graph_tables for why the first node of an item can be told from places alone."""
    lens, item = np.zeros(len(doc), np.int64), np.zeros(len(doc), np.int64)
    item[place] = items[:, 0]
    for k in range(1, items.shape[1]):
        on = size > k
        lens[place[on] + k] |= 1 << k
        item[place[on] + k] = items[on, k]
    node = lens > 0
    may = node.copy()
    may[place] = True
    may, m = np.flatnonzero(may), int(item.max(initial=0)) + 1
    own, first = np.unique(doc[may] * m + item[may], return_index=True)
    roots = may[first]
    node[roots] = True
    start = roots[np.searchsorted(own, doc[place] * m + items[:, 0])]
    lens[start] |= 1
    far = (size > 1) & (place != start)
    links = np.unique(np.stack([start[far], place[far] + 1], 1), axis=0) if far.any() else np.zeros((0, 2), np.int64)
    number, at = np.cumsum(node) - 1, np.flatnonzero(node)
    goes_on = np.append(node[1:] & (doc[1:] == doc[:-1]), False) if len(doc) else np.zeros(0, bool)
    return pack_all(n_docs, doc[at], Nodes(item[at], lens[at], ~goes_on[at], number[links[:, 0]], number[links[:, 1]], number[roots]))


def walk_from(index: Forest | Graph, item: Item) -> set[tuple[Item, ...]]:
    """The phrases that begin with an item: from its outside link on, as far as the length bits go. The graph may reach one twice."""
    n, out = index.start(item), set()
    front = [] if n is None else [((item,), n)]
    while front:
        phrase, place = front.pop()
        out.add(phrase)
        front += [((*phrase, i), q) for i, q, _ in index.steps(place, len(phrase))]
    return out


def read_back(index: Forest | Graph) -> set[tuple[Item, ...]]:
    """Every phrase of the document."""
    return set().union(*(walk_from(index, item) for item in index.roots))


def graph_tables(prefix_maximal: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Nodes (doc_id, pos, item, lens), links (doc_id, src, dst) and roots (doc_id, item, pos) of the graph, by windows and aggregates.

    Phrases come in order of place and cover contiguous runs, so nodes are the places that some phrase covers after its first
    item, and the starts whose item has no earlier node; the root of an item is its first node.
    """
    own = prefix_maximal.repartition("doc_id")  # the only shuffle, before items are rows of their own: what follows is by document
    cover = own.select("doc_id", "pos", "len", F.posexplode(F.split("phrase", " ")).alias("k", "item")).withColumn("at", F.col("pos") + F.col("k"))
    rooted = cover.withColumn("root", F.min("at").over(Window.partitionBy("doc_id", "item")))
    held = rooted.where("k > 0 or doc_id is not null").select("doc_id", F.when(F.col("k") == 0, F.col("root")).otherwise(F.col("at")).alias("pos"), "item", F.expr("shiftleft(1, k)").alias("bits"))
    nodes = held.groupBy("doc_id", "pos", "item").agg(F.bit_or("bits").alias("lens"))
    links = rooted.where("k = 0 and len > 1 and pos <> root and doc_id is not null").select("doc_id", F.col("root").alias("src"), (F.col("pos") + 1).alias("dst")).distinct()
    return nodes.select("doc_id", "pos", "item", "lens"), links, cover.groupBy("doc_id", "item").agg(F.min("at").alias("pos"))


def unpacked(kind: str, blob: bytes) -> Forest | Graph:
    """The walkable form of packed bytes, with item numbers as items."""
    n = unpack(blob)
    links: dict[int, list[int]] = {}
    for a, b in zip(n.source.tolist(), n.target.tolist(), strict=True):
        links.setdefault(a, []).append(b)
    items, lens, last = n.items.tolist(), n.lens.tolist(), n.last.tolist()
    if kind == "forest":
        f = Forest()
        f.items, f.lens, f.parents = items, lens, [-1] * len(items)
        f.children = [{} for _ in items]
        for k in range(len(items)):
            for c in ([] if last[k] else [k + 1]) + links.get(k, []):
                f.children[k][items[c]], f.parents[c] = c, k
        f.roots = {items[r]: r for r in n.roots.tolist()}
        return f
    g, at = Graph(), 0
    place = []
    for k in range(len(items)):  # places only have to be next to one another where a branch goes on
        place.append(at)
        at += 2 if last[k] else 1
    g.items, g.lens = dict(zip(place, items, strict=True)), dict(zip(place, lens, strict=True))
    g.far = {place[a]: [place[b] for b in to] for a, to in links.items()}
    g.roots = {items[r]: place[r] for r in n.roots.tolist()}
    return g


def totals(index: DataFrame, kind: str) -> DataFrame:
    """(doc_id, nodes, bits) of packed bytes: how many nodes, and the sum of their length bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            docs = [unpack(b) for b in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(n.items) for n in docs], pa.int64()), pa.array([int(n.lens.sum()) for n in docs], pa.int64())], names=["doc_id", "nodes", "bits"])

    return index.select("doc_id", kind).mapInArrow(run, "doc_id long, nodes long, bits long")


def trimmed(index: DataFrame, kind: str) -> DataFrame:
    """(doc_id, packed, links): the index without the outside links to items that begin nothing, and how many are left."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            docs = [trim(unpack(b)) for b in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([pack(n) for n in docs], pa.binary()), pa.array([len(n.roots) for n in docs], pa.int64())], names=["doc_id", "packed", "links"])

    return index.select("doc_id", kind).mapInArrow(run, "doc_id long, packed binary, links long")


def walked(docs: list[Nodes], kind: str, number: np.ndarray, token: pa.Array, start: str | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, pa.Array]]:
    """(document, phrase, texts of the phrases) for each length: `walk_from` each outside link, or from that of one token, in all
    documents at once. number, token: items ascending, and their texts."""
    sizes = np.array([len(d.items) for d in docs], np.int64)
    base = np.concatenate([[0], np.cumsum(sizes)])
    join = lambda parts: np.concatenate([np.zeros(0, np.int64), *parts])
    item, lens, last, owner = join(d.items for d in docs), join(d.lens for d in docs), join(d.last for d in docs) > 0, np.repeat(np.arange(len(docs)), sizes)
    source, target, place = (join(getattr(d, c) + b for d, b in zip(docs, base, strict=False)) for c in ("source", "target", "roots"))
    first = np.concatenate([[0], np.cumsum(np.bincount(source, minlength=base[-1]))])
    place = place[(lens[place] & 1) > 0]
    if start is not None:
        own = number[pc.equal(token, start).to_numpy(zero_copy_only=False)]
        place = place[np.isin(item[place], own)]
    before, texts, length = np.zeros(len(place), np.int64), None, 0
    while len(place):
        step, phrase = np.unique(before << 32 | np.searchsorted(number, item[place]), return_inverse=True)
        words = token.take(pa.array(step & 0xFFFFFFFF))
        texts = words if texts is None else pc.binary_join_element_wise(texts.take(pa.array(step >> 32)), words, " ")
        once = np.unique(owner[place] * len(step) + phrase)  # a graph may reach a phrase twice
        yield once // len(step), once % len(step), texts
        length += 1
        on = ~last[place]
        to, of = place[on] + 1, phrase[on]
        if kind == "forest" or length == 1:  # in a graph only a start may be left by a far link
            n = first[place + 1] - first[place]
            link = np.repeat(first[place], n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
            to, of = np.append(to, target[link]), np.append(of, np.repeat(phrase, n))
        goes_on = (lens[to] >> length & 1) > 0
        place, before = to[goes_on], of[goes_on]


def walked_lists(blobs: list[bytes], number: np.ndarray, token: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray, pa.Array]]:
    """As `walked`, for prefix-maximal lists: every prefix of every entry, once a document."""
    doc, same, rows, size = unpack_lists_all(blobs, LONGEST)
    before, texts = np.zeros(len(doc), np.int64), None
    for depth in range(int(size.max(initial=0))):
        on = size > depth
        doc, same, rows, size = doc[on], same[on], rows[on], size[on]
        step, phrase = np.unique(before[on] << 32 | np.searchsorted(number, rows[:, depth]), return_inverse=True)
        words = token.take(pa.array(step & 0xFFFFFFFF))
        texts = words if texts is None else pc.binary_join_element_wise(texts.take(pa.array(step >> 32)), words, " ")
        yield doc[same <= depth], phrase[same <= depth], texts
        before = phrase


def _items_of(kind: str, blob: bytes) -> np.ndarray:
    return np.unique(unpack_lists_all([blob], LONGEST)[2]) if kind == "premax" else unpack(blob).items


def _read(index: DataFrame, kind: str, items: DataFrame, start: str | None = None) -> DataFrame:
    """(doc_id, phrase) read from packed bytes. Only the items that a share of documents holds are looked up."""
    from ..encoding import CHUNK_TOKENS

    docs = index.select("doc_id", F.col(kind).alias("blob"))
    n = (docs.agg(F.sum(F.octet_length("blob"))).first()[0] or 0) // (2 * CHUNK_TOKENS) + 1
    docs = docs.withColumn("share", F.pmod(F.xxhash64("doc_id"), F.lit(n)).cast("int"))

    def used(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            items = [_items_of(kind, b) for b in batch.column(1).to_pylist()]
            share = np.repeat(batch.column(2).to_numpy(), [len(i) for i in items]).astype(np.int64)
            item = np.concatenate([np.zeros(0, np.int64), *items])
            m = int(item.max(initial=0)) + 1
            once = np.unique(share * m + item)
            yield pa.RecordBatch.from_arrays([pa.array((once // m).astype(np.int32)), pa.array(once % m - 1)], names=["share", "item"])

    words = docs.mapInArrow(used, "share int, item long").distinct().join(items.select("item", "token"), "item")

    def spelled(own: pa.Table, known: pa.Table) -> pa.Table:
        order = np.argsort(known.column("item").to_numpy())
        number, token = known.column("item").to_numpy()[order] + 1, known.column("token").combine_chunks().take(pa.array(order))
        ids = own.column("doc_id").combine_chunks()
        out = [pa.table({"doc_id": pa.array([], pa.int64()), "phrase": pa.array([], pa.string())})]
        blobs = own.column("blob").to_pylist()
        for doc, phrase, texts in walked_lists(blobs, number, token) if kind == "premax" else walked([unpack(b) for b in blobs], kind, number, token, start):
            out.append(pa.table({"doc_id": ids.take(pa.array(doc)), "phrase": texts.take(pa.array(phrase))}))
        return pa.concat_tables(out)

    return docs.groupBy("share").cogroup(words.groupBy("share")).applyInArrow(spelled, "doc_id long, phrase string")


def decode(index: DataFrame, kind: str, items: DataFrame) -> DataFrame:
    """(doc_id, phrase): every phrase of every document, read back from a packed forest, graph or prefix-maximal list."""
    return _read(index, kind, items)


def starting_with(index: DataFrame, kind: str, items: DataFrame, token: str) -> DataFrame:
    """(doc_id, phrase): the phrases of every document that begin with an item, by walking from its outside link."""
    return _read(index, kind, items, token)
