"""Corpora as item numbers, dealt into chunks, and counts of their runs.

A chunk is a share of the documents of one input partition that one task holds at a time, packed into one row; what it
asks of a dictionary is a row for each part of it, so dictionaries are never broadcast, and a common word is asked for
once a chunk, not once a document. Item 0 stands for every token that is not frequent: no frequent run holds one, so
runs end there before anything is shuffled.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .corpus import tokens_of
from .params import LONGEST, MineParams
from .plans.storage import drop, stored

#: Tokens of a chunk, and documents that are tokenized together, by which a chunk may be larger.
CHUNK_TOKENS, TOGETHER = 2_000_000, 50
#: Stands for a null doc_id.
NO_ID = -(2**63)
#: Bytes of an item in a key. Keys are big-endian, so their order as bytes is the order of items.
WIDTH = 4


@dataclass(frozen=True)
class Encoded:
    """docs(chunk, ids, sizes, items), packed, one row a chunk; words(chunk, item, n, sup, home, len, data): the frequent tokens of a
    chunk by ascending item, in how many of its documents and of all documents each stands, and whether the chunk is the
    first that holds it; chunks: how many."""

    docs: DataFrame
    words: DataFrame
    chunks: int


def squeezed(values: np.ndarray) -> bytes:
    """Compressed, behind the number of bytes it had: what is shuffled and stored most."""
    data = values.tobytes()
    return len(data).to_bytes(8, "little") + pa.compress(data, codec="zstd", asbytes=True)


def spread(blob: bytes, kind: str) -> np.ndarray:
    return np.frombuffer(pa.decompress(memoryview(blob)[8:], int.from_bytes(blob[:8], "little"), codec="zstd"), kind)


def listed(values: np.ndarray, sizes: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), pa.array(values))


def strings_of(sizes: np.ndarray, data: bytes | np.ndarray) -> pa.Array:
    """Strings of so many bytes each, one after the other in the data."""
    return pa.StringArray.from_buffers(len(sizes), pa.py_buffer(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), pa.py_buffer(data))


def bytes_of(strings: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """How many bytes each has, and all of them. Nulls have none."""
    if not len(strings):
        return np.zeros(0, np.int32), np.zeros(0, np.uint8)
    at = np.frombuffer(strings.buffers()[1], np.int32)[strings.offset : strings.offset + len(strings) + 1]
    return np.diff(at), np.frombuffer(strings.buffers()[2] or b"", np.uint8)[at[0] : at[-1]]


#: Of the code points below 256: lower case where it has one below 256, too, and whether it is a letter or a number.
LOWER = np.array([ord(x) if len(x := chr(c).lower()) == 1 and ord(x) < 256 else c for c in range(256)], np.uint8)
WORD = np.array([unicodedata.category(chr(c))[0] in "LN" for c in range(256)])
#: The same as tables of bytes.
LOWERED, WORDS = LOWER.tobytes(), WORD.tobytes()


def plain(texts: pa.Array) -> np.ndarray:
    """Which texts hold code points below 256 only."""
    sizes, data = bytes_of(texts)
    far = np.flatnonzero(data > 0xC3)
    out = np.ones(len(texts), bool)
    out[np.searchsorted(np.cumsum(sizes), far, "right")] = False
    return out


def tokenized(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """The tokens of `plain` texts, as corpus.tokens_of has them, and how many each text has."""
    sizes, data = bytes_of(texts)
    raw = data.tobytes()
    lower, word = np.frombuffer(bytearray(raw.translate(LOWERED)), np.uint8), np.frombuffer(bytearray(raw.translate(WORDS)), bool)
    second = np.flatnonzero(data >= 0xC2) + 1
    point = (data[second - 1] & 3) << 6 | data[second] & 0x3F
    lower[second - 1], lower[second] = 0xC0 | LOWER[point] >> 6, 0x80 | LOWER[point] & 0x3F
    word[second - 1] = word[second] = WORD[point]
    text_ends = np.cumsum(sizes, dtype=np.int64)
    begin = np.zeros(len(data) + 1, bool)
    begin[text_ends] = begin[0] = True
    first, last = word.copy(), word.copy()
    first[1:] &= ~word[:-1] | begin[1:-1]
    last[:-1] &= ~word[1:] | begin[1:-1]
    at = np.flatnonzero(first)
    return strings_of(np.flatnonzero(last) + 1 - at, lower[word]), np.diff(np.searchsorted(at, np.append(0, text_ends)))


CODED = "chunk long, ids binary, sizes binary, codes binary, n binary, len binary, data binary, doc_id long, text string"


def coded(number: int, ids: np.ndarray, sizes: np.ndarray, tokens: pa.Array) -> dict:
    """A chunk: its documents by numbers of its own, its distinct tokens and the documents each stands in."""
    flat = tokens.dictionary_encode()
    code, m = pc.fill_null(flat.indices, len(flat.dictionary)).to_numpy().astype(np.int64), len(flat.dictionary) + 1  # the last number stands for null
    once = np.unique(np.repeat(np.arange(len(sizes)), sizes) * m + code) % m
    length, data = bytes_of(flat.dictionary)
    return {
        "chunk": number, "ids": squeezed(ids.astype("<i8")), "sizes": squeezed(sizes.astype("<i4")), "codes": squeezed(code.astype("<i4")), "n": squeezed(np.bincount(once, minlength=m)[: m - 1].astype("<i4")),
        "len": squeezed(length.astype("<i4")), "data": squeezed(data),
    }


def cut(corpus: DataFrame, chunk_tokens: int, base: int = 0) -> DataFrame:
    """CODED chunks of corpus(doc_id, tokens) or (doc_id, text); texts that only Spark can tokenize come through as they are. base: of the
    numbers of chunks."""
    asked = "tokens" if "tokens" in corpus.columns else "text"
    kinds = [pa.int64(), *[pa.binary()] * 6, pa.int64(), pa.string()]
    names = [x.split(" ")[0] for x in CODED.split(", ")]

    def batch_of(rows: list[dict]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([r.get(c) for r in rows], t) for c, t in zip(names, kinds, strict=True)], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number, held, n = base + (TaskContext.get().partitionId() << 20), [], 0

        def whole() -> pa.RecordBatch:
            return batch_of([coded(number, np.concatenate([x[0] for x in held]), np.concatenate([x[1] for x in held]), pa.concat_arrays([x[2] for x in held]))])

        for batch in batches:
            for i in range(0, batch.num_rows, TOGETHER):
                ids, column = batch.column(0).slice(i, TOGETHER), batch.column(1).slice(i, TOGETHER)
                if pa.types.is_list(column.type):
                    tokens, sizes = column.flatten(), pc.fill_null(pc.list_value_length(column), 0).to_numpy()
                else:
                    ids, column = ids.filter(column.is_valid()), column.drop_null()
                    near = plain(column)
                    if not near.all():
                        far = pa.array(~near)
                        yield batch_of([{"doc_id": d, "text": t} for d, t in zip(ids.filter(far).to_pylist(), column.filter(far).to_pylist(), strict=True)])
                        ids, column = ids.filter(pa.array(near)), column.filter(pa.array(near))
                    tokens, sizes = tokenized(column)
                    some = sizes > 0
                    ids, sizes = ids.filter(pa.array(some)), sizes[some]
                if len(ids):
                    held.append((pc.fill_null(ids, NO_ID).to_numpy(), sizes, tokens))
                    n += len(tokens)
                if n >= chunk_tokens:
                    yield whole()
                    number, held, n = number + 1, [], 0
        if held:
            yield whole()

    return corpus.select(F.col("doc_id").cast("long").alias("doc_id"), asked).mapInArrow(run, CODED)


SPELLED = "part int, chunk long, n binary, len binary, data binary"
NUMBERED = "chunk long, part int, item binary, sup binary, home binary"


def word_parts(length: np.ndarray, data: np.ndarray, parts: int) -> np.ndarray:
    """The part of the dictionary that each word goes to: by its first bytes, its last and its length."""
    ends, data = np.cumsum(length.astype(np.int64)), np.append(data, np.uint8(0))
    h = length.astype(np.uint64)
    for k in range(8):
        at = np.minimum(ends - length + k, ends - 1 - k % 4) if k < 6 else ends - (k - 5)
        h = (h ^ np.where(length > 0, data[np.maximum(at, ends - length)], 0).astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
    return (h % np.uint64(parts)).astype(np.int64)


def by_part(part: np.ndarray) -> tuple[np.ndarray, list[tuple[int, int, int]]]:
    """An order by part, the given one inside it, and from where to where each part lies."""
    order = np.argsort(part.astype(np.uint16) if part.max(initial=0) < 1 << 16 else part, kind="stable")
    part = part[order]
    cuts = np.append(np.flatnonzero(np.append(True, part[1:] != part[:-1])), len(part)).tolist() if len(part) else [0]
    return order, [(int(part[i]), i, j) for i, j in zip(cuts[:-1], cuts[1:], strict=True)]


def numbered_words(own: DataFrame, parts: int, p: MineParams) -> DataFrame:
    """NUMBERED: for the words that a chunk sent to a part, in their order, their item (0: not frequent) and support."""

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                n, length, data = spread(r["n"], "<i4"), spread(r["len"], "<i4"), spread(r["data"], np.uint8)
                order, cuts = by_part(word_parts(length, data, parts))
                words = strings_of(length, data).take(pa.array(order))
                rows = [(part, r["chunk"], squeezed(n[order[i:j]]), *(squeezed(x) for x in bytes_of(words.slice(i, j - i)))) for part, i, j in cuts]
                yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in rows], t) for k, t in enumerate((pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.binary()))], names=[x.split(" ")[0] for x in SPELLED.split(", ")])

    def answer(rows: pa.Table) -> pa.Table:
        rows = rows.sort_by("chunk")
        n = [spread(b, "<i4") for b in rows.column("n").to_pylist()]
        words = pa.concat_arrays([strings_of(spread(a, "<i4"), spread(b, np.uint8)) for a, b in zip(rows.column("len").to_pylist(), rows.column("data").to_pylist(), strict=True)])
        code = words.dictionary_encode().indices.to_numpy()
        support = np.bincount(code, np.concatenate(n)).astype(np.int64)
        part, good = rows.column("part")[0].as_py(), support >= p.min_sup_global
        item = np.where(good, (np.cumsum(good) - 1) * parts + part + 1, 0)
        if item.max(initial=0) >> 31:
            raise ValueError("more words than item numbers")
        home = np.zeros(len(code), bool)
        home[np.unique(code, return_index=True)[1]] = True
        cuts = np.concatenate([[0], np.cumsum([len(x) for x in n])]).tolist()
        own = list(zip(cuts[:-1], cuts[1:], strict=True))
        return pa.table({
            "chunk": rows.column("chunk"), "part": rows.column("part"), "item": pa.array([squeezed(item[code[i:j]].astype("<i4")) for i, j in own], pa.binary()),
            "sup": pa.array([squeezed(support[code[i:j]].astype("<i8")) for i, j in own], pa.binary()), "home": pa.array([squeezed(home[i:j]) for i, j in own], pa.binary()),
        })

    return own.select("chunk", "n", "len", "data").mapInArrow(ask, SPELLED).groupBy("part").applyInArrow(answer, NUMBERED)


ENCODED = "chunk long, ids binary, sizes binary, items binary, item binary, n binary, sup binary, home binary, len binary, data binary"


def encode(corpus: DataFrame, p: MineParams = MineParams(), chunk_tokens: int = CHUNK_TOKENS) -> Encoded:
    """Frequent tokens numbered from 1. Every row of corpus(doc_id, tokens), or of corpus(doc_id, text) that has tokens, is a document;
    null tokens count as infrequent."""
    first = stored(cut(corpus, chunk_tokens), "coded")
    tables, own = [first], first
    if "text" in corpus.columns:
        far = first.where("chunk is null")
        if not far.isEmpty():
            tables.append(stored(cut(far.select("doc_id", tokens_of(F.col("text")).alias("tokens")).where(F.size("tokens") > 0), chunk_tokens, 1 << 60), "coded"))
            own = first.unionByName(tables[1])
    own = own.where("chunk is not null").drop("doc_id", "text")
    chunks = max(own.select("chunk").count(), 1)

    def joined(chunk: pa.Table, known: pa.Table) -> pa.Table:
        r = chunk.to_pylist()[0]
        n, length, data = spread(r["n"], "<i4"), spread(r["len"], "<i4"), spread(r["data"], np.uint8)
        order, _ = by_part(word_parts(length, data, chunks))
        known = known.sort_by("part")
        item, sup, home = (np.empty(len(n), k) for k in ("<i4", "<i8", bool))
        for out, c in ((item, "item"), (sup, "sup"), (home, "home")):
            out[order] = np.concatenate([np.zeros(0, out.dtype), *(spread(b, out.dtype) for b in known.column(c).to_pylist())])
        good = np.flatnonzero(item)
        good = good[np.argsort(item[good])]
        size, data = bytes_of(strings_of(length, data).take(pa.array(good)))
        row = (r["chunk"], r["ids"], r["sizes"], squeezed(np.append(item, np.zeros(1, "<i4"))[spread(r["codes"], "<i4")]), *(squeezed(x) for x in (item[good], n[good], sup[good], home[good], size, data)))
        return pa.table({c.split(" ")[0]: pa.array([v], pa.binary() if k else pa.int64()) for k, (c, v) in enumerate(zip(ENCODED.split(", "), row, strict=True))})

    whole = stored(own.groupBy("chunk").cogroup(numbered_words(own, chunks, p).groupBy("chunk")).applyInArrow(joined, ENCODED), "encoded")
    drop(*tables)
    return Encoded(whole.select("chunk", "ids", "sizes", "items"), whole.select("chunk", "item", "n", "sup", "home", "len", "data"), chunks)


@dataclass(frozen=True)
class Sequence:
    """The documents of a chunk one after the other: items, and the document of each place; ids: the documents' own."""

    items: np.ndarray
    doc: np.ndarray
    ids: np.ndarray

    @property
    def n_docs(self) -> int:
        return len(self.ids)

    @staticmethod
    def of(row: dict) -> Sequence:
        """Of one row of Encoded.docs."""
        ids, sizes = spread(row["ids"], "<i8"), spread(row["sizes"], "<i4")
        return Sequence(spread(row["items"], "<i4").astype(np.int64), np.repeat(np.arange(len(ids)), sizes), ids)

    def shares(self, tokens: int) -> Iterator[Sequence]:
        """The documents in turn, those of about so many tokens together."""
        starts = np.searchsorted(self.doc, np.arange(self.n_docs + 1))
        cuts = [0, *(np.flatnonzero(np.diff(starts[:-1] // tokens)) + 1).tolist(), self.n_docs]
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            yield Sequence(self.items[starts[i] : starts[j]], self.doc[starts[i] : starts[j]] - i, self.ids[i:j])

    def longer(self, can: np.ndarray) -> np.ndarray:
        """Where a run of `can` that begins one place on can be led by a frequent item of the same document."""
        out = np.zeros(len(can), bool)
        out[:-1] = (self.items[:-1] > 0) & can[1:] & (self.doc[:-1] == self.doc[1:])
        return out


def keys_of(items: np.ndarray) -> pa.Array:
    """Rows of items as keys."""
    data, n = items.astype(">u4").tobytes(), items.shape[1] * WIDTH
    return pa.Array.from_buffers(pa.binary(), len(items), [None, pa.py_buffer(np.arange(0, len(items) * n + 1, n, np.int32).tobytes()) if len(items) else pa.py_buffer(np.zeros(1, np.int32).tobytes()), pa.py_buffer(data)])


def rows_of(keys: pa.ChunkedArray) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """By length: which keys have it, and their items."""
    keys = keys.combine_chunks()
    size = pc.binary_length(keys).to_numpy() // WIDTH if len(keys) else np.zeros(0, np.int64)
    out = {}
    for n in np.unique(size).tolist():
        at = np.flatnonzero(size == n)
        own = keys.take(pa.array(at))
        data = np.frombuffer(own.buffers()[2], np.uint8, len(at) * n * WIDTH, int(np.frombuffer(own.buffers()[1], np.int32, 1, own.offset * 4)[0]))
        out[n] = at, data.view(">u4").reshape(-1, n).astype(np.int64)
    return out


class Trie:
    """Keys and all their prefixes: at each level the sorted pairs (node above, item). row[n]: the key that ends in a node, or -1."""

    def __init__(self, keys: dict[int, tuple[np.ndarray, np.ndarray]]) -> None:
        self.edges: list[np.ndarray] = [np.zeros(0, np.int64)]
        self.row: list[np.ndarray] = [np.zeros(0, np.int64)]
        self.above: list[np.ndarray] = [np.zeros(0, np.int64)]
        at = {n: np.zeros(len(k), np.int64) for n, (_, k) in keys.items()}
        for level in range(1, max(keys, default=0) + 1):
            steps = {n: at[n] << 32 | k[:, level - 1] for n, (_, k) in keys.items() if n >= level}
            self.edges.append(np.unique(np.concatenate(list(steps.values()))))
            at |= {n: np.searchsorted(self.edges[-1], s) for n, s in steps.items()}
            row = np.full(len(self.edges[-1]), -1)
            if level in keys:
                row[at[level]] = keys[level][0]
            self.row.append(row)
            self.above.append(self.edges[-1] >> 32)

    def walk(self, s: Sequence, longest: int = LONGEST) -> list[np.ndarray]:
        """For each length the node that the run at each place ends in, or -1."""
        out, node = [np.zeros(len(s.items), np.int64)], np.zeros(len(s.items), np.int64)
        for n in range(1, min(longest, len(self.edges) - 1) + 1):
            at, here = np.flatnonzero(node >= 0), np.full(len(s.items), -1)
            at = at[at + n - 1 < len(s.items)]
            at = at[s.doc[at + n - 1] == s.doc[at]]
            edges = self.edges[n]
            if n == 1:  # by item
                first = np.full(max(int(s.items.max(initial=0)), int(edges.max(initial=0))) + 1, -1)
                first[edges] = np.arange(len(edges))
                here[at] = first[s.items[at]]
            else:
                want = node[at] << 32 | s.items[at + n - 1]
                place = np.minimum(np.searchsorted(edges, want), max(len(edges) - 1, 0))
                hit = edges[place] == want if len(edges) else np.zeros(len(at), bool)
                here[at[hit]] = place[hit]
            out.append(here)
            node = here
        return out


def grouped(lead: np.ndarray, item: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places by (lead, item, place), and which begin a new pair. at ascends. Sorted as single numbers where these fit."""
    bits = [int(x.max(initial=0)).bit_length() for x in (lead, item, at)]
    if sum(bits) <= 63:
        key = np.sort((lead << bits[1] | item) << bits[2] | at)
        head = key >> bits[2]
        return key & (1 << bits[2]) - 1, np.append(True, head[1:] != head[:-1])[: len(at)]
    order = np.lexsort((at, item, lead))
    return at[order], np.append(True, (lead[order[1:]] != lead[order[:-1]]) | (item[order[1:]] != item[order[:-1]]))[: len(at)]


def run_counts(s: Sequence, lengths: Iterable[int], can: np.ndarray, base: int, code: np.ndarray | None = None, whole: bool = False) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each of the given lengths its distinct runs as ascending rows of items, and in how many documents each stands. can: where a
    run of `base` items may begin; longer runs are made of such runs at every place, or with whole=True of such a run and
    any further frequent items. code: at each place of `can` the number of its run, ascending as the runs do."""
    if not len(s.items):
        return
    own = np.unique(s.items)
    item = np.zeros(int(own[-1]) + 1, np.int64)
    item[own] = np.arange(len(own))
    item = item[s.items]  # small numbers in the same order
    n, code = (base, code) if code is not None else (0, np.zeros(len(s.items), np.int64))
    every, wanted = can, sorted(lengths)
    while n < wanted[-1]:
        if n >= base:
            if whole:
                ahead = np.zeros(len(can), bool)
                ahead[: max(len(can) - n, 0)] = (s.items[n:] > 0) & (s.doc[n:] == s.doc[: max(len(can) - n, 0)])
                every = every & ahead
            else:
                every = s.longer(every) & can
        at, n = np.flatnonzero(every), n + 1
        if not len(at):
            return
        place, new = grouped(code[at], item[at + n - 1], at)
        code = np.zeros(len(s.items), np.int64) if n == 1 else code
        code[place] = np.cumsum(new) - 1
        if n in wanted:
            starts, doc = np.flatnonzero(new), s.doc[place]
            once = new.copy()
            once[1:] |= doc[1:] != doc[:-1]  # places of a group ascend, and so do their documents
            first = place[starts]
            yield np.stack([s.items[first + k] for k in range(n)], 1), np.add.reduceat(once, starts, dtype=np.int64)


#: Runs of one length that a chunk holds and that one task counts (its part, by a hash of the run): n rows of items, one item of all
#: rows after the other, with numbers of n rows.
ASKED = "part int, chunk long, len int, keys binary, n binary"
FOUND = "part int, chunk long, len int, keys binary, sup binary, home binary"


def part_of(rows: np.ndarray, parts: int) -> np.ndarray:
    h = np.zeros(len(rows), np.uint64)
    for k in range(rows.shape[1]):
        h = (h ^ rows[:, k].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
    return (h % np.uint64(parts)).astype(np.int64)


def planes(rows: np.ndarray) -> bytes:
    return squeezed(np.ascontiguousarray(rows.T).astype("<u4"))


def rows_from(blob: bytes, length: int) -> np.ndarray:
    return spread(blob, "<u4").reshape(length, -1).T.astype(np.int64)


def n_rows(blob: bytes, length: int) -> int:
    return int.from_bytes(blob[:8], "little") // (4 * length)


def table_of(rows: list[tuple], schema: str) -> pa.Table:
    """Rows of a Spark schema of numbers and bytes."""
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}
    return pa.table({c: pa.array([r[k] for r in rows], kinds[t]) for k, (c, t) in enumerate(x.split(" ") for x in schema.split(", "))})


def dealt(chunk: int, counts: Iterable[tuple[np.ndarray, ...]], parts: int, schema: str = ASKED) -> pa.Table:
    """counts: rows of items, and one array or more of numbers of them."""
    out = []
    for rows, *numbers in counts:
        order, cuts = by_part(part_of(rows, parts))
        rows, numbers = rows[order], [n[order] for n in numbers]
        out += [(part, chunk, rows.shape[1], planes(rows[i:j]), *(squeezed(n[i:j]) for n in numbers)) for part, i, j in cuts]
    return table_of(out, schema)


def counted(encoded: Encoded, lengths: tuple[int, ...], known: DataFrame | None = None) -> DataFrame:
    """ASKED: in how many documents of a chunk each run of the given lengths stands. Runs hold frequent items only and, with
    known(chunk, len, keys) of one shorter length, only runs of that length that are known."""
    parts = encoded.chunks
    small = lambda counts: ((rows, n.astype("<i4")) for rows, n in counts)

    def unrestricted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                s = Sequence.of(row)
                yield from dealt(row["chunk"], small(run_counts(s, lengths, s.items > 0, 1)), parts).to_batches()

    def restricted(chunk: pa.Table, keys: pa.Table) -> pa.Table:
        if not chunk.num_rows or not keys.num_rows:
            return dealt(0, [], parts)
        n = keys.column("len")[0].as_py()
        rows = np.concatenate([rows_from(b, n) for b in keys.column("keys").to_pylist()])
        row = chunk.to_pylist()[0]
        s = Sequence.of(row)
        code = Trie({n: (np.arange(len(rows)), rows)}).walk(s, n)[n]
        return dealt(row["chunk"], small(run_counts(s, lengths, code >= 0, n, code)), parts)

    if known is None:
        return encoded.docs.mapInArrow(unrestricted, ASKED)
    return encoded.docs.groupBy("chunk").cogroup(known.groupBy("chunk")).applyInArrow(restricted, ASKED)


def counted_share(encoded: Encoded, lengths: tuple[int, ...], share: int, shares: int) -> DataFrame:
    """ASKED of all runs of these lengths whose first item falls in one of so many shares, whatever stands in them; a share has fewer
    parts, as it has fewer runs."""
    parts = -(-encoded.chunks // 3)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                s = Sequence.of(row)
                can = (s.items > 0) & (part_of(s.items[:, None], shares) == share)
                yield from dealt(row["chunk"], ((rows, n.astype("<i4")) for rows, n in run_counts(s, lengths, can, 1, whole=True)), parts).to_batches()

    return encoded.docs.mapInArrow(run, ASKED)


def frequent_items(encoded: Encoded) -> DataFrame:
    """FOUND for the items themselves, whose supports are known."""
    parts = encoded.chunks

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                yield from dealt(r["chunk"], [(spread(r["item"], "<i4").astype(np.int64)[:, None], spread(r["sup"], "<i8"), spread(r["home"], bool))], parts, FOUND).to_batches()

    return encoded.words.select("chunk", "item", "sup", "home").mapInArrow(run, FOUND)


def by_length(rows: pa.Table) -> Iterator[tuple[int, pa.Table]]:
    lengths = rows.column("len").to_numpy()
    for n in np.unique(lengths).tolist():
        yield n, rows.take(pa.array(np.flatnonzero(lengths == n)))


def packed(rows: np.ndarray) -> list[np.ndarray]:
    """Rows of items as few columns of numbers that ascend as the rows do."""
    bits = max(int(rows.max(initial=1)).bit_length(), 1)
    out = []
    for k in range(0, rows.shape[1], 63 // bits):
        column = rows[:, k]
        for j in range(k + 1, min(k + 63 // bits, rows.shape[1])):
            column = column << bits | rows[:, j]
        out.append(column)
    return out


def order_of(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The order of rows of items, equal ones as they come, and which in this order are new."""
    columns = packed(rows)
    order = np.argsort(columns[0], kind="stable") if len(columns) == 1 else np.lexsort(columns[::-1])
    new = np.ones(len(order), bool)
    if len(order):
        new[1:] = False
        for c in columns:
            c = c[order]
            new[1:] |= c[1:] != c[:-1]
    return order, new


def frequent_of(asked: DataFrame, p: MineParams, home_only: bool = False) -> DataFrame:
    """FOUND: which runs of a chunk are frequent, their supports over all chunks, and whether the chunk is the run's home, the first
    that holds it. home_only: each in its home."""

    def run(rows: pa.Table) -> pa.Table:
        out, part = [], rows.column("part")[0].as_py()
        for length, own in by_length(rows):
            own = own.sort_by("chunk")
            blobs = own.column("keys").to_pylist()
            sizes = np.array([n_rows(b, length) for b in blobs])
            keys = np.concatenate([rows_from(b, length) for b in blobs])
            n = np.concatenate([spread(b, "<i4") for b in own.column("n").to_pylist()]).astype(np.int64)
            order, new = order_of(keys)  # stable: the first of equal runs is its home
            support = np.add.reduceat(n[order], np.flatnonzero(new))
            sup, home = np.empty(len(order), np.int64), np.empty(len(order), bool)
            sup[order], home[order] = support[np.cumsum(new) - 1], new
            cuts = np.concatenate([[0], np.cumsum(sizes)]).tolist()
            for chunk, i, j in zip(own.column("chunk").to_pylist(), cuts[:-1], cuts[1:], strict=True):
                keep = np.flatnonzero((sup[i:j] >= p.min_sup_global) & (home[i:j] | (not home_only))) + i
                if len(keep):
                    out.append((part, chunk, length, planes(keys[keep]), squeezed(sup[keep].astype("<i8")), squeezed(home[keep])))
        return table_of(out, FOUND)

    return asked.groupBy("part").applyInArrow(run, FOUND)


def at_least(batches: Iterator[pa.RecordBatch], support: int) -> Iterator[pa.RecordBatch]:
    """The runs of FOUND that have this support."""
    for batch in batches:
        out = []
        for r in batch.to_pylist():
            sup = spread(r["sup"], "<i8")
            keep = np.flatnonzero(sup >= support)
            if len(keep):
                out.append((r["part"], r["chunk"], r["len"], planes(rows_from(r["keys"], r["len"])[keep]), squeezed(sup[keep]), squeezed(spread(r["home"], "?")[keep])))
        yield from table_of(out, FOUND).to_batches()


def named(found: DataFrame, words: DataFrame) -> DataFrame:
    """(part, key, phrase, len, sup_global) of FOUND, once a run: the words are looked up in its home."""
    schema = pa.schema([("part", pa.int32()), ("key", pa.binary()), ("phrase", pa.string()), ("len", pa.int32()), ("sup_global", pa.int64())])

    def spelled(rows: pa.Table, known: pa.Table) -> pa.Table:
        out = [schema.empty_table()]
        for w in known.to_pylist() if rows.num_rows else []:
            number, token = spread(w["item"], "<i4"), strings_of(spread(w["len"], "<i4"), spread(w["data"], np.uint8))
            for n, own in by_length(rows):
                homes = [spread(b, "?") for b in own.column("home").to_pylist()]
                home = np.concatenate(homes)
                items = np.concatenate([rows_from(b, n) for b in own.column("keys").to_pylist()])[home]
                sup = np.concatenate([spread(b, "<i8") for b in own.column("sup").to_pylist()])[home]
                part = np.repeat(own.column("part").to_numpy(), [len(h) for h in homes])[home]
                parts = [token.take(pa.array(np.searchsorted(number, items[:, k]))) for k in range(n)]
                phrase = pc.binary_join_element_wise(*parts, " ") if n > 1 else parts[0]
                out.append(pa.Table.from_arrays([pa.array(part), keys_of(items), phrase, pa.array(np.full(len(items), n, np.int32)), pa.array(sup)], schema=schema))
        return pa.concat_tables(out)

    return found.groupBy("chunk").cogroup(words.select("chunk", "item", "len", "data").groupBy("chunk")).applyInArrow(spelled, "part int, key binary, phrase string, len int, sup_global long")
