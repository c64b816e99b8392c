"""Growth over packed chunks: the places of a frequent run move one item on, whatever the rest.

A run of n items travels as the number of its first n - 1, which is frequent, and its last item, whatever n is. A chunk
keeps the places that are still open and what it asked for at each, from three items on; an answer says which of that is frequent and under
which number. What a round needs is dropped when the next one is stored.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .encoding import FOUND, Encoded, Sequence, by_part, frequent_items, grouped, part_of, planes, spread, squeezed, table_of
from .params import MineParams
from .plans.storage import drop, stored

#: OPEN, one row a chunk: a: its places, as bits; b: for each the number of its run among those that the chunk asks for, by part.
#: ASKED, one row for each part: a, b: the part and the number of what leads a run; c: its last item; d: documents of the chunk.
#: HELD: runs that no chunk before has; a: as encoding.planes; b: supports; c: all true.
ROUND = "kind int, chunk long, part int, a binary, b binary, c binary, d binary"
OPEN, ASKED, HELD = 0, 1, 2
#: To what a chunk asked of a part: a: which runs are frequent, as bits; b: their numbers in the part; c: which of them no chunk before
#: has, as bits; d: supports of those.
ANSWER = "chunk long, part int, a binary, b binary, c binary, d binary"


def tight(values: np.ndarray) -> bytes:
    """Numbers from 0 in as few bytes as hold the largest."""
    size = next(k for k in (1, 2, 4, 8) if int(values.max(initial=0)) >> 8 * k == 0)
    return bytes([size]) + squeezed(values.astype(f"<u{size}"))


def loose(blob: bytes) -> np.ndarray:
    return spread(blob[1:], f"<u{blob[0]}").astype(np.int64)


def rising(values: np.ndarray) -> bytes:
    """Numbers of 32 bits by their differences; small where they mostly rise a little."""
    return tight(np.diff(values.astype(np.uint32), prepend=np.uint32(0)))


def risen(blob: bytes) -> np.ndarray:
    return np.cumsum(loose(blob).astype(np.uint32), dtype=np.uint32).astype(np.int64)


def bits(flags: np.ndarray) -> bytes:
    return len(flags).to_bytes(4, "little") + squeezed(np.packbits(flags))


def flags_of(blob: bytes) -> np.ndarray:
    return np.unpackbits(spread(blob[4:], np.uint8), count=int.from_bytes(blob[:4], "little")).astype(bool)


def in_order(*columns: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The order of rows of these columns, equal ones as they come, and which in this order are new."""
    size = [int(c.max(initial=0)).bit_length() for c in columns]
    if sum(size) <= 63:
        key = functools.reduce(lambda k, c: k << c[1] | c[0], zip(columns, size, strict=True), np.zeros(len(columns[0]), np.int64))
        order = np.argsort(key, kind="stable")  # what a chunk sends is in order, and such stretches are merged
        key = key[order]
        return order, np.append(True, key[1:] != key[:-1])[: len(order)]
    order = np.lexsort(columns[::-1])
    new = np.zeros(len(order), bool)
    new[:1] = True
    for c in columns:
        new[1:] |= c[order[1:]] != c[order[:-1]]
    return order, new


def led(s: Sequence, n: int, at: np.ndarray, lead: np.ndarray, part: np.ndarray, number: np.ndarray, parts: int) -> tuple[np.ndarray, np.ndarray, list[tuple[int, int, int]], tuple[np.ndarray, ...]]:
    """Runs of n items. At places `at`, ascending, stand frequent runs of n - 1 items, by numbers of the chunk, of which each has its part
    and its number there, ascending in this order. Places, the run at each, where each part lies among the runs, and ASKED of all."""
    inside = at + n - 1 < len(s.items)
    at, lead = at[inside], lead[inside]
    goes_on = (s.items[at + n - 1] > 0) & (s.doc[at + n - 1] == s.doc[at])
    at, lead = at[goes_on], lead[goes_on]
    small = np.zeros(int(s.items.max(initial=0)) + 1, np.int64)
    small[s.items] = 1
    small = np.cumsum(small) - 1  # small numbers in the order of items
    place, new = grouped(lead, small[s.items[at + n - 1]], at)
    starts, doc, code = np.flatnonzero(new), s.doc[place], np.zeros(len(s.items), np.int64)
    once = new.copy()
    once[1:] |= doc[1:] != doc[:-1]  # places of a run ascend, and so do their documents
    docs = np.add.reduceat(once, starts, dtype=np.int64) if len(starts) else starts
    code[at] = lead
    first = place[starts]
    lead, item = code[first], s.items[first + n - 1]
    part, number = part[lead], number[lead]
    order, cuts = by_part(part_of(np.stack([part, number, item], 1), parts))
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    code[place] = rank[np.cumsum(new) - 1]
    return at, code[at], cuts, (part[order], number[order], item[order], docs[order])


def items_led(s: Sequence, parts: int):  # noqa: ANN201
    """Runs of two items: the items themselves lead."""
    at, number = np.flatnonzero(s.items), np.arange(int(s.items.max(initial=0)) + 1)
    return led(s, 2, at, s.items[at], np.zeros(len(number), np.int64), number, parts)


def asked(chunk: int, cuts: list[tuple[int, int, int]], columns: tuple[np.ndarray, ...]) -> Iterator[tuple]:
    for part, i, j in cuts:
        yield ASKED, chunk, part, *(f(c[i:j]) for f, c in zip((rising, rising, tight, tight), columns, strict=True))


def answered(rows: DataFrame, p: MineParams) -> DataFrame:
    """ANSWER to ASKED."""

    def run(rows: pa.Table) -> pa.Table:
        own, rows = rows.column("part")[0].as_py(), rows.sort_by("chunk")
        each = [[f(b) for b in rows.column(c).to_pylist()] for c, f in (("a", risen), ("b", risen), ("c", loose), ("d", loose))]
        cuts = np.cumsum([0, *(len(x) for x in each[0])]).tolist()
        part, number, item, docs = (np.concatenate(x) for x in each)
        order, new = in_order(part, number, item)  # stable: the first of equal runs is where it is at home
        support = np.add.reduceat(docs[order], np.flatnonzero(new))
        often, group = support >= p.min_sup_global, np.empty(len(order), np.int64)
        if int(often.sum()) >> 32:
            raise ValueError("more runs of one part than numbers")
        group[order] = np.cumsum(new) - 1
        home = np.empty(len(order), bool)
        home[order] = new
        numbers, kept = np.cumsum(often) - 1, often[group]
        out = []
        for chunk, i, j in zip(rows.column("chunk").to_pylist(), cuts[:-1], cuts[1:], strict=True):
            at = np.flatnonzero(kept[i:j]) + i
            out.append((chunk, own, bits(kept[i:j]), rising(numbers[group[at]]), bits(home[at]), tight(support[group[at[home[at]]]])))
        return table_of(out, ANSWER)

    return rows.where(F.col("kind") == ASKED).select("chunk", "part", "a", "b", "c", "d").groupBy("part").applyInArrow(run, ANSWER)


def begun(docs: DataFrame, parts: int) -> DataFrame:
    """The ROUND over runs of two items; which places are open is worked out again when the answers are there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                yield from table_of(list(asked(row["chunk"], *items_led(Sequence.of(row), parts)[2:])), ROUND).to_batches()

    return docs.mapInArrow(run, ROUND)


def moved(docs: DataFrame, rows: DataFrame | None, answers: DataFrame, n: int, parts: int, last: bool) -> DataFrame:
    """From a ROUND over runs of n items (None: begun) and the answers to it: HELD of n items and, unless it is the last, the ROUND over
    n + 1."""
    first_round = rows is None

    def run(chunk: pa.Table, known: pa.Table) -> pa.Table:
        if not chunk.num_rows or not known.num_rows:
            return table_of([], ROUND)
        row, known = chunk.to_pylist()[0], known.sort_by("part").to_pylist()  # OPEN has part -1
        s = Sequence.of(row)
        at, code = items_led(s, parts)[:2] if first_round else (np.flatnonzero(flags_of(known[0]["a"])), loose(known[0]["b"]))
        known = known[not first_round :]
        none = np.zeros(0, np.int64)
        kept = np.concatenate([none.astype(bool), *(flags_of(r["a"]) for r in known)])
        number = [risen(r["b"]) for r in known]
        part = np.concatenate([none, *(np.full(len(x), r["part"]) for x, r in zip(number, known, strict=True))])
        number, home, sup = (np.concatenate([none.astype(x[0].dtype) if x else none, *x]) for x in (number, [flags_of(r["c"]) for r in known], [loose(r["d"]) for r in known]))
        first = np.empty(len(kept), np.int64)
        first[code[::-1]] = at[::-1]
        first = first[kept][home.astype(bool)]
        out = [(HELD, row["chunk"], 0, planes(np.stack([s.items[first + k] for k in range(n)], 1)), squeezed(sup.astype("<i8")), squeezed(np.ones(len(first), bool)), None)] if len(first) else []
        if not last:
            still = kept[code]
            at, code, cuts, columns = led(s, n + 1, at[still], (np.cumsum(kept) - 1)[code[still]], part, number, parts)
            is_open = np.zeros(len(s.items), bool)
            is_open[at] = True
            out += [(OPEN, row["chunk"], -1, bits(is_open), tight(code), None, None), *asked(row["chunk"], cuts, columns)]
        return table_of(out, ROUND)

    known = answers if first_round else rows.where(F.col("kind") == OPEN).select(*answers.columns).unionByName(answers)
    return docs.groupBy("chunk").cogroup(known.groupBy("chunk")).applyInArrow(run, ROUND)


def grow(encoded: Encoded, p: MineParams) -> DataFrame:
    """encoding.FOUND, each frequent run in its home only."""
    found = [frequent_items(encoded)]
    rows = stored(begun(encoded.docs, encoded.chunks), "open") if p.max_len > 1 else None
    for n in range(2, p.max_len + 1):
        answers = stored(answered(rows, p), "answers")
        if n == 2:
            drop(rows)
        after = stored(moved(encoded.docs, rows if n > 2 else None, answers, n, encoded.chunks, n == p.max_len), "open")
        drop(*[rows] * (n > 2), answers)
        held = stored(after.where(F.col("kind") == HELD).select("part", "chunk", F.lit(n).alias("len"), F.col("a").alias("keys"), F.col("b").alias("sup"), F.col("c").alias("home")), "held")
        found.append(held)
        rows = after
    if rows is not None:
        drop(rows)
    return functools.reduce(DataFrame.unionByName, found).select(*(x.split(" ")[0] for x in FOUND.split(", ")))
