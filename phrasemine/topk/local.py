"""Top-k in one task over the index rows of D', with the dictionary as a broadcast of checked size.

Growth goes through items in order of min-des-sup, a group at a time; inside a group all prefixes of one length grow
at once. Every cut rests on a bound that holds, so breadth in place of depth changes no answer. Phrases are numbers,
ascending by (support, phrase), so ties of confidence and local support, whose supports are equal too, go by number.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..encoding import spread
from ..indexes.layout import ENTRY, ITEM, LINK, NODE, OUTSIDE, counts_of, unpack
from ..params import MineParams
from .common import RunStats, Threshold, scored

#: Entries of D' in its forward lists, and dictionary rows, up to which one task does the work.
LOCAL_ENTRIES, LOCAL_PHRASES = 32_000_000, 2_000_000
#: Items that grow together.
TOGETHER = 256
#: Entries, or bytes of packed rows, of D' that are counted at a time.
BLOCK = 4_000_000
NEVER = np.iinfo(np.int64).max


@dataclass(frozen=True)
class Known:
    """Phrases in the order of their numbers in the dictionary, all or those that some documents hold: by (place above + 1) << 32 | item + 1;
    supports, min-des-sup (NEVER for none), lengths; and numbers (places where none are given). Kernels know a phrase by its place here."""

    edge: np.ndarray
    pid: np.ndarray
    sup: np.ndarray
    mds: np.ndarray
    size: np.ndarray
    number: np.ndarray | None = None

    def __post_init__(self) -> None:
        if self.number is None:
            object.__setattr__(self, "number", np.arange(len(self.sup)))

    @staticmethod
    def of(phrases: DataFrame) -> Known:
        """At most LOCAL_PHRASES rows; the caller has counted them."""
        t = phrases.select("pid", "parent", "item", "sup_global", F.coalesce("mds", F.lit(NEVER)).alias("mds"), "len").toArrow()
        return Known._by_number(*(t.column(c).to_numpy() for c in ("pid", "parent", "item", "sup_global", "mds", "len")))

    @staticmethod
    def of_parts(parts: pa.Table) -> Known:
        """Of packed rows (see build.HELD) that hold every phrase once. What a phrase ends in is held, too."""
        rows = [r for r in parts.to_pylist() if r["n"]]
        whole = lambda c, kind="<i8": np.concatenate([np.zeros(0, kind), *(spread(r[c], kind) for r in rows)])
        last = np.concatenate([np.zeros(0, np.int64), *(spread(r["keys"], "<u4")[-r["n"] :].astype(np.int64) for r in rows)])
        size = np.repeat(np.array([r["len"] for r in rows], np.int64), [r["n"] for r in rows])
        final = np.concatenate([np.zeros(0, np.int64), *(spread(r["item"], "<i8") for r in rows if r["len"] == 1)])
        order = np.argsort(last[size == 1])
        item = final[order][np.searchsorted(last[size == 1][order], last)]
        return Known._by_number(whole("pid"), whole("above"), item, whole("sup"), whole("mds"), size)

    @staticmethod
    def _by_number(pid: np.ndarray, above: np.ndarray, item: np.ndarray, sup: np.ndarray, mds: np.ndarray, size: np.ndarray) -> Known:
        by = np.argsort(pid)
        number = pid[by]
        place, above = np.searchsorted(number, pid), np.where(above < 0, -1, np.searchsorted(number, above))
        edge = (above + 1) << 32 | (item + 1)
        order = np.argsort(edge)
        return Known(edge[order], place[order], sup[by], mds[by], size[by].astype(np.int64), number)

    def longer(self, above: np.ndarray, item: np.ndarray) -> np.ndarray:
        """The numbers of phrases made of `above` (-1 for nothing) and one more item, which are in the dictionary."""
        return self.pid[np.searchsorted(self.edge, (above + 1) << 32 | item)]


class Best:
    """The k best of what was offered."""

    def __init__(self, known: Known, p: MineParams) -> None:
        self.known, self.p, self.pid, self.local = known, p, np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.least = Threshold()

    def offer(self, pid: np.ndarray, local: np.ndarray) -> None:
        size = self.known.size[pid]
        fit = (size >= self.p.min_len) & (size <= self.p.max_len) & (local >= self.p.min_sup_local)
        if not fit.any():
            return
        pid, local = np.append(self.pid, pid[fit]), np.append(self.local, local[fit])
        order = np.lexsort((pid, -local, -local / self.known.sup[pid]))[: self.p.k]
        self.pid, self.local = pid[order], local[order]
        if len(order) == self.p.k:
            self.least = Threshold(int(self.local[-1]), int(self.known.sup[self.pid[-1]]), True)

    def may_enter(self, local: np.ndarray | int, over: np.ndarray | int, support: np.ndarray | int) -> np.ndarray:
        """Whether something with confidence at most local / over and support at most `support` can still enter."""
        t = self.least
        if not t.full:
            return np.ones(np.shape(local), bool)
        left, right = np.minimum(local, over).astype(object) * t.over if np.max(over, initial=1) > 1 << 40 else np.minimum(local, over) * t.over, over * t.local
        return (left > right) if self.p.ties == "any" else (left > right) | ((left == right) & (np.asarray(support) >= t.local))


def blocks(rows: list, entries: int = BLOCK) -> Iterator[list]:
    """Rows of about so many entries together."""
    at = np.cumsum([len(r) for r in rows]) // entries
    cuts = [0, *(np.flatnonzero(np.diff(at)) + 1).tolist(), len(rows)]
    return (rows[i:j] for i, j in zip(cuts[:-1], cuts[1:], strict=True))


#: In the byte of a node's lengths: its branch ends here.
LAST = 0x40


def _nodes(blobs: list[bytes]) -> tuple[np.ndarray, ...]:
    """Of all documents in narrow arrays, filled in place since those of D' are all in memory at once: where each document begins, items and
    lengths (with LAST) of nodes, where the links of each begin, their targets, and outside links."""
    counts = np.array([counts_of(b) for b in blobs])
    base, links, outside = (np.concatenate([[0], np.cumsum(c)]) for c in counts.T)
    if base[-1] >> 31:
        raise ValueError("more nodes than one task can number")
    item, lens = np.empty(base[-1], np.int32), np.empty(base[-1], np.uint8)
    source, target, roots = np.empty(links[-1], np.int32), np.empty(links[-1], np.int32), np.empty(outside[-1], np.int32)
    for k, b in enumerate(blobs):
        n, i = unpack(b), int(base[k])
        if int(n.items.max(initial=0)) >> 31:
            raise ValueError("more items than one task can number")
        item[i : base[k + 1]], lens[i : base[k + 1]] = n.items, n.lens | np.where(n.last, LAST, 0)
        source[links[k] : links[k + 1]], target[links[k] : links[k + 1]], roots[outside[k] : outside[k + 1]] = n.source + i, n.target + i, n.roots + i
    first = np.empty(base[-1] + 1, np.int32)
    for i in range(0, len(first), BLOCK):
        first[i : i + BLOCK] = np.searchsorted(source, np.arange(i, min(i + BLOCK, len(first)), dtype=np.int32))
    return base, item, lens, first, target, roots


class Walk:
    """The packed forests or graphs of D' with the front of a growth: places, and the phrase of each. Made once for all growths over them."""

    def __init__(self, blobs: list[bytes], kind: str, known: Known) -> None:
        self.kind, self.known, self.n_docs = kind, known, len(blobs)
        self.base, self.item, self.lens, self.first, self.target, roots = _nodes(blobs) if blobs else (np.zeros(1, np.int64), *(np.zeros(0, np.int32) for _ in range(5)))
        own = self.item[roots]
        used = np.flatnonzero(np.bincount(own))
        number = np.zeros(int(used[-1]) + 1 if len(used) else 1, np.int32)
        pid = known.longer(np.full(len(used), -1), used)
        order = np.lexsort((used, known.mds[pid]))
        number[used[order]] = np.arange(len(used), dtype=np.int32)  # in the order of min-des-sup
        own = number[own]
        by_rank = np.argsort(own, kind="stable")
        self.cuts = np.concatenate([[0], np.cumsum(np.bincount(own, minlength=len(used)))])
        self.roots, self.pid = roots[by_rank], pid[order]

    def owner(self) -> np.ndarray:
        return np.searchsorted(self.base, self.place, "right") - 1

    def begin(self, low: int, high: int) -> int:
        """From the outside links of the items of these ranks; how many."""
        place = self.roots[self.cuts[low] : self.cuts[high]]
        begins = (self.lens[place] & 1) > 0
        phrase = np.repeat(self.pid[low:high], np.diff(self.cuts[low : high + 1]))
        self.place, self.phrase = place[begins].astype(np.int64), phrase[begins]
        return len(place)

    def counted(self, length: int) -> tuple[np.ndarray, np.ndarray]:
        found, self.back = np.unique(self.phrase, return_inverse=True)
        return found, np.bincount(self.back, minlength=len(found)) if length == 1 else np.bincount(np.unique(self.back * self.n_docs + self.owner()) // self.n_docs, minlength=len(found))

    def keep(self, keep: np.ndarray) -> None:
        self.place, self.phrase = self.place[keep[self.back]], self.phrase[keep[self.back]]

    def step(self, length: int) -> tuple[int, int]:
        """One item on, to the next node and over links; how many of each."""
        one, far = self.ways(length)
        return len(one), len(far)

    def ways(self, length: int) -> tuple[np.ndarray, np.ndarray]:
        """`step`; from which of the places it goes to the next node, and from which over a link."""
        place, phrase, far = self.place, self.phrase, np.zeros(0, np.int64)
        one = np.flatnonzero((self.lens[place] & LAST) == 0)
        one = one[(self.lens[place[one] + 1] >> length & 1) > 0]
        to = place[one] + 1
        if self.kind == "forest" or length == 1:
            n = (self.first[place + 1] - self.first[place]).astype(np.int64)
            link = np.repeat(self.first[place], n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
            target, lead = self.target[link], np.repeat(np.arange(len(place)), n)
            ok = (self.lens[target] >> length & 1) > 0
            to, far = np.append(to, target[ok]), lead[ok]
        phrase = self.known.longer(np.append(phrase[one], phrase[far]), self.item[to]) if len(to) else np.zeros(0, np.int64)
        once = np.unique(phrase * self.base[-1] + to)  # a place may be reached twice in a graph
        self.place, self.phrase = (once % self.base[-1], once // self.base[-1]) if len(once) else (once, once)
        return one, far


class Seen:
    """What the documents of D' together hold of each phrase, known by its place: in how many of them it stands, over how many steps to the next
    node and over links it grows, and outside links; made of any share of D' at a time, and added up."""

    COUNTS = ("local", "one", "far", "roots")

    def __init__(self, known: Known) -> None:
        self.known, self.n_docs = known, 0
        self.local, self.one, self.far, self.roots = (np.zeros(len(known.number), np.int64) for _ in range(4))

    def add(self, n_docs: int, phrase: np.ndarray, counts: list[np.ndarray]) -> None:
        """Phrases ascend, each once."""
        self.n_docs += n_docs
        for c, n in zip(self.COUNTS, counts, strict=True):
            getattr(self, c)[phrase] += n
        self.__dict__.pop("pid", None)

    @cached_property
    def pid(self) -> np.ndarray:
        """Items in the order of `Walk`."""
        single = self.known.pid[: np.searchsorted(self.known.edge, 1 << 32)]  # by item
        single = single[self.roots[single] > 0]
        return single[np.argsort(self.known.mds[single], kind="stable")]

    def begin(self, low: int, high: int) -> int:
        own = self.pid[low:high]
        self.place = own[self.local[own] > 0]
        return int(self.roots[own].sum())

    def counted(self, length: int) -> tuple[np.ndarray, np.ndarray]:
        self.place = np.sort(self.place)
        return self.place, self.local[self.place]

    def keep(self, keep: np.ndarray) -> None:
        self.place = self.place[keep]

    def step(self, length: int) -> tuple[int, int]:
        n = int(self.one[self.place].sum()), int(self.far[self.place].sum())
        low, high = (np.searchsorted(self.known.edge, (self.place + k) << 32) for k in (1, 2))
        size = high - low
        longer = self.known.pid[np.repeat(low, size) + np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)]
        self.place = longer[self.local[longer] > 0]
        return n

    def merged(self, low: int, high: int) -> tuple[np.ndarray, np.ndarray]:
        some = np.flatnonzero((self.local > 0) & (self.known.sup >= low) & (self.known.sup < high))
        return some, self.local[some]


def grow(blobs: list[bytes], kind: str, known: Known, p: MineParams) -> tuple[Best, RunStats]:
    """Growth over the packed forests or graphs of D'."""
    return grown(Walk(blobs, kind, known), known, p)


def grown(walk: Walk | Seen, known: Known, p: MineParams) -> tuple[Best, RunStats]:
    """Growth with its cuts, over nodes or over what all nodes have been found to hold: the same phrases grow and the same bytes are counted."""
    best, stats = Best(known, p), RunStats(path="local")
    n_docs, pid = walk.n_docs, walk.pid
    for low in range(0, len(pid), TOGETHER):
        m, high = int(known.mds[pid[low]]), min(low + TOGETHER, len(pid))
        if m == NEVER or (p.early_stop and not best.may_enter(n_docs, m, n_docs)):
            break
        stats.bands += 1
        stats.items += high - low
        stats.bytes_read += walk.begin(low, high) * (OUTSIDE + NODE)
        for length in range(1, p.max_len + 1):
            stats.levels += 1
            found, local = walk.counted(length)
            keep = (local >= p.min_sup_local) & (known.mds[found] < NEVER)
            best.offer(found[keep], local[keep])
            if p.prune:
                live = keep.copy()
                live[keep] = best.may_enter(local[keep], known.mds[found[keep]], local[keep])
                stats.pruned += int((keep & ~live).sum())
                keep = live
            stats.grown += int(keep.sum())
            if length == p.max_len or not keep.any():
                break
            walk.keep(keep)
            one, far = walk.step(length)
            stats.bytes_read += one * NODE + far * (NODE + LINK)
            if not len(walk.place):
                break
    return best, stats


def forward(lists: list[np.ndarray], known: Known, p: MineParams) -> tuple[Best, RunStats]:
    """Lists of support << 32 | number, ascending: merged by bands of support, until what is left cannot enter."""
    n_docs, lists = len(lists), [x for x in lists if len(x)]

    def merged(low: int, high: int) -> tuple[np.ndarray, np.ndarray]:
        found = []
        for block in blocks(lists):
            part = np.concatenate(block)
            part = part[(part >> 32 >= low) & (part >> 32 < high)] if p.early_stop else part
            found.append(np.unique(part, return_counts=True))
        e, n = found[0]
        if len(found) > 1:
            e, at = np.unique(np.concatenate([x for x, _ in found]), return_inverse=True)
            n = np.bincount(at, np.concatenate([x for _, x in found]), len(e)).astype(np.int64)
        return np.searchsorted(known.number, e & 0xFFFFFFFF), n

    return by_bands(merged, max((int(x[-1]) >> 32 for x in lists), default=-1), n_docs, known, p)


def by_bands(merged: Callable, top: int, n_docs: int, known: Known, p: MineParams) -> tuple[Best, RunStats]:
    """merged: the phrases with supports from low to below high, and in how many documents each stands; top: the largest support, -1 for none."""
    best, stats = Best(known, p), RunStats(path="local")
    low, high = (p.min_sup_global, p.min_sup_global * 2) if p.early_stop else (0, max(top, 0) + 1)
    while low <= top:
        if p.early_stop and not best.may_enter(n_docs, low, n_docs):
            break
        stats.bands += 1
        phrase, n = merged(low, high)
        stats.bytes_read += int(n.sum()) * ENTRY
        best.offer(phrase, n)
        low, high = high, high * 2
    return best, stats


def premax(blobs: list[bytes], known: Known, p: MineParams) -> tuple[Best, RunStats]:
    """Every prefix of every listed phrase; each stored item is one phrase of its document, so nothing is counted twice."""
    best, stats = Best(known, p), RunStats(path="local")
    counts = np.zeros(len(known.sup), np.int64)
    for block in blocks(blobs):
        for _, pid in _prefixes(block, known, p):
            stats.bytes_read += len(pid) * ITEM
            np.add.at(counts, *np.unique(pid, return_counts=True))
    some = np.flatnonzero(counts)
    best.offer(some, counts[some])
    return best, stats


def _prefixes(blobs: list[bytes], known: Known, p: MineParams) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each length the phrases of these documents: whose, as a number among them, and which. Each stored item is one."""
    wide = [b for b in blobs if b[0]]
    words = [(np.frombuffer(b, ">u8", offset=1).astype(np.uint64)) for b in wide] + [(np.frombuffer(b, ">u4", offset=1).astype(np.uint64)) for b in blobs if not b[0]]
    owner = np.repeat(np.array([k for w in (1, 0) for k, b in enumerate(blobs) if (b[0] > 0) == w], np.int64), [len(w) for w in words])
    shifts = np.repeat(np.array([56] * len(wide) + [24] * (len(blobs) - len(wide)), np.uint64), [len(w) for w in words])
    flat = np.concatenate([np.zeros(0, np.uint64), *words])
    if not len(flat):
        return
    flags, item = (flat >> shifts).astype(np.int64), (flat & ((np.uint64(1) << shifts) - np.uint64(1))).astype(np.int64)
    head = flags > 0
    entry = np.cumsum(head) - 1
    at = np.flatnonzero(head)
    depth = (flags[at] & 7)[entry] + np.arange(len(flat)) - at[entry]
    table = np.zeros((len(at), p.max_len), np.int64)
    table[entry, depth] = item
    lastly = np.zeros(table.shape, np.int64)
    lastly[entry, depth] = entry
    lastly = np.maximum.accumulate(lastly, 0)  # the entry that an item before the stored ones comes from
    pid = np.full(len(at), -1)
    size = np.zeros(len(at), np.int64)
    np.maximum.at(size, entry, depth + 1)
    shared = flags[at] & 7
    for d in range(int(size.max())):
        live = np.flatnonzero(size > d)
        pid[live] = known.longer(pid[live], table[lastly[live, d], d])
        new = live[shared[live] <= d]
        yield owner[at[new]], pid[new]


def held_in(rows: list, kind: str, known: Known, p: MineParams) -> tuple[tuple[np.ndarray, ...], ...]:
    """What each document of some index rows holds: (document, phrase) once for every phrase; (document, phrase, steps to the next node,
    steps over links) of those that go on; (document, item) of outside links. Documents ascend."""
    none = np.zeros(0, np.int64)
    if kind == "forward":
        flat = np.concatenate([none, *rows])
        return (np.repeat(np.arange(len(rows)), [len(x) for x in rows]), np.searchsorted(known.number, flat & 0xFFFFFFFF)), (none,) * 4, (none,) * 2
    if kind == "premax":
        stands, grows, links = [*_prefixes(rows, known, p)], [], []
    else:
        walk = Walk(rows, kind, known)
        walk.begin(0, len(walk.pid))
        stands, grows, links = [], [], [(np.searchsorted(walk.base, walk.roots, "right") - 1, np.repeat(walk.pid, np.diff(walk.cuts)))]
        for length in range(1, p.max_len + 1):
            if not len(walk.place):
                break
            code, back = np.unique(walk.owner() * len(known.sup) + walk.phrase, return_inverse=True)
            doc, phrase = code // len(known.sup), code % len(known.sup)
            stands.append((doc, phrase))
            if length < p.max_len:
                one, far = (np.bincount(back[x], minlength=len(code)) for x in walk.ways(length))
                on = np.flatnonzero(one + far)
                grows.append((doc[on], phrase[on], one[on], far[on]))

    def whole(parts: list[tuple[np.ndarray, ...]], n: int) -> tuple[np.ndarray, ...]:
        columns = [np.concatenate([none, *(x[k] for x in parts)]) for k in range(n)]
        order = np.argsort(columns[0].astype(np.uint16) if len(rows) < 1 << 16 else columns[0], kind="stable")
        return tuple(c[order] for c in columns)

    return whole(stands, 2), whole(grows, 4), whole(links, 2)


def over_seen(seen: Seen, kernel: str, known: Known, p: MineParams) -> tuple[Best, RunStats]:
    """A kernel over what all documents of D' hold: its answers and the bytes that it reads of them."""
    if kernel in ("forest", "graph"):
        return grown(seen, known, p)
    some = np.flatnonzero(seen.local)
    if kernel == "forward":
        return by_bands(seen.merged, int(known.sup[some].max(initial=-1)), seen.n_docs, known, p)
    best, stats = Best(known, p), RunStats(path="local", bytes_read=int(seen.local.sum()) * ITEM)
    best.offer(some, seen.local[some])
    return best, stats


METHODS: dict[str, tuple[str, Callable]] = {
    "forward": ("forward", forward), "premax": ("premax", premax), "forest": ("forest", lambda rows, known, p: grow(rows, "forest", known, p)), "graph": ("graph", lambda rows, known, p: grow(rows, "graph", known, p)),
}
STATS = ("bytes_read", "items", "grown", "pruned", "bands", "levels")


def rows_in(own: pa.Array) -> list:
    """Lists as arrays, and packed bytes, without an object an entry."""
    if pa.types.is_binary(own.type):
        return own.to_pylist()
    flat, at = own.flatten().to_numpy(), np.concatenate([[0], np.cumsum(own.value_lengths().to_numpy())])
    return [flat[i:j] for i, j in zip(at[:-1], at[1:], strict=True)]


def mine(index: DataFrame, method: str, subset: DataFrame | None, known: Broadcast, p: MineParams = MineParams()) -> DataFrame:
    """(pid, sup_local, sup_global, stat, value): the answers, and the counters as further rows. One task; the caller has checked sizes.
    No subset: of all rows of the index, which that task then reads itself."""
    column, kernel = METHODS[method]
    rows = index.select("doc_id", F.col(column).alias("row"))
    rows = rows.select("row").coalesce(1) if subset is None else rows.join(subset, "doc_id", "left_semi").select("row").repartition(1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list = []
        for batch in batches:
            held += rows_in(batch.column(0))
        best, stats = kernel(held, known.value, p)
        n, names = len(best.pid), list(STATS)
        yield pa.RecordBatch.from_arrays([
            pa.array([*known.value.number[best.pid].tolist(), *[None] * len(names)], pa.int64()), pa.array([*best.local.tolist(), *[None] * len(names)], pa.int64()), pa.array([*known.value.sup[best.pid].tolist(), *[None] * len(names)], pa.int64()),
            pa.array([None] * n + names, pa.string()), pa.array([None] * n + [getattr(stats, x) for x in names], pa.int64()),
        ], names=["pid", "sup_local", "sup_global", "stat", "value"])

    return rows.mapInArrow(run, "pid long, sup_local long, sup_global long, stat string, value long")


def named(answers: DataFrame, phrases: DataFrame, p: MineParams) -> DataFrame:
    """At most k answers with their phrases, ready to be ranked."""
    return scored(F.broadcast(answers.where("stat is null").select("pid", "sup_local", "sup_global")).join(phrases.select("pid", "phrase", "len"), "pid"), p)
