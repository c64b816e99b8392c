"""Repeated byte strings across and inside documents, and their removal.

A byte goes if any 200-byte string that covers it starts anywhere else too. Suffixes are compared one bucket of their
hashes at a time, so that memory is bounded by a bucket. Long ties are resolved through a cover of the text that is
worked out first: places chosen by content cut every text into segments, and each segment carries the class of the
run that begins with it and reaches at least 200 bytes past its end. Places inside a segment whose run occurs twice
need no comparison at all; places whose whole segments do not all occur twice cannot repeat. Only what lies between
is compared, as classes of equal 200-byte windows.

The cover is chosen by content, not by position modulo a difference cover: equal windows then hold the same sample
places, so classes can be joined by hash across machines, which ranks of position-chosen samples cannot be without
random access to all texts (see README).
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Prefix, byte_codes, key_rows, met, mixed, one_text_each, packed, pieces, powers, prefix_hash, row_key, span_hash, stored, text_bytes, text_key, unpacked, utf8

_codes, _codes2 = byte_codes(11), byte_codes(12)


@dataclass(frozen=True)
class Repeats:
    """length: bytes of a repeated string. anchor: bytes that choose a sample place; one place in `spacing` is chosen.
    entries: of a bucket that one task holds."""

    length: int = 200
    anchor: int = 16
    spacing: int = 28
    entries: int = 1_500_000


def sample_places(prefix: Prefix, r: Repeats, step: int = 1 << 18) -> np.ndarray:
    """Places whose next `anchor` bytes hash into one of `spacing` equal shares of all hashes."""
    found, share = [np.zeros(0, np.int64)], np.uint64((1 << 64) // r.spacing)
    _, down = powers(len(prefix))
    for low in range(0, len(prefix) - r.anchor, step):
        high = min(low + step, len(prefix) - r.anchor)
        x = (prefix.sums[low + r.anchor : high + r.anchor] - prefix.sums[low:high]) * down[low:high]
        found.append(low + np.flatnonzero((x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93) < share))
    return np.concatenate(found)


def bare_places(n: int, places: np.ndarray, r: Repeats) -> np.ndarray:
    """Starts of the strings of `length` bytes that hold fewer than two sample places, so no whole segment."""
    seen = np.zeros(n + 1, np.int32)
    seen[places + 1] = 1
    np.cumsum(seen, out=seen)
    last = n - r.length + 1
    return np.flatnonzero(seen[r.length - r.anchor + 1 : r.length - r.anchor + 1 + last] - seen[:last] < 2) if last > 0 else np.zeros(0, np.int64)


def segments(prefix: Prefix, places: np.ndarray, r: Repeats) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hash of each segment (from a place to the end of the next one's anchor); hash of each run, which goes on until every
    string of `length` bytes that starts in the segment is inside; whether there is such a run; where it ends."""
    if len(places) < 2:
        return np.zeros(0, np.uint64), np.zeros(0, np.uint64), np.zeros(0, bool), np.zeros(0, np.int64)
    starts, nexts = places[:-1], places[1:]
    seg = span_hash(prefix, starts, nexts + r.anchor)
    last = np.searchsorted(places, nexts - 1 + r.length - r.anchor)
    has = last < len(places)
    ends = np.where(has, places[np.minimum(last, len(places) - 1)] + r.anchor, 0)
    run = np.zeros(len(starts), np.uint64)
    run[has] = span_hash(prefix, starts[has], ends[has])
    return seg, run, has, ends


#: Kinds of entries; they never share a hash.
SEGMENT, RUN, WINDOW = 0, 1, 2
_TURNS = tuple(np.uint64(x) for x in (0, 0x5851F42D4C957F2D, 0xC2B2AE3D27D4EB4F))


def _entries(data: np.ndarray, r: Repeats) -> tuple[np.ndarray, np.ndarray]:
    """Hashes, and 3 * number + kind, of a text's segments, of its runs, and of the windows that hold no segment."""
    prefix = prefix_hash(data, _codes)
    places = sample_places(prefix, r)
    seg, run, has, _ = segments(prefix, places, r)
    bare = bare_places(len(data), places, r)
    numbers = (np.arange(len(seg)), np.flatnonzero(has), bare)
    hashes = (seg, run[has], span_hash(prefix, bare, bare + r.length))
    return np.concatenate([h ^ t for h, t in zip(hashes, _TURNS, strict=True)]), np.concatenate([k * 3 + kind for kind, k in enumerate(numbers)])


def _handed(owner: np.ndarray, keys: np.ndarray, fact: np.ndarray, n_buckets: int) -> tuple[list[int], list[bytes]]:
    """Facts on their way to their owners: one blob for each bucket of owners, so that rows do not grow with owners times buckets."""
    to = (keys.view(np.uint32).reshape(-1, 4)[:, 0] % np.uint32(n_buckets)).astype(np.int64)[owner]
    order = np.argsort(to, kind="stable")
    cuts = np.searchsorted(to[order], np.arange(n_buckets + 1))
    buckets, blobs = [], []
    for b in np.flatnonzero(cuts[1:] > cuts[:-1]).tolist():
        at = order[cuts[b] : cuts[b + 1]]
        used, own = np.unique(owner[at], return_inverse=True)
        buckets.append(b)
        blobs.append(b"".join(x.tobytes() for x in (np.array([len(at), len(used)], np.int64), keys[used], own.astype(np.uint32), fact[at].astype(np.uint32))))
    return buckets, blobs


def _gathered(rows: pa.Table) -> pa.Table:
    """One row for each owner, with all its facts as bytes."""
    owners, facts, keys, before = [], [], [], 0
    for blob in rows.column("blob").to_pylist():
        n, m = np.frombuffer(blob, np.int64, 2).tolist()
        keys.append(np.frombuffer(blob, "V16", m, 16))
        owners.append(np.frombuffer(blob, np.uint32, n, 16 + 16 * m).astype(np.int64) + before)
        facts.append(np.frombuffer(blob, np.uint32, n, 16 + 16 * m + 4 * n))
        before += m
    names, number = np.unique(np.concatenate(keys), return_inverse=True)
    owner, fact = number[np.concatenate(owners)], np.concatenate(facts)
    order = np.argsort(owner, kind="stable")
    cuts = np.searchsorted(owner[order], np.arange(len(names) + 1)).tolist()
    fact = fact[order]
    return pa.table({"tkey": pa.array(names.tolist(), pa.binary()), "facts": pa.array([fact[i:j].tobytes() for i, j in zip(cuts[:-1], cuts[1:], strict=True)], pa.binary())})


class Sent:
    """Hashes that a task has sent on, in a table of fixed size. A hash goes out twice at most while it is remembered: the second
    entry shows that the first repeats, further ones need no comparison."""

    def __init__(self, slots: int = 1 << 19) -> None:
        self.hashes, self.times = np.zeros(slots, np.uint64), np.zeros(slots, np.uint8)

    def fresh(self, h: np.ndarray) -> np.ndarray:
        """Which of the distinct hashes h still have to be sent."""
        slot = (h & np.uint64(len(self.hashes) - 1)).astype(np.int64)
        hit = (self.hashes[slot] == h) & (self.times[slot] > 0)
        send = ~hit | (self.times[slot] < 2)
        self.times[slot] = np.where(hit, np.minimum(self.times[slot] + 1, 2), 1)
        self.hashes[slot] = h
        # of several hashes of one slot only the last is remembered
        self.times[slot[self.hashes[slot] != h]] = 1
        return send


def _split(h: np.ndarray, same: np.ndarray, sent: Sent) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of hashes in ascending order, `same` telling which equal the one before: those to compare, those known to repeat, and
    for each whether this batch shows that it repeats."""
    first = np.flatnonzero(~same)
    more = np.zeros(len(h), bool)
    more[first] = np.append(same, False)[first + 1]
    go = sent.fresh(h[first])
    return first[go], np.concatenate([np.flatnonzero(same), first[~go]]), more


def _cover(docs: DataFrame, r: Repeats, n_buckets: int) -> DataFrame:
    """Entries of all texts, by bucket of their hashes. Equal texts of a batch go out once, and so do equal hashes, marked
    as repeated; the others of them, and what the task has sent twice already, are reported at once (done). So a hot
    string adds to its bucket two entries a task."""
    names = ["bucket", "blob", "done"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memory = Sent()
        for whole in batches:
            for batch in pieces(whole):
                data, offsets = utf8(batch.column("text"))
                keys = key_rows(batch.column("tkey"))
                h, owner, fact = [], [], []
                for k in np.unique(keys, return_index=True)[1].tolist():
                    if offsets[k + 1] - offsets[k] >= r.length:
                        x, f = _entries(data[offsets[k] : offsets[k + 1]], r)
                        h.append(x)
                        fact.append(f)
                        owner.append(np.full(len(x), k))
                if not h:
                    continue
                h, owner, fact = np.concatenate(h), np.concatenate(owner), np.concatenate(fact)
                order = np.argsort(h, kind="stable")
                new, known, twice = _split(h[order], np.concatenate([[False], h[order[1:]] == h[order[:-1]]]), memory)
                more = np.zeros(len(h), np.int64)
                more[order] = twice
                rest, sent = order[known], np.sort(order[new])
                buckets, blobs = _handed(owner[rest], keys, fact[rest] * 2, n_buckets)
                done = [True] * len(blobs)
                for b, blob in packed(h[sent], owner[sent], keys, n_buckets, (fact * 2 + more)[sent]):
                    buckets.append(b)
                    blobs.append(blob)
                    done.append(False)
                yield pa.RecordBatch.from_arrays([pa.array(buckets, pa.int32()), pa.array(blobs, pa.binary()), pa.array(done)], names)

    return docs.select("text", "tkey").mapInArrow(run, "bucket int, blob binary, done boolean")


def _repeated_hashes(rows: pa.Table, n_buckets: int) -> pa.Table:
    """The entries whose hash another entry has. The first of each equal set is marked as its example."""
    whole, rows = rows.filter(rows.column("done")), rows.filter(pc.invert(rows.column("done")))
    h, owner, keys, (fact,) = unpacked(rows.column("blob").to_pylist(), 1)
    by = np.lexsort((fact, owner, h))
    h, owner, fact = h[by], owner[by], fact[by].astype(np.int64)
    known, fact = fact & 1, fact >> 1
    fresh = np.ones(len(h), bool)  # a text that stands in several batches brings the same entry again
    fresh[1:] = (h[1:] != h[:-1]) | (owner[1:] != owner[:-1]) | (fact[1:] != fact[:-1])
    at = np.cumsum(fresh) - 1
    known = np.bincount(at, known) > 0 if len(h) else np.zeros(0, bool)
    h, owner, fact = h[fresh], owner[fresh], fact[fresh]
    same = h[1:] == h[:-1]
    twice = known.copy()
    twice[1:] |= same
    twice[:-1] |= same
    example = np.ones(len(h), bool)
    example[1:] = ~same
    buckets, blobs = _handed(owner[twice], keys, fact[twice] * 2 + example[twice], n_buckets)
    return pa.concat_tables([whole.select(["bucket", "blob"]), pa.table({"bucket": pa.array(buckets, pa.int32()), "blob": pa.array(blobs, pa.binary())})])


def _spread(edge: np.ndarray, low: np.ndarray, high: np.ndarray) -> None:
    np.add.at(edge, low, 1)
    np.add.at(edge, high, -1)


def _decide(data: np.ndarray, marks: bytes, r: Repeats) -> tuple[np.ndarray, np.ndarray]:
    """For a text and its repeated entries: places known to repeat, and places that must be compared."""
    entry = np.frombuffer(marks, np.uint32).astype(np.int64)
    first, entry = (entry & 1).astype(bool), entry >> 1
    kind, entry = entry % 3, entry // 3
    prefix = prefix_hash(data, _codes)
    places = sample_places(prefix, r)
    n, m = len(data) - r.length + 1, max(len(places) - 1, 0)
    flow = np.zeros((3, len(data) + 2), np.int32)
    runs = entry[kind == RUN]
    _spread(flow[0], places[runs], places[runs + 1])
    shown = entry[(kind == RUN) & first]
    _spread(flow[1], places[shown], places[shown + 1])
    # a segment that occurs once rules out every string that holds it whole
    once = np.ones(m, bool)
    once[entry[kind == SEGMENT]] = False
    once = np.flatnonzero(once)
    low, high = np.maximum(0, places[once + 1] + r.anchor - r.length), places[once] + 1
    _spread(flow[2], low[low < high], high[low < high])
    flow = np.cumsum(flow, axis=1)[:, :n] > 0
    known, bare = flow[0], bare_places(len(data), places, r)
    ask = flow[1] | ~(known | flow[2])
    known[entry[kind == WINDOW]] = True
    ask[bare] = False  # such windows were compared with their like in the first round
    return known, ask


def _windows(texts: DataFrame, r: Repeats, n_buckets: int) -> DataFrame:
    """Two hashes of each window that must be compared, by bucket. Equal windows of a batch go out once, and of a task twice at
    most while it remembers them; the others are known to repeat (done), so a line of all documents makes no bucket large."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memory = Sent()
        for whole in batches:
            for batch in pieces(whole):
                data, offsets = utf8(batch.column("text"))
                keys = key_rows(batch.column("tkey"))
                h, owner, at, check = [], [], [], []
                for k, marks in enumerate(batch.column("marks").to_pylist()):
                    own = data[offsets[k] : offsets[k + 1]]
                    p = np.flatnonzero(_decide(own, marks, r)[1])
                    if len(p):
                        h.append(span_hash(prefix_hash(own, _codes), p, p + r.length))
                        check.append((span_hash(prefix_hash(own, _codes2), p, p + r.length) >> np.uint64(32)).astype(np.uint32))
                        owner.append(np.full(len(p), k))
                        at.append(p)
                if h:
                    h, owner, at, check = (np.concatenate(x) for x in (h, owner, at, check))
                    order = np.lexsort((check, h))
                    same = np.concatenate([[False], (h[order[1:]] == h[order[:-1]]) & (check[order[1:]] == check[order[:-1]])])
                    new, known, twice = _split(mixed(h[order] ^ check[order]), same, memory)
                    rest, sent = order[known], order[new]
                    buckets, blobs = _handed(owner[rest], keys, at[rest], n_buckets)
                    done = [True] * len(blobs)
                    for b, blob in packed(h[sent], owner[sent], keys, n_buckets, at[sent] * 2 + twice[new], check[sent]):
                        buckets.append(b)
                        blobs.append(blob)
                        done.append(False)
                    yield pa.RecordBatch.from_arrays([pa.array(buckets, pa.int32()), pa.array(blobs, pa.binary()), pa.array(done)], ["bucket", "blob", "done"])

    return texts.select("text", "tkey", "marks").mapInArrow(run, "bucket int, blob binary, done boolean")


def _equal_windows(rows: pa.Table, n_buckets: int) -> pa.Table:
    whole, rows = rows.filter(rows.column("done")), rows.filter(pc.invert(rows.column("done")))
    h, owner, keys, (at, check) = unpacked(rows.column("blob").to_pylist(), 2)
    by = np.lexsort((check, h))
    h, owner, at, check = h[by], owner[by], at[by].astype(np.int64), check[by]
    same = (h[1:] == h[:-1]) & (check[1:] == check[:-1])
    twice = (at & 1).astype(bool)
    twice[1:] |= same
    twice[:-1] |= same
    buckets, blobs = _handed(owner[twice], keys, at[twice] >> 1, n_buckets)
    return pa.concat_tables([whole.select(["bucket", "blob"]), pa.table({"bucket": pa.array(buckets, pa.int32()), "blob": pa.array(blobs, pa.binary())})])


def _kept(texts: DataFrame, r: Repeats) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in pieces(whole):
                data, offsets = utf8(batch.column("text"))
                removed, spans, shas = [], [], []
                for k, (marks, single) in enumerate(zip(batch.column("marks").to_pylist(), batch.column("single").to_pylist(), strict=True)):
                    own = data[offsets[k] : offsets[k + 1]]
                    starts, _ = _decide(own, marks, r)
                    starts[np.frombuffer(single or b"", np.uint32)] = True
                    p = np.flatnonzero(starts)
                    edge = np.zeros(len(own) + 1, np.int32)
                    _spread(edge, p, p + r.length)
                    gone = np.cumsum(edge)[:-1] > 0
                    removed.append(int(gone.sum()))
                    spans.append(int((np.diff(np.concatenate([[False], gone]).astype(np.int8)) == 1).sum()))
                    shas.append(hashlib.sha256(own[~gone].tobytes()).hexdigest())
                yield pa.RecordBatch.from_arrays([batch.column("tkey"), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(shas)], ["tkey", "n_removed", "n_spans", "kept"])

    return texts.mapInArrow(run, "tkey binary, n_removed long, n_spans long, kept string")


def remove_repeats(docs: DataFrame, r: Repeats = Repeats()) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for every row of docs(doc_id, text).

    Null texts count as empty. Texts shorter than `length` keep all their bytes. Texts that occur in several rows (repeated
    rows too) repeat each other: they lose everything. Other columns are ignored; an empty table gives an empty result.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    n_buckets = text_bytes(docs) * 2 // (r.entries * r.spacing) + 1
    texts = docs.withColumn("tkey", text_key())
    rows = texts.select("doc_id", row_key(), "tkey", F.octet_length("text").cast("long").alias("n_bytes"), F.sha2("text", 256).alias("sha"))
    facts = "bucket int, blob binary"
    repeated = _cover(texts, r, n_buckets).groupBy("bucket").applyInArrow(lambda t: _repeated_hashes(t, n_buckets), facts)
    marked = repeated.groupBy("bucket").applyInArrow(_gathered, "tkey binary, facts binary").withColumnRenamed("facts", "marks")
    once = rows.groupBy("tkey").agg(F.min("rid").alias("rid"), F.count("*").alias("n"), (F.count("*") > 1).alias("copied"))
    marks = stored(marked.join(once.drop("n"), "tkey"), "marks")
    windows = _windows(one_text_each(docs, marks), r, n_buckets)
    same = windows.groupBy("bucket").applyInArrow(lambda t: _equal_windows(t, n_buckets), facts)
    single = stored(same.groupBy("bucket").applyInArrow(_gathered, "tkey binary, facts binary").withColumnRenamed("facts", "single"), "windows")
    needed = marks.where("not copied").drop("copied").join(single, "tkey", "left")
    cut = _kept(one_text_each(docs, needed), r)
    # copies first, dealt over salts; what is left has a text of its own
    judged = met(rows, once.where("copied").select("tkey", "n", "copied"), "tkey")
    whole = F.col("copied").isNotNull() & (F.col("n_bytes") >= r.length)
    single = judged.where("copied is null").join(cut, "tkey", "left")
    joined = single.unionByName(judged.where("copied is not null"), allowMissingColumns=True)
    return joined.select(
        "doc_id", "n_bytes", F.when(whole, F.col("n_bytes")).otherwise(F.coalesce("n_removed", F.lit(0))).cast("long").alias("n_removed"),
        F.when(whole, F.lit(1)).otherwise(F.coalesce("n_spans", F.lit(0))).cast("long").alias("n_spans"),
        F.when(whole, F.sha2(F.lit(""), 256)).otherwise(F.coalesce("kept", "sha")).alias("kept_sha256"),
    )
