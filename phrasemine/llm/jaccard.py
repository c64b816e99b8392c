"""Near copies by exact Jaccard similarity of word shingles.

Method: sets are laid into tiles by size band. Inside a band the shingles are dealt into k parts by hash,
k being larger than any symmetric difference that a linked pair of the band can have, so a linked pair has
some part in common; only sets that share a part stand in one tile. Inside each tile bit counts of hashed
bitmap signatures bound the overlap from above; what passes forms small groups, which exact intersection of
sorted arrays settles. Nothing is sampled or capped: tiles and groups too large for a task are cut into chunks
and every pair of chunks is a task of its own.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NOT_SPACE, binary_rows, byte_codes, hashed_words, met, mixed, one_text_each, packed, pieces, row_key, stored, text_bytes, text_key, unpacked, unused, utf8
from .components import components, union_find

_ODD = tuple(np.uint64(x) for x in (0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3))


@dataclass(frozen=True)
class Join:
    """width: words of a shingle; link when den * intersection >= num * union. entries: of a bucket in one task;
    chunk: sets of a candidate group in one task."""

    width: int = 3
    num: int = 90
    den: int = 100
    entries: int = 1_000_000
    chunk: int = 3_000

    def bands(self, largest: int) -> np.ndarray:
        out = [1]
        while out[-1] <= largest:
            out.append(max(out[-1] + 1, out[-1] * 3 // 2))
        return np.array(out)

    def difference(self, size: np.ndarray) -> np.ndarray:
        """The most that two linked sets of at most `size` members can differ by."""
        return 2 * size * (self.den - self.num) // (self.den + self.num)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, shingle hash), sorted and distinct. With fewer words than `width`, the whole sequence is one shingle."""
    words, rows = hashed_words(data, offsets, NOT_SPACE, byte_codes(9, lower=True))
    n = len(offsets) - 1
    if not len(words):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    first = np.searchsorted(rows, np.arange(n))
    count = np.bincount(rows, minlength=n)
    h = np.zeros(len(words), np.uint64)
    for k in range(width):
        part = np.zeros(len(words), np.uint64)
        part[: len(words) - k] = words[k:]
        if k:  # a row that ends earlier than the shingle adds nothing
            part[(np.arange(len(words)) + k) >= (first + count)[rows]] = 0
        h = mixed(h * _ODD[0] + part + np.uint64(k))
    left = (first + count)[rows] - np.arange(len(words))
    keep = (left >= width) | ((np.arange(len(words)) == first[rows]) & (count[rows] < width))
    h, rows = h[keep], rows[keep]
    order = np.lexsort((h, rows))
    h, rows = h[order], rows[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (rows[1:] != rows[:-1])
    return rows[new], h[new]


def set_keys(rows: np.ndarray, h: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Size of each row's set, and 16 bytes that stand for it."""
    size = np.bincount(rows, minlength=n)
    keys = np.zeros((n, 2), np.uint64)
    some = np.flatnonzero(size)
    if len(some):
        at = np.searchsorted(rows, some)
        for k in (0, 1):
            keys[some, k] = mixed(np.add.reduceat(mixed(h * _ODD[k + 1]), at) + size[some].astype(np.uint64))
    return size, keys.view("V16").reshape(-1)


def part_signatures(rows: np.ndarray, h: np.ndarray, size: np.ndarray, join: Join) -> tuple[np.ndarray, np.ndarray]:
    """(signature, row): for each band that a set takes part in, the content of each of the band's parts."""
    bands = join.bands(int(size.max(initial=1)) * 3)
    out_h, out_r = [], []
    own = np.searchsorted(bands, size, "right") - 1
    for shift in (0, 1):
        band = own + shift
        low, high = bands[np.minimum(band, len(bands) - 1)], bands[np.minimum(band + 1, len(bands) - 1)] - 1
        k = join.difference(high) + 1
        takes = (size > 0) & (k > 1)
        if shift:
            takes &= size * join.den >= low * join.num
        if not takes.any():
            continue
        spare = np.where(high >= 100, 2, 0)
        k = k + spare
        k[~takes] = 0
        base = np.concatenate([[0], np.cumsum(k)])
        mine = takes[rows]
        r, x = rows[mine], h[mine]
        cell = base[r] + (mixed(x * _ODD[3] + np.uint64(shift) * np.uint64(0)) >> np.uint64(32)).astype(np.int64) * k[r] // (1 << 32)
        order = np.argsort(cell, kind="stable")
        cell, x = cell[order], x[order]
        at = np.flatnonzero(np.concatenate([[True], cell[1:] != cell[:-1]]))
        content = np.zeros(base[-1], np.uint64)
        content[cell[at]] = np.add.reduceat(mixed(x), at)
        filled = np.zeros(base[-1], bool)
        filled[cell[at]] = True
        of = np.repeat(np.arange(len(size)), k)
        part = np.arange(base[-1]) - base[of]
        # a pair agrees on more parts than `spare`; only sets with more empty parts than that need their empty ones
        empty = k - np.add.reduceat(np.append(filled, False).astype(np.int64), np.minimum(base[:-1], len(filled))) * (k > 0)
        keep = filled | (empty > spare)[of]
        sig = mixed(content + mixed((band[of] * 1_000_003 + part).astype(np.uint64)))
        out_h.append(sig[keep])
        out_r.append(of[keep])
    if not out_h:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return np.concatenate(out_h), np.concatenate(out_r)


def _sets(docs: DataFrame, join: Join) -> DataFrame:
    """Size and key of each row's set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in pieces(whole):
                rows, h = shingle_sets(*utf8(batch.column("text")), join.width)
                size, keys = set_keys(rows, h, batch.num_rows)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("tkey"), pa.array(size), pa.array([k if s else None for k, s in zip(keys.tolist(), size, strict=True)], pa.binary())], ["doc_id", "tkey", "n_shingles", "skey"])

    return docs.select("doc_id", "text", text_key().alias("tkey")).mapInArrow(run, "doc_id long, tkey binary, n_shingles long, skey binary")


def _parts(docs: DataFrame, join: Join, n_buckets: int) -> DataFrame:
    """Signatures of all parts, by bucket of their hashes; equal sets of a batch stand for one another."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in pieces(whole):
                rows, h = shingle_sets(*utf8(batch.column("text")), join.width)
                size, keys = set_keys(rows, h, batch.num_rows)
                chosen = np.zeros(batch.num_rows, bool)
                chosen[np.unique(keys, return_index=True)[1]] = True
                sig, owner = part_signatures(rows[chosen[rows]], h[chosen[rows]], np.where(chosen, size, 0), join)
                blobs = list(packed(sig, owner, keys, n_buckets))
                if blobs:
                    yield pa.RecordBatch.from_arrays([pa.array([b for b, _ in blobs], pa.int32()), pa.array([x for _, x in blobs], pa.binary())], ["bucket", "blob"])

    return docs.select("text").mapInArrow(run, "bucket int, blob binary")


def _shared_parts(rows: pa.Table) -> pa.Table:
    """(tile, skey) for every part that several sets share. Parts with the same members are one tile, named by them."""
    h, owner, keys, _ = unpacked(rows.column("blob").to_pylist(), 0)
    order = np.lexsort((owner, h))
    h, owner = h[order], owner[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (owner[1:] != owner[:-1])
    h, owner = h[new], owner[new]
    at = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.zeros(0, np.int64)
    count = np.diff(np.append(at, len(h)))
    own = keys.view(np.uint64).reshape(-1, 2)
    name = mixed(np.add.reduceat(mixed(own[owner, 0] ^ mixed(own[owner, 1])), at)) if len(h) else h
    _, first = np.unique(name, return_index=True)
    chosen = np.zeros(len(at), bool)
    chosen[first] = True
    chosen &= count > 1
    rows_of = np.repeat(chosen, count)
    return pa.table({"tile": pa.array(np.repeat(name, count)[rows_of].view(np.int64)), "skey": binary_rows(keys[owner[rows_of]])})


def bitmap(members: np.ndarray) -> np.ndarray:
    """A bit for each hash slot that a member falls on; one to two slots a member, a power of two of them."""
    words = max(64, 1 << int(max(len(members), 1) - 1).bit_length()) // 64
    slot = (members >> np.uint64(20)) & np.uint64(64 * words - 1)
    bits = np.zeros(words, np.uint64)
    np.bitwise_or.at(bits, (slot >> np.uint64(6)).astype(np.int64), np.uint64(1) << (slot & np.uint64(63)))
    return bits


def folded(bits: list[np.ndarray]) -> np.ndarray:
    """Bitmaps brought to the smallest size among them: slots are hashes modulo a power of two."""
    least = min(map(len, bits))
    return np.stack([np.bitwise_or.reduce(b.reshape(-1, least)) for b in bits])


def _features(texts: DataFrame, join: Join, members: bool) -> DataFrame:
    """Size and bitmap of each set, and its members where they are wanted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in pieces(whole):
                rows, h = shingle_sets(*utf8(batch.column("text")), join.width)
                cuts = np.searchsorted(rows, np.arange(batch.num_rows + 1))
                sets = [h[i:j] for i, j in zip(cuts[:-1], cuts[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column("skey"), pa.array([len(x) for x in sets], pa.int64()), pa.array([bitmap(x).tobytes() for x in sets], pa.binary()), pa.array([x.tobytes() if members else None for x in sets], pa.binary())], ["skey", "n", "bits", "members"])

    return texts.select("skey", "text").mapInArrow(run, "skey binary, n long, bits binary, members binary")


def linked(size: np.ndarray, bits: np.ndarray, sets: list[np.ndarray] | None, left: np.ndarray, right: np.ndarray, join: Join) -> list[tuple[int, int]]:
    """Edges that join, among sets[left] x sets[right], everything that links do; without `sets`, everything that the bit
    counts cannot rule out. All are row numbers."""
    count = np.bitwise_count(bits).sum(1).astype(np.int64)
    label = np.arange(len(size))
    right = right[np.argsort(size[right], kind="stable")]
    found: list[tuple[int, int]] = []
    for i in left[np.argsort(size[left], kind="stable")].tolist():
        n = size[i]
        lo, hi = np.searchsorted(size[right], [-(-n * join.num // join.den), n * join.den // join.num + 1])
        near = right[lo:hi]
        near = near[label[near] != label[i]]
        if not len(near):
            continue
        # each bit that only one side has is a member that the other lacks
        common = np.bitwise_count(bits[near] & bits[i]).sum(1)
        most = np.minimum(n - (count[i] - common), size[near] - (count[near] - common))
        near = near[(join.den + join.num) * most >= join.num * (n + size[near])]
        for j in near.tolist():
            if label[i] == label[j]:
                continue
            if sets is not None:
                both = len(np.intersect1d(sets[i], sets[j], assume_unique=True))
                if join.den * both < join.num * (n + size[j] - both):
                    continue
            found.append((i, j))
            old, new = max(label[i], label[j]), min(label[i], label[j])
            label[label == old] = new
    return found


def _compare(rows: pa.Table, join: Join, exact: bool) -> pa.Table:
    groups, keys, n, bits, members, side = (rows.column(c).to_pylist() for c in ("grp", "skey", "n", "bits", "members", "side"))
    order = sorted(range(len(groups)), key=lambda k: groups[k])
    a, b, begin = [], [], 0
    while begin < len(order):
        end = begin
        while end < len(order) and groups[order[end]] == groups[order[begin]]:
            end += 1
        own = order[begin:end]
        sides = np.array([side[k] for k in own])
        sets = [np.frombuffer(members[k], np.uint64) for k in own] if exact else None
        maps = folded([np.frombuffer(bits[k], np.uint64) for k in own])
        for i, j in union_find(linked(np.array([n[k] for k in own]), maps, sets, np.flatnonzero(sides != 1), np.flatnonzero(sides != 0), join)).items():
            if i != j:
                a.append(keys[own[i]])
                b.append(keys[own[j]])
        begin = end
    return pa.table({"a": pa.array(a, pa.binary()), "b": pa.array(b, pa.binary())})


def _edges(rows: DataFrame, features: DataFrame, join: Join, n_tasks: int, exact: bool) -> DataFrame:
    """Edges inside each group of rows(grp, skey, bytes). Small groups share tasks; a group of more than `chunk` sets, or of as many
    bytes, is cut into chunks by hash, and each pair of chunks is a task. Features join the dealt rows last, so they move once."""
    sizes = rows.groupBy("grp").agg(F.greatest(F.ceil(F.count("*") / join.chunk), F.ceil(F.sum("bytes") / (join.chunk * 16384))).cast("int").alias("chunks"))
    dealt = rows.join(sizes.where("chunks > 1"), "grp", "left").withColumn("chunks", F.coalesce("chunks", F.lit(1))).withColumn("own", F.pmod(F.xxhash64("skey"), F.col("chunks")).cast("int"))
    pairs = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1))).select(
        "grp", "skey", F.least("own", "other").cast("int").alias("i"), F.greatest("own", "other").cast("int").alias("j"),
        F.when(F.col("own") == F.col("other"), 2).when(F.col("own") < F.col("other"), 0).otherwise(1).cast("int").alias("side"),
        F.when(F.col("chunks") > 1, F.xxhash64("grp")).otherwise(F.pmod(F.xxhash64("grp"), F.lit(n_tasks))).alias("task"),
    )
    full = pairs.join(features, "skey")
    return full.groupBy("task", "i", "j").applyInArrow(lambda t: _compare(t, join, exact), "a binary, b binary")


def _labelled(docs: DataFrame, join: Join) -> tuple[DataFrame, DataFrame]:
    """Rows (doc_id, tkey, n_shingles, skey), and for every set that several rows or another set share (skey, least, one, n): the
    smallest doc_id and the first row (known ids first) of its component, and how many rows hold the set."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    bands = join.difference(np.array([1000]))[0] / 1000  # parts of a set, as a share of its size
    n_buckets = int(text_bytes(docs) // 6 * bands * 1.7 // join.entries) + 1
    rows = stored(_sets(docs, join), "sets")
    row = F.struct(F.col("doc_id").isNull().alias("unknown"), "doc_id", "tkey")
    sets = stored(rows.where("skey is not null").groupBy("skey").agg(F.min(F.struct(row_key(), "tkey")).alias("text"), F.min("doc_id").alias("least"), F.min(row).alias("one"), F.count("*").alias("n")), "classes")
    tiles = stored(_parts(docs, join, n_buckets).groupBy("bucket").applyInArrow(_shared_parts, "tile long, skey binary").distinct(), "tiles")
    wanted = tiles.select("skey").distinct().join(sets, "skey").select("text.rid", "text.tkey", "skey")
    features = stored(_features(one_text_each(docs, wanted), join, members=False), "bitmaps")
    groups = components(_edges(tiles.select(F.col("tile").alias("grp"), "skey", F.lit(0).alias("bytes")), features, join, 64 * n_buckets, exact=False))
    near = groups.select(F.col("component").alias("grp"), F.col("node").alias("skey"))
    features = stored(_features(one_text_each(docs, wanted.join(near.select("skey"), "skey")), join, members=True), "features")
    grouped = near.join(features.select("skey", (F.col("n") * 8).alias("bytes")), "skey")
    edges = _edges(grouped, features, join, 64 * n_buckets, exact=True)
    found = components(edges)
    named = found.join(sets.select("skey", "least", "one"), F.col("node") == F.col("skey"))
    first = named.groupBy("component").agg(F.min("least").alias("_least"), F.min("one").alias("_one"))
    of_set = named.select("skey", "component").join(first, "component").select("skey", "_least", "_one")
    labels = sets.join(of_set, "skey", "left").where("n > 1 or _one is not null")
    return rows, stored(labels.select("skey", F.coalesce("_least", "least").alias("least"), F.coalesce("_one", "one").alias("one"), "n"), "labels")


def jaccard_components(docs: DataFrame, join: Join = Join()) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of docs(doc_id, text); other columns are ignored.

    Null and empty texts, and texts without words, have no shingles, link with nothing and are components of
    their own. Rows with equal text or equal sets are linked, repeated rows too. A null doc_id stays null and
    takes the component of its text. An empty table gives an empty result. Shingles are compared by 64-bit hashes and
    equal sets by 128-bit ones: results are exact but for their collisions.
    """
    rows, labels = _labelled(docs, join)
    known = met(rows.where("skey is not null"), labels, "skey").select("doc_id", "n_shingles", F.coalesce("least", "doc_id").alias("component_id"))
    return known.unionByName(rows.where("skey is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id")))


def first_of_each(docs: DataFrame, join: Join = Join()) -> DataFrame:
    """The columns and rows of docs without those that another row of their component goes before: known ids before null
    ones, then by doc_id, then by text. Of repeated rows (equal doc_id and text) with words one stays; rows without
    words all stay. An empty table gives an empty result."""
    key, text = unused(docs.columns, "_rid"), unused(docs.columns, "_tkey")
    rows, labels = _labelled(docs, join)
    labelled = met(rows.where("skey is not null"), labels, "skey").where("one is not null").select("doc_id", "tkey", (F.col("doc_id").eqNullSafe(F.col("one.doc_id")) & (F.col("tkey") == F.col("one.tkey"))).alias("first"))
    judged = labelled.select(row_key().alias(key), F.col("tkey").alias(text), "first")
    named = docs.withColumns({text: text_key(), key: F.coalesce(F.col("doc_id").cast("long"), F.xxhash64(text_key()))})
    kept = named.join(judged.where("not first").select(key, text).distinct(), [key, text], "left_anti")
    again = judged.where("first").groupBy(key, text).count().where("count > 1").select(key, text)
    if not again.isEmpty():
        kept = kept.join(again, [key, text], "left_anti").unionByName(kept.join(again, [key, text], "left_semi").dropDuplicates([key, text]))
    return kept.select(*docs.columns)
