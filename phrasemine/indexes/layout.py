"""Byte layout of the indexes, and what each costs in bytes.

Lists: 8 bytes an entry of the forward index (4 without supports), 4 an item of the prefix-maximal index, 4 a posting.

Forest and graph: a node is 4 bytes, a flag byte and a 24-bit item; a link is 2 bytes; an outside link is 2 bytes for each
distinct item. The flag byte says whether links follow from the node, whether its branch ends, and at which lengths a
phrase ends in it (bit n - 1 for length n; for the first node of an item, bit 0 says that some phrase begins with it). A
link's top bit marks the last of its node, the rest is a node's number; nodes stand so that the one a node goes on
with most simply is the next one. Outside links are node numbers in ascending order of their items, which ascend with
min-des-sup, so all documents list their items in one common order; the item itself stands in the node. A document with
more than 2**15 nodes, or an item of more than 24 bits, takes the wide form with doubled widths. A header of HEADER bytes
(form and counts) comes before; it is not part of the sizes that methods are compared by.
"""

from __future__ import annotations

import struct
from dataclasses import dataclass

import numpy as np

ENTRY, ITEM, NODE, LINK, OUTSIDE, POSTING, POINTER = 8, 4, 4, 2, 2, 4, 8
_HEAD = struct.Struct(">?III")
HEADER = _HEAD.size
_LINKED, _LAST, _LENGTHS = 0x80, 0x40, 0x3F


@dataclass(frozen=True)
class Nodes:
    """A document's forest or graph: items and length bits of its nodes, whether a node's branch ends in it, links as (from, to)
    sorted, and the node of each outside link by ascending item."""

    items: np.ndarray
    lens: np.ndarray
    last: np.ndarray
    source: np.ndarray
    target: np.ndarray
    roots: np.ndarray


def pack(n: Nodes) -> bytes:
    wide = len(n.items) > 1 << 15 or int(n.items.max(initial=0)) >= 1 << 24
    node, bits, link = (">u8", 56, ">u4") if wide else (">u4", 24, ">u2")
    flags = n.lens.astype(np.uint64) | np.where(n.last, _LAST, 0).astype(np.uint64)
    flags[n.source] |= np.uint64(_LINKED)
    ends = np.append(n.source[1:] != n.source[:-1], True) if len(n.source) else np.zeros(0, bool)
    target = n.target.astype(np.uint64) | np.where(ends, 1 << (31 if wide else 15), 0).astype(np.uint64)
    words = flags << np.uint64(bits) | n.items.astype(np.uint64)
    return b"".join([_HEAD.pack(wide, len(n.items), len(target), len(n.roots)), words.astype(node).tobytes(), target.astype(link).tobytes(), n.roots.astype(link).tobytes()])


def pack_all(n_docs: int, doc: np.ndarray, n: Nodes) -> list[bytes]:
    """The packed form of many documents, whose nodes stand one document after the other in `n`; doc: the document of each node."""
    of_link, of_root = doc[n.source], doc[n.roots]
    nodes, links, roots = (np.searchsorted(x, np.arange(n_docs + 1)) for x in (doc, of_link, of_root))
    flags = n.lens | np.where(n.last, _LAST, 0)
    flags[n.source] |= _LINKED
    ends = np.append(n.source[1:] != n.source[:-1], True) if len(n.source) else np.zeros(0, bool)
    words = (flags << 24 | n.items).astype(">u4").tobytes()
    to = ((n.target - nodes[of_link]) & 0x7FFF | np.where(ends, 1 << 15, 0)).astype(">u2").tobytes()
    outside = ((n.roots - nodes[of_root]) & 0xFFFF).astype(">u2").tobytes()
    size = np.diff(nodes)
    wide = size > 1 << 15
    wide[doc[n.items >= 1 << 24]] = True
    out = []
    for w, a, b, i, j, x, y in zip(wide.tolist(), *(z.tolist() for c in (nodes, links, roots) for z in (c[:-1], c[1:])), strict=True):
        if w:
            out.append(pack(Nodes(n.items[a:b], n.lens[a:b], n.last[a:b], n.source[i:j] - a, n.target[i:j] - a, n.roots[x:y] - a)))
        else:
            out.append(b"".join([_HEAD.pack(False, b - a, j - i, y - x), words[NODE * a : NODE * b], to[LINK * i : LINK * j], outside[OUTSIDE * x : OUTSIDE * y]]))
    return out


def counts_of(blob: bytes) -> tuple[int, int, int]:
    """How many nodes, links and outside links a document has."""
    return _HEAD.unpack_from(blob)[1:]


def unpack(blob: bytes) -> Nodes:
    wide, n, n_links, n_roots = _HEAD.unpack_from(blob)
    node, bits, link, width = (">u8", 56, ">u4", 4) if wide else (">u4", 24, ">u2", 2)
    words = np.frombuffer(blob, node, n, HEADER).astype(np.uint64)
    at = HEADER + n * 2 * width
    links = np.frombuffer(blob, link, n_links, at).astype(np.int64)
    roots = np.frombuffer(blob, link, n_roots, at + n_links * width).astype(np.int64)
    flags, top = (words >> np.uint64(bits)).astype(np.int64), 1 << (31 if wide else 15)
    order = np.cumsum(np.concatenate([[0], links[:-1] >= top])) if n_links else np.zeros(0, np.int64)
    source = np.flatnonzero(flags & _LINKED)[order] if n_links else order
    return Nodes((words & np.uint64((1 << bits) - 1)).astype(np.int64), flags & _LENGTHS, (flags & _LAST) > 0, source, links & (top - 1), roots)


def trim(n: Nodes) -> Nodes:
    """Without the outside links to items that begin nothing."""
    return Nodes(n.items, n.lens, n.last, n.source, n.target, n.roots[(n.lens[n.roots] & 1) > 0])


def pack_lists(lcp: np.ndarray, rows: np.ndarray, size: np.ndarray) -> bytes:
    """Prefix-maximal phrases in order, rows of items (0 beyond their size) of which the first `lcp` are those of the phrase
    before: one array of 4-byte words, a flag byte and a 24-bit item. The flags of an entry's first word are 0x80 and lcp.
    An item of more than 24 bits makes all words 8 bytes wide; a first byte says which form it is."""
    n, width = rows.shape
    stored = (np.arange(width) >= lcp[:, None]) & (np.arange(width) < size[:, None])
    words = rows.astype(np.uint64)
    wide = int(rows.max(initial=0)) >= 1 << 24
    words[np.arange(n), lcp] |= (0x80 | lcp).astype(np.uint64) << np.uint64(56 if wide else 24)
    return bytes([wide]) + words[stored].astype(">u8" if wide else ">u4").tobytes()


def pack_lists_all(cuts: np.ndarray, lcp: np.ndarray, rows: np.ndarray, size: np.ndarray) -> list[bytes]:
    """`pack_lists` of many documents, whose phrases stand between the cuts."""
    if int(rows.max(initial=0)) >= 1 << 24:
        return [pack_lists(lcp[i:j], rows[i:j], size[i:j]) for i, j in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]
    words = b"" if not len(rows) else pack_lists(lcp, rows, size)[1:]
    at = ITEM * np.concatenate([[0], np.cumsum(size - lcp)])[cuts]
    return [b"\0" + words[i:j] for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]


def unpack_lists(blob: bytes) -> list[tuple[int, list[int]]]:
    """(shared items, the other items) of each entry."""
    wide = bool(blob[0])
    bits = 56 if wide else 24
    out: list[tuple[int, list[int]]] = []
    for w in np.frombuffer(blob, ">u8" if wide else ">u4", offset=1).tolist():
        if w >> bits:
            out.append((w >> bits & 7, []))
        out[-1][1].append(w & (1 << bits) - 1)
    return out


def unpack_lists_all(blobs: list[bytes], longest: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The entries of many documents: document, shared items, all items as rows (0 beyond their size), size."""
    words = [np.frombuffer(b, ">u8" if b[0] else ">u4", offset=1).astype(np.uint64) for b in blobs]
    sizes = np.array([len(w) for w in words], np.int64)
    flat = np.concatenate([np.zeros(0, np.uint64), *words])
    bits = np.repeat(np.array([56 if b[0] else 24 for b in blobs], np.uint64), sizes)
    flags, item = (flat >> bits).astype(np.int64), (flat & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    at = np.flatnonzero(flags)
    entry = np.cumsum(flags > 0) - 1
    shared = flags[at] & 7
    depth = shared[entry] + np.arange(len(flat)) - at[entry]
    rows, origin = np.zeros((len(at), longest), np.int64), np.zeros((len(at), longest), np.int64)
    rows[entry, depth] = item
    origin[entry, depth] = entry
    rows = np.take_along_axis(rows, np.maximum.accumulate(origin, 0), 0)  # a shared item is the last stored one above it
    size = shared + np.diff(np.append(at, len(flat)))
    rows[np.arange(longest) >= size[:, None]] = 0
    return np.repeat(np.arange(len(blobs)), sizes)[at], shared, rows, size
