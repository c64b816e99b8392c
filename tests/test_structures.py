"""Worked examples: the four toy documents, read-back, byte accounts, packing."""

from __future__ import annotations

import random

import numpy as np
import pytest

from phrasemine.indexes import layout
from phrasemine.indexes.layout import HEADER, Nodes, pack, pack_lists, trim, unpack, unpack_lists
from phrasemine.indexes.shared import Forest, Graph, add_forest, add_graph, read_back, unpacked, walk_from
from phrasemine.params import MineParams

TOY = {
    "d1": "ea@1 befc@3 efca@4 fcad@5 cad@6 ad@7", "d2": "dcbe@1 cbea@2 bea@3 ea@4 fe@6", "d3": "fcea@1 ceac@2 eacd@3 acd@4 cd@5", "d4": "acfd@1 cfd@2 fd@3 bea@5 eacd@6 acd@7 cd@8",
}
SIZES = {"d1": (62, 48), "d2": (40, 40), "d3": (40, 36), "d4": (54, 52)}


def phrases(text: str) -> list[tuple[int, str]]:
    return [(int(p.split("@")[1]), " ".join(p.split("@")[0])) for p in text.split()]


def prefixes(rows: list[tuple[int, str]], least: int = 1) -> set[tuple[str, ...]]:
    return {tuple(p.split(" ")[:n]) for _, p in rows for n in range(least, len(p.split(" ")) + 1)}


@pytest.mark.parametrize("doc", TOY)
def test_toy_bytes_and_readback(doc: str) -> None:
    rows = phrases(TOY[doc])
    f, g = add_forest(rows), add_graph(rows)
    for index, want in zip((f, g), SIZES[doc], strict=True):
        nodes, inner, outside = index.size()
        assert 4 * nodes + 2 * inner + 2 * outside == want
        assert read_back(index) == prefixes(rows)


def coded(rows: list[tuple[int, str]]) -> list[tuple[int, list[int]]]:
    return [(pos, [ord(c) for c in p.split(" ")]) for pos, p in sorted(rows)]


@pytest.mark.parametrize("doc", TOY)
def test_toy_packed(doc: str) -> None:
    """Stored bytes, less the header, are the account's; what is read back is what went in."""
    rows = phrases(TOY[doc])
    f, g = Forest(), Graph()
    for pos, phrase in coded(rows):
        f.add(phrase)
        g.add(pos, phrase)
    want = {tuple(map(ord, p)) for p in prefixes(rows)}
    for kind, index, size in zip(("forest", "graph"), (f, g), SIZES[doc], strict=True):
        blob = pack(index.nodes())
        assert len(blob) - HEADER == size and read_back(unpacked(kind, blob)) == want
        assert [index.nodes().items[r] for r in unpack(blob).roots] == sorted(index.roots)
        assert read_back(unpacked(kind, pack(trim(index.nodes())))) == want and len(trim(index.nodes()).roots) <= len(index.nodes().roots)
    order = sorted(p for _, p in coded(rows))
    table = np.array([p + [0] * (6 - len(p)) for p in order])
    lcp = np.array([0] + [next((k for k in range(6) if a[k : k + 1] != b[k : k + 1]), 6) for a, b in zip(order, order[1:], strict=False)])
    blob, back, before = pack_lists(lcp, table, np.array([len(p) for p in order])), [], []
    for shared, rest in unpack_lists(blob):
        before = before[:shared] + rest
        back.append(before)
    assert back == order and len(blob) - 1 == 4 * sum(len(p) - n for p, n in zip(order, lcp.tolist(), strict=True))


def test_toy_graph_of_first_document() -> None:
    g = add_graph(phrases(TOY["d1"]))
    assert {q: (g.items[q], bin(g.lens[q])) for q in g.items} == {1: ("e", "0b1"), 2: ("a", "0b11"), 3: ("b", "0b1"), 4: ("e", "0b10"), 5: ("f", "0b111"), 6: ("c", "0b1111"), 7: ("a", "0b1110"), 8: ("d", "0b1110")}
    assert g.far == {1: [5], 2: [8]}
    assert ("e", "a", "d") not in read_back(g)
    assert walk_from(g, "b") == {tuple("befc"[:n]) for n in (1, 2, 3, 4)}


def test_random_documents_read_back() -> None:
    rng = random.Random(5)
    for _ in range(1500):
        text = [rng.choice("abc") for _ in range(rng.randint(1, 14))]
        runs = {" ".join(text[i : i + n]) for i in range(len(text)) for n in range(1, 5) if i + n <= len(text)}
        frequent = {r for r in runs if rng.random() < 0.6}
        frequent = {p for p in frequent if all(" ".join(p.split(" ")[i:j]) in frequent for i in range(len(p.split(" "))) for j in range(i + 1, len(p.split(" ")) + 1))}
        longest: dict[str, int] = {}
        for i in range(len(text)):
            held = [n for n in range(1, 5) if i + n <= len(text) and " ".join(text[i : i + n]) in frequent]
            if held:
                longest.setdefault(" ".join(text[i : i + max(held)]), i + 1)
        rows = [(pos, p) for p, pos in longest.items() if not any(q != p and q.startswith(p + " ") for q in longest)]
        want = {tuple(x.split(" ")) for x in frequent}
        assert read_back(add_forest(rows)) == read_back(add_graph(rows)) == want
        f, g = Forest(), Graph()
        for pos, phrase in coded(rows):
            f.add(phrase)
            g.add(pos, phrase)
        for kind, index in (("forest", f), ("graph", g)):
            assert {tuple(map(chr, x)) for x in read_back(unpacked(kind, pack(index.nodes())))} == want


def test_pack_narrow_and_wide() -> None:
    arrays = lambda n: [getattr(n, c).tolist() for c in ("items", "lens", "last", "source", "target", "roots")]
    for items, n in (([7, 9, 5], 3), ([7, 1 << 24, 5], 3), (list(range(1, 40_001)), 40_000)):
        nodes = Nodes(np.array(items), np.ones(n, int), np.arange(n) == n - 1, np.array([0, 0, 1]), np.array([1, 2, n - 1]), np.array([0, n - 1]))
        blob = pack(nodes)
        wide = n > 1 << 15 or max(items) >= 1 << 24
        assert bool(blob[0]) == wide and arrays(unpack(blob)) == arrays(nodes) and len(blob) - layout.HEADER == (1 + wide) * (4 * n + 2 * 3 + 2 * 2)
    rows = np.array([[1, 2, 0, 0, 0, 0], [1, 1 << 25, 3, 0, 0, 0]])
    assert unpack_lists(pack_lists(np.array([0, 1]), rows, np.array([2, 3]))) == [(0, [1, 2]), (1, [1 << 25, 3])]


def test_parameters() -> None:
    for bad in ({"min_len": 0}, {"max_len": 7}, {"min_len": 3, "max_len": 2}, {"k": 0}, {"ties": "some"}):
        with pytest.raises(ValueError):
            MineParams(**bad)
