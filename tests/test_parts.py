"""Indexes built column by column, in bulk and over temporary tables that go; kernels in blocks."""

from __future__ import annotations

import random
from pathlib import Path

import numpy as np
import pyarrow as pa

from phrasemine import workloads
from phrasemine.indexes import layout, shared
from phrasemine.params import MineParams
from phrasemine.plans.storage import shared_folder
from phrasemine.topk import local


def test_a_query_builds_only_its_index(spark):  # noqa: ANN001, ANN201
    folder = Path(shared_folder(spark).removeprefix("file:"))
    before = set(folder.glob("*"))
    rng, p = random.Random(4), MineParams(max_len=4, min_sup_global=2)
    c = spark.createDataFrame([(k, [rng.choice("abcde") for _ in range(rng.randint(0, 12))] + [None] * (k % 3 == 0)) for k in range(40)], "doc_id long, tokens array<string>")
    at = workloads.Offline(spark, "", "", p)
    at.__dict__["corpus"] = c
    graphs = {r.doc_id: bytes(r.graph) for r in at.part("graph").collect()}
    assert at.part("graph").columns == ["doc_id", "n", "graph"] and "index" not in at.__dict__
    left = {x.name.rsplit("-", 1)[0] for x in set(folder.glob("*")) - before}
    assert "part" in left and not left & {"tokens", "coded", "asked", "runs", "held", "frequent", "index"}
    rows = at.index.collect()
    assert {r.doc_id: bytes(r.graph) for r in rows} == graphs and len(rows) == 40
    assert all(r.n == len(r.forward) for r in rows)


def test_packed_in_bulk():  # noqa: ANN201
    rng = random.Random(5)
    docs = [[], [[1, 1 << 24], [1 << 24, 3]], [[1 + k, 2 + k, 3 + k] for k in range(40_000)], *([[rng.randint(1, 4) for _ in range(rng.randint(1, 5))] for _ in range(rng.randint(0, 9))] for _ in range(60))]
    place, rows, doc, cuts, base = [], [], [], [0], 0
    want: dict[str, list[bytes]] = {"forest": [], "graph": []}
    for k, phrases in enumerate(docs):
        length, f, g = len(phrases) + 5, shared.Forest(), shared.Graph()
        text = [p[0] for p in phrases] + [9] * 5
        for q, p in enumerate(phrases):
            phrase = [*p[:1], *text[q + 1 : q + len(p)]] if k > 2 else p  # contiguous, as in a text
            place.append(base + q)
            rows.append(phrase)
            f.add(phrase)
            g.add(q + 1, phrase)
        want["forest"].append(layout.pack(f.nodes()))
        want["graph"].append(layout.pack(g.nodes()))
        doc += [k] * length
        base += length
        cuts.append(len(rows))
    items = np.array([r + [0] * (7 - len(r)) for r in rows])
    size = np.array([len(r) for r in rows])
    assert shared.forest_blobs(np.array(cuts), items, size) == want["forest"]
    assert shared.graph_blobs(len(docs), np.array(doc), np.array(place), items, size) == want["graph"]


def test_kernels_in_blocks(monkeypatch):  # noqa: ANN001, ANN201
    rng = np.random.default_rng(6)
    sup = np.sort(rng.integers(3, 40, 50))
    known = local.Known(np.arange(1, 51), np.arange(50), sup, sup, np.ones(50, np.int64))
    lists = [np.unique(rng.integers(0, 50, 12)) for _ in range(30)]
    packed = [layout.pack_lists(np.zeros(len(x), np.int64), (x + 1)[:, None], np.ones(len(x), np.int64)) for x in lists]
    lists = [sup[x] << 32 | x for x in lists]
    p = MineParams(k=7, min_sup_global=3, min_sup_local=2)
    known = local.Known(np.arange(1, 51), known.pid, known.sup, known.mds, known.size)
    whole = [local.forward(lists, known, p), local.premax(packed, known, p)]
    for size in (10, 100):
        parts = [sum(b, []) if isinstance(b[0], list) else b for b in local.blocks(packed, size)]
        assert len(parts) > 1 and [x for b in parts for x in b] == packed
        monkeypatch.setattr(local, "blocks", lambda rows, n=size, f=local.blocks: f(rows, n))
        for (a, x), (b, y) in zip(whole, [local.forward(lists, known, p), local.premax(packed, known, p)], strict=True):
            assert (a.pid.tolist(), a.local.tolist(), x.bytes_read) == (b.pid.tolist(), b.local.tolist(), y.bytes_read)
        monkeypatch.undo()
    assert whole[0][0].pid.tolist() == whole[1][0].pid.tolist()


def test_walk_of_many_documents():  # noqa: ANN201
    rng = random.Random(7)
    texts = [[rng.randint(1, 4) for _ in range(rng.randint(0, 14))] for _ in range(50)]
    number, token = np.arange(1, 5), pa.array(["a", "b", "c", "d"])
    for kind in ("forest", "graph"):
        made = []
        for t in texts:
            x = shared.Forest() if kind == "forest" else shared.Graph()
            for q in range(len(t)):
                phrase = t[q : q + rng.randint(1, 4)]
                x.add(phrase) if kind == "forest" else x.add(q + 1, phrase)
            made.append(x.nodes())
        for start in (None, "b", "z"):
            got = [(d, texts_[f]) for doc, phrase, names in shared.walked(made, kind, number, token, start) for texts_ in [names.to_pylist()] for d, f in zip(doc.tolist(), phrase.tolist(), strict=True)]
            want = {(k, " ".join("abcd"[i - 1] for i in x)) for k, n in enumerate(made) for x in shared.read_back(shared.unpacked(kind, layout.pack(n)))}
            want = {w for w in want if start in (None, w[1].split(" ")[0])}
            assert set(got) == want and len(got) == len(want), (kind, start)


def test_lists_of_many_documents():  # noqa: ANN201
    rng = random.Random(8)
    docs = [[], *(sorted({tuple(rng.randint(1, 3) for _ in range(rng.randint(1, 6))) for _ in range(rng.randint(1, 9))}) for _ in range(40)), [(1, 1 << 24), (1, 1 << 24, 2)]]
    blobs = []
    for phrases in docs:
        lcp = [0] + [next((k for k in range(6) if k >= min(len(a), len(b)) or a[k] != b[k]), 6) for a, b in zip(phrases, phrases[1:], strict=False)]
        keep = [k for k, p in enumerate(phrases) if lcp[k] < len(p)]
        rows = np.array([list(phrases[k]) + [0] * (7 - len(phrases[k])) for k in keep], np.int64).reshape(-1, 7)
        blobs.append(layout.pack_lists(np.array([lcp[k] for k in keep], np.int64), rows, np.array([len(phrases[k]) for k in keep], np.int64)))
    number, token = np.array([1, 2, 3, 1 << 24]), pa.array(["a", "b", "c", "d"])
    got = [(d, names[f]) for doc, phrase, texts in shared.walked_lists(blobs, number, token) for names in [texts.to_pylist()] for d, f in zip(doc.tolist(), phrase.tolist(), strict=True)]
    name = dict(zip(number.tolist(), "abcd", strict=True))
    want = {(k, " ".join(name[i] for i in p[:n])) for k, phrases in enumerate(docs) for p in phrases for n in range(1, len(p) + 1)}
    assert set(got) == want and len(got) == len(want)


def test_a_sweep_builds_once(spark):  # noqa: ANN001, ANN201
    workloads._built.clear()
    at = workloads.offline(spark, "/root/testdata/sf0.001", "benchmark")
    rows = workloads.sweep(at, [("k", k, MineParams(k=k), None) for k in (1, 5)], ("premax", "grow_graph")).collect()
    assert list(at.parts) == [("forward", "graph", "premax")] and "index" not in at.__dict__
    assert {(r.value, r.method) for r in rows} == {(k, m) for k in (1, 5) for m in ("premax", "grow_graph")}
    for k in (1, 5):
        assert len({(r.queries, r.answers) for r in rows if r.value == k}) == 1
