"""Growth over chunks: what it asks, what it keeps, what it leaves; every run a share at a time."""

from __future__ import annotations

import random
from pathlib import Path

import numpy as np
from pyspark.sql import functions as F

from phrasemine import frequent, growth
from phrasemine.encoding import Sequence, counted_share, encode, named, rows_from
from phrasemine.params import MineParams
from phrasemine.plans.storage import shared_folder


def counts(texts, p):  # noqa: ANN001, ANN201
    """The definition."""
    sup: dict[tuple[str, ...], int] = {}
    for t in texts:
        for run in {tuple(t[i : i + n]) for i in range(len(t)) for n in range(1, p.max_len + 1) if i + n <= len(t)}:
            sup[run] = sup.get(run, 0) + 1
    return sorted((" ".join(r), len(r), n) for r, n in sup.items() if n >= p.min_sup_global)


def test_numbers_are_read_back():  # noqa: ANN201
    for x in ([], [0], [255, 0, 3], [256, 1 << 31, 5], [1 << 40, 2]):
        assert growth.loose(growth.tight(np.array(x, np.int64))).tolist() == x
    for x in ([], [5], [0, 0, 7, 9, 2, 2, (1 << 32) - 1, 0]):
        assert growth.risen(growth.rising(np.array(x, np.int64))).tolist() == x
    for x in ([], [True], [True, False] * 9):
        assert growth.flags_of(growth.bits(np.array(x, bool))).tolist() == x
    rng = np.random.default_rng(1)
    for top in (9, 1 << 40):  # as one number, and as columns
        columns = [rng.integers(0, 3, 200) * top for _ in range(3)]
        order, new = growth.in_order(*columns)
        rows = list(zip(*(c.tolist() for c in columns), strict=True))
        assert order.tolist() == sorted(range(200), key=lambda k: (rows[k], k))
        assert new.tolist() == [k == 0 or rows[order[k]] != rows[order[k - 1]] for k in range(200)]


def test_a_long_run_is_asked_for_by_two_numbers():  # noqa: ANN201
    rng = np.random.default_rng(2)
    s = Sequence(rng.integers(1, 200, 40_000), np.zeros(40_000, np.int64), np.zeros(1, np.int64))
    at = np.arange(40_000 - 4)
    places, code, cuts, columns = growth.led(s, 6, at, at, np.zeros(len(at), np.int64), at, 1)  # every place has a run of five of its own
    assert places.tolist() == code.tolist() == at[:-1].tolist()
    [row] = growth.asked(7, cuts, columns)
    assert row[:3] == (growth.ASKED, 7, 0) and growth.loose(row[5]).tolist() == s.items[5:].tolist()
    assert sum(len(b) for b in row[3:]) < 2 * len(at)  # as six items it is six bytes and more


def test_growth_over_chunks_leaves_only_what_it_found(spark):  # noqa: ANN001, ANN201
    folder, rng = Path(shared_folder(spark).removeprefix("file:")), random.Random(3)
    texts = [[rng.choice("abcd" if k % 2 else "abcdefghij") for _ in range(rng.randint(1, 25))] for k in range(90)]
    c = spark.createDataFrame(list(enumerate(texts)), "doc_id long, tokens array<string>").repartition(7)
    for p in (MineParams(max_len=6, min_sup_global=3), MineParams(max_len=2, min_sup_global=8), MineParams(max_len=1)):
        encoded = encode(c, p, 60)
        assert encoded.chunks > 4
        got = named(growth.grow(encoded, p), encoded.words).select("phrase", "len", "sup_global").collect()
        assert sorted(tuple(r) for r in got) == counts(texts, p)
    before = set(folder.glob("*"))
    p = MineParams(min_sup_global=3)
    assert sorted(tuple(r) for r in frequent.mine_corpus(c, p, "growth").collect()) == counts(texts, p)
    assert {x.name.rsplit("-", 1)[0] for x in set(folder.glob("*")) - before} == {"encoded", "held"}
    nothing = c.where(F.lit(False))
    assert frequent.mine_corpus(nothing, p, "growth").count() == 0


def test_every_run_is_counted_a_share_at_a_time(spark):  # noqa: ANN001, ANN201
    rng = random.Random(4)
    texts = [[f"w{int(rng.expovariate(0.05))}" for _ in range(rng.randint(1, 30))] for _ in range(60)]
    c = spark.createDataFrame([(k, " ".join(t)) for k, t in enumerate(texts)], "doc_id long, text string").repartition(3)
    p = MineParams(min_sup_global=2)
    encoded, seen = encode(c, MineParams(min_sup_global=1), 200), []
    for k in range(4):
        rows = counted_share(encoded, (1, 3, 6), k, 4).collect()
        seen.append([(r.chunk, r.len, tuple(x)) for r in rows for x in rows_from(r["keys"], r.len).tolist()])
    every = [x for own in seen for x in own]
    assert len(every) == len(set(every)) and max(len(x) for x in seen) < len(every) / 2
    assert sum(n == 6 for _, n, _ in every) >= len({tuple(t[i : i + 6]) for t in texts for i in range(len(t) - 5)})  # rare words and all
    assert sorted(tuple(r) for r in frequent.mine_corpus(c, p, "plain").collect()) == counts(texts, p)
