"""Sweeps: what is reported does not depend on which way a query phrase's D' goes."""

from __future__ import annotations

import random
from dataclasses import replace

import pytest

from phrasemine import frequent, workloads
from phrasemine.params import MineParams
from phrasemine.topk import local


def _corpus(spark, n=130):  # noqa: ANN001, ANN202
    rng = random.Random(3)
    rows = [(d, ["a"] + rng.choices("bcdefgh", [9, 7, 5, 4, 3, 2, 1], k=rng.randint(3, 9))) for d in range(n)]
    return spark.createDataFrame([*rows, (None, ["a", "b"])], "doc_id long, tokens array<string>").repartition(3)


@pytest.fixture
def tiny(spark, monkeypatch):  # noqa: ANN001, ANN201
    monkeypatch.setitem(workloads.CORPORA, "tiny", lambda s, d: _corpus(s))
    monkeypatch.setattr(workloads, "_built", {})
    return lambda p=MineParams(): workloads.offline(spark, "tiny", "tiny", p)


P = MineParams()


def test_bytes_do_not_depend_on_the_size_of_a_subset(tiny, monkeypatch):  # noqa: ANN001
    settings = [("k", 3, replace(P, k=3), None), ("subset", 40, P, 40)]
    small = {tuple(r)[1:4]: r for r in workloads.sweep(tiny(), settings, ("forward_es", "grow_forest", "grow_graph")).collect()}
    assert all(r.queries and r.mean_bytes and r.answers for r in small.values())
    monkeypatch.setattr(local, "LOCAL_ENTRIES", 0)
    monkeypatch.setattr(workloads, "SUMS_HELD", 20)
    monkeypatch.setattr(workloads, "SUMS_TOGETHER", 300)
    large = {tuple(r)[1:4]: r for r in workloads.sweep(tiny(), settings[:1], ("grow_graph",)).collect()}
    read = {tuple(r)[1:4]: r for r in workloads.read_sweep(tiny(), settings, ("forward_es", "grow_forest", "grow_graph")).collect()}
    assert read.keys() == small.keys()
    for rows in (large, read):
        for key, r in rows.items():
            assert (r.queries, r.mean_bytes, r.answers) == (small[key].queries, small[key].mean_bytes, small[key].answers), key


def test_a_larger_support_is_taken_from_what_is_mined(tiny, monkeypatch):  # noqa: ANN001
    mined = []
    monkeypatch.setattr(frequent, "mine", lambda *a, f=frequent.mine: mined.append(a) or f(*a))
    rows = {tuple(r) for r in workloads.size_table(tiny().spark, "tiny", ("tiny",), (20, 5)).collect()}
    assert len(mined) == 1 and len(rows) == 14
    workloads._built.clear()
    anew = tiny(replace(P, min_sup_global=20))
    assert {("tiny", 20, *r) for r in anew.bytes().collect()} == {r for r in rows if r[1] == 20} and len(mined) == 2
