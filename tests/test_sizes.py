"""What keeps queries small: packed loading, tables read once, bounded memory."""

from __future__ import annotations

import tracemalloc

import numpy as np
import pyarrow as pa

from phrasemine import measures, workloads
from phrasemine.encoding import keys_of, planes, squeezed
from phrasemine.indexes import build
from phrasemine.indexes.layout import Nodes, pack
from phrasemine.params import MineParams
from phrasemine.topk import local, scans


def test_phrases_of_a_subset_are_loaded_from_packed_rows():
    """Items 7 and 3 with final numbers 0 and 1, and 7 3; 9 is held by no chunk."""
    keys = [np.array([[7]]), np.array([[3]]), np.array([[9]]), np.array([[7, 3]])]
    known = pa.table({
        "key": pa.concat_arrays([keys_of(k) for k in keys]), "pid": [2, 3, 1, 0], "item": [0, 1, 2, -1], "sup_global": [6, 7, 5, 5], "parent": [-1, -1, -1, 2], "mds": [5, local.NEVER, 5, 5],
    })
    found = pa.table({"part": [0, 0, 0], "chunk": [4, 5, 5], "len": [1, 1, 2], "keys": [planes(keys[0]), planes(np.array([[7], [3]])), planes(keys[3])]})
    rows = build._answered(found, known, True)
    once = rows.filter(pa.compute.equal(rows.column("chunk"), build.ONCE))
    assert pa.compute.sum(once.column("n")).as_py() == 3 and rows.num_rows - once.num_rows == found.num_rows
    k = local.Known.of_parts(once)
    assert (k.number.tolist(), k.sup.tolist(), k.mds.tolist(), k.size.tolist()) == ([0, 2, 3], [5, 6, 7], [5, 5, local.NEVER], [2, 1, 1])
    assert k.longer(np.array([-1, -1, 1]), np.array([1, 2, 2])).tolist() == [1, 2, 0]
    assert not len(local.Known.of_parts(once.slice(0, 0)).number)


def test_answers_that_are_compared_are_worked_out_once(spark):  # noqa: ANN001, ANN201
    read = spark.sparkContext.accumulator(0)

    def counting(batches):  # noqa: ANN001, ANN202
        for b in batches:
            read.add(b.num_rows)
            yield b

    postings = spark.createDataFrame([(pid, 40, d) for pid in range(12) for d in range(40 - 3 * pid)], "pid long, sup_global long, doc_id long").coalesce(1)
    names = spark.createDataFrame([(pid, f"w{pid}", 1) for pid in range(12)], "pid long, phrase string, len int")
    docs = spark.range(0, 40, 2).withColumnRenamed("id", "doc_id")
    n = postings.count()
    row = measures.agreement(*scans.inverted_both(postings.mapInArrow(counting, postings.schema), names, docs, 0.5)).first()
    assert read.value == n
    assert row.n_exact == 10 and row.n_common <= row.n_answer
    exact = [tuple(r) for r in scans.inverted(postings, names, docs).collect()]
    assert [tuple(r) for r in scans.inverted_both(postings, names, docs, 0.5)[1].collect()] == exact and len(exact) == 10
    assert [tuple(r) for r in scans.inverted_approx(postings, names, docs, 1.0).collect()] == exact


def test_rows_of_query_phrases_travel_packed():
    rng = np.random.default_rng(3)
    lists = [rng.integers(0, 1 << 40, n).tolist() for n in (3, 0, 5, 1)]
    asked = [[("a", 9, 2), ("b", 4, 1)], [("a", 9, 1)], [("b", 4, 2)], [("a", 9, 3)]]
    of = {"a": [1, 0, 3], "b": [0, 2]}
    kind = pa.list_(pa.struct([("phrase", pa.string()), ("sup_global", pa.int64()), ("ord", pa.int32())]))
    queries = pa.array([[dict(zip(("phrase", "sup_global", "ord"), x, strict=True)) for x in r] for r in asked], kind)
    for column, name in ((pa.array(lists, pa.list_(pa.int64())), "array<long>"), (pa.array([bytes(x % 251 for x in r) for r in lists]), "binary")):
        batch = pa.RecordBatch.from_arrays([queries, column], names=["asked", "row"])
        packed = pa.Table.from_batches([*workloads.packed_for([batch.slice(0, 2)]), *workloads.packed_for([batch.slice(2)])])
        for phrase, rows in of.items():
            own = packed.filter(pa.compute.equal(packed.column("phrase"), phrase))
            got = [list(x) for x in workloads.unpacked_in_order(own, name)]
            assert got == [list(column[k].as_py()) for k in rows] and set(own.column("sup_global").to_pylist()) == {9 if phrase == "a" else 4}


def test_growth_holds_its_nodes_in_few_bytes():
    """About 50 bytes a node while arrays are made, each node being an outside link, too; it was 100."""
    n = 400
    one = pack(Nodes(np.arange(1, n + 1), np.ones(n, np.int64), np.ones(n, bool), np.zeros(0, np.int64), np.zeros(0, np.int64), np.arange(n)))
    phrase = np.arange(n)
    known = local.Known._by_number(phrase, np.full(n, -1), phrase, np.full(n, 2000), np.full(n, 2000), np.ones(n, np.int64))
    tracemalloc.start()
    best, _ = local.grow([one] * 2000, "forest", known, MineParams(k=3))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert (best.pid.tolist(), best.local.tolist()) == ([0, 1, 2], [2000] * 3)
    assert peak < 60 * 2000 * n


def test_index_rows_do_not_depend_on_what_is_worked_out_together(monkeypatch):  # noqa: ANN001
    rng = np.random.default_rng(4)
    sizes = rng.integers(0, 9, 30).astype("<i4")
    items = rng.integers(0, 4, int(sizes.sum())).astype("<i4")
    docs = pa.table({"chunk": [0], "ids": [squeezed(np.arange(30, dtype="<i8"))], "sizes": [squeezed(sizes)], "items": [squeezed(items)]})
    one, two = np.array([[1], [2], [3]]), np.array([[1, 2], [2, 2], [3, 1]])
    held = pa.table({"chunk": [0, 0], "len": [1, 2], "keys": [planes(one), planes(two)], "pid": [squeezed(np.array([5, 4, 3])), squeezed(np.array([2, 1, 0]))], "sup": [squeezed(np.array([9, 9, 9])), squeezed(np.array([6, 6, 6]))], "item": pa.array([squeezed(np.array([2, 0, 1])), None], pa.binary())})
    whole = build.index_chunk(docs, held, MineParams(), tuple(build.COLUMNS))
    assert whole.num_rows == 30 and whole.column("doc_id").num_chunks == 1
    monkeypatch.setattr(build, "TOKENS_TOGETHER", 10)
    parts = build.index_chunk(docs, held, MineParams(), tuple(build.COLUMNS))
    assert parts.column("doc_id").num_chunks > 5 and parts.combine_chunks().equals(whole.combine_chunks())
