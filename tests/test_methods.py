"""Every miner against the definition, on random corpora and edge cases; a few queries against SQL."""

from __future__ import annotations

import random
from collections import Counter
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from phrasemine import corpus, frequent, ngrams, phrases, workloads
from phrasemine.indexes import build, shared
from phrasemine.params import MineParams
from phrasemine.topk import grow, scans
from phrasemine.topk.common import RunStats

SF = "/root/testdata/sf0.001"


def corpus_of(spark, texts):  # noqa: ANN001, ANN201
    return spark.createDataFrame([(k, t.split(" ")) for k, t in enumerate(texts) if t], "doc_id long, tokens array<string>")


def by_hand(texts, ids, p):  # noqa: ANN001, ANN201
    runs = lambda t: {" ".join(t[i : i + n]) for i in range(len(t)) for n in range(p.min_len, p.max_len + 1) if i + n <= len(t)}
    every, local = Counter(), Counter()
    for k, t in enumerate(texts):
        if t:
            r = runs(t.split(" "))
            every.update(r)
            local.update(r if k in ids else ())
    rows = [(x, len(x.split(" ")), n, every[x], n / every[x]) for x, n in local.items() if n >= p.min_sup_local]
    return [(k + 1, *r) for k, r in enumerate(sorted(rows, key=lambda r: (-r[4], -r[2], r[0]))[: p.k])]


def offline_of(spark, c, p):  # noqa: ANN001, ANN201
    at = workloads.Offline(spark, "", "", p)
    at.__dict__["corpus"] = c
    return at.load()


@pytest.mark.parametrize(("seed", "k", "min_len"), [(1, 3, 1), (2, 50, 1), (3, 5, 2)])
def test_all_miners_agree(spark, seed, k, min_len):  # noqa: ANN001, ANN201
    rng = random.Random(seed)
    texts = [" ".join(rng.choice("abcde") for _ in range(rng.randint(0, 12))).strip() for _ in range(40)]
    ids = set(rng.sample(range(40), 15))
    p = MineParams(k=k, min_len=min_len, max_len=4, min_sup_global=2, min_sup_local=2)
    c, docs = corpus_of(spark, texts), spark.createDataFrame([(i,) for i in ids], "doc_id long")
    want, at = by_hand(texts, ids, p), offline_of(spark, c, p)
    read = lambda df: [tuple(r) for r in df.collect()]
    for method in workloads.METHODS:
        assert read(workloads.top_k(at, docs, method, p)) == want, method
        if method.startswith(("grow", "forward_es", "premax")):
            assert [r[5] for r in read(workloads.top_k(at, docs, method, replace(p, ties="any")))] == [r[5] for r in want]
    held = {(r.doc_id, r.phrase) for r in phrases.all_in_doc(c, at.phrases, p).collect()}
    assert {tuple(r) for r in at.doc_phrases.select("doc_id", "phrase").collect()} == held
    assert {tuple(r) for r in at.prefix_maximal.collect()} == {tuple(r) for r in phrases.prefix_maximal(c, at.phrases, p).collect()}
    for kind in ("forest", "graph"):
        back = {tuple(r) for r in shared.decode(at.index, kind, at.dictionary.items).collect()}
        assert {r for r in back if r[1].count(" ") + 1 >= min_len} == held
        begun = {tuple(r) for r in shared.starting_with(at.index, kind, at.dictionary.items, "b").collect()}
        assert begun == {r for r in back if r[1].split(" ")[0] == "b"}
        # depth first, one pattern at a time, over the same bytes
        trie = {r.phrase: (r.sup_global, r.mds) for r in at.phrases.collect()}
        token = {r.item + 1: r.token for r in at.dictionary.items.collect()}
        number = {t: i for i, t in token.items()}
        known = {tuple(number[t] for t in phrase.split(" ")): v for phrase, v in trie.items()}
        rows = [shared.unpacked(kind, r[kind]) for r in at.index.join(docs, "doc_id", "left_semi").collect()]
        found, _ = grow.mine_depth_first(rows, known, p)
        assert sorted((r["sup_local"] / r["sup_global"] for r in found), reverse=True) == [r[5] for r in want]
    whole, cut = RunStats(), RunStats()
    workloads.top_k(at, docs, "forward", p, whole)
    workloads.top_k(at, docs, "forward_es", p, cut)
    assert cut.bytes_read <= whole.bytes_read == 8 * sum(len(r.forward) for r in at.index.join(docs, "doc_id", "left_semi").collect())


def test_row_numbers_of_uneven_rows(spark):  # noqa: ANN001, ANN201
    n = 200_000
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "200")
    try:
        rows = spark.range(n).select((F.col("id") % 1000).alias("sup_global"), F.concat(F.hex("id"), F.expr("repeat('x', cast(if(id % 1000 < 20, 400, 3) as int))")).alias("phrase"))
        got = corpus.dense_ids(rows, ["sup_global", "phrase"], "pid").orderBy("pid").select("pid", "sup_global", "phrase").toPandas()
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert got["pid"].tolist() == list(range(n))
    pairs = list(zip(got["sup_global"], got["phrase"], strict=True))
    assert pairs == sorted(pairs)


def test_strategies_and_missed_patterns(spark):  # noqa: ANN001, ANN201
    c = corpus_of(spark, ["a b c a b c d", "a b c a b c d"])
    p = MineParams(max_len=4, min_sup_global=2)
    sets = [{tuple(r) for r in frequent.mine_corpus(c, p, s).collect()} for s in ("expand", "pairs", "levelwise", "growth", "plain")]
    assert all(x == sets[0] for x in sets) and ("a b c d", 4, 2) in sets[0]
    first = {r.phrase for r in frequent.first_match_growth(c, p).collect()}
    assert "a b c" in first and "a b c d" not in first
    windows = [r.window for r in ngrams.windows(c.where("doc_id = 0"), 4).orderBy("pos").collect()]
    assert windows == ["a b c a", "b c a b", "c a b c", "a b c d", "b c d", "c d", "d"]


def test_edges(spark):  # noqa: ANN001, ANN201
    texts = ["a b", "", "a", "a a a a a a a a", "a b"]
    c, p = corpus_of(spark, texts), MineParams(min_sup_global=1, min_sup_local=1, k=100)
    nothing = spark.createDataFrame([], "doc_id long")
    every = spark.createDataFrame([(i,) for i in (0, 0, 1, 2, 3, 4)], "doc_id long")
    assert scans.brute_force(c, nothing, p).count() == 0
    assert {r.conf for r in scans.brute_force(c, every.distinct(), p).collect()} == {1.0}
    at = offline_of(spark, c, p)
    for method in workloads.METHODS:
        assert workloads.top_k(at, nothing, method, p).count() == 0, method
        assert [tuple(r) for r in workloads.top_k(at, every, method, p).collect()] == by_hand(texts, {0, 1, 2, 3, 4}, p), method
    with pytest.raises(ValueError):
        workloads.top_k(offline_of(spark, c, MineParams()), every, "grow_graph", MineParams(min_sup_global=5, min_sup_local=2))
    none = offline_of(spark, corpus_of(spark, ["x y"]), MineParams())  # nothing is frequent
    for method in workloads.METHODS:
        assert workloads.top_k(none, every, method).count() == 0, method


def test_subsets(spark):  # noqa: ANN001, ANN201
    from phrasemine import subset

    c = corpus_of(spark, ["a b c", "b c", "c a b"])
    ids = lambda df: sorted(r.doc_id for r in df.collect())
    assert ids(subset.by_ids(spark.createDataFrame([(2,), (2,), (0,)], "x int"), "x")) == [0, 2]
    assert ids(subset.by_phrase(c, "b c")) == [0, 1] and ids(subset.by_terms(c, ["a"])) == [0, 2] and ids(subset.first_n(subset.by_terms(c, ["c"]), 2)) == [0, 1]


@pytest.mark.parametrize("name", ["topk_grow_graph", "topk_grow_bands_from2", "premax_phrases", "graph_nodes", "graph_nodes_kernel", "index_bytes", "min_desc_support", "item_dictionary", "bytes_read_toxic", "bounds_check", "sessions_batch", "asof_events", "support_two_sets", "pivot_labels", "fn_arrays", "udtf_windows", "udtf_topk", "udtf_decode", "udaf_topk_merge", "sql_topk", "topk_by_priority", "trimmed_links", "window_session"])
def test_against_sql(spark, name):  # noqa: ANN001, ANN201
    from tests.compare import database, differs

    assert differs(spark, database(SF), SF, entry.queries()[name], entry.oracle_sql()[name]) == ""


def test_streams(spark, tmp_path):  # noqa: ANN001, ANN201
    from phrasemine.streaming import ingest

    spark.read.parquet(f"{SF}/events.parquet").limit(2000).repartition(3).write.parquet(str(tmp_path / "in"))
    schema = spark.read.parquet(str(tmp_path / "in")).schema.simpleString()[7:-1].replace(":", " ")
    rows = ingest.follow(spark, str(tmp_path / "in"), schema, 1)
    q = ingest.runs_across_batches(rows, 2).writeStream.format("memory").queryName("runs").trigger(availableNow=True).start()
    q.awaitTermination()
    n = spark.sql("select sum(n) from runs where run not like '% %'").first()[0]
    assert n == spark.read.parquet(str(tmp_path / "in")).count()
    docs = ingest.follow(spark, SF + "/document*.parquet", "doc_id bigint, text string")
    known = frequent.mine_corpus(entry.catalog.queries_phrases.corpus.benchmark(spark, SF), MineParams())
    ingest.index_new(docs, known, str(tmp_path / "out"), str(tmp_path / "ck")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() > 0


def stream_of(spark, folder, batches, schema):  # noqa: ANN001, ANN201
    """One file a batch, in order of time."""
    import time

    for k, rows in enumerate(batches):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(folder))
        time.sleep(1.1 if k + 1 < len(batches) else 0)  # files are taken by their time
    from phrasemine.streaming import ingest

    return ingest.follow(spark, str(folder), schema, 1)


def finished(df, name, mode="append"):  # noqa: ANN001, ANN201
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    if not q.awaitTermination(30):
        q.stop()
    return q


EVENT = "event_id long, ts timestamp, user_id long, event_type string"


def test_late_events_and_stream_joins(spark, tmp_path):  # noqa: ANN001, ANN201
    from datetime import datetime, timedelta

    from phrasemine.streaming import ingest

    t = datetime(2024, 1, 1)
    at = lambda h: t + timedelta(hours=h)
    batches = [[(1, at(0), 1, "view"), (2, at(1), 1, "error")], [(2, at(1), 1, "error"), (3, at(60), 2, "view")], [(7, at(62), 9, "view")], [(4, at(1), 1, "view"), (5, at(61), 2, "error"), (6, at(200), 3, "view")]]
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "2")
    try:
        rows = stream_of(spark, tmp_path / "in", batches, EVENT)
        q = finished(ingest.windowed(rows), "days")
        assert ingest.dropped_late(q) >= 1  # event 4 comes 59 hours behind
        days = {(r.start.day, r.event_type): r.n for r in spark.sql("select * from days").collect()}
        assert days[1, "view"] == 1 and days[3, "view"] == 2
        finished(ingest.once(ingest.follow(spark, str(tmp_path / "in"), EVENT, 1)), "once")
        assert sorted(r.event_id for r in spark.sql("select event_id from once").collect()) == [1, 2, 3, 5, 6, 7]
        left, right = (ingest.follow(spark, str(tmp_path / "in"), EVENT, 1) for _ in range(2))
        finished(ingest.caused(left.where("event_type = 'error'"), right.where("event_type = 'view'")), "caused")
        pairs = spark.sql("select * from caused").collect()
        assert {(2, 1), (5, 3)} <= {(r.error_id, r.event_id) for r in pairs} and all(timedelta(0) <= r["at"] - r.ts <= timedelta(hours=1) for r in pairs)
        totals = spark.createDataFrame([("view", 10), ("error", 4)], "event_type string, sup_global long")
        finished(ingest.trending(ingest.windowed(ingest.follow(spark, str(tmp_path / "in"), EVENT, 1)), totals), "trend")
        assert {(r.start.day, r.event_type): r.conf for r in spark.sql("select * from trend").collect()}[3, "view"] == 0.2
        gaps = finished(ingest.sessions(ingest.follow(spark, str(tmp_path / "in"), EVENT, 1)), "gaps")
        assert gaps.exception() is None and spark.sql("select * from gaps where user_id = 1").count() >= 1
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_runs_with_timers(spark, tmp_path):  # noqa: ANN001, ANN201
    from datetime import datetime, timedelta

    from phrasemine.streaming import ingest

    kinds = ["a", "b", "a", "b", "c"]
    rows = [(k, datetime(2024, 1, 1) + timedelta(hours=k), 1, x) for k, x in enumerate(kinds)]
    key, old = "spark.sql.streaming.stateStore.providerClass", spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        finished(ingest.runs_with_timers(stream_of(spark, tmp_path / "in", [rows[:2], rows[2:]], EVENT)), "tails")
    finally:
        spark.conf.set(key, old)
    got = {r.run: r.n for r in spark.sql("select run, sum(n) as n from tails group by run").collect()}
    assert got == {"a": 2, "b": 2, "c": 1, "a b": 2, "b a": 1, "b c": 1, "a b a": 1, "b a b": 1, "a b c": 1}


def test_functions(spark):  # noqa: ANN001, ANN201
    from phrasemine.functions.udtf import register

    register(spark)
    at = offline_of(spark, corpus_of(spark, ["a b c", "a b", "a b c"]), MineParams(min_sup_global=2, min_sup_local=2))
    assert spark.sql("select phrase_conf(1, 4)").first()[0] == 0.25 and spark.sql("select phrase_conf(1, 0)").first()[0] is None
    assert [tuple(r) for r in spark.sql("select * from phrase_prefixes('x y')").collect()] == [(1, "x"), (2, "x y")]
    n = spark.sql("select stored_items(premax) as n from {i}", i=at.index).groupBy().sum().first()[0]
    assert n == at.postings.count()


def test_sweeps_cover_the_query_set(spark, monkeypatch):  # noqa: ANN001, ANN201
    rng = random.Random(4)
    texts = [" ".join(rng.choice("abcdefghij") for _ in range(8)) for _ in range(260)]
    p = MineParams(max_len=2)
    at = offline_of(spark, corpus_of(spark, texts), p)
    monkeypatch.setattr(workloads, "offline", lambda *a: at)
    picked = workloads.query_set(at.phrases).collect()
    settings, methods = [("subset", 120, p, 120), ("k", 3, replace(p, k=3), None), ("k", 130, replace(p, k=130), None)], tuple(workloads.SWEEPABLE)
    rows = {(r.setting, r.value, r.method): r for r in workloads.sweep(at, settings, methods).collect()}
    assert len(rows) == len(settings) * len(methods)
    holds = {r.phrase: [k for k, t in enumerate(texts) if f" {r.phrase} " in f" {t} "] for r in picked}
    for (name, value, _), r in rows.items():
        k, size = (value, None) if name == "k" else (10, value)
        mine = [x for x in picked if x.sup_global > max(size or 0, k)]
        assert r.queries == len(mine) > 0
        assert r.answers == sum(len(by_hand(texts, set(holds[x.phrase][:size]), replace(p, k=k))) for x in mine)
    whole = workloads.sweep(at, settings, ("forward",)).collect()
    monkeypatch.setattr(workloads.local, "LOCAL_ENTRIES", 0)  # all as joins
    assert [(r.queries, r.answers, r.mean_bytes) for r in workloads.sweep(at, settings[:1], ("forward",)).collect()] == [(r.queries, r.answers, r.mean_bytes) for r in whole[:1]]
