"""Tokens, chunks and the lists that a query over one subset needs."""

from __future__ import annotations

import random

from pyspark.sql import functions as F

from phrasemine import corpus, frequent, workloads
from phrasemine.encoding import Sequence, encode, spread, strings_of
from phrasemine.params import MineParams


def read_back(encoded):  # noqa: ANN001, ANN201
    """Documents as tokens, infrequent ones as None."""
    out = []
    words = {r.chunk: dict(zip(spread(r["item"], "<i4").tolist(), strings_of(spread(r["len"], "<i4"), spread(r["data"], "u1")).to_pylist(), strict=True)) for r in encoded.words.collect()}
    for r in encoded.docs.collect():
        s = Sequence.of(r.asDict())
        out += [(int(d), [words[r.chunk].get(i) for i in s.items[s.doc == k].tolist()]) for k, d in enumerate(s.ids)]
    return sorted(out)


def test_texts_are_tokenized_as_spark_does(spark):  # noqa: ANN001, ANN201
    rng = random.Random(5)
    letters = [chr(c) for c in range(1, 256)] + list("aBc É ßÜ") * 10
    texts = ["".join(rng.choice(letters) for _ in range(rng.randint(0, 40))) for _ in range(300)] + ["", None, "ΑΣ Ωx", "İstanbul x", "日本 x1", "ﬁx ǅ", "\u0000a\u0000b"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = sorted((r.doc_id, r.tokens) for r in docs.select("doc_id", corpus.tokens_of(F.col("text")).alias("tokens")).where(F.size("tokens") > 0).collect())
    p = MineParams(min_sup_global=1, min_sup_local=1)
    for tokens in (50, 1_000_000):
        encoded = encode(docs, p, tokens)
        assert read_back(encoded) == rows and encoded.chunks == encoded.docs.count() >= (8 if tokens == 50 else 2)


def test_passes_agree_over_chunks(spark):  # noqa: ANN001, ANN201
    rng = random.Random(6)
    c = spark.createDataFrame([(k, [rng.choice("abcdefg") for _ in range(rng.randint(1, 15))] + [None, ""] * (k % 3 == 0)) for k in range(80)], "doc_id long, tokens array<string>")
    p = MineParams(max_len=5, min_sup_global=3)
    plain = {tuple(r) for r in frequent.mine_corpus(c.select("doc_id", F.expr("filter(tokens, t -> t is not null and t <> '')").alias("tokens")), p, "plain").collect()}
    for strategy in frequent.PASSES:
        got = {tuple(r) for r in frequent.mine_corpus(c, p, strategy).collect()}
        assert {r for r in got if r[0] and " " not in r[0]} == {r for r in plain if " " not in r[0]}
        assert {r for r in got if "" not in r[0].split(" ")} == plain, strategy


def test_a_query_has_only_the_lists_of_its_documents_built(spark):  # noqa: ANN001, ANN201
    rng = random.Random(7)
    rows = [(k if k else None, [rng.choice("abcdef") for _ in range(rng.randint(1, 12))]) for k in range(60)]
    c, docs = spark.createDataFrame(rows, "doc_id long, tokens array<string>"), spark.createDataFrame([(k,) for k in (*range(0, 60, 4), 999)], "doc_id long")
    p = MineParams(k=30, max_len=4, min_sup_global=2, min_sup_local=2)
    for method, column in (("forward", "forward"), ("forward_es", "forward"), ("premax", "premax"), ("grow_np", "forest"), ("grow_graph", "graph")):
        few, whole = workloads.Offline(spark, "", "", p), workloads.Offline(spark, "", "", p)
        few.__dict__["corpus"] = whole.__dict__["corpus"] = c
        whole.part(column)
        got = [tuple(r) for r in workloads.top_k(few, docs, method, p).collect()]
        assert got and got == [tuple(r) for r in workloads.top_k(whole, docs, method, p).collect()], method
        assert not few.parts
    index, known = few.lists_of(docs, "forest")
    assert {r.doc_id for r in index.collect()} == set(range(4, 60, 4))
    held = {r.pid for r in whole.part("forward").join(docs, "doc_id", "left_semi").select(F.explode(F.transform("forward", lambda e: e.bitwiseAND(F.lit(0xFFFFFFFF)))).alias("pid")).collect()}
    assert set(known.value.number.tolist()) == held
