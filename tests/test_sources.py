"""Index tables out and back in, and answers to files."""

from __future__ import annotations

import json

from pyspark.sql import functions as F

from phrasemine.sources import readers
from phrasemine.sources.index_source import IndexSource


def test_saved_index_by_band(spark, tmp_path):  # noqa: ANN001, ANN201
    rows = spark.range(200).select(F.col("id").alias("doc_id"), (F.col("id") % 50 + 1).alias("mds"))
    readers.save_index(rows, str(tmp_path / "x"), {"min_sup": 5}, bands="mds")
    back, params = readers.load_index(spark, str(tmp_path / "x"))
    assert params == {"min_sup": 5} and back.count() == 200
    spark.dataSource.register(IndexSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    got = spark.read.format("phrase_index").load(str(tmp_path / "x")).where("band = 3 and doc_id < 100")
    want = back.where("band = 3 and doc_id < 100")
    assert sorted(r.doc_id for r in got.collect()) == sorted(r.doc_id for r in want.collect()) != []


def test_answers_and_corpus_files(spark, tmp_path):  # noqa: ANN001, ANN201
    docs = spark.createDataFrame([(1, 'say "hi", all'), (2, "two")], "doc_id bigint, text string")
    for kind in ("json", "orc"):
        readers.save_answers(docs, str(tmp_path / kind), kind)
        assert sorted(map(tuple, readers.corpus_files(spark, str(tmp_path / kind), kind).collect())) == sorted(map(tuple, docs.collect()))
    (tmp_path / "t.txt").write_text("one\ntwo\n")
    assert {r.text for r in readers.corpus_files(spark, str(tmp_path / "t.txt"), "text").collect()} == {"one", "two"}
    assert json.loads(docs.select(F.to_json(F.struct("doc_id"))).orderBy("doc_id").first()[0]) == {"doc_id": 1}


def test_csv_and_bucketed_tables(spark, tmp_path):  # noqa: ANN001, ANN201
    docs = spark.createDataFrame([(1, 'say "hi", all\nover two lines'), (2, "two")], "doc_id bigint, text string")
    docs.write.option("header", "true").option("escape", '"').csv(str(tmp_path / "csv"))
    assert sorted(map(tuple, readers.corpus_files(spark, str(tmp_path / "csv"), "csv").collect())) == sorted(map(tuple, docs.collect()))
    rows = spark.range(500).select((F.col("id") % 50).alias("doc_id"), "id")
    try:
        readers.save_buckets(rows, "phrasemine_buckets", "doc_id", 4)
        one, other = spark.table("phrasemine_buckets"), spark.table("phrasemine_buckets").withColumnRenamed("id", "other")
        plan = one.hint("merge").join(other, "doc_id")._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan and one.count() == 500
    finally:
        spark.sql("drop table if exists phrasemine_buckets")
