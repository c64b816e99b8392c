"""Indexes that are lists, by DataFrame operations: phrase to documents, document to phrase numbers, delta codes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..encoding import NO_ID, Sequence, Trie, rows_of


def prefix_maximal(index: DataFrame, phrases: DataFrame) -> DataFrame:
    """(doc_id, pos, phrase, len) of a built index."""
    rows = index.select("doc_id", F.explode(F.arrays_zip("pm_pos", "pm_pid")).alias("r")).select("doc_id", F.col("r.pm_pos").alias("pos"), F.col("r.pm_pid").alias("pid"))
    return rows.join(phrases.select("pid", "phrase", "len"), "pid").select("doc_id", "pos", "phrase", "len")


def postings(index: DataFrame) -> DataFrame:
    """(pid, sup_global, doc_id), one row a posting: what the inverted index is at scale."""
    one = index.select("doc_id", F.explode("forward").alias("e"))
    return one.select(F.expr("e & 4294967295").alias("pid"), F.shiftright("e", 32).alias("sup_global"), "doc_id")


def postings_of(docs: DataFrame, phrases: DataFrame) -> DataFrame:
    """(pid, doc_id) of a few phrases(pid, key): their `postings`, from the encoded documents, without the lists of all phrases."""
    wanted = phrases.select("pid", "key").toArrow()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = rows_of(wanted.column("key")) if wanted.num_rows else {}
        trie, pid, m = Trie(keys), wanted.column("pid").to_numpy(), wanted.num_rows + 1
        for batch in batches:
            for r in batch.to_pylist():
                s = Sequence.of(r)
                found = [(trie.row[n], node) for n, node in enumerate(trie.walk(s)) if n]
                once = np.unique(np.concatenate([np.zeros(0, np.int64), *(s.doc[at] * m + row[node[at]] for row, node in found for at in [np.flatnonzero(np.append(row, -1)[node] >= 0)])]))
                ids = s.ids[once // m]
                yield pa.RecordBatch.from_arrays([pa.array(pid[once % m], pa.int64()), pa.array(ids, pa.int64(), mask=ids == NO_ID)], names=["pid", "doc_id"])

    return docs.select("ids", "sizes", "items").mapInArrow(run, "pid long, doc_id long")


def all_phrases(postings: DataFrame, phrases: DataFrame) -> DataFrame:
    """(doc_id, phrase, len, sup_global) of every frequent phrase of each document."""
    return postings.select("doc_id", "pid").join(phrases.select("pid", "phrase", "len", "sup_global"), "pid").select("doc_id", "phrase", "len", "sup_global")


def inverted(doc_phrases: DataFrame) -> DataFrame:
    """(phrase, sup_global, doc_ids): lists inside rows, for small corpora and for reading; at scale a list is rows (see
    postings). A list's length is the support."""
    return doc_phrases.groupBy("phrase").agg(F.count("*").alias("sup_global"), F.sort_array(F.collect_list("doc_id")).alias("doc_ids"))


def transposed(inv: DataFrame) -> DataFrame:
    """Document to its phrases by ascending support, from inverted lists."""
    one = inv.select("phrase", "sup_global", F.explode("doc_ids").alias("doc_id"))
    return one.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("sup_global", "phrase"))).alias("entries"))


def forward(doc_phrases: DataFrame, numbered: DataFrame) -> DataFrame:
    """(doc_id, entries) as structs (support, number), for supports or numbers beyond 31 bits."""
    one = doc_phrases.select("doc_id", "phrase").join(numbered.select("phrase", "sup_global", "pid"), "phrase")
    return one.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("sup_global", "pid"))).alias("entries"))


def forward_ids(index: DataFrame) -> DataFrame:
    """(doc_id, entries): the forward lists without supports; the dictionary must be read."""
    return index.select("doc_id", F.transform("forward", lambda e: e.bitwiseAND(F.lit(0xFFFFFFFF)).cast("int")).alias("entries"))


def premax_rows(prefix_maximal: DataFrame) -> DataFrame:
    """(doc_id, ord, phrase, len, lcp): a document's prefix-maximal phrases in lexicographic order, each with the number of leading
    items it shares with the one before."""
    w = Window.partitionBy("doc_id").orderBy("phrase")
    rows = prefix_maximal.select("doc_id", "phrase", "len").withColumn("ord", F.row_number().over(w)).withColumn("_before", F.split(F.lag("phrase").over(w), " ")).withColumn("_own", F.split("phrase", " "))
    same = F.expr("coalesce(aggregate(sequence(1, least(size(_before), size(_own))), 0, (n, i) -> if(n = i - 1 and _before[i - 1] = _own[i - 1], i, n)), 0)")
    return rows.withColumn("lcp", F.when(F.col("_before").isNull(), 0).otherwise(same).cast("int")).select("doc_id", "ord", "phrase", "len", "lcp")


def neighbor_delta_items(prefix_maximal: DataFrame) -> DataFrame:
    """Items stored by the rejected idea of coding each phrase against the one at the place before: what its suffix does not give."""
    w = Window.partitionBy("doc_id").orderBy("pos")
    rows = prefix_maximal.withColumn("_end", F.col("pos") + F.col("len")).withColumn("_before", F.lag("_end").over(w))
    return rows.groupBy("doc_id").agg(F.sum(F.greatest(F.lit(0), F.col("_end") - F.greatest("pos", F.coalesce("_before", F.lit(0))))).alias("items"))
