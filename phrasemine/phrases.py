"""Which of a document's frequent phrases an index has to hold."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .ngrams import distinct_in_doc, expand
from .params import MineParams


def all_in_doc(corpus: DataFrame, phrases: DataFrame, p: MineParams = MineParams()) -> DataFrame:
    """(doc_id, phrase, len) of every frequent phrase of each document, once."""
    return distinct_in_doc(corpus, p.min_len, p.max_len).join(phrases.select("phrase"), "phrase", "left_semi").select("doc_id", "phrase", "len")


def prefix_maximal(corpus: DataFrame, phrases: DataFrame, p: MineParams = MineParams()) -> DataFrame:
    """(doc_id, pos, phrase, len): frequent phrases that are no proper prefix of another of the document, at their first place.

    The longest frequent run at each place, once for each content; of the rest, what begins another stands directly before
    it in lexicographic order, because a space sorts below every character of a token.
    """
    hits = expand(corpus, p.min_len, p.max_len).join(phrases.select("phrase"), "phrase", "left_semi")
    longest = hits.groupBy("doc_id", "pos").agg(F.max_by("phrase", "len").alias("phrase"), F.max("len").alias("len"))
    first = longest.groupBy("doc_id", "phrase", "len").agg(F.min("pos").alias("pos"))
    after = F.lead("phrase").over(Window.partitionBy("doc_id").orderBy("phrase"))
    return first.withColumn("_next", after).where(F.coalesce(~F.col("_next").startswith(F.concat("phrase", F.lit(" "))), F.lit(True))).select("doc_id", "pos", "phrase", "len")


def maximal(prefix_maximal_rows: DataFrame) -> DataFrame:
    """Those contained in no other phrase of the document. Supports of what they contain cannot be recovered from them, so
    no index is built on them. A document's phrases are compared inside its row."""
    whole = prefix_maximal_rows.groupBy("doc_id").agg(F.collect_set("phrase").alias("all"))
    kept = F.filter("all", lambda a: ~F.exists("all", lambda b: (a != b) & F.contains(F.concat(F.lit(" "), b, F.lit(" ")), F.concat(F.lit(" "), a, F.lit(" ")))))
    return whole.select("doc_id", F.explode(kept).alias("phrase")).withColumn("len", F.size(F.split("phrase", " ")))
