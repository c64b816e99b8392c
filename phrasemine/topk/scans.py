"""Top-k answers by counting, by inverted, forward and prefix-maximal indexes."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..indexes.layout import ENTRY, ITEM, POSTING, unpack_lists
from ..ngrams import distinct_in_doc, support
from ..params import MineParams
from ..plans.storage import stored
from .common import RunStats, Threshold, best, empty, ranked, scored


def brute_force(corpus: DataFrame, subset: DataFrame, p: MineParams = MineParams()) -> DataFrame:
    """The definition, without an index: what is frequent in D' is counted there, and then in D."""
    local = support(distinct_in_doc(corpus.join(subset, "doc_id", "left_semi"), p.min_len, p.max_len), "sup_local").where(F.col("sup_local") >= p.min_sup_local)
    local = stored(local.select("phrase", "sup_local"), "local")
    counts = distinct_in_doc(corpus, p.min_len, p.max_len).join(local, "phrase").groupBy("phrase", "len", "sup_local").agg(F.count("*").alias("sup_global"))
    return ranked(scored(counts, p), p.k)


def inverted(postings: DataFrame, phrases: DataFrame, subset: DataFrame, p: MineParams = MineParams(), stats: RunStats | None = None) -> DataFrame:
    """postings(pid, sup_global, doc_id): every list is read and intersected with D'."""
    if stats is not None:
        stats.bytes_read = postings.count() * POSTING
    return _of_postings(postings.join(subset, "doc_id", "left_semi").groupBy("pid", "sup_global").agg(F.count("*").alias("sup_local")), phrases, p)


def _of_postings(counts: DataFrame, phrases: DataFrame, p: MineParams) -> DataFrame:
    return ranked(scored(counts.where(F.col("sup_local") >= p.min_sup_local).join(phrases.select("pid", "phrase", "len"), "pid"), p), p.k)


def inverted_approx(postings: DataFrame, phrases: DataFrame, subset: DataFrame, fraction: float, p: MineParams = MineParams()) -> DataFrame:
    """An approximate variant of our own: D' is thinned by a hash of the id to about `fraction`, supports are scaled up. No
    guarantee; compare with the exact answer by measures.agreement."""
    return inverted_both(postings, phrases, subset, fraction, p)[0]


def inverted_both(postings: DataFrame, phrases: DataFrame, subset: DataFrame, fraction: float, p: MineParams = MineParams()) -> tuple[DataFrame, DataFrame]:
    """The approximate and the exact answer from one pass over the lists: each is intersected with the distinct D' and its thinned share."""
    kept = F.pmod(F.xxhash64("doc_id"), F.lit(1000)) < int(1000 * fraction)
    counts = stored(postings.join(subset.withColumn("kept", kept), "doc_id").groupBy("pid", "sup_global").agg(F.count("*").alias("sup_local"), F.count_if("kept").alias("kept")), "counts")
    thinned = counts.select("pid", "sup_global", F.least(F.round(F.col("kept") / fraction), F.col("sup_global")).cast("long").alias("sup_local"))
    return _of_postings(thinned, phrases, p), _of_postings(counts.drop("kept"), phrases, p)


def bands(edges_from: int, edges_to: int) -> list[tuple[int, int]]:
    """Bands [low, high) of supports by powers of two."""
    out, low = [], edges_from
    while low <= edges_to:
        out.append((low, low * 2))
        low *= 2
    return out


def forward(index: DataFrame, numbered: DataFrame, subset: DataFrame, p: MineParams = MineParams(), stats: RunStats | None = None) -> DataFrame:
    """index(doc_id, forward): packed lists of D' by ascending support, band by band; stops when the bound
    min(1, |D'| / support) of what is left cannot beat the k-th answer."""
    stats = stats if stats is not None else RunStats()
    lists = index.join(subset, "doc_id", "left_semi").select(F.col("forward").alias("entries"))
    if not p.early_stop:
        entries = lists.select(F.explode("entries").alias("e"))
        stats.bytes_read = entries.count() * ENTRY
        return ranked(_forward_counts(entries, numbered, p), p.k)
    size = subset.count()
    top_support = lists.agg(F.max(F.try_element_at("entries", F.lit(-1)))).first()[0]
    if top_support is None:
        return empty(index)
    top, least = None, Threshold()
    for low, high in bands(p.min_sup_global, top_support >> 32):
        if not least.beaten(size, low, size, p):
            break
        stats.bands += 1
        entries = lists.select(F.explode(F.filter("entries", lambda e: (e >= F.lit(low << 32)) & (e < F.lit(high << 32)))).alias("e"))
        stats.bytes_read += entries.count() * ENTRY
        found = _forward_counts(entries, numbered, p)
        rows = best(found if top is None else found.unionByName(top), p.k).collect()  # k rows
        top = index.sparkSession.createDataFrame(rows, found.schema)
        least = Threshold.of(rows, p.k)
    return ranked(top, p.k)


def _forward_counts(entries: DataFrame, numbered: DataFrame, p: MineParams) -> DataFrame:
    counts = entries.groupBy("e").agg(F.count("*").alias("sup_local")).where(F.col("sup_local") >= p.min_sup_local)
    return scored(counts.select(F.expr("e & 4294967295").alias("pid"), "sup_local").join(numbered.select("pid", "phrase", "len", "sup_global"), "pid"), p)


def forward_ids(index: DataFrame, numbered: DataFrame, subset: DataFrame, p: MineParams = MineParams()) -> DataFrame:
    """Lists without supports: every support comes from the dictionary, so nothing can stop early."""
    counts = index.join(subset, "doc_id", "left_semi").select(F.explode("entries").alias("e")).groupBy(F.col("e").cast("long").alias("pid")).agg(F.count("*").alias("sup_local"))
    return ranked(scored(counts.join(numbered.select("pid", "phrase", "len", "sup_global"), "pid"), p), p.k)


def premax(index: DataFrame, phrases: DataFrame, subset: DataFrame, p: MineParams = MineParams(), stats: RunStats | None = None) -> DataFrame:
    """index(doc_id, premax): every prefix of every listed phrase of D', once a document; whole lists are read, and each level's
    phrases and supports come from the dictionary."""
    rows = stored(listed(index.join(subset, "doc_id", "left_semi")), "listed")
    if stats is not None:
        stats.bytes_read = rows.where("fresh").count() * ITEM
    counts, at = None, rows.where("depth = 1").withColumn("parent", F.lit(-1).cast("long"))
    words = phrases.select("parent", "item", "pid", "phrase", "len", "sup_global")
    for depth in range(1, p.max_len + 1):
        at = at.join(words.select("parent", "item", "pid"), ["parent", "item"])
        level = at.where("fresh").groupBy("pid").agg(F.count("*").alias("sup_local")).where(F.col("sup_local") >= p.min_sup_local)
        counts = level if counts is None else counts.unionByName(level)
        at = at.select("doc_id", "entry", F.col("pid").alias("parent")).join(rows.where(F.col("depth") == depth + 1), ["doc_id", "entry"])
    return ranked(scored(counts.join(words.drop("parent", "item"), "pid"), p), p.k)


def listed(index: DataFrame) -> DataFrame:
    """(doc_id, entry, depth, item, fresh) of packed prefix-maximal lists: every item of every phrase; fresh: stored, not shared
    with the phrase before."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for d, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                before: list[int] = []
                out: list[tuple[int, int, int, bool]] = []
                for k, (shared, rest) in enumerate(unpack_lists(blob)):
                    before = before[:shared] + rest
                    out += [(k, n + 1, i - 1, n >= shared) for n, i in enumerate(before)]
                yield pa.RecordBatch.from_pydict({"doc_id": pa.array([d] * len(out), pa.int64()), **{c: pa.array([r[j] for r in out], t) for j, (c, t) in enumerate((("entry", pa.int32()), ("depth", pa.int32()), ("item", pa.int64()), ("fresh", pa.bool_())))}})

    return index.select("doc_id", "premax").mapInArrow(run, "doc_id long, entry int, depth int, item long, fresh boolean")


def by_frequency(corpus: DataFrame, subset: DataFrame, p: MineParams = MineParams()) -> DataFrame:
    """The contrast: phrases by local support alone."""
    counts = support(distinct_in_doc(corpus.join(subset, "doc_id", "left_semi"), p.min_len, p.max_len), "sup_local").where(F.col("sup_local") >= p.min_sup_local)
    top = counts.orderBy(F.desc("sup_local"), "phrase").limit(p.k)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("sup_local"), "phrase")).cast("int")).select("rank", "phrase", F.col("len").cast("int").alias("len"), "sup_local")


def grouped(corpus: DataFrame, groups: DataFrame, p: MineParams = MineParams()) -> DataFrame:
    """One answer for each value of groups(doc_id, grp), in one pass over the corpus."""
    grams = distinct_in_doc(corpus, p.min_len, p.max_len)
    local = stored(grams.join(groups.distinct(), "doc_id").groupBy("grp", "phrase").agg(F.count("*").alias("sup_local")).where(F.col("sup_local") >= p.min_sup_local), "local")
    total = support(grams.join(local.select("phrase").distinct(), "phrase"), "sup_global")
    rows = local.join(total, "phrase").withColumn("conf", F.col("sup_local") / F.col("sup_global"))
    w = Window.partitionBy("grp").orderBy(F.desc("conf"), F.desc("sup_local"), "phrase")
    return rows.withColumn("rank", F.row_number().over(w).cast("int")).where(F.col("rank") <= p.k).select("grp", "rank", "phrase", F.col("len").cast("int").alias("len"), "sup_local", "sup_global", "conf")
