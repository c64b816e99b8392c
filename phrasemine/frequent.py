"""All globally frequent phrases of a corpus, by several strategies, and two earlier miners that miss some."""

from __future__ import annotations

import functools
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .encoding import Encoded, at_least, counted, counted_share, encode, frequent_items, frequent_of, named
from .growth import grow
from .ngrams import distinct_in_doc, support
from .params import MineParams
from .plans.storage import drop, stored


@dataclass(frozen=True)
class Mined:
    """A corpus as items, its frequent phrases(part, key, phrase, len, sup_global), and found: which of them each chunk has (see
    encoding.FOUND)."""

    encoded: Encoded
    phrases: DataFrame
    found: DataFrame


#: Lengths that are counted together in one pass over the corpus; a pass knows which runs of the last length before it are frequent.
PASSES = {
    "expand": lambda n: [tuple(range(2, n + 1))], "pairs": lambda n: [(2,), (3,), tuple(range(4, n + 1))][: max(n - 1, 0)], "levelwise": lambda n: [(k,) for k in range(2, n + 1)],
}


def mine(corpus: DataFrame, p: MineParams = MineParams(), strategy: str = "pairs") -> Mined:
    """expand: every run of frequent items in one pass. pairs: triples only where both pairs are frequent, and longer runs only where
    all triples in them are. levelwise: a run of n + 1 items only where the runs of its first and of its last n are frequent."""
    encoded = encode(corpus, p)
    found, known = [stored(frequent_items(encoded), "found")], None
    for lengths in PASSES[strategy](p.max_len):
        if not lengths:
            break
        asked = stored(counted(encoded, lengths, known), "runs")
        found.append(stored(frequent_of(asked, p), "found"))
        drop(asked)
        if len(lengths) > 1 or found[-1].isEmpty():
            break
        known = found[-1].select("chunk", "len", "keys")
    whole = functools.reduce(DataFrame.unionByName, found)
    return Mined(encoded, stored(named(whole, encoded.words), "named"), whole)


def above(mined: Mined, phrases: DataFrame, p: MineParams) -> Mined:
    """What `mine` finds at a larger support, from what it has found at a smaller one. phrases: its dictionary. Items keep their numbers; those
    that are no longer frequent stand in no phrase that is found."""
    few = stored(mined.found.mapInArrow(lambda batches: at_least(batches, p.min_sup_global), mined.found.schema), "found")
    rows = phrases.where(F.col("sup_global") >= p.min_sup_global).select("part", "key", "phrase", "len", "sup_global")
    return Mined(mined.encoded, stored(rows, "named"), few)


def every_run(corpus: DataFrame, p: MineParams) -> DataFrame:
    """(phrase, len, sup_global) by counting every run, rare words and all, with nothing left out before it is counted. All words have numbers, so
    items stand for the text one to one. A share of the first words at a time: of all runs only those of one share are shuffled together."""
    encoded, shares = encode(corpus, replace(p, min_sup_global=1)), 2 * p.max_len
    found = [stored(frequent_of(counted_share(encoded, tuple(range(1, p.max_len + 1)), k, shares), p, home_only=True), "found") for k in range(shares)]
    return named(functools.reduce(DataFrame.unionByName, found), encoded.words).select("phrase", "len", "sup_global")


def mine_corpus(corpus: DataFrame, p: MineParams = MineParams(), strategy: str = "pairs") -> DataFrame:
    """(phrase, len, sup_global) with lengths 1 to max_len; prefix-closed whatever min_len is. See `mine` for the strategies;
    growth: places of a frequent prefix move one item on, whatever the rest; plain: every run of any words is counted."""
    if strategy == "plain":
        return every_run(corpus, p)
    if strategy == "growth":
        encoded = encode(corpus, p)
        return named(grow(encoded, p), encoded.words).select("phrase", "len", "sup_global")
    if strategy not in PASSES:
        raise ValueError(f"unknown strategy {strategy}")
    return mine(corpus, p, strategy).phrases.select("phrase", "len", "sup_global")


def gapped_then_filter(corpus: DataFrame, p: MineParams = MineParams(), limit: int = 32_000_000) -> DataFrame:
    """A sequence miner that allows gaps, of whose patterns only those that occur without gaps are kept and counted anew. For small corpora."""
    from pyspark.ml.fpm import PrefixSpan

    n = corpus.count()
    sequences = corpus.select(F.transform("tokens", lambda t: F.array(t)).alias("sequence"))
    mined = PrefixSpan(minSupport=p.min_sup_global / max(n, 1), maxPatternLength=p.max_len, maxLocalProjDBSize=limit).findFrequentSequentialPatterns(sequences)
    patterns = mined.where(F.forall("sequence", lambda s: F.size(s) == 1)).select(F.array_join(F.flatten("sequence"), " ").alias("phrase")).distinct()
    counted = support(distinct_in_doc(corpus, 1, p.max_len), "sup_global")
    return counted.join(patterns, "phrase", "left_semi").where(F.col("sup_global") >= p.min_sup_global)


def first_match_growth(corpus: DataFrame, p: MineParams = MineParams()) -> DataFrame:
    """Growth that follows only the first place of each prefix in a document: it misses phrases whose first place is another's."""
    front = corpus.select("doc_id", "tokens", F.explode(F.array_distinct("tokens")).alias("phrase")).withColumn("pos", F.expr("array_position(tokens, phrase)"))
    found = None
    for n in range(1, p.max_len + 1):
        level = stored(front.groupBy("phrase").agg(F.count("*").alias("sup_global")).where(F.col("sup_global") >= p.min_sup_global).withColumn("len", F.lit(n)), f"first{n}")
        found = level if found is None else found.unionByName(level)
        front = front.join(level.select("phrase"), "phrase").where(F.size("tokens") >= F.col("pos") + n).select("doc_id", "tokens", F.concat_ws(" ", "phrase", F.expr(f"tokens[pos + {n} - 1]")).alias("phrase"), "pos")
    return found.select("phrase", "len", "sup_global")
