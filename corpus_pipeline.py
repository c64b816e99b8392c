"""The corpus pipeline: what is left of `documents` after five stages, as token ids.

1. quality: rows that the compression classifier rejects go.
2. near copies: of each group of linked rows one row stays, the one with the smallest id (a null id comes last).
3. benchmark: rows that hold a benchmark passage go.
4. secrets: spans that hold secrets are replaced in the text.
5. tokens: each remaining text as piece ids.

Every stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept; all but the last return the
columns of `documents`, whatever other columns these have. Rows with null text are kept as empty texts are, unless the
quality stage rejects them. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from phrasemine.llm.common import stored, table, unused
from phrasemine.llm.decontaminate import decontaminated
from phrasemine.llm.jaccard import Join, first_of_each
from phrasemine.llm.pieces_codec import encode_pieces
from phrasemine.llm.quality import fit_quality, score_quality
from phrasemine.llm.secrets import redact_secrets
from phrasemine.session import ship_package

#: Near copies here take five words and a similarity of 0.8, as everywhere but in the contract of op9.
NEAR = Join(width=5, num=80, den=100)
#: No SQL says what a compressor, a trained field or a tokenizer does; tests compare with brute force instead.
ORACLE_SQL = None


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship_package(spark)
    model = fit_quality(docs, table(spark, sf_dir, "labels"))
    names = tuple(unused(docs.columns, f"_{x}") for x in ("held_out", "score", "predicted"))
    return score_quality(docs, model, names).where(F.col(names[2]) == 1).select(*docs.columns)


def near_copies_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship_package(spark)
    return first_of_each(docs, NEAR)


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship_package(spark)
    return decontaminated(docs, table(spark, sf_dir, "benchmark"))


def secrets_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship_package(spark)
    return redact_secrets(docs)


def tokens_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship_package(spark)
    return encode_pieces(docs, keep_ids=True)


STAGES = [("quality", quality_stage), ("near_copies", near_copies_stage), ("benchmark", benchmark_stage), ("secrets", secrets_stage), ("tokens", tokens_stage)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir).select("doc_id", "n_tokens", "ids_sha256", F.col("exact"), F.concat_ws(",", F.col("ids")).alias("ids"))
