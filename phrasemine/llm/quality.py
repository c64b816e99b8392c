"""Text quality by compression: which of two dictionaries, of good and of bad text, packs a text better.

The normalised difference of the compressed sizes, mapped to a probability by a logistic curve fitted on
labelled rows that went into neither dictionary, is the score.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType


@dataclass(frozen=True)
class Fit:
    """rows: labelled rows of each class for the dictionaries, and as many for the curve; longest: characters of a
    text that may be among them (these two bound what reaches the driver). block: bytes compressed at a time, so
    that a text's own history never outweighs the dictionary. folds, fold: rows whose crc32 falls on it are held out."""

    rows: int = 1200
    longest: int = 20_000
    block: int = 2048
    dictionary: int = 64 << 10
    level: int = 3
    folds: int = 5
    fold: int = 0
    accept: float = 0.3


@dataclass(frozen=True)
class Model:
    good: bytes
    bad: bytes
    slope: float
    offset: float
    fit: Fit

    def packer(self, which: bytes) -> zstandard.ZstdCompressor:
        known = zstandard.ZstdCompressionDict(which) if which else None
        return zstandard.ZstdCompressor(level=self.fit.level, dict_data=known, write_content_size=False, write_checksum=False, write_dict_id=False)

    def differences(self, texts: list[bytes]) -> np.ndarray:
        good, bad, out = self.packer(self.good).compress, self.packer(self.bad).compress, np.zeros(len(texts))
        for k, t in enumerate(texts):
            g = b = 0
            for at in range(0, len(t), self.fit.block):
                block = t[at : at + self.fit.block]
                g += len(good(block))
                b += len(bad(block))
            out[k] = (b - g) / (b + g) if b + g else 0.0
        return out

    def scores(self, texts: list[bytes]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.offset + self.slope * self.differences(texts), -40, 40)))


def held_out(doc_id: str = "doc_id", folds: int = 5, fold: int = 0) -> F.Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % folds == fold, F.lit(False))


def _dictionary(texts: list[bytes], fit: Fit) -> bytes:
    blocks = [t[at : at + fit.block] for t in texts for at in range(0, len(t), fit.block)]
    try:
        return zstandard.train_dictionary(fit.dictionary, blocks).as_bytes()
    except zstandard.ZstdError:  # too little text to train on: the text itself
        return b"\n".join(blocks)[-fit.dictionary :]


def _curve(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Logistic regression of y on x by Newton steps, with a small ridge."""
    scale = x.std() or 1.0
    design, w = np.stack([np.ones(len(x)), x / scale], 1), np.zeros(2)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(design @ w, -30, 30)))
        hess = design.T @ (design * (p * (1 - p))[:, None]) + np.eye(2) * 0.5
        step = np.linalg.solve(hess, design.T @ (y - p) - 0.5 * w)
        w += step
        if np.abs(step).max() < 1e-9:
            break
    return float(w[0]), float(w[1] / scale)


def fit_quality(docs: DataFrame, labels: DataFrame, fit: Fit = Fit()) -> Model:
    """Learn from a bounded sample of the labelled rows outside the held-out fold (see Fit).

    Labels other than 0 and 1, and rows with a null id, are passed over. Of conflicting labels of one id the larger wins;
    of several texts of one id the smallest is taken. With one class only, or none, the model
    gives every text the share of good rows (1/2 if there are none).
    """
    known = labels.select(F.col("doc_id"), F.col("quality").cast("int").alias("quality")).where("quality in (0, 1) and doc_id is not null").where(~held_out(folds=fit.folds, fold=fit.fold))
    known = known.groupBy("doc_id").agg(F.max("quality").alias("quality"))
    rank = F.xxhash64("doc_id", F.lit(5))
    chosen = known.where("quality = 1").orderBy(rank, "doc_id").limit(3 * fit.rows).union(known.where("quality = 0").orderBy(rank, "doc_id").limit(3 * fit.rows))
    short = docs.select("doc_id", "text").where(F.length("text").between(1, fit.longest))
    found = short.join(F.broadcast(chosen), "doc_id").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.min("text").alias("text"), F.first(rank).alias("rank"))
    sample = sorted((r.quality, r["rank"], r.doc_id, r.text.encode()) for r in found.collect())
    by = {q: [t for quality, _, _, t in sample if quality == q][: 2 * fit.rows] for q in (0, 1)}
    total = known.groupBy("quality").count().collect()
    share = {r.quality: r["count"] for r in total}
    if not by[0] or not by[1]:
        p = (share.get(1, 0) + 0.5) / (sum(share.values()) + 1)
        return Model(b"", b"", 0.0, float(np.log(p / (1 - p))), fit)
    start = Model(_dictionary(by[1][::2], fit), _dictionary(by[0][::2], fit), 1.0, 0.0, fit)
    rest = {q: by[q][1::2] or by[q] for q in by}
    x = start.differences(rest[0] + rest[1])
    y = np.concatenate([np.zeros(len(rest[0])), np.ones(len(rest[1]))])
    offset, slope = _curve(x, y)
    prior = np.log(share.get(1, 0) / share.get(0, 1)) - np.log(len(rest[1]) / len(rest[0]))  # the sample has the classes in another proportion
    return Model(start.good, start.bad, slope, offset + float(prior), fit)


def score_quality(docs: DataFrame, model: Model, names: tuple[str, str, str] = ("held_out", "score", "predicted")) -> DataFrame:
    """The columns of docs, then held_out, score and predicted under the given names; columns of docs that clash with them
    (in upper or lower case) raise a ValueError, so none is lost. Null and empty texts get the score of no evidence;
    repeated rows equal scores; an empty table gives an empty result."""
    clash = {c.lower() for c in docs.columns} & {c.lower() for c in names}
    if clash:
        raise ValueError(f"columns {sorted(clash)} are there already; give other names")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [(t or "").encode() for t in batch.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(model.scores(texts))], names=[*columns, score])

    held, score, predicted = names
    columns, at = docs.columns, docs.columns.index("text")
    schema = StructType([*docs.schema.fields, StructField(score, DoubleType())])
    return docs.mapInArrow(run, schema).withColumns({held: held_out(folds=model.fit.folds, fold=model.fit.fold), predicted: (F.col(score) >= model.fit.accept).cast("int")})
