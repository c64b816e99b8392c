"""Masked pseudo-likelihood of documents under a small bidirectional window network.

Words are mapped to classes, whose number grows with the corpus: the most frequent words have one each, all others share
classes by hash. The network reads the classes of the words on both sides of a place and predicts the class of the word in
it, first its band of classes and then the class in the band. Inside a shared class the word's own count in the corpus,
looked up for every chunk of documents, gives the word. A document's score is the sum over all its places of the
logarithm of that conditional probability. Counts and training cover the whole corpus: documents are dealt into chunks by a
hash of the row, each chunk trains the current weights on a masked share of its places, and the results are averaged,
round by round; the shares of the rounds add up to all places. Chunks, their order inside and the order of sums depend on
the rows alone, so scores do not change with the partitioning.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NOT_SPACE, byte_codes, hashed_words, mixed, pieces, stored, text_bytes, utf8

_codes = byte_codes(21, lower=True)


@dataclass(frozen=True)
class Network:
    """words: least number of classes of one word; shared: least number of classes of all the rest; growth: power of the
    corpus's words that both follow beyond that; side: words read on each side; vector, hidden: sizes; masked: one place in
    so many is trained on in a round, or more where the rounds are too few to visit every place; rounds; rate; chunk: bytes of text that one task looks words up for."""

    words: int = 192
    shared: int = 64
    side: int = 2
    vector: int = 8
    hidden: int = 24
    masked: int = 24
    rounds: int = 2
    rate: float = 0.5
    block: int = 1024
    seed: int = 17
    partials: int = 32
    growth: float = 0.4
    chunk: int = 4 << 20

    def grown(self, total: int) -> tuple[int, int]:
        """Classes of one word and shared classes for a corpus of `total` words."""
        n = int(total**self.growth)
        return max(self.words, n), max(self.shared, n // 3)

    def shapes(self, classes: int) -> list[tuple[int, ...]]:
        """Vectors (the last is of what stands outside a document), window, bands, and classes of a band."""
        width, h = band(classes), self.hidden
        bands = -(-classes // width)
        return [(classes + 1, self.vector), (2 * self.side * self.vector, h), (h,), (h, bands), (bands,), (h, h), (bands, h), (h, width), (bands, width)]

    def start(self, share: np.ndarray) -> np.ndarray:
        rng = np.random.default_rng(self.seed)
        parts = [rng.normal(0, 0.3, s) if len(s) == 2 else np.zeros(s) for s in self.shapes(len(share))]
        parts[3] *= 0.1
        parts[7] *= 0.1
        # before training it predicts the corpus shares
        full = np.zeros(parts[8].size)
        full[: len(share)] = share
        full = full.reshape(parts[8].shape)
        parts[4] = np.log(full.sum(1))
        parts[8] = np.log(np.maximum(full, 1e-300)) - parts[4][:, None]
        return np.concatenate([p.ravel() for p in parts]).astype(np.float32)

    def parts(self, flat: np.ndarray, classes: int) -> list[np.ndarray]:
        out, at = [], 0
        for s in self.shapes(classes):
            n = int(np.prod(s))
            out.append(flat[at : at + n].reshape(s))
            at += n
        return out


def band(classes: int) -> int:
    """Classes in a band."""
    return int(np.ceil(np.sqrt(classes)))


@dataclass(frozen=True)
class Codes:
    """Hashes of the words with a class of their own (sorted) and these classes; corpus counts of the shared classes."""

    hashes: np.ndarray
    classes: np.ndarray
    shared: np.ndarray

    def read(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Each word's class, and whether it is its own."""
        if not len(self.hashes):
            return (h % np.uint64(len(self.shared))).astype(np.int64), np.zeros(len(h), bool)
        at = np.minimum(np.searchsorted(self.hashes, h), len(self.hashes) - 1)
        hit = self.hashes[at] == h
        return np.where(hit, self.classes[at], len(self.hashes) + (h % np.uint64(len(self.shared))).astype(np.int64)), hit

    def inside(self, h: np.ndarray, c: np.ndarray, hit: np.ndarray, words: np.ndarray, times: np.ndarray) -> np.ndarray:
        """Logarithm of a word's share of its class; words (sorted) and their counts; a word that was never counted has 0.5."""
        out, rare = np.zeros(len(h)), np.flatnonzero(~hit)
        if len(rare):
            n = np.full(len(rare), 0.5)
            if len(words):
                at = np.minimum(np.searchsorted(words, h[rare]), len(words) - 1)
                n = np.where(words[at] == h[rare], times[at], 0.5)
            out[rare] = np.log(n / self.shared[c[rare] - len(self.hashes)])
        return out


@dataclass(frozen=True)
class Vocabulary:
    """Classes, each class's share of the corpus, and the counts of all words that share one: (h, n)."""

    codes: Codes
    share: np.ndarray
    rest: DataFrame


def _chunked(docs: DataFrame, net: Network) -> DataFrame:
    """doc_id, text and a chunk that depends on the row alone."""
    n = text_bytes(docs) // net.chunk + 1
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.pmod(F.xxhash64("doc_id", "text"), F.lit(n)).cast("int").alias("chunk"))


#: A chunk in one row: its documents in order with their numbers of words, the distinct words, most frequent first, and how often
#: each stands, and for every place the word's number among them: all lower halves, then all upper ones, which are mostly 0.
CHUNK = "chunk int, ids array<long>, sizes array<int>, words array<long>, times array<long>, places binary"


def _read(chunked: DataFrame) -> DataFrame:
    """The words of all texts, by chunk: texts are split and hashed once."""

    def run(table: pa.Table) -> pa.Table:
        table = table.take(pc.sort_indices(table, [("doc_id", "ascending"), ("text", "ascending")]))
        sizes, words = [], [np.zeros(0, np.uint64)]
        for whole in table.combine_chunks().to_batches():
            for batch in pieces(whole):
                h, rows = hashed_words(*utf8(batch.column("text")), NOT_SPACE, _codes)
                words.append(h)
                sizes.append(np.bincount(rows, minlength=batch.num_rows))
        known, place, times = np.unique(np.concatenate(words), return_inverse=True, return_counts=True)
        order = np.argsort(-times, kind="stable")
        number = np.empty(len(order), np.uint32)
        number[order] = np.arange(len(order), dtype=np.uint32)
        known, times, place = known[order], times[order], number[place]
        return pa.table({
            "chunk": pa.array([table.column("chunk")[0].as_py()], pa.int32()), "ids": pa.array([table.column("doc_id").to_pylist()], pa.list_(pa.int64())), "sizes": pa.array([np.concatenate(sizes).astype(np.int32)], pa.list_(pa.int32())),
            "words": pa.array([known.view(np.int64)], pa.list_(pa.int64())), "times": pa.array([times.astype(np.int64)], pa.list_(pa.int64())), "places": pa.array([(place & np.uint32(0xFFFF)).astype(np.uint16).tobytes() + (place >> np.uint32(16)).astype(np.uint16).tobytes()], pa.binary()),
        })

    return chunked.groupBy("chunk").applyInArrow(run, CHUNK)


def _opened(row: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct words, for every place the word's number, and its document."""
    sizes = np.array(row["sizes"], np.int64)
    low, high = np.frombuffer(row["places"], np.uint16).reshape(2, -1).astype(np.int64)
    return np.array(row["words"], np.int64).view(np.uint64), high << 16 | low, np.repeat(np.arange(len(sizes)), sizes)


def vocabulary(read: DataFrame, net: Network) -> Vocabulary:
    """From the counts of all chunks."""
    asked = read.select(F.explode(F.arrays_zip(F.col("words").alias("h"), F.col("times").alias("n"))).alias("x")).select("x.h", "x.n")
    level = F.floor(16 * F.log2("n")).cast("int")
    counts = stored(asked.groupBy("h").agg(F.sum("n").alias("n")), "words")
    levels = counts.groupBy(level.alias("level")).agg(F.count("*").alias("kinds"), F.sum("n").alias("n")).orderBy(F.desc("level")).collect()  # some hundred rows
    words, shared = net.grown(sum(r.n for r in levels))
    # words above a level have their own class, and of those on it as many as there is room for, by hash
    last, part = -1, 0
    for r in levels:
        if r.kinds > words:
            last, part = r.level, int(words / r.kinds * 65_536)
            break
        words -= r.kinds
    own = (level > last) | ((level == last) & (F.pmod("h", F.lit(65_536)) < part))
    best = counts.where(own).toArrow()  # as many rows as there are classes
    h, n = best.column("h").to_numpy().view(np.uint64), best.column("n").to_numpy().astype(float)
    rest = counts.where(~own)
    by_class = np.full(shared, 0.5)
    for r in rest.groupBy((F.conv(F.hex("h"), 16, 10).cast("decimal(20,0)") % shared).cast("int").alias("c")).agg(F.sum("n").alias("n")).collect():  # a row for each class
        by_class[r.c] = r.n
    by_count = np.lexsort((h, -n))
    h, n = h[by_count], np.concatenate([n[by_count], by_class])
    order = np.argsort(h)
    return Vocabulary(Codes(h[order], order, by_class), n / n.sum(), rest)


def contexts(c: np.ndarray, rows: np.ndarray, edge: int, net: Network) -> np.ndarray:
    """For each place the classes on both sides; outside its document the edge class."""
    n = len(c)
    out = np.full((n, 2 * net.side), edge, np.int32)
    for j, k in enumerate([*range(-net.side, 0), *range(1, net.side + 1)]):
        at = np.clip(np.arange(n) + k, 0, max(n - 1, 0))
        ok = (np.arange(n) + k == at) & (rows[at] == rows) if n else np.zeros(0, bool)
        out[ok, j] = c[at[ok]]
    return out


def forward(parts: list[np.ndarray], near: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, ...]:
    """Window, hidden layer and scores of bands; hidden layer and scores of the classes of band `at`."""
    vectors, w1, b1, w2, b2, w3, b3, w4, b4 = parts
    x = vectors[near].reshape(len(near), -1)
    hidden = np.tanh(x @ w1 + b1)
    inner = np.tanh(hidden @ w3 + b3[at])
    return x, hidden, hidden @ w2 + b2, inner, inner @ w4 + b4[at]


def log_probability(parts: list[np.ndarray], near: np.ndarray, c: np.ndarray) -> np.ndarray:
    out, width = np.zeros(len(c)), parts[8].shape[1]
    for at in range(0, len(c), 8192):
        bands, places = np.divmod(c[at : at + 8192], width)
        _, _, y, _, z = forward(parts, near[at : at + 8192], bands)
        for scores, want in ((y, bands), (z, places)):
            scores -= scores.max(1, keepdims=True)
            own = scores[np.arange(len(scores)), want].astype(float)
            np.exp(scores, out=scores)
            out[at : at + 8192] += own - np.log(scores @ np.ones(scores.shape[1], scores.dtype))
    return out


def _exponents(scores: np.ndarray) -> None:
    """In place, less the largest of all scores, or of each row where they are far apart."""
    most = scores.max()
    scores -= scores.max(1, keepdims=True) if most - scores.min() > 60 else most
    np.exp(scores, out=scores)


def train_step(parts: list[np.ndarray], near: np.ndarray, c: np.ndarray, rate: float) -> None:
    vectors, w1, b1, w2, b2, w3, b3, w4, b4 = parts
    bands, places = np.divmod(c, b4.shape[1])
    x, hidden, y, inner, z = forward(parts, near, bands)
    for scores, want in ((y, bands), (z, places)):
        _exponents(scores)
        scores /= (scores @ np.ones(scores.shape[1], np.float32))[:, None]
        scores[np.arange(len(c)), want] -= 1
        scores /= len(c)
    deep = (z @ w4.T) * (1 - inner * inner)
    back = (y @ w2.T + deep @ w3.T) * (1 - hidden * hidden)
    dx = (back @ w1.T).reshape(-1, vectors.shape[1])
    w4 -= rate * (inner.T @ z)
    chosen = np.zeros((len(b4), len(c)), np.float32)
    chosen[bands, np.arange(len(c))] = rate
    b4 -= chosen @ z
    b3 -= chosen @ deep
    w3 -= rate * (hidden.T @ deep)
    w2 -= rate * (hidden.T @ y)
    b2 -= rate * y.sum(0)
    w1 -= rate * (x.T @ back)
    b1 -= rate * back.sum(0)
    at = near.ravel()
    for k in range(vectors.shape[1]):
        vectors[:, k] -= rate * np.bincount(at, dx[:, k], len(vectors)).astype(np.float32)


def _trained(read: DataFrame, flat: np.ndarray, codes: Codes, classes: int, net: Network, turn: int) -> DataFrame:
    """Weights after each chunk, times the places it trained on. The rounds together visit every place."""
    turns = max(1, min(net.masked, net.rounds))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                own = flat.copy()
                parts = net.parts(own, classes)
                words, place, rows = _opened(row)
                h, c = words[place], codes.read(words)[0][place]
                spot = (np.arange(len(h)) - np.searchsorted(rows, rows)).astype(np.uint64)  # in its document, so the same in all rounds
                chosen = np.flatnonzero(mixed(h + spot * np.uint64(0x9E3779B97F4A7C15)) % np.uint64(turns) == turn % turns)
                near, want = contexts(c, rows, classes, net)[chosen], c[chosen]
                for at in range(0, len(want), net.block):
                    part = slice(at, at + net.block)
                    train_step(parts, near[part], want[part], net.rate * len(want[part]) / net.block)
                if len(want):
                    yield pa.RecordBatch.from_arrays([pa.array([row["chunk"]], pa.int32()), pa.array([len(want)], pa.int64()), pa.array([(own.astype(np.float64) * len(want)).tobytes()], pa.binary())], names=["chunk", "seen", "weights"])

    return read.mapInArrow(run, "chunk int, seen long, weights binary")


def _added(rows: pa.Table) -> pa.Table:
    """The sum of some chunks' weights, in order of the chunks."""
    rows = rows.sort_by("chunk")
    total = sum(np.frombuffer(w.as_py(), np.float64) for w in rows.column("weights"))
    return pa.table({"part": rows.column("part")[:1], "seen": pa.array([pc.sum(rows.column("seen")).as_py()], pa.int64()), "weights": pa.array([total.tobytes()], pa.binary())})


def fit_network(docs: DataFrame, net: Network = Network()) -> tuple[Vocabulary, np.ndarray]:
    return _fitted(stored(_read(_chunked(docs, net)), "words"), net)


def _fitted(read: DataFrame, net: Network) -> tuple[Vocabulary, np.ndarray]:
    vocab = vocabulary(read, net)
    flat = net.start(vocab.share)
    for turn in range(net.rounds):
        trained = _trained(read, flat, vocab.codes, len(vocab.share), net, turn).withColumn("part", F.pmod("chunk", F.lit(net.partials)))
        sums = sorted(trained.groupBy("part").applyInArrow(_added, "part int, seen long, weights binary").collect(), key=lambda r: r.part)  # at most `partials` rows
        if sums:
            flat = (sum(np.frombuffer(r.weights, np.float64) for r in sums) / sum(r.seen for r in sums)).astype(np.float32)
    return vocab, flat


def pseudo_likelihood(docs: DataFrame, net: Network = Network(), fitted: tuple[Vocabulary, np.ndarray] | None = None) -> DataFrame:
    """doc_id, n_tokens, log_likelihood (sum over all words), per_token (mean; null without words) for every row.

    Null and empty texts have no words and a sum of 0. Other columns are ignored; repeated rows give equal results; an
    empty table gives an empty result.
    """
    read = stored(_read(_chunked(docs, net)), "words")
    vocab, flat = fitted or _fitted(read, net)
    codes, classes = vocab.codes, len(vocab.share)
    schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("log_likelihood", pa.float64())])

    def run(chunks: pa.Table, counts: pa.Table) -> pa.Table:
        parts, out = net.parts(flat, classes), []
        known, times = counts.column("h").to_numpy().view(np.uint64), counts.column("n").to_numpy()
        order = np.argsort(known)
        known, times = known[order], times[order]
        for row in chunks.to_pylist():
            words, place, rows = _opened(row)
            own, hit = codes.read(words)
            share = codes.inside(words, own, hit, known, times)
            c = own[place]
            score = log_probability(parts, contexts(c, rows, classes, net), c) + share[place]
            n = len(row["ids"])
            out.append(pa.table([pa.array(row["ids"], pa.int64()), pa.array(row["sizes"], pa.int64()), pa.array(np.bincount(rows, score, minlength=n))], schema=schema))
        return pa.concat_tables(out) if out else schema.empty_table()

    # each chunk of documents meets the counts of its own words
    own = read.select(F.col("chunk").alias("of"), F.explode("words").alias("h")).join(vocab.rest, "h")
    scored = read.drop("times").groupBy("chunk").cogroup(own.groupBy("of")).applyInArrow(run, "doc_id long, n_tokens long, log_likelihood double")
    return scored.withColumn("per_token", F.when(F.col("n_tokens") > 0, F.col("log_likelihood") / F.col("n_tokens")))
