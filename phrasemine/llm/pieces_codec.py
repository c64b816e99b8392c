"""SentencePiece encoding and decoding with a given model, exact for documents of any length.

The model is a byte-pair one. A sequence of pieces is the encoding of its text exactly when every two neighbours, put
together and encoded afresh, come out as the same two pieces: so encoding is a path search in which a state is the
piece that covers a place, and a step weighs 0 (the two may stand side by side) or minus infinity. Such weights make a
max-plus semiring. A giant document is cut anywhere into chunks; each chunk yields the matrix of weights from every
state at its left edge to every state at its right edge; matrices are combined associatively (a tree of max-plus
products), which settles the state at each edge; then every chunk writes its own pieces. Other documents are split
where a space follows something else, which no piece can span, and their words are encoded once each.
"""

from __future__ import annotations

import hashlib
import re
from array import array
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
SPACE = "▁"
NEVER = float("-inf")
_WORD = re.compile(f"[ {SPACE}]*[^ {SPACE}]*")


@dataclass(frozen=True)
class Codec:
    """chunk: characters of a chunk; giant: characters from which a document is cut into chunks; probe: characters
    encoded anew around an edge; memo: words a worker remembers."""

    model: str = MODEL
    chunk: int = 1 << 15
    giant: int = 1 << 16
    probe: int = 256
    memo: int = 400_000

    def load(self) -> Pieces:
        return Pieces(self)


_loaded: dict[Codec, Pieces] = {}


class Pieces:
    def __init__(self, codec: Codec) -> None:
        from sentencepiece import sentencepiece_model_pb2 as proto

        self.codec = codec
        with open(codec.model, "rb") as f:
            raw = f.read()
        self.whole = sentencepiece.SentencePieceProcessor(model_proto=raw)
        m = proto.ModelProto()
        m.ParseFromString(raw)
        m.normalizer_spec.add_dummy_prefix = False
        self.bare = sentencepiece.SentencePieceProcessor(model_proto=m.SerializeToString())
        n = self.whole.get_piece_size()
        self.text = [self.whole.id_to_piece(i) for i in range(n)]
        self.byte = [int(t[3:5], 16) if self.whole.is_byte(i) else -1 for i, t in enumerate(self.text)]
        usual = [t for i, t in enumerate(self.text) if self.byte[i] < 0 and not self.whole.is_control(i) and not self.whole.is_unknown(i)]
        if any(SPACE in t.lstrip(SPACE) for t in usual):
            raise ValueError("a piece of this model goes on after a space; words are not independent")
        self.known, self.longest = frozenset(usual), max(map(len, usual))
        self.memo: dict[str, bytes] = {}
        self.side: dict[tuple[str, str], bool] = {}

    @staticmethod
    def of(codec: Codec) -> Pieces:
        if codec not in _loaded:
            _loaded[codec] = Pieces(codec)
        return _loaded[codec]

    def encode_many(self, texts: list[str]) -> list[bytes]:
        """Ids of each text, as 32-bit little-endian bytes."""
        # the plain split is the same as the pattern's where single spaces stand between words; a word's space is left out
        split = [[] if not t else t.split(" ") if t[0] != " " and t[-1] != " " and "  " not in t and SPACE not in t else [w[1:] if w[0] == " " and len(w) > 1 and w[1] != " " else f" {w}" for w in _WORD.findall(f" {t}")[:-1]] for t in texts]
        memo = self.memo
        new = list({w for words in split for w in words if w not in memo})
        if len(memo) + len(new) > self.codec.memo:
            memo.clear()
            new = list({w for words in split for w in words})
        for w, ids in zip(new, self.bare.encode([w[1:] if w[0] == " " else f" {w}" for w in new], num_threads=1), strict=True):
            memo[w] = array("i", ids).tobytes()
        return [b"".join([memo[w] for w in words]) for words in split]

    def decode(self, ids: bytes) -> str:
        return self.whole.decode(np.frombuffer(ids, "<i4").tolist())

    # --- chunks: positions are characters of the normalised text ----------------------------------------------------

    def units(self, s: str, at: int = 0) -> list[tuple[int, int, tuple[int, ...]]]:
        """(begin, end, ids) of the encoding of s, moved by `at`; the byte pieces of one character are one unit."""
        out: list[tuple[int, int, tuple[int, ...]]] = []
        wait: list[int] = []
        need = 0
        for i in self.bare.encode(s):
            b = self.byte[i]
            if b < 0:
                out.append((at, at + len(self.text[i]), (i,)))
                at += len(self.text[i])
                continue
            if not wait:
                need = 1 if b < 0x80 else 2 if b < 0xE0 else 3 if b < 0xF0 else 4
            wait.append(i)
            if len(wait) == need:
                out.append((at, at + 1, tuple(wait)))
                at += 1
                wait = []
        return out

    def beside(self, left: str, right: str) -> bool:
        """Whether the two can be neighbours."""
        if (left, right) not in self.side:
            if len(self.side) > self.codec.memo:
                self.side.clear()
            u = self.units(left + right)
            self.side[left, right] = len(u) == 2 and u[0][1] == len(left)
        return self.side[left, right]

    def states(self, s: str, edge: int, low: int, high: int) -> list[tuple[int, int]]:
        """Pieces that could cover the character before `edge`: begin < edge <= end, within [low, high]."""
        return [(u, v) for u in range(max(low, edge - self.longest), edge) for v in range(edge, min(high, u + self.longest) + 1) if s[u - low : v - low] in self.known or v - u == 1]

    def transfer(self, s: str, low: int, a: int, b: int, n: int) -> tuple[np.ndarray, dict]:
        """Weights from each state at edge a to each at edge b; s holds the text from `low` on, with a margin on both sides."""
        high = low + len(s)
        left = self.states(s, a, low, high) if a else [(0, 0)]
        right = self.states(s, b, low, high) if b < n else [(n, n)]
        paths, m = {}, np.full((len(left), len(right)), NEVER)
        cut = lambda i, j: s[i - low : j - low]
        main = self.units(cut(a, high if b < n else n), a)
        ends = {v: k for k, (_, v, _) in enumerate(main)}
        heads: dict[int, tuple] = {}
        tails: dict[int, tuple] = {}
        for v in {v for _, v in left}:
            h = self.units(cut(v, min(v + self.codec.probe, high)), v)
            heads[v] = next(((h[: k + 1], ends[y]) for k, (x, y, _) in enumerate(h) if y in ends and main[ends[y]][0] == x), None)
        for v in {v for _, v in right}:
            t = self.units(cut(max(a + self.longest, v - self.codec.probe), v), max(a + self.longest, v - self.codec.probe))
            tails[v] = next(((t[k:], ends[y]) for k, (x, y, _) in reversed(list(enumerate(t))) if y in ends and main[ends[y]][0] == x), None)
        for i, (u0, v0) in enumerate(left):
            for j, (u1, v1) in enumerate(right):
                key = (v0, v1)
                if key not in paths:
                    head, tail = heads[v0], tails[v1]
                    if head and tail and head[1] < tail[1]:  # the three runs share pieces: all neighbours are proven
                        paths[key] = head[0] + main[head[1] + 1 : tail[1]] + tail[0]
                    else:
                        paths[key] = self.units(cut(v0, v1), v0)
                path = paths[key]
                if not path:
                    ok = (u0, v0) == (u1, v1) or b == n
                else:
                    ok = (b == n or path[-1][:2] == (u1, v1)) and (v0 == 0 or self.beside(cut(u0, v0), cut(*path[0][:2])))
                if ok:
                    m[i, j] = 0.0
        return m, {"left": left, "right": right, "paths": paths}


def product(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Max-plus product."""
    return (x[:, :, None] + y[None]).max(1)


def scanned(ms: list[np.ndarray]) -> list[int]:
    """The state at the right edge of each chunk on the best path, by a tree of products and a walk back down it."""
    def build(lo: int, hi: int) -> tuple:
        if hi - lo == 1:
            return ms[lo], None, None
        left, right = build(lo, (lo + hi) // 2), build((lo + hi) // 2, hi)
        return product(left[0], right[0]), left, right

    out: list[int] = []

    def walk(node: tuple, i: int, j: int) -> None:
        if node[1] is None:
            out.append(j)
            return
        mid = int((node[1][0][i] + node[2][0][:, j]).argmax())
        walk(node[1], i, mid)
        walk(node[2], mid, j)

    walk(build(0, len(ms)), 0, 0)
    return out


def _normal(text: str) -> str:
    return SPACE + text.replace(" ", SPACE)


def encode_giant(text: str, codec: Codec = Codec()) -> bytes:
    """All steps of a giant document in one place (the tests' view of what encode_pieces spreads over tasks)."""
    p, s = Pieces.of(codec), _normal(text)
    n, cuts = len(s), [*range(0, len(s), codec.chunk), len(s)]
    if len(cuts) > 2 and cuts[-1] - cuts[-2] < 4 * p.longest:
        del cuts[-2]
    done = []
    for a, b in zip(cuts, cuts[1:], strict=False):
        low = max(0, a - p.longest)
        done.append(p.transfer(s[low : min(n, b + p.longest)], low, a, b, n))
    states = scanned([m for m, _ in done])
    ids, i = [], 0
    for (_, d), j in zip(done, states, strict=True):
        ids += [x for u in d["paths"][d["left"][i][1], d["right"][j][1]] for x in u[2]]
        i = j
    return np.array(ids, "<i4").tobytes()


def _chunks(docs: DataFrame, codec: Codec) -> DataFrame:
    """Giant texts as chunks with margins: one row each, of bounded size, dealt over all tasks."""
    margin = 64  # more than the longest piece

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                s = _normal(text)
                n, cuts = len(s), [*range(0, len(s), codec.chunk), len(s)]
                if len(cuts) > 2 and cuts[-1] - cuts[-2] < 256:
                    del cuts[-2]
                for k, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)):
                    low = max(0, a - margin)
                    yield pa.RecordBatch.from_pylist([{"row": doc, "k": k, "low": low, "a": a, "b": b, "n": n, "s": s[low : min(n, b + margin)]}])

    return docs.mapInArrow(run, "row string, k long, low long, a long, b long, n long, s string").repartition(F.col("row"), F.col("k"))


def _matrices(chunks: DataFrame, codec: Codec) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = Pieces.of(codec)
        for batch in batches:
            for r in batch.to_pylist():
                m, d = p.transfer(r["s"], r["low"], r["a"], r["b"], r["n"])
                yield pa.RecordBatch.from_pylist([{"row": r["row"], "k": r["k"], "rows": m.shape[0], "cols": m.shape[1], "open": (m == 0).astype(np.uint8).tobytes()}])

    return chunks.mapInArrow(run, "row string, k long, rows long, cols long, open binary")


def _picks(group: pa.Table) -> pa.Table:
    rows = sorted(group.to_pylist(), key=lambda r: r["k"])
    ms = [np.where(np.frombuffer(r["open"], np.uint8).reshape(r["rows"], r["cols"]) == 1, 0.0, NEVER) for r in rows]
    right = scanned(ms)
    return pa.table({"row": pa.array([r["row"] for r in rows]), "k": pa.array([r["k"] for r in rows]), "i": pa.array([0, *right[:-1]], pa.int64()), "j": pa.array(right, pa.int64())})


def _traced(chunks: DataFrame, codec: Codec) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = Pieces.of(codec)
        for batch in batches:
            for r in batch.to_pylist():
                _, d = p.transfer(r["s"], r["low"], r["a"], r["b"], r["n"])
                path = d["paths"][d["left"][r["i"]][1], d["right"][r["j"]][1]]
                yield pa.RecordBatch.from_pylist([{"row": r["row"], "k": r["k"], "ids": np.array([x for u in path for x in u[2]], "<i4").tobytes()}])

    return chunks.mapInArrow(run, "row string, k long, ids binary")


def encode_pieces(docs: DataFrame, codec: Codec = Codec(), keep_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 (of the ids as 32-bit little-endian integers), exact (whether decoding gives the text back) and, with
    keep_ids, ids. Null texts count as empty, and empty texts have no ids. Other columns are ignored; repeated rows give repeated results.

    A text that itself contains the mark that the model writes for a space does not come back exactly; the model cannot tell the two apart.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    small, large = docs.where(F.length("text") < codec.giant), docs.where(F.length("text") >= codec.giant)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = Pieces.of(codec)
        for whole in batches:
            for at in range(0, whole.num_rows, 500):
                batch = whole.slice(at, 500)
                texts = batch.column(1).to_pylist()
                ids = p.encode_many(texts)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array([hashlib.sha256(x).hexdigest() for x in ids]), pa.array([p.decode(x) == t for x, t in zip(ids, texts, strict=True)]), *([pa.array([np.frombuffer(x, "<i4") for x in ids], pa.list_(pa.int32()))] * keep_ids)], names=names)

    names = ["doc_id", "n_tokens", "ids_sha256", "exact", *["ids"] * keep_ids]
    schema = "doc_id long, n_tokens long, ids_sha256 string, exact boolean" + ", ids array<int>" * keep_ids
    from .common import stored  # the giant ones are few; their key tells equal ids with unlike texts apart

    keyed = stored(large.withColumn("row", F.concat_ws(":", F.col("doc_id").cast("string"), F.sha2("text", 256))), "giant")
    chunks = stored(_chunks(keyed.select("row", "text").dropDuplicates(["row"]), codec), "chunks")
    picks = _matrices(chunks, codec).groupBy("row").applyInArrow(_picks, "row string, k long, i long, j long")
    traced = _traced(chunks.join(picks, ["row", "k"]), codec)

    def gather(group: pa.Table) -> pa.Table:
        rows = sorted(group.to_pylist(), key=lambda r: r["k"])
        ids = b"".join(r["ids"] for r in rows)
        text = Pieces.of(codec).decode(ids)
        return pa.table({"row": [rows[0]["row"]], "n_tokens": pa.array([len(ids) // 4], pa.int64()), "ids_sha256": [hashlib.sha256(ids).hexdigest()], "text_sha": [hashlib.sha256(text.encode()).hexdigest()], "ids": pa.array([np.frombuffer(ids, "<i4")], pa.list_(pa.int32()))})

    joined = traced.groupBy("row").applyInArrow(gather, "row string, n_tokens long, ids_sha256 string, text_sha string, ids array<int>")
    big = keyed.select("doc_id", "row").join(joined, "row").withColumn("exact", F.col("row").endswith(F.col("text_sha"))).select(*names)
    return small.mapInArrow(run, schema).unionByName(big)


def decode_pieces(encoded: DataFrame, codec: Codec = Codec()) -> DataFrame:
    """doc_id and text from doc_id and ids; null ids give an empty text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = Pieces.of(codec)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([p.whole.decode(x or []) for x in batch.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return encoded.select(F.col("doc_id").cast("long").alias("doc_id"), "ids").mapInArrow(run, "doc_id long, text string")
