"""Secrets in texts: three fixed patterns, and a linear-chain conditional random field over the tokens.

Tokens are runs without white space, tagged as begin, inside or outside of a secret. Emissions are sums of weights of
a token's shape, of its neighbours' words and shapes, and of features of the whole file. Most tokens beat every other
tag by more than all transitions could change; they are certain to be outside, and the text falls into short runs that
Viterbi decodes exactly.
"""

from __future__ import annotations

import bisect
import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NOT_SPACE, byte_codes, pieces, prefix_hash, span_hash, utf8, word_spans

# The base patterns and the least lengths they ask for.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
LONG_HEX = re.compile(r"[0-9a-f]{24,}")
KINDS = ("assign", "access", "hex", "crf")
CUES = ("password", "passwd", "pwd", "passphrase", "secret", "token", "apikey", "api_key", "api-key", "access_key", "auth_token", "authorization", "bearer", "credential", "credentials", "private_key")
LINKS = ("=", ":", ":=", "=>", "is")
HINTS = ("password", "passwd", "secret", "token", "apikey", "api_key")

OUT, BEGIN, IN = 0, 1, 2
LENGTHS = np.array([4, 8, 12, 16, 20, 32, 64])
#: Shape of a token: length class (8), digit, upper, lower, symbol, hex only, assignment sign, at sign or slash pair, class changes (4).
SHAPES = 8 * 2**7 * 4


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) in code points, by start and then kind."""
    found: list[tuple[int, int, int]] = []
    small = text.lower()
    if any(h in small for h in HINTS):
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    found += [(m.start(), 2, m.end()) for m in LONG_HEX.finditer(text)]  # a run is matched as a whole from its first character on
    return sorted(found)


def joined(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


_word_codes = byte_codes(2, lower=True)
_class = np.full(256, 3, np.uint8)
_class[48:58], _class[65:91], _class[97:123] = 0, 1, 2
_hex = np.zeros(256, bool)
_hex[48:58] = _hex[97:103] = True


def _known(words: tuple[str, ...], around: bool) -> np.ndarray:
    forms = [f"{a}{w}{b}" for w in words for a in (("", '"', "'") if around else ("",)) for b in (("", ":", "=", '"', "'", '":', "':") if around else ("",))]
    data = np.frombuffer("".join(forms).encode(), np.uint8)
    ends = np.cumsum([len(f) for f in forms])
    return np.unique(span_hash(prefix_hash(data, _word_codes), np.concatenate([[0], ends[:-1]]), ends))


_cues, _links = _known(CUES, True), _known(LINKS, False)


def _within(h: np.ndarray, known: np.ndarray) -> np.ndarray:
    return known[np.minimum(np.searchsorted(known, h), len(known) - 1)] == h


@dataclass
class Tokens:
    starts: np.ndarray
    ends: np.ndarray
    rows: np.ndarray
    shape: np.ndarray
    word: np.ndarray  # 0 other, 1 cue, 2 link sign
    file: np.ndarray  # class of the row


def tokens(data: np.ndarray, offsets: np.ndarray) -> Tokens:
    starts, ends, rows = word_spans(data, offsets, NOT_SPACE)
    h = span_hash(prefix_hash(data, _word_codes), starts, ends)
    word = np.where(_within(h, _cues), 1, np.where(_within(h, _links), 2, 0)).astype(np.int8)
    kind = _class[data]

    def counted(mask: np.ndarray) -> np.ndarray:
        c = np.zeros(len(data) + 1, np.int32)
        np.cumsum(mask, out=c[1:])
        return c

    def of(c: np.ndarray) -> np.ndarray:
        return c[ends] - c[starts]

    change = np.zeros(len(data), bool)
    change[1:] = kind[1:] != kind[:-1]
    changes = counted(change)
    changes = changes[ends] - changes[np.minimum(starts + 1, ends)]
    address = data == 64
    address[1:] |= (data[1:] == 47) & (data[:-1] == 47)
    signs = counted((data == 61) | (data == 58))
    size = ends - starts
    parts = [of(counted(kind == k)) > 0 for k in range(4)] + [of(counted(_hex[data])) == size, of(signs) > 0, of(counted(address)) > 0]
    shape = np.searchsorted(LENGTHS, size, "right")
    for p in parts:
        shape = shape * 2 + p
    shape = shape * 4 + np.minimum((changes + 1) // 2, 3)
    share = (signs[offsets[1:]] - signs[offsets[:-1]]) * 200 > np.maximum(1, offsets[1:] - offsets[:-1])
    return Tokens(starts, ends, rows, shape, word, share.astype(np.int8))


def _shape_features() -> np.ndarray:
    """One row of 0 and 1 for each shape code."""
    codes = np.arange(SHAPES)
    bits = [(codes >> (2 + k)) & 1 for k in range(7)]
    length, change = codes >> 9, codes & 3
    digit, upper, lower, symbol, only_hex, _, _ = bits[::-1]
    long = length >= 4
    out = [length == k for k in range(8)] + [change == k for k in range(4)] + [*(b == 1 for b in bits)]
    out += [(digit & (upper | lower)) == 1, ((digit & (upper | lower)) == 1) & long, ((digit & upper & lower) == 1) & long, (only_hex == 1) & long, ((digit & (upper | lower)) == 1) & (change >= 2) & (length >= 2), (symbol == 0) & long]
    return np.stack(out, 1).astype(np.float64)


@dataclass(frozen=True)
class Field:
    """Emission tables by shape, by the words one and two before and one after, by the file; and transitions."""

    shape: np.ndarray
    before: np.ndarray
    before2: np.ndarray
    after: np.ndarray
    file: np.ndarray
    move: np.ndarray

    def emissions(self, t: Tokens) -> np.ndarray:
        n = len(t.starts)
        near = []
        for k in (-1, -2, 1):
            at = np.arange(n) + k
            ok = (at >= 0) & (at < n)
            at = np.clip(at, 0, max(n - 1, 0))
            near.append(np.where(ok & (t.rows[at] == t.rows), t.word[at], 3) if n else np.zeros(0, int))
        return self.shape[t.shape] + self.before[near[0]] + self.before2[near[0] * 4 + near[1]] + self.after[near[2]] + self.file[t.file[t.rows]]

    def decode(self, t: Tokens) -> list[tuple[int, int]]:
        """First and last token of each secret."""
        e = self.emissions(t)
        finite = self.move[np.isfinite(self.move)]
        slack = np.full(len(e), 3 * (finite.max() - finite.min()))
        # with a token closed, an inside tag on the next becomes a begin
        slack[:-1] += np.where(t.rows[1:] == t.rows[:-1], np.maximum(e[1:, IN] - e[1:, BEGIN], 0), 0)
        open_ = np.flatnonzero(np.maximum(e[:, BEGIN], e[:, IN]) + slack > e[:, OUT])
        spans = []
        for run in np.split(open_, np.flatnonzero((np.diff(open_) > 1) | (t.rows[open_[1:]] != t.rows[open_[:-1]])) + 1) if len(open_) else []:
            best, back = None, []
            for k in run.tolist():
                step = (self.move[OUT] if best is None else (best[:, None] + self.move).max(0)) + e[k]
                back.append(None if best is None else (best[:, None] + self.move).argmax(0))
                best = step
            k = run[-1]  # what follows in the row is outside; at the end of a row nothing does
            tag = int((best + (self.move[:, OUT] if k + 1 < len(e) and t.rows[k + 1] == t.rows[k] else 0)).argmax())
            tags = [tag]
            for b in back[:0:-1]:
                tag = int(b[tag])
                tags.append(tag)
            tags.reverse()
            first = None
            for k, g in zip([*run.tolist(), -1], [*tags, OUT], strict=True):
                if first is not None and g != IN:
                    spans.append((first, last))
                    first = None
                if g == BEGIN:
                    first = k
                last = k
        return spans


def _synthetic(n: int, seed: int) -> tuple[list[str], list[list[int]]]:
    """Lines with known tags, made from a seed: prose, figures, addresses and dates, some with secrets."""
    rng = np.random.default_rng(seed)
    low, up, dig = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
    pick = lambda a, k: "".join(a[i] for i in rng.integers(0, len(a), k))
    word = lambda: pick(low, int(rng.integers(1, 14)))
    lines, tags = [], []
    for _ in range(n):
        out: list[tuple[str, int]] = []
        for _ in range(int(rng.integers(4, 16))):
            r, w = rng.random(), word()
            if r < 0.62:
                w = w.capitalize() if r < 0.1 else w
                w += ("", "", "", ",", ".", "!!", "%%%", "&&&", "$$$", "***", ":")[int(rng.integers(0, 11))]
            elif r < 0.68:
                w = pick(dig, int(rng.choice([1, 2, 4, 10, 13, 16, 19, 26])))
            elif r < 0.74:
                w = w.upper() + ("!!" if r < 0.71 else "")
            elif r < 0.8:
                w = f"{w}.{pick(dig, 2)}@{word()}.example.com" if r < 0.77 else f"https://{w}.org/{word()}/{pick(dig, 3)}"
            elif r < 0.86:
                w = f"+{pick(dig, 1)} ({pick(dig, 3)}) {pick(dig, 3)}-{pick(dig, 4)}" if r < 0.83 else ".".join(pick(dig, 2) for _ in range(4))
            elif r < 0.9:
                w = f"20{pick(dig, 2)}-0{pick(dig[1:], 1)}-1{pick(dig, 1)}T{pick(dig, 2)}:{pick(dig, 2)}"
            elif r < 0.95:
                w = f"{CUES[int(rng.integers(0, len(CUES)))]} {word()}"  # the word alone is no secret
            else:
                w = f"{w}-{word()}{pick(dig, 2)}"
            out += [(x, OUT) for x in w.split()]
        if rng.random() < 0.6:
            a = (low[:6] + dig, low + up + dig, low + up + dig + "+/", up + dig)[int(rng.integers(0, 4))]
            s = pick(a, int(rng.integers(16, 48)))
            s = s if any(c in dig for c in s) else s[:-2] + "7" + s[-1]
            q = ("", '"', "'")[int(rng.integers(0, 3))]
            cue, link = CUES[int(rng.integers(0, len(CUES)))], ("=", ":", "is", "")[int(rng.integers(0, 4))]
            how = rng.random()
            new = [(cue, OUT)] + [(link, OUT)] * bool(link) if how < 0.7 else [(cue + ":", OUT)] if how < 0.9 else []
            new.append((f"{q}{s}{q}", BEGIN))
            if how < 0.15:
                new.append((pick(a, 24) + "7", IN))
            at = int(rng.integers(0, len(out) + 1))
            out[at:at] = new
        lines.append(" ".join(w for w, _ in out))
        tags.append([g for _, g in out])
    return lines, tags


def train_field(n: int = 500, steps: int = 80, seed: int = 7) -> Field:
    """Maximum likelihood by gradient steps (Adam) on synthetic lines; forward and backward sums run over all lines at once."""
    lines, tags = _synthetic(n, seed)
    raw = [x.encode() for x in lines]
    t = tokens(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in raw])]))
    shapes, width = _shape_features(), max(map(len, tags))
    f, m = shapes.shape[1], len(t.starts)
    sizes = [f, 4, 16, 4, 2]
    base = np.concatenate([[0], np.cumsum(sizes)])
    col = np.arange(m) - np.searchsorted(t.rows, t.rows)
    near = []
    for k in (-1, -2, 1):
        at = np.clip(np.arange(m) + k, 0, m - 1)
        near.append(np.where((np.arange(m) + k == at) & (t.rows[at] == t.rows), t.word[at], 3))
    x = np.zeros((n, width, base[-1]))
    x[t.rows, col, :f] = shapes[t.shape]
    for j, v in enumerate((near[0], near[0] * 4 + near[1], near[2], t.file[t.rows])):
        x[t.rows, col, base[j + 1] + v] = 1
    y = np.full((n, width), OUT)
    real = np.zeros((n, width), bool)
    y[t.rows, col], real[t.rows, col] = np.concatenate([np.array(g) for g in tags]), True
    w, move = np.zeros((base[-1], 3)), np.zeros((3, 3))
    barred = np.zeros((3, 3))
    barred[OUT, IN] = -30.0  # inside needs a begin before it
    flat = x.reshape(-1, base[-1])
    gold = np.eye(3)[y] * real[:, :, None]
    pair = real[:, 1:] & real[:, :-1]
    gold_move = np.einsum("nti,ntj->ij", np.eye(3)[y[:, :-1]] * pair[:, :, None], np.eye(3)[y[:, 1:]])
    moments = [np.zeros_like(w), np.zeros_like(w), np.zeros_like(move), np.zeros_like(move)]
    for step in range(1, steps + 1):
        e, a = (flat @ w).reshape(n, width, 3), move + barred
        fwd, bwd = np.zeros_like(e), np.zeros_like(e)
        fwd[:, 0] = e[:, 0] + a[OUT]
        soft = lambda v, ax: np.log(np.exp(v - v.max(ax, keepdims=True)).sum(ax)) + v.max(ax)
        for k in range(1, width):
            fwd[:, k] = np.where(real[:, k, None], soft(fwd[:, k - 1, :, None] + a, 1) + e[:, k], fwd[:, k - 1])
        for k in range(width - 2, -1, -1):
            bwd[:, k] = np.where(real[:, k + 1, None], soft(a + (e[:, k + 1] + bwd[:, k + 1])[:, None, :], 2), 0)
        z = soft(fwd[:, -1], 1)
        post = np.exp(np.clip(fwd + bwd - z[:, None, None], -60, 0)) * real[:, :, None]
        both = np.exp(np.clip(fwd[:, :-1, :, None] + a + (e[:, 1:] + bwd[:, 1:])[:, :, None, :] - z[:, None, None, None], -60, 0)) * pair[:, :, None, None]
        grads = (flat.T @ (gold - post).reshape(-1, 3) / n - 1e-3 * w, (gold_move - both.sum((0, 1))) / n - 1e-3 * move)
        for k, (p, g) in enumerate(zip((w, move), grads, strict=True)):
            moments[2 * k] = 0.9 * moments[2 * k] + 0.1 * g
            moments[2 * k + 1] = 0.99 * moments[2 * k + 1] + 0.01 * g * g
            p += 0.1 * (moments[2 * k] / (1 - 0.9**step)) / (np.sqrt(moments[2 * k + 1] / (1 - 0.99**step)) + 1e-8)
    cut = lambda j: w[base[j] : base[j + 1]]
    return Field(shapes @ cut(0), cut(1), cut(2), cut(3), cut(4), np.where(barred < 0, -np.inf, move))


_EDGE = "\"'`,;:.!?()[]{}<>"


def spans_of(batch: pa.RecordBatch, field: Field, at: int) -> Iterator[tuple[str, list[tuple[int, int, int]], int]]:
    """For each row its text, all spans as (start, kind, end), and how many of them are base spans."""
    data, offsets = utf8(batch.column(at))
    t = tokens(data, offsets)
    added: dict[int, list[tuple[int, int]]] = {}
    for first, last in field.decode(t):
        added.setdefault(int(t.rows[first]), []).append((int(t.starts[first]), int(t.ends[last])))
    for row, text in enumerate(batch.column(at).to_pylist()):
        text = text or ""
        base = base_spans(text)
        more = []
        raw, at_byte, at_char = data[offsets[row] : offsets[row + 1]].tobytes() if row in added else b"", 0, 0
        live, ahead = [], 0  # base spans that may still reach into what comes
        for a, b in sorted(added.get(row, ())):  # each stretch of the row is decoded once
            a, b = int(a - offsets[row]), int(b - offsets[row])
            start, word = at_char + len(raw[at_byte:a].decode()), raw[a:b].decode()
            at_byte, at_char = b, start + len(word)
            upto = bisect.bisect_left(base, (at_char, -1, 0))
            live, ahead = [s for s in live + base[ahead:upto] if s[2] > start], max(ahead, upto)
            start, end = start + len(word) - len(word.lstrip(_EDGE)), start + len(word.rstrip(_EDGE))
            # its parts outside the base spans: a base pattern may cover only the head of a token
            for s, _, e in [*live, (end, 3, end)]:
                low, high = start, min(s, end)
                while low < high and text[low] in _EDGE:
                    low += 1
                while low < high and text[high - 1] in _EDGE:
                    high -= 1
                if low < high:
                    more.append((low, 3, high))
                start = max(start, e)
        yield text, sorted(base + more), len(base)


def find_secrets(docs: DataFrame, field: Field | None = None) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, n_crf, base_sha256, spans for every row of docs(doc_id, text).

    Null texts count as empty: no spans, the digest of an empty string. Other columns are ignored; repeated rows
    give repeated results; an empty table gives an empty one.
    """
    field = field or train_field()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in pieces(whole):
                counts, digests, texts = [], [], []
                for _, spans, _ in spans_of(batch, field, 1):
                    kinds = [k for _, k, _ in spans]
                    counts.append([kinds.count(k) for k in range(4)])
                    digests.append(hashlib.sha256(joined([s for s in spans if s[1] < 3]).encode()).hexdigest())
                    texts.append(joined(spans))
                n = np.array(counts, np.int64).reshape(-1, 4)
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(n[:, k]) for k in range(4)), pa.array(digests), pa.array(texts)], ["doc_id", "n_assign", "n_access", "n_hex", "n_crf", "base_sha256", "spans"])

    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return docs.mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, n_crf long, base_sha256 string, spans string")


def redact_secrets(docs: DataFrame, mark: str = "[SECRET]", field: Field | None = None) -> DataFrame:
    """The same columns and rows, with every secret in `text` replaced by `mark`; n_chars, if there is such a column, is set
    to the new length where a secret was replaced and stays as it is elsewhere. Null texts stay null; an empty table gives
    an empty result; other columns pass through, whatever their names."""
    field = field or train_field()
    names, at = docs.columns, docs.columns.index("text")
    size = names.index("n_chars") if "n_chars" in names and docs.schema["n_chars"].dataType.typeName() in ("long", "integer") else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in pieces(whole):
                out, n = [], batch.column(size).to_pylist() if size is not None else []
                for row, (text, spans, _) in enumerate(spans_of(batch, field, at)):
                    done, kept = 0, []
                    for a, _, b in spans:
                        if a >= done:
                            kept += [text[done:a], mark]
                        done = max(done, b)
                    out.append("".join(kept) + text[done:] if spans else batch.column(at)[row].as_py())
                    if spans and size is not None:
                        n[row] = len(out[-1])
                new = {at: pa.array(out, pa.string())} | ({size: pa.array(n, batch.schema.field(size).type)} if size is not None else {})
                yield pa.RecordBatch.from_arrays([new.get(k, c) for k, c in enumerate(batch.columns)], names=names)

    return docs.mapInArrow(run, docs.schema)
