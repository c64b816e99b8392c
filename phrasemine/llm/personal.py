"""Personal data in texts by weak supervision.

Four fixed patterns give spans that always stay. Wider candidates (anything that looks a little like an address, a
number to call, a card, a machine's address, or a person's name) get votes from labelers: patterns, gazetteers and
context words. How the votes fall together is counted over all candidates of the corpus; expectation-maximisation on
those counts estimates each labeler's reliability, and the resulting probabilities train a logistic classifier on
features of the span, which decides the candidates.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored

# The base patterns, in the order of kinds. A number is only begun where a run of digits begins, and an
# address is searched from its sign, so that no text takes more than linear time; what they match is what the plain
# patterns match from left to right.
LOCAL = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"
HOST = re.compile(r"[A-Za-z0-9-]++(\.[A-Za-z0-9-]++)+")
ADDRESS = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]++)(\.[0-9]++)(\.[0-9]++)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
KINDS = ("email", "ip", "card", "phone")
# Wider candidates by kind, of which the base patterns' spans are taken out again. The sign and host of an
# obscured address is searched; its local part is the run without spaces before it.
WIDE = {
    "email": re.compile(r" ?(?:@|\(at\)|\[at\]|\{at\}|&#64;|\bAT\b) ?[A-Za-z0-9-]++(?: ?(?:\.|\(dot\)|\[dot\]|\{dot\}|\bDOT\b) ?[A-Za-z0-9-]++)+"),
    "phone": re.compile(r"(?<![0-9A-Za-z.])(?:00[0-9]{1,3}[ ./-])?\(?[0-9]{2,5}\)?[ ./-]{1,3}[0-9]{3,4}[ ./-][0-9]{3,5}(?![0-9A-Za-z])"),
    "card": re.compile(r"(?<![0-9])(?:[0-9]{4}[.:_/]){3}[0-9]{4}(?![0-9])"),
    "name": re.compile(r"(?<![\w])(?:Mr|Mrs|Ms|Miss|Dr|Prof|Sir|Herr|Frau|Señor|Señora|Don|Doña|Madame|Monsieur|Mme|Mlle)\.? [A-ZÀ-Þ][\w'-]{1,40}(?: [A-ZÀ-Þ][\w'-]{1,40})?|(?<=name is )[A-ZÀ-Þ][\w'-]{1,40}(?: [A-ZÀ-Þ][\w'-]{1,40})?"),
}
WIDE_KINDS = ("email", "phone", "card", "name")
# Words near a candidate that speak for its kind, and against any kind.
CONTEXT = {
    "email": ("mail", "contact", "write", "address", "reply", "kontakt", "schreib", "correo", "courriel", "adresse"),
    "phone": ("call", "phone", "tel", "mobile", "fax", "ring", "dial", "whatsapp", "sms", "anruf", "handy", "llame", "appel", "numéro"),
    "card": ("card", "visa", "credit", "debit", "pay", "amex", "mastercard", "iban", "konto", "karte", "tarjeta", "carte"),
    "name": ("name", "dear", "signed", "regards", "patient", "client", "customer", "sincerely", "lieber", "querid", "cher"),
}
AGAINST = ("isbn", "version", "article", "order no", "invoice", "page", "chapter", "figure", "table", "http", "build", "release", "serial", "tracking", "score")
# Gazetteers.
DOMAINS = ("com", "org", "net", "edu", "gov", "mil", "int", "io", "ai", "app", "dev", "co", "biz", "info", "name", "de", "fr", "es", "it", "nl", "be", "at", "ch", "pl", "pt", "se", "no", "fi", "dk", "cz", "ru", "uk", "ie", "us", "ca", "mx", "br", "ar", "jp", "cn", "kr", "in", "au", "nz", "za", "eu")
GIVEN = (
    "james", "john", "robert", "michael", "william", "david", "richard", "joseph", "thomas", "charles", "daniel", "matthew", "anthony", "mark", "paul", "steven", "andrew", "george", "peter", "edward",
    "mary", "patricia", "jennifer", "linda", "elizabeth", "barbara", "susan", "jessica", "sarah", "karen", "nancy", "lisa", "margaret", "emily", "anna", "emma", "alice", "laura", "julia", "helen",
    "hans", "klaus", "jürgen", "wolfgang", "stefan", "andreas", "martin", "frank", "uwe", "karl", "ursula", "monika", "petra", "sabine", "heike", "claudia", "katrin", "birgit", "ingrid", "greta",
    "jose", "josé", "juan", "carlos", "luis", "miguel", "pedro", "javier", "manuel", "antonio", "maria", "maría", "carmen", "ana", "isabel", "lucia", "lucía", "pilar", "rosa", "elena",
    "jean", "pierre", "michel", "jacques", "philippe", "alain", "bernard", "marie", "sophie", "claire", "camille", "nathalie", "isabelle", "françois", "rené", "louis", "henri", "luc", "chloé", "amélie",
)
AREAS = ("00", "01", "02", "03", "04", "05", "06", "07", "08", "09", "(0", "(2", "(3", "(4", "(5", "(6", "(7", "(8", "(9")
ISSUERS = ("34", "35", "36", "37", "38", "4", "51", "52", "53", "54", "55", "6")
LABELERS = 5


@dataclass(frozen=True)
class Votes:
    """window: characters on both sides that the context labeler reads. rounds: of expectation-maximisation.
    accept: probability from which a candidate becomes a span."""

    window: int = 40
    rounds: int = 60
    accept: float = 0.5


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if k % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def addresses(text: str) -> Iterator[tuple[int, int]]:
    """Mail addresses from left to right: each sign with the run of local characters before it and the host after it."""
    done, sign = 0, text.find("@")
    while sign >= 0:
        start = done + len(text[done:sign].rstrip(LOCAL))
        done = sign + 1
        if start < sign and (host := HOST.match(text, sign + 1)):
            yield start, host.end()
            done = host.end()
        sign = text.find("@", done)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, end) in code points, by kind and start."""
    out = [(0, a, b) for a, b in addresses(text)]
    out += [(1, m.start(), m.end()) for m in ADDRESS.finditer(text) if all(len(q := p.lstrip("0")) <= 3 and int(q or 0) <= 255 for p in m[0].split("."))]
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 13:
            digits = m[0].replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and luhn(digits):
                out.append((2, m.start(), m.end()))
    if "+" in text:
        out += [(3, m.start(), m.end()) for m in PHONE.finditer(text) if 9 <= sum("0" <= c <= "9" for c in m[0]) <= 15]
    return out


def _voted(kind: str, span: str, before: str, after: str) -> tuple[int, ...]:
    """Votes of five labelers, 1 yes, 0 no, 2 abstains: pattern; gazetteer; context before; context after; words against."""
    digits = sum("0" <= c <= "9" for c in span)
    small = span.lower()
    if kind == "email":
        pattern = int("//" not in small and bool(re.search(r"[a-z0-9._+-] ?(@|[(\[{]?at[)\]}]?|&#64;)", small)))
        gazetteer = int(re.split(r"[.\s)\]}]+", small)[-1] in DOMAINS)
    elif kind == "phone":
        pattern, gazetteer = int(9 <= digits <= 15), int(small.startswith(AREAS)) or 2
    elif kind == "card":
        d = "".join(c for c in span if "0" <= c <= "9")
        pattern, gazetteer = int(luhn(d)), int(d.startswith(ISSUERS))
    else:
        words = [w.strip(".") for w in small.split()]
        pattern, gazetteer = (1 if len(words) > 2 else 2), int(any(w in GIVEN for w in words)) or 2
    return pattern, gazetteer, int(any(w in before for w in CONTEXT[kind])) or 2, int(any(w in after for w in CONTEXT[kind])) or 2, 0 if any(w in before for w in AGAINST) else 2


def _shape(kind: str, span: str) -> int:
    """A coarse class of the span: length, digits, signs."""
    digits = sum("0" <= c <= "9" for c in span)
    return min(len(span) // 8, 3) * 16 + min(digits // 4, 3) * 4 + ("(" in span or "[" in span) * 2 + (" " in span)


def wide_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, end, kind) of everything that looks a little like personal data; of two that overlap the earlier stays."""
    found = []
    signs = "@" in text or "&#64;" in text or re.search(r"[(\[{]at[)\]}]|\bAT\b", text)
    for kind, name in enumerate(WIDE_KINDS):
        done = 0
        for m in WIDE[name].finditer(text) if name != "email" or signs else ():
            a, b = m.span()
            if name == "email":
                a = max(done, *(text.rfind(c, done, a) + 1 for c in " \t\n\r\f\v\xa0"))
                done = b
                if a >= m.start():
                    continue
            found.append((a, b, kind))
    kept, reach = [], 0
    for a, b, kind in sorted(found):
        if a >= reach:
            kept.append((a, b, kind))
            reach = b
    return kept


def candidates(text: str, base: list[tuple[int, int, int]], votes: Votes) -> Iterator[tuple[int, int, int, int, int]]:
    """(kind, start, end, votes as a number, shape) of wider candidates that touch no base span."""
    wide = wide_spans(text)
    if not wide:
        return
    taken = sorted((s, e) for _, s, e in base)
    at, live = 0, []
    for a, b, kind in wide:
        while at < len(taken) and taken[at][0] < b:
            live.append(taken[at][1])
            at += 1
        live = [e for e in live if e > a]
        if live:
            continue
        name, span = WIDE_KINDS[kind], text[a:b]
        v = _voted(name, span, text[max(0, a - votes.window) : a].lower(), text[b : b + votes.window].lower())
        yield kind, a, b, sum(x * 3**j for j, x in enumerate(v)), _shape(name, span)


@dataclass(frozen=True)
class Judge:
    """reliability[kind][labeler][truth, vote], share[kind] of true candidates, and weights of the span classifier."""

    reliability: np.ndarray
    share: np.ndarray
    weights: np.ndarray

    def probability(self, kind: np.ndarray, vote: np.ndarray, shape: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip((_features(kind, vote, shape) * self.weights[kind]).sum(1), -30, 30)))


def _features(kind: np.ndarray, vote: np.ndarray, shape: np.ndarray) -> np.ndarray:
    cols = [np.ones(len(kind))]
    for k in range(LABELERS):
        v = vote // 3**k % 3
        cols += [v == 1, v == 0]
    cols += [(shape >> 4) == k for k in range(4)] + [(shape >> 2 & 3) == k for k in range(4)] + [shape & 2 > 0, shape & 1 > 0]
    return np.stack(cols, 1).astype(float)


def learn(counts: list[tuple[int, int, int, int]], votes: Votes) -> Judge:
    """From (kind, votes, shape, count) over the corpus: reliabilities by expectation-maximisation, then the classifier."""
    table = np.array(counts, np.int64).reshape(-1, 4)
    n_kinds, width = len(WIDE_KINDS), _features(*(np.zeros(1, int),) * 3).shape[1]
    reliability, share, weights = np.zeros((n_kinds, LABELERS, 2, 3)), np.zeros(n_kinds), np.zeros((n_kinds, width))
    for k in range(n_kinds):
        own = table[table[:, 0] == k]
        v = np.stack([own[:, 1] // 3**j % 3 for j in range(LABELERS)], 1)
        n = own[:, 3].astype(float)
        # a labeler is believed to be right more often than not, with the weight of a few candidates
        prior = np.array([[3.0, 1.0, 2.0], [1.0, 3.0, 2.0]])
        rel, p = np.tile(prior / prior.sum(1, keepdims=True), (LABELERS, 1, 1)), 0.3
        for _ in range(votes.rounds):
            logs = [np.log(x) + sum(np.log(rel[j, t, v[:, j]]) for j in range(LABELERS)) for t, x in ((0, 1 - p), (1, p))]
            yes = 1 / (1 + np.exp(np.clip(logs[0] - logs[1], -30, 30))) if len(own) else np.zeros(0)
            for t, w in ((0, n * (1 - yes)), (1, n * yes)):
                for j in range(LABELERS):
                    c = np.bincount(v[:, j], w, minlength=3) + 2 * prior[t] if len(own) else prior[t]
                    rel[j, t] = c / c.sum()
            p = float(np.clip(((n * yes).sum() + 1) / (n.sum() + 4), 0.01, 0.99))
        reliability[k], share[k] = rel, p
        w = np.zeros(width)
        if len(own):
            x = _features(own[:, 0], own[:, 1], own[:, 2])
            for _ in range(40):
                q = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
                hess = x.T @ (x * (n * q * (1 - q))[:, None]) + np.eye(width)
                step = np.linalg.solve(hess, x.T @ (n * (yes - q)) - w)
                w += np.clip(step, -2, 2)
                if np.abs(step).max() < 1e-8:
                    break
        weights[k] = w
    return Judge(reliability, share, weights)


_CANDIDATE = "array<struct<kind:int,start:int,end:int,vote:int,shape:int>>"


def _scanned(docs: DataFrame, votes: Votes) -> DataFrame:
    kind = pa.list_(pa.struct([(x, pa.int32()) for x in ("kind", "start", "end", "vote", "shape")]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, digests, texts, cands = [], [], [], []
            for text in batch.column(1).to_pylist():
                text = text or ""
                base = base_spans(text)
                kinds = [k for k, _, _ in base]
                n.append([kinds.count(j) for j in range(4)])
                joined = ",".join(f"{KINDS[k]}:{a}:{b}" for k, a, b in base)
                digests.append(hashlib.sha256(joined.encode()).hexdigest())
                texts.append(joined)
                cands.append([dict(zip(("kind", "start", "end", "vote", "shape"), c, strict=True)) for c in candidates(text, base, votes)])
            n = np.array(n, np.int64).reshape(-1, 4)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(n[:, j]) for j in range(4)), pa.array(digests, pa.string()), pa.array(texts, pa.string()), pa.array(cands, kind)], names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "base", "cands"])

    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return docs.mapInArrow(run, f"doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, base string, cands {_CANDIDATE}")


def find_personal(docs: DataFrame, votes: Votes = Votes()) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added and n_spans (base and added) for every row of docs(doc_id, text).

    Texts are read once, in linear time; candidates are kept beside the base spans. The counts that the model learns from cover all
    candidates, and are at most a few thousand rows: one for each kind, pattern of votes and shape. Null texts count as
    empty. Other columns are ignored; repeated rows give repeated results; an empty table gives an empty result.
    """
    found = stored(_scanned(docs, votes), "personal")
    counts = found.select(F.explode("cands").alias("c")).groupBy("c.kind", "c.vote", "c.shape").count().collect()
    judge = learn([(r["kind"], r["vote"], r["shape"], r["count"]) for r in counts], votes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans, added = [], []
            for base, cands in zip(batch.column(6).to_pylist(), batch.column(7).to_pylist(), strict=True):
                more = []
                if cands:
                    k, v, s = (np.array([c[x] for c in cands]) for x in ("kind", "vote", "shape"))
                    p = judge.probability(k, v, s)
                    more = sorted((c["kind"], c["start"], c["end"]) for c, x in zip(cands, p.tolist(), strict=True) if x >= votes.accept)
                added.append(len(more))
                spans.append(",".join([base] * bool(base) + [f"weak_{WIDE_KINDS[k]}:{a}:{b}" for k, a, b in more]))
            yield pa.RecordBatch.from_arrays([*batch.columns[:6], pa.array(spans, pa.string()), pa.array(added, pa.int64())], names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_added"])

    whole = found.mapInArrow(run, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long")
    return whole.withColumn("n_spans", F.expr("n_email + n_ip + n_card + n_phone + n_added"))
