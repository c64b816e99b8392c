"""What the operators of this subpackage share: tables, Arrow text buffers and rolling hashes."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that one numpy pass works on; temporaries are some tens of times that.
PIECE_BYTES = 1 << 20
#: Slots of the bounded pre-filter that goes before a join with texts.
SKETCH_SLOTS = 1 << 19
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
BASE = 0x9E3779B97F4A7C15


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share. Only a session without executors of its own may do without one."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder
    if spark.conf.get("spark.master", "").startswith("local") and "cluster" not in spark.conf.get("spark.master", ""):
        return f"file://{tempfile.gettempdir()}/checkpoints"
    raise ValueError("spark.checkpoint.dir must name a folder that all executors share")


def unused(columns: list[str], name: str) -> str:
    """`name`, or with as many underscores before it as it takes to clash with no column (upper and lower case are one)."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write to the shared folder and read back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")  # a setting of the query: its shuffle files go once the table is written
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


def text_key(text: str = "text") -> Column:
    """16 bytes that stand for a whole text (null counts as empty)."""
    return F.unhex(F.substring(F.sha2(F.coalesce(F.col(text), F.lit("")), 256), 1, 32))


def row_key(tkey: str = "tkey") -> Column:
    """The row's id, or for a null id a number that stands for its text: spreads equal texts over many keys."""
    return F.coalesce(F.col("doc_id").cast("long"), F.xxhash64(tkey)).alias("rid")


def one_text_each(docs: DataFrame, keys: DataFrame) -> DataFrame:
    """The columns of keys(rid, tkey, ...) and `text`, once for each row of keys, from docs(doc_id, text).

    A broadcast set of at most SKETCH_SLOTS hash slots drops most rows before the shuffle; its size is bounded by
    construction, and it never drops a row that has a partner. The join is on the row's key, not on the text's, so
    copies of one text do not meet in one task.
    """
    slot = F.pmod(F.xxhash64("rid"), F.lit(SKETCH_SLOTS)).cast("int")
    slots = keys.select(slot.alias("_slot")).distinct()
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), text_key().alias("tkey")).select(row_key(), "tkey", "text")
    kept = texts.withColumn("_slot", slot).join(F.broadcast(slots), "_slot", "left_semi").drop("_slot")
    joined = kept.join(keys, ["rid", "tkey"])
    more = [c for c in keys.columns if c not in ("rid", "tkey")]
    return joined.groupBy("rid", "tkey").agg(F.first("text").alias("text"), *(F.first(c).alias(c) for c in more))


#: Rows of one key from which its facts go to several tasks, and to how many.
HOT_ROWS, SALTS = 256, 32


def met(rows: DataFrame, facts: DataFrame, key: str) -> DataFrame:
    """rows and, where there are some, the facts(key, n, ...) of their key, once each; n is how many rows have it. Rows of hot keys
    are dealt over SALTS tasks, and their facts stand under each salt; which keys are hot is a broadcast of at most
    SKETCH_SLOTS hash slots."""
    slot = F.pmod(F.xxhash64(key), F.lit(SKETCH_SLOTS)).cast("int")
    hot = F.broadcast(facts.where(F.col("n") > HOT_ROWS).select(slot.alias("_slot"), F.lit(True).alias("_hot")).distinct())
    some = rows.withColumn("_slot", slot).join(hot, "_slot", "left").withColumn("_salt", F.when(F.col("_hot"), F.pmod(F.monotonically_increasing_id(), F.lit(SALTS)).cast("int")).otherwise(0))
    own = facts.withColumn("_slot", slot).join(hot, "_slot", "left").withColumn("_salt", F.explode(F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))))
    return some.drop("_slot", "_hot").join(own.drop("_slot", "_hot"), [key, "_salt"], "left").drop("_salt")


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a text column, and where each row begins (one more offset than rows). Null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    offsets = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(column.buffers()[2], np.uint8)[offsets[0] : offsets[-1]] if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    return data, offsets - offsets[0]


def pieces(batch: pa.RecordBatch, text: str = "text", limit: int = PIECE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch so that each part has at most `limit` bytes of text, or is a single row."""
    _, offsets = utf8(batch.column(text))
    begin = 0
    while begin < batch.num_rows:
        end = max(begin + 1, int(np.searchsorted(offsets, offsets[begin] + limit, "right")) - 1)
        yield batch.slice(begin, end - begin)
        begin = end


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_powers: dict = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and its inverse modulo 2**64, for i below n."""
    if len(_powers.get("up", ())) < n:
        for name, b in (("up", BASE), ("down", pow(BASE, -1, 1 << 64))):
            a = np.full(n, b, np.uint64)
            a[0] = 1
            _powers[name] = np.multiply.accumulate(a)
    return _powers["up"][:n], _powers["down"][:n]


def byte_codes(seed: int, lower: bool = False) -> np.ndarray:
    """A random odd 64-bit number for each byte; with `lower`, A-Z count as a-z."""
    codes = np.random.default_rng(seed).integers(0, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1)
    if lower:
        codes[65:91] = codes[97:123]
    return codes


#: Spans of at least so many bytes are hashed modulo a prime too: modulo a power of two, texts of 1024 bytes exist whose
#: hashes agree whatever the base.
LONG_SPAN = 512
PRIME = (1 << 31) - 1


class Prefix:
    """Sums of a text's codes times powers of a base, modulo 2**64; for long spans also modulo PRIME, by two bases."""

    def __init__(self, data: np.ndarray, codes: np.ndarray) -> None:
        self.data, self.codes, self.sums = data, codes, np.zeros(len(data) + 1, np.uint64)
        up, _ = powers(len(data) + 1)
        np.cumsum(codes[data] * up[: len(data)], out=self.sums[1:])
        self._prime: list[np.ndarray] = []

    def __len__(self) -> int:
        return len(self.sums)

    def prime(self) -> list[np.ndarray]:
        if not self._prime:
            small = self.codes[self.data] % np.uint64(PRIME)
            for up, _ in prime_powers(len(self)):
                x = small * up[: len(self.data)]
                out = np.zeros(len(self), np.uint64)
                np.cumsum((x & np.uint64(PRIME)) + (x >> np.uint64(31)), out=out[1:])  # below 2**32 each
                self._prime.append(out)
        return self._prime


def prime_powers(n: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Powers of two bases and of their inverses modulo PRIME, by doubling."""
    if len(_powers.get("prime", ((),))[0]) < n:
        rows = []
        for b in (1_103_515_245, 1_664_525_007):
            for x in (b, pow(b, -1, PRIME)):
                a = np.ones(1, np.uint64)
                while len(a) < n:
                    a = np.concatenate([a, a * np.uint64(pow(x, len(a), PRIME)) % np.uint64(PRIME)])
                rows.append(a)
        _powers["prime"] = rows
    a = _powers["prime"]
    return [(a[0][:n], a[1][:n]), (a[2][:n], a[3][:n])]


def prefix_hash(data: np.ndarray, codes: np.ndarray) -> Prefix:
    return Prefix(data, codes)


def span_hash(prefix: Prefix, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of data[starts:ends], equal for equal bytes wherever they stand."""
    _, down = powers(len(prefix))
    out = mixed((prefix.sums[ends] - prefix.sums[starts]) * down[starts])
    long = np.flatnonzero(ends - starts >= LONG_SPAN)
    if len(long):
        a, b, p = starts[long], ends[long], np.uint64(PRIME)
        parts = [(sums[b] - sums[a]) % p * back[a] % p for sums, (_, back) in zip(prefix.prime(), prime_powers(len(prefix)), strict=True)]
        out[long] = mixed(out[long] ^ (parts[0] << np.uint64(32) | parts[1]))
    return out


#: Space, and the controls from tab to carriage return.
SPACES = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
NOT_SPACE = np.ones(256, bool)
NOT_SPACE[list(SPACES)] = False
#: ASCII letters and digits, and every byte of a longer UTF-8 character.
WORDLIKE = np.zeros(256, bool)
WORDLIKE[48:58] = WORDLIKE[65:91] = WORDLIKE[97:123] = WORDLIKE[128:] = True


def word_spans(data: np.ndarray, offsets: np.ndarray, kind: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and row of every maximal run of bytes of `kind`; runs never cross rows."""
    inside = np.zeros(len(data) + 2, bool)
    inside[1:-1] = kind[data]
    begin, end = inside[1:-1] & ~inside[:-2], inside[1:-1] & ~inside[2:]
    edges = offsets[1:-1]
    edges = edges[(edges > 0) & (edges < len(data))]
    begin[edges] |= inside[1:-1][edges]
    end[edges - 1] |= inside[1:-1][edges - 1]
    starts, ends = np.flatnonzero(begin), np.flatnonzero(end) + 1
    return starts, ends, np.searchsorted(offsets, starts, "right") - 1


def hashed_words(data: np.ndarray, offsets: np.ndarray, kind: np.ndarray, codes: np.ndarray, limit: int = 4 * PIECE_BYTES) -> tuple[np.ndarray, np.ndarray]:
    """The hash of every word and its row. A very long row is worked on in windows that end where a word does."""
    if len(data) <= limit:
        starts, ends, rows = word_spans(data, offsets, kind)
        return span_hash(prefix_hash(data, codes), starts, ends), rows
    hashes, rows, begin = [], [], 0
    while begin < len(data):
        end, cut = begin, 0
        while not cut:  # a word longer than the window widens it
            end = min(end + limit, len(data))
            gaps = np.flatnonzero(~kind[data[begin:end]])
            inner = offsets[(offsets > begin) & (offsets <= end)]
            cut = end if end == len(data) else max([*(begin + gaps[-1:] + 1), *inner[-1:]], default=0)
        end = int(cut)
        inner = offsets[(offsets > begin) & (offsets < end)]
        starts, ends, own = word_spans(data[begin:end], np.concatenate([[0], inner - begin, [end - begin]]), kind)
        hashes.append(span_hash(prefix_hash(data[begin:end], codes), starts, ends))
        rows.append(np.searchsorted(offsets, starts + begin, "right") - 1)
        begin = end
    return np.concatenate(hashes), np.concatenate(rows)


# --- exchange of many small facts in few rows -------------------------------------------------------------------


def packed(hashes: np.ndarray, owners: np.ndarray, keys: np.ndarray, n_buckets: int, *facts: np.ndarray) -> Iterator[tuple[int, bytes]]:
    """For each bucket of hashes, one blob: the hashes, the owner of each (a row of `keys`, 16 bytes each) and more 32-bit facts."""
    bucket = ((hashes >> np.uint64(32)) * np.uint64(n_buckets) >> np.uint64(32)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    cuts = np.searchsorted(bucket[order], np.arange(n_buckets + 1))
    for b in np.flatnonzero(cuts[1:] > cuts[:-1]):
        at = order[cuts[b] : cuts[b + 1]]
        used, own = np.unique(owners[at], return_inverse=True)
        head = np.array([len(at), len(used)], np.int64)
        yield int(b), b"".join(x.tobytes() for x in (head, keys[used], hashes[at], own.astype(np.uint32), *(f[at].astype(np.uint32) for f in facts)))


def unpacked(blobs: list[bytes], n_facts: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[np.ndarray]]:
    """Hashes, owners, keys and facts of several blobs; an owner that stands in several blobs gets one number."""
    keys, hashes, owners, facts, before = [], [], [], [[] for _ in range(n_facts)], 0
    for blob in blobs:
        n, m = np.frombuffer(blob, np.int64, 2)
        at = 16
        keys.append(np.frombuffer(blob, "V16", m, at))
        at += 16 * int(m)
        hashes.append(np.frombuffer(blob, np.uint64, n, at))
        at += 8 * int(n)
        owners.append(np.frombuffer(blob, np.uint32, n, at).astype(np.int64) + before)
        at += 4 * int(n)
        for f in facts:
            f.append(np.frombuffer(blob, np.uint32, n, at))
            at += 4 * int(n)
        before += int(m)
    all_keys, number = np.unique(np.concatenate(keys), return_inverse=True) if keys else (np.zeros(0, "V16"), np.zeros(0, np.int64))
    join = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
    return join(hashes, np.uint64), number[join(owners, np.int64)], all_keys, [join(f, np.uint32) for f in facts]


def key_rows(column: pa.Array) -> np.ndarray:
    """A column of 16-byte keys as numpy rows of 16 bytes."""
    data, _ = utf8(column.cast(pa.binary()))
    return data.view("V16")


def binary_rows(keys: np.ndarray) -> pa.Array:
    """Rows of 16 bytes as a binary column, without an object for each."""
    offsets = np.arange(0, 16 * len(keys) + 16, 16, dtype=np.int32)
    return pa.Array.from_buffers(pa.binary(), len(keys), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(np.ascontiguousarray(keys).tobytes())])


def text_bytes(docs: DataFrame) -> int:
    return docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
