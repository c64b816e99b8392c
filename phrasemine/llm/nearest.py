"""Nearest vectors by inner product: inverted lists with an adaptive scan of dimensions.

Vectors are lifted to equal length (one more dimension, the root of what is missing to the longest), so that the
largest inner product is the smallest distance, then turned by a random rotation. Lists hang on k-means centres
fitted on a bounded sample; every vector is put into the list of its nearest centre. A query visits its nearest
lists, and as many more as it takes to meet k others. Inside a list, candidates lie in column blocks: after each
block a test on the partial distance, scaled to all dimensions, abandons the candidates that are beyond the query's
current k-th distance with high confidence. That distance begins as the one the sample warrants and is tightened by
what the query's lists, visited nearest first, have shown. What is left is ranked by the exact product of the
original vectors.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stored


@dataclass(frozen=True)
class Search:
    """k: neighbours. every: vec_id of a query is a multiple of it. sample: vectors that centres are fitted on. lists: at
    most so many centres. reach: share of the sample's own neighbours that the visited lists must hold; it sets how many
    lists a query visits. column: dimensions of a block. epsilon: strictness of the test (larger keeps more). together:
    lists that one task takes. shard: vectors, and queries, that it takes of them."""

    k: int = 20
    every: int = 20
    sample: int = 16_384
    lists: int = 1024
    reach: float = 0.98
    together: int = 16
    column: int = 16
    epsilon: float = 2.4
    shard: int = 8192
    seed: int = 3


@dataclass(frozen=True)
class Lists:
    """A fitted index: longest squared length, rotation, centres and sample (in the rotated space), lists to visit at least,
    vectors in each list (none: not known)."""

    longest: float
    turn: np.ndarray
    centres: np.ndarray
    sample: np.ndarray
    sample_list: np.ndarray
    probes: int = 1
    held: np.ndarray | None = None

    def lifted(self, x: np.ndarray, query: bool) -> np.ndarray:
        """Rotated rows. A query's length does not change an order, so it is scaled to the longest."""
        s = (x * x).sum(1)
        if query:
            x = x * np.sqrt(self.longest / s)[:, None]
            extra = np.zeros(len(x))
        else:
            extra = np.sqrt(np.maximum(self.longest - s, 0))
        return np.concatenate([x, extra[:, None]], 1) @ self.turn

    def visits(self, y: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """For each row its nearest lists, and which of them it visits: `probes`, and on until they hold k + 1 vectors (one can
        be the query's own) or no list is left."""
        near = self.nearest_lists(y, len(self.centres))
        before = np.cumsum(self.held[near], 1) - self.held[near]
        return near, (np.arange(near.shape[1])[None] < self.probes) | (before < k + 1)

    def bounds(self, y: np.ndarray, near: np.ndarray, visited: np.ndarray, k: int) -> np.ndarray:
        """For each query the squared distance to its (2k+2)-th nearest of the sample inside the lists it visits: those
        are vectors of the index, so at least so many lie within it."""
        k, out = 2 * k + 1, np.full(len(y), np.inf)
        if len(self.sample) <= k:
            return out
        norms = (self.sample**2).sum(1)
        for at in range(0, len(y), 256):
            q, seen = y[at : at + 256], np.zeros((min(256, len(y) - at), len(self.centres)), bool)
            np.put_along_axis(seen, near[at : at + 256], visited[at : at + 256], 1)
            d = np.where(seen[:, self.sample_list], norms[None] - 2 * q @ self.sample.T, np.inf)
            out[at : at + 256] = np.partition(d, k, axis=1)[:, k] + (q**2).sum(1)
        return np.maximum(out, 0)

    def nearest_lists(self, y: np.ndarray, n: int) -> np.ndarray:
        d = (self.centres**2).sum(1)[None] - 2 * y @ self.centres.T
        n = min(n, len(self.centres))
        part = np.argpartition(d, n - 1, axis=1)[:, :n]
        return np.take_along_axis(part, np.argsort(np.take_along_axis(d, part, 1), 1), 1)


def usable(vectors: DataFrame) -> DataFrame:
    """vec_id and v (doubles) of the rows that take part: not null, of the usual size, without null or non-finite
    components, and not zero; each row once for repeated (vec_id, vector)."""
    v = F.col("embedding").cast("array<double>")
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v")).where("vec_id is not null and v is not null and size(v) > 0")
    rows = rows.where(F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists("v", lambda x: x != 0))
    return rows.dropDuplicates()


def fit_lists(rows: DataFrame, search: Search) -> Lists | None:
    stats = rows.select(F.size("v").alias("dim"), F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x).alias("s")).groupBy("dim").agg(F.count("*").alias("n"), F.max("s").alias("s")).orderBy(F.desc("n"), "dim").first()
    if stats is None:
        return None
    sample = rows.where(F.size("v") == stats["dim"]).orderBy(F.xxhash64("vec_id", F.lit(search.seed))).limit(search.sample).select("v").toArrow()
    x = sample.column("v").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(-1, stats["dim"])
    rng = np.random.default_rng(search.seed)
    turn, _ = np.linalg.qr(rng.normal(size=(stats["dim"] + 1, stats["dim"] + 1)))
    index = Lists(float(stats["s"]), turn, np.zeros((1, stats["dim"] + 1)), np.zeros((0, 1)), np.zeros(0, int))
    y = index.lifted(x, query=False)
    k = int(max(1, min(search.lists, np.sqrt(stats["n"]), len(np.unique(y, axis=0)))))
    centres = y[rng.choice(len(y), k, replace=False)]
    for _ in range(8):
        near = replace(index, centres=centres).nearest_lists(y, 1)[:, 0]
        order = np.argsort(near, kind="stable")
        used, at = np.unique(near[order], return_index=True)
        centres = centres.copy()
        centres[used] = np.add.reduceat(y[order], at) / np.diff([*at, len(y)])[:, None]
    near = replace(index, centres=centres).nearest_lists(y, 1)[:, 0]
    index = replace(index, centres=centres, sample=y, sample_list=near, probes=k)
    if len(y) <= search.k + 1:
        return index
    # how far down a query's lists its neighbours lie, on the sample itself
    asked = index.lifted(x[:256], query=True)
    d = (y**2).sum(1)[None] - 2 * asked @ y.T
    d[np.arange(len(asked)), np.arange(len(asked))] = np.inf
    found = near[np.argpartition(d, min(search.k, len(y) - 1) - 1, axis=1)[:, : min(search.k, len(y) - 1)]]
    place = np.argsort(index.nearest_lists(asked, k), axis=1)
    depth = np.take_along_axis(place, found, 1)
    return replace(index, probes=int(np.quantile(depth, search.reach, method="higher")) + 1)


def _matrix(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else np.zeros((0, 1))


def exact_products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Inner products of the rows of q and x, added up from the first dimension on."""
    s = np.zeros(len(x))
    for d in range(x.shape[1]):
        s += q[:, d] * x[:, d]
    return s


def scan(p: np.ndarray, bound: np.ndarray, y: np.ndarray, column: int, epsilon: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs (query, candidate) that the adaptive scan leaves and their squared distances, for queries p with a squared distance
    to beat each."""
    total = y.shape[1]
    rows = cols = dist = None
    for at in range(0, total, column):
        a, b, done = p[:, at : at + column], y[:, at : at + column], min(at + column, total)
        if rows is None:
            part = (a**2).sum(1)[:, None] + (b**2).sum(1)[None] - 2 * a @ b.T
        else:
            part = dist + ((a[rows] - b[cols]) ** 2).sum(1)
        # partial distance scaled to all dimensions against the bound, with a margin that narrows as dimensions are read
        margin = (1 + epsilon / np.sqrt(done)) ** 2 if done < total else 1 + 1e-9
        limit = bound * margin * done / total + 1e-12
        if rows is None:
            rows, cols = np.nonzero(part <= limit[:, None])
            dist = part[rows, cols]
        else:
            keep = part <= limit[rows]
            rows, cols, dist = rows[keep], cols[keep], part[keep]
    return rows, cols, dist


def tightened(least: np.ndarray, rows: np.ndarray, dist: np.ndarray) -> np.ndarray:
    """The smallest squared distances met so far, a row for each query, with those of new pairs (rows ascending)."""
    width = least.shape[1]
    order = np.lexsort((dist, rows))
    rows, dist = rows[order], dist[order]
    place = np.arange(len(rows)) - np.searchsorted(rows, rows)
    few = place < width
    new = np.full(least.shape, np.inf)
    new[rows[few], place[few]] = dist[few]
    return np.sort(np.concatenate([least, new], 1), 1)[:, :width]


def nearest(vectors: DataFrame, search: Search = Search()) -> DataFrame:
    """query_id, rank, vec_id, score for the queries (vec_id divisible by `every`) over vectors(vec_id, embedding).

    Rows that cannot take part (see `usable`), and vectors of another size than most, are passed over. Ties go to the
    smaller vec_id. Equal vectors are one class: of a class only its k + 1 smallest ids can be in any answer, and a
    query needs one search for all rows that hold its vector; both are exact. An empty table gives an empty result.
    """
    spark = vectors.sparkSession
    schema = "query_id long, rank int, vec_id long, score double"
    rows = usable(vectors)
    index = fit_lists(rows.groupBy("v").agg(F.min("vec_id").alias("vec_id")), search)
    if index is None:
        return spark.createDataFrame([], schema)
    dim = len(index.turn) - 1
    rows = rows.where(F.size("v") == dim)
    by_vector = Window.partitionBy("v").orderBy("vec_id")
    ids = rows.withColumn("place", F.row_number().over(by_vector)).where(F.col("place") <= search.k + 1)
    classes = ids.where("place = 1").select(F.col("vec_id").alias("class"), "v")
    asked = rows.where(F.pmod("vec_id", F.lit(search.every)) == 0)
    query_classes = asked.select("v", F.col("vec_id").alias("query_id")).join(classes, "v").select("class", "query_id")
    queries = classes.join(query_classes.select("class").distinct(), "class", "left_semi")

    groups = -(-len(index.centres) // search.together)

    def file(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = _matrix(batch.column(1))
            if len(x):
                near = index.nearest_lists(index.lifted(x, False), 1)[:, 0]
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(near % groups, pa.int32()), pa.array(near // groups, pa.int32())], names=["class", "v", "grp", "list"])

    def send(batches: Iterator[pa.RecordBatch], whole: bool = False) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = _matrix(batch.column(1))
            if len(x):
                y = index.lifted(x, True)
                near, visited = index.visits(y, search.k)
                visited = visited | whole
                row, grp = np.nonzero(np.stack([((near % groups == g) & visited).any(1) for g in range(groups)], 1))
                visits = [(near[r][(near[r] % groups == g) & visited[r]] // groups).tolist() for r, g in zip(row.tolist(), grp.tolist(), strict=True)]
                at = pa.array(row)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(at), batch.column(1).take(at), pa.array(grp, pa.int32()), pa.array(visits, pa.list_(pa.int32())), pa.array(np.full(len(row), np.inf) if whole else index.bounds(y, near, visited, search.k)[row])], names=["class", "v", "grp", "lists", "bound"])

    filed = classes.mapInArrow(file, "class long, v array<double>, grp int, list int")
    held = np.zeros(len(index.centres), np.int64)
    for r in filed.groupBy((F.col("list") * groups + F.col("grp")).alias("list")).count().collect():  # at most search.lists rows
        held[r["list"]] = r["count"]
    index = replace(index, held=held)
    sizes = filed.groupBy("grp").agg(F.ceil(F.count("*") / search.shard).cast("int").alias("xs"))
    shard = lambda n: F.pmod(F.xxhash64("class"), F.col(n)).cast("int")

    def search_group(xs: pa.Table, qs: pa.Table) -> pa.Table:
        out_q, out_x, out_s = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
        if xs.num_rows and qs.num_rows:
            x, q = _matrix(xs.column("v").combine_chunks()), _matrix(qs.column("v").combine_chunks())
            y, p = index.lifted(x, False), index.lifted(q, True)
            names, asking, bound, lists = xs.column("class").to_numpy(), qs.column("class").to_numpy(), qs.column("bound").to_numpy(), xs.column("list").to_numpy()
            visits = qs.column("lists").combine_chunks()
            visitor, visited = np.repeat(np.arange(len(q)), np.diff(visits.offsets.to_numpy())), visits.flatten().to_numpy()
            least = np.full((len(q), search.k + 1), np.inf)
            turn = np.arange(len(visited)) - np.searchsorted(visitor, visitor)  # a query's lists come nearest first
            members = {k: np.flatnonzero(lists == k) for k in np.unique(lists).tolist()}
            for t, k in sorted(set(zip(turn.tolist(), visited.tolist(), strict=True))):
                own, who = members.get(k, []), visitor[(visited == k) & (turn == t)]
                for at in range(0, len(who) if len(own) else 0, 512):
                    w = who[at : at + 512]
                    rows, cols, dist = scan(p[w], np.minimum(bound[w], least[w, -1]), y[own], search.column, search.epsilon)
                    if not len(rows):
                        continue
                    least[w] = tightened(least[w], rows, dist)
                    a, b = w[rows], own[cols]
                    score = exact_products(q[a], x[b])
                    order = np.lexsort((names[b], -score, a))
                    a, b, score = a[order], b[order], score[order]
                    place = np.arange(len(a)) - np.searchsorted(a, a)
                    top = place <= search.k
                    out_q.append(asking[a[top]])
                    out_x.append(names[b[top]])
                    out_s.append(score[top])
        return pa.table({"query": pa.array(np.concatenate(out_q), pa.int64()), "class": pa.array(np.concatenate(out_x), pa.int64()), "score": pa.array(np.concatenate(out_s))})

    def met(queries: DataFrame, whole: bool) -> DataFrame:
        sent = queries.mapInArrow(lambda batches: send(batches, whole), "class long, v array<double>, grp int, lists array<int>, bound double")
        # large groups of lists are cut into shards on both sides; every pair of shards of a group is one task's
        asks = sent.groupBy("grp").agg(F.ceil(F.count("*") / search.shard).cast("int").alias("qs"))
        both = F.broadcast(sizes.join(asks, "grp"))  # at most search.lists / search.together rows
        left = filed.join(both, "grp").select("grp", shard("xs").alias("x"), F.explode(F.sequence(F.lit(0), F.col("qs") - 1)).alias("q"), "class", "v", "list")
        right = sent.join(both, "grp").select("grp", F.explode(F.sequence(F.lit(0), F.col("xs") - 1)).alias("x"), shard("qs").alias("q"), "class", "v", "lists", "bound")
        return left.groupBy("grp", "x", "q").cogroup(right.groupBy("grp", "x", "q")).applyInArrow(search_group, "query long, class long, score double")

    found = stored(met(queries, False), "found")
    # where the test has left fewer classes than an answer takes, the query is searched in full
    enough = found.groupBy("query").count().where(F.col("count") >= min(search.k + 1, int(held.sum()))).select(F.col("query").alias("class"))
    short = queries.join(enough, "class", "left_anti")
    if not short.isEmpty():
        found = found.join(enough.withColumnRenamed("class", "query"), "query", "left_semi").unionByName(met(short, True))
    best = found.withColumn("r", F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "class"))).where(F.col("r") <= search.k + 1)
    members = ids.select("v", "vec_id").join(classes, "v").select("class", "vec_id")
    per_class = best.join(members, "class").withColumn("r", F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "vec_id"))).where(F.col("r") <= search.k + 1)
    answers = query_classes.select(F.col("class").alias("query"), "query_id").join(per_class.drop("class"), "query").where("vec_id <> query_id")
    return answers.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))).where(F.col("rank") <= search.k).select("query_id", "rank", "vec_id", "score")
