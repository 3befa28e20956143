"""Nearest neighbours by learned partitions.

On a bounded hash sample: the neighbour graph is cut into balanced parts (spectral bisection at the median,
then moves that lower the cut within the balance), and a small network learns which part a vector belongs to.
Every row of the table is indexed under its most probable part; a query goes to several most probable parts,
as many as bring the sample's recall to the wanted level, and all rows of those parts are ranked by the exact
inner product. Parts are dealt in blocks of bounded size, queries too, so a part that holds a third of all rows,
or a vector that is repeated very often, becomes more tasks, not longer ones.

Defined results: vectors that are null, zero, of another length than most, or hold null or non-finite components
take no part; of a repeated id each row is a candidate but is returned once; equal scores go to the smaller id;
an empty table gives no rows; other columns are never read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import hash_sample, sample_rate, ship, stored

SAMPLE_ROWS = 8000
WANTED_RECALL = 0.94
TOP = 20
BLOCK_ROWS, BLOCK_QUERIES = 4096, 1024


def n_parts(n: int) -> int:
    """A power of two near sqrt(n)/16, from 8 to 1024."""
    return int(2 ** np.clip(np.round(np.log2(max(1.0, np.sqrt(max(1, n)) / 16))), 3, 10))


def neighbour_graph(x: np.ndarray, k: int) -> np.ndarray:
    """Indices of each row's k nearest others by inner product."""
    out = np.empty((len(x), k), dtype=np.int64)
    for i in range(0, len(x), 1024):
        s = x[i : i + 1024] @ x.T
        s[np.arange(len(s)), np.arange(i, i + len(s))] = -np.inf
        out[i : i + 1024] = np.argpartition(-s, k - 1, axis=1)[:, :k]
    return out


def cut_balanced(graph: np.ndarray, parts: int, seed: int = 7, slack: float = 1.1, moves: int = 8) -> np.ndarray:
    """Part of each vertex: recursive bisection by the second eigenvector of the walk, then capped moves."""
    n = len(graph)
    rows = np.concatenate([np.repeat(np.arange(n), graph.shape[1]), graph.ravel()])
    cols = np.concatenate([graph.ravel(), np.repeat(np.arange(n), graph.shape[1])])
    part, rng = np.zeros(n, dtype=np.int64), np.random.default_rng(seed)
    for _ in range(int(np.log2(parts))):
        inside = part[rows] == part[cols]
        r, c = rows[inside], cols[inside]
        deg = np.maximum(1, np.bincount(r, minlength=n))
        f = rng.standard_normal(n)
        size, fresh = np.bincount(part, deg), np.zeros(n, dtype=np.int64)
        for _ in range(40):
            f -= (np.bincount(part, f * deg) / size)[part]
            f /= np.sqrt(np.bincount(part, f * f * deg) / size + 1e-300)[part]
            f = 0.5 * f + 0.5 * np.bincount(r, f[c], n) / deg
        for p in range(part.max() + 1):
            own = np.flatnonzero(part == p)
            fresh[own[np.argsort(f[own], kind="stable")]] = 2 * p + (np.arange(len(own)) >= (len(own) + 1) // 2)
        part = fresh
    most = slack * n / parts
    for _ in range(moves):
        near = np.bincount(rows * parts + part[cols], minlength=n * parts).reshape(n, parts)
        best = near.argmax(axis=1)
        gain = near[np.arange(n), best] - near[np.arange(n), part]
        sizes, moved = np.bincount(part, minlength=parts), 0
        for v in np.argsort(-gain, kind="stable")[: n // 4]:
            if gain[v] > 0 and sizes[best[v]] < most:
                sizes[part[v]] -= 1
                sizes[best[v]] += 1
                part[v] = best[v]
                moved += 1
        if not moved:
            break
    return part


class Router:
    """One hidden layer; gives the logarithm of each part's probability."""

    def __init__(self, width: int = 128, epochs: int = 12, rate: float = 3e-3, batch: int = 256, seed: int = 11):
        self.width, self.epochs, self.rate, self.batch, self.seed = width, epochs, rate, batch, seed

    def fit(self, x: np.ndarray, y: np.ndarray, parts: int) -> Router:
        rng = np.random.default_rng(self.seed)
        self.scale = float(np.sqrt((x * x).sum(axis=1).mean() / x.shape[1])) or 1.0
        shapes = [(x.shape[1], self.width), (1, self.width), (self.width, parts), (1, parts)]
        self.w = [rng.standard_normal(s) / np.sqrt(s[0]) * (s[0] > 1) for s in shapes]
        m, v, t = [np.zeros(s) for s in shapes], [np.zeros(s) for s in shapes], 0
        for _ in range(self.epochs):
            order = rng.permutation(len(x))
            for i in range(0, len(x), self.batch):
                t += 1
                xb, yb = x[order[i : i + self.batch]] / self.scale, y[order[i : i + self.batch]]
                h = np.maximum(0, xb @ self.w[0] + self.w[1])
                z = h @ self.w[2] + self.w[3]
                p = np.exp(z - z.max(axis=1, keepdims=True))
                p /= p.sum(axis=1, keepdims=True)
                p[np.arange(len(yb)), yb] -= 1
                p /= len(yb)
                back = (p @ self.w[2].T) * (h > 0)
                for k, g in enumerate((xb.T @ back, back.sum(axis=0, keepdims=True), h.T @ p, p.sum(axis=0, keepdims=True))):
                    g = g + 1e-4 * self.w[k]
                    m[k], v[k] = 0.9 * m[k] + 0.1 * g, 0.999 * v[k] + 0.001 * g * g
                    self.w[k] -= self.rate * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
        return self

    def ranked(self, x: np.ndarray) -> np.ndarray:
        """Parts of each row, most probable first."""
        h = np.maximum(0, x / self.scale @ self.w[0] + self.w[1])
        return np.argsort(-(h @ self.w[2] + self.w[3]), axis=1, kind="stable")


class Index:
    def __init__(self, router: Router, parts: int, probes: int, dim: int, recall: float):
        self.router, self.parts, self.probes, self.dim, self.recall = router, parts, probes, dim, recall


def clean(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(vec_id, x): usable vectors in double precision."""
    ship(vectors.sparkSession)
    x = F.col(vec_col).cast("array<double>")
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), x.alias("x")).filter("vec_id is not null and x is not null and size(x) > 0")
    good = ~F.exists("x", lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf"))) & F.exists("x", lambda c: c != 0)
    return rows.filter(good)


def fit(rows: DataFrame, sample_rows: int = SAMPLE_ROWS, wanted: float = WANTED_RECALL, top: int = TOP) -> Index | None:
    """Index over clean() rows, learned from a hash sample of at most about sample_rows vectors."""
    n = rows.count()
    got = rows.filter(hash_sample(F.col("vec_id"), sample_rate(rows, sample_rows))).dropDuplicates().orderBy("vec_id", "x").limit(2 * sample_rows).toPandas()
    if not len(got):
        return None
    dims = got["x"].map(len)
    dim = int(dims.mode().iloc[0])
    x = np.array(got["x"][dims == dim].tolist())
    parts = min(n_parts(n), 2 ** int(np.log2(max(2, len(x) // 4))))
    if len(x) < 8:
        parts, y = 2, np.arange(len(x)) % 2
    else:
        y = cut_balanced(neighbour_graph(x, min(16, len(x) - 1)), parts)
    router = Router().fit(x, y, parts)
    order = router.ranked(x)
    place = order[:, 0]
    asked = np.arange(len(x))[:: max(1, len(x) // 500)]
    k = min(top, max(1, len(x) - 1))
    s = x[asked] @ x.T
    s[np.arange(len(asked)), asked] = -np.inf
    true = np.argpartition(-s, k - 1, axis=1)[:, :k]
    depth = np.argsort(order[asked], axis=1)[np.arange(len(asked))[:, None], place[true]]
    recall = np.array([(depth < m).mean() for m in range(1, parts + 1)])
    probes = int(np.argmax(recall >= wanted)) + 1 if (recall >= wanted).any() else parts
    return Index(router, parts, probes, dim, float(recall[probes - 1]))


def _matrix(column: pa.ChunkedArray | pa.Array, dim: int) -> np.ndarray:
    arr = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return arr.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def search(rows: DataFrame, queries: DataFrame, index: Index | None, top: int = TOP, probes: int | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score): both tables as clean() gives them."""
    spark = rows.sparkSession
    if index is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    state = spark.sparkContext.broadcast(index)  # a network of fixed width and at most 1024 parts
    m = probes or index.probes

    def place(batches):
        own = state.value
        for batch in batches:
            part = own.router.ranked(_matrix(batch.column(1), own.dim))[:, 0]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(part.astype(np.int32))], ["vec_id", "x", "part"])

    fitting = rows.filter(F.size("x") == index.dim)
    placed = stored(fitting.mapInArrow(place, "vec_id long, x array<double>, part int"), "ann-placed")
    counts = {r.part: r.n for r in placed.groupBy("part").agg(F.count("*").alias("n")).collect()}  # at most 1024
    # ids, not rows, and each in the first of its parts only: no more than the ids that any choice of parts holds
    homes = {r.part: r.n for r in placed.groupBy("vec_id").agg(F.min("part").alias("part")).groupBy("part").agg(F.count("*").alias("n")).collect()}
    held = np.array([homes.get(p, 0) for p in range(index.parts)])

    def route(batches):
        own = state.value
        for batch in batches:
            order = own.router.ranked(_matrix(batch.column(1), own.dim))
            enough = (np.cumsum(held[order], axis=1) > top).argmax(axis=1) + 1  # all parts, if there are too few ids
            enough = np.where(held.sum() > top, enough, own.parts)
            n = np.maximum(m, enough)
            pick = [o[:k].astype(np.int32) for o, k in zip(order, n, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(pick, pa.list_(pa.int32()))], ["query_id", "q", "parts"])

    asked = queries.filter(F.size("x") == index.dim).dropDuplicates(["vec_id"])
    routed = stored(asked.mapInArrow(route, "query_id long, q array<double>, parts array<int>").select("query_id", "q", F.explode("parts").alias("part")), "ann-routed")
    loads = {r.part: r.n for r in routed.groupBy("part").agg(F.count("*").alias("n")).collect()}
    blocks = [(p, max(1, -(-counts.get(p, 0) // BLOCK_ROWS)), max(1, -(-loads.get(p, 0) // BLOCK_QUERIES))) for p in range(index.parts)]
    deal = lambda: F.broadcast(spark.createDataFrame(blocks, "part int, vb int, qb int"))
    each = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    left = placed.join(deal(), "part").withColumn("v", F.pmod(F.xxhash64("vec_id"), F.col("vb")).cast("int")).withColumn("w", each("qb")).drop("vb", "qb")
    right = routed.join(deal(), "part").withColumn("w", F.pmod(F.xxhash64("query_id"), F.col("qb")).cast("int")).withColumn("v", each("vb")).drop("vb", "qb")

    def rank(vectors: pa.Table, asks: pa.Table) -> pa.Table:
        empty = pa.table({"query_id": pa.array([], pa.int64()), "vec_id": pa.array([], pa.int64()), "score": pa.array([], pa.float64())})
        if not vectors.num_rows or not asks.num_rows:
            return empty
        own = state.value
        x, q = _matrix(vectors.column("x"), own.dim), _matrix(asks.column("q"), own.dim)
        ids, qids = vectors.column("vec_id").to_numpy(), asks.column("query_id").to_numpy()
        order = np.argsort(ids, kind="stable")
        x, ids = x[order], ids[order]
        starts = np.flatnonzero(np.concatenate([[True], ids[1:] != ids[:-1]]))  # the rows of an id count once, with the best
        out: list[tuple[np.ndarray, ...]] = []
        for i in range(0, len(q), 128):
            s = q[i : i + 128] @ x.T
            s[qids[i : i + 128, None] == ids[None, :]] = -np.inf
            by_id = s if len(starts) == len(ids) else np.maximum.reduceat(s, starts, axis=1)
            k = min(top, len(starts))
            floor = np.partition(by_id, len(starts) - k, axis=1)[:, len(starts) - k]
            for j in range(len(s)):
                # candidates by the fast product, with room for its rounding; the reported score is summed in one fixed way
                near = np.flatnonzero((s[j] >= floor[j] - 1e-9 * (1 + abs(floor[j]))) & (s[j] > -np.inf))
                score = (x[near] * q[i + j]).sum(axis=1)
                best = np.lexsort((ids[near], -score))
                best = best[np.sort(np.unique(ids[near][best], return_index=True)[1])][:top]
                out.append((np.full(len(best), qids[i + j]), ids[near][best], score[best]))
        a, b, c = (np.concatenate([o[t] for o in out]) for t in range(3))
        return pa.table({"query_id": a.astype(np.int64), "vec_id": b.astype(np.int64), "score": c.astype(float)})

    found = left.groupBy("part", "v", "w").cogroup(right.groupBy("part", "v", "w")).applyInArrow(rank, "query_id long, vec_id long, score double")
    once = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    ranked = once.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")))
    return ranked.filter(F.col("rank") <= top).select("query_id", "rank", "vec_id", "score")
