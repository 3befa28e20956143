"""Gradient-boosted trees in numpy for numeric features (logistic loss, exact splits on quantile bins).

Rows may be in memory, or in a stored table of any size: a tree needs only sums of each bin for the nodes of a
level, and those of parts of the table may be added up.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of a stored table that are fitted in memory, and ranges of scores whose held-out rows are counted at once.
MEMORY_ROWS, SCORE_RANGES = 200_000, 4096


def quantiles(values: np.ndarray, n: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Quantiles of values (ascending) that stand n times each, interpolated between neighbours."""
    ends = np.cumsum(n)
    place = q * (ends[-1] - 1)
    low, high = (values[np.searchsorted(ends, x, side="right")] for x in (np.floor(place), np.ceil(place)))
    return low + (high - low) * (place - np.floor(place))


class BoostedTrees:
    def __init__(self, rounds: int = 40, depth: int = 3, rate: float = 0.2, bins: int = 24, leaf_l2: float = 1.0):
        self.rounds, self.depth, self.rate, self.bins, self.l2 = rounds, depth, rate, bins, leaf_l2
        self.edges: list[np.ndarray] = []
        self.trees: list[list[tuple]] = []
        self.base = 0.0

    def _coded(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(self.edges)], axis=1)

    def set_edges(self, columns: list[tuple[np.ndarray, np.ndarray]]) -> None:
        """columns: the values of each feature, ascending, and how often each stands."""
        q = np.linspace(0, 1, self.bins + 1)[1:-1]
        self.edges = [np.unique(quantiles(values, n, q)) for values, n in columns]

    def fit(self, x: np.ndarray, y: np.ndarray, n: np.ndarray | None = None) -> BoostedTrees:
        """From rows in memory; n: how often each stands."""
        n = np.ones(len(y)) if n is None else n
        columns = []
        for j in range(x.shape[1]):
            values, at = np.unique(x[:, j], return_inverse=True)
            columns.append((values, np.bincount(at, n, len(values))))
        self.set_edges(columns)
        coded, raw, done = self._coded(x), np.zeros(len(y)), 0

        def sums(nodes: list[int]) -> np.ndarray:
            nonlocal done
            while done < len(self.trees) - 1:  # the last tree still grows
                raw[:] += self._one(self.trees[done], coded)
                done += 1
            return self.sums(coded, y, n, self.base + raw, nodes)

        return self.boost(float((y * n).sum()), float(n.sum()), sums)

    def boost(self, hits: float, total: float, sums: Callable[[list[int]], np.ndarray]) -> BoostedTrees:
        """sums(nodes) gives (node, feature, bin, gradient | curvature | rows) for nodes of the last tree."""
        prior = float(np.clip(hits / total, 1e-3, 1 - 1e-3))
        self.base = float(np.log(prior / (1 - prior)))
        for _ in range(self.rounds):
            tree: list[tuple] = [(-1, 0, 0, 0, 0.0)]
            self.trees.append(tree)
            nodes = [0]
            for level in range(self.depth):
                below = []
                table = sums(nodes) if nodes else ()
                for at, bins in zip(nodes, table, strict=True):
                    whole = bins[0].sum(axis=0)
                    if not level:
                        tree[0] = self._leaf(whole)
                    best = self._split(bins, whole) if whole[2] >= 20 else None
                    if best:
                        j, cut = best
                        low = bins[j, : cut + 1].sum(axis=0)
                        tree[at] = (j, cut, len(tree), len(tree) + 1, 0.0)
                        below += [len(tree), len(tree) + 1]
                        tree += [self._leaf(low), self._leaf(whole - low)]
                nodes = below
        return self

    def _leaf(self, whole: np.ndarray) -> tuple:
        """A node is (feature, bin, left, right, value)."""
        return -1, 0, 0, 0, self.rate * whole[0] / (whole[1] + self.l2)

    def _split(self, bins: np.ndarray, whole: np.ndarray) -> tuple[int, int] | None:
        best, gain, (g, h, _) = None, 1e-6, whole
        for j, e in enumerate(self.edges):
            gl, hl = np.cumsum(bins[j, : len(e) + 1, :2], axis=0)[:-1].T
            score = gl**2 / (hl + self.l2) + (g - gl) ** 2 / (h - hl + self.l2) - g**2 / (h + self.l2)
            score[(hl < 0.5) | (h - hl < 0.5)] = 0
            if score.max(initial=0) > gain:
                gain, best = float(score.max()), (j, int(score.argmax()))
        return best

    def sums(self, coded: np.ndarray, y: np.ndarray, n: np.ndarray, raw: np.ndarray, nodes: list[int]) -> np.ndarray:
        p = 1 / (1 + np.exp(-raw))
        own, parts = self._node(self.trees[-1], coded), (n * (y - p), n * p * (1 - p), n)
        out = np.zeros((len(nodes), len(self.edges), self.bins, 3))
        for i, at in enumerate(nodes):
            rows = np.flatnonzero(own == at)
            here = coded[rows]
            for k, part in enumerate(parts):
                for j in range(len(self.edges)):
                    out[i, j, :, k] = np.bincount(here[:, j], part[rows], self.bins)
        return out

    def _node(self, tree: list[tuple], coded: np.ndarray) -> np.ndarray:
        """The node of the tree in which each row ends."""
        feature, cut, left, right = (np.array([t[i] for t in tree]) for i in range(4))
        at, rows = np.zeros(len(coded), np.int64), np.arange(len(coded))
        for _ in range(self.depth):
            j = feature[at]
            at = np.where(j < 0, at, np.where(coded[rows, np.maximum(j, 0)] <= cut[at], left[at], right[at]))
        return at

    def _one(self, tree: list[tuple], coded: np.ndarray) -> np.ndarray:
        return np.array([t[4] for t in tree])[self._node(tree, coded)]

    def raw(self, coded: np.ndarray, trees: int | None = None) -> np.ndarray:
        """Log odds of label 1 by the first trees."""
        return self.base + sum((self._one(t, coded) for t in self.trees[:trees]), np.zeros(len(coded)))

    def predict(self, x: np.ndarray) -> np.ndarray:
        """Probability of label 1."""
        if not len(x):
            return np.empty(0)
        return 1 / (1 + np.exp(-self.raw(self._coded(np.asarray(x, dtype=float)))))


def precise_threshold(p: np.ndarray, y: np.ndarray, precision: float, least: int = 20, n: np.ndarray | None = None, before: tuple[float, float] = (0, 0)) -> float:
    """Smallest threshold at which held-out precision is reached by at least `least` candidates; above 1 if none.

    n: how often each candidate stands; before: candidates with larger p that are not given, and label 1 among them.
    """
    n = np.ones(len(y)) if n is None else n
    order = np.argsort(-p, kind="stable")
    seen = before[0] + np.cumsum(n[order])
    hits = before[1] + np.cumsum((y * n)[order])
    ends = np.append(p[order][1:] != p[order][:-1], True) if len(y) else np.empty(0, bool)
    good = np.flatnonzero((hits / np.maximum(seen, 1) >= precision) & ends & (seen >= least))
    return float(p[order][good[-1]]) if len(good) else 1.1


def unpacked(batch: pa.RecordBatch | pa.Table, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(x, y, n) of stored rows (y double, f binary, n long); f holds the features as 64-bit numbers."""
    x = np.frombuffer(b"".join(batch.column("f").to_pylist()), "<f8").reshape(-1, width)
    return x, batch.column("y").to_numpy(), batch.column("n").to_numpy().astype(float)


def fit_table(rows: DataFrame, width: int) -> BoostedTrees:
    """From all of a stored table (y double, f binary, n long) that need not fit the driver.

    Each level of a tree is one pass that brings sums of bins from each task; small tables are read once.
    """
    rows, model = rows.select("y", "f", "n"), BoostedTrees()
    if rows.count() <= MEMORY_ROWS:
        x, y, n = unpacked(rows.toArrow(), width)
        order = np.lexsort((*x.T, y))  # so that sums do not depend on how rows were dealt
        return model.fit(x[order], y[order], n[order])

    def values(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, _, n = unpacked(batch, width)
            for j in range(width):
                found, at = np.unique(x[:, j], return_inverse=True)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(found), j)), pa.array(found), pa.array(np.bincount(at, n, len(found)))], ["j", "v", "n"])

    # features are lengths and numbers of signs: a few thousand values in all
    counts = rows.mapInArrow(values, "j long, v double, n double").groupBy("j", "v").agg(F.sum("n").alias("n")).orderBy("j", "v").toPandas()
    model.set_edges([(c["v"].to_numpy(), c["n"].to_numpy()) for _, c in counts.groupby("j")])
    hits, total = rows.agg(F.sum(F.col("y") * F.col("n")), F.sum("n")).first()

    def sums(nodes: list[int]) -> np.ndarray:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            out = 0.0
            for batch in batches:
                x, y, n = unpacked(batch, width)
                coded = model._coded(x)
                out = out + model.sums(coded, y, n, model.raw(coded, -1), nodes)
            if isinstance(out, np.ndarray):
                yield pa.RecordBatch.from_arrays([pa.array([out.astype("<f8").tobytes()], pa.binary())], ["s"])

        return sum(np.frombuffer(r.s, "<f8") for r in rows.mapInArrow(run, "s binary").collect()).reshape(len(nodes), width, model.bins, 3)

    return model.boost(float(hits), float(total), sums)


def table_thresholds(model: BoostedTrees, rows: DataFrame, width: int, kinds: int, precision: float) -> list[float]:
    """precise_threshold for each kind (the first feature) over all of a stored table, by ranges of scores."""

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y, n = unpacked(batch, width)
            p = model.predict(x)
            yield pa.RecordBatch.from_arrays([pa.array(x[:, 0].astype(np.int64)), pa.array(p), pa.array(n * y), pa.array(n)], ["kind", "p", "hits", "n"])

    spread = F.least(F.floor(F.col("p") * SCORE_RANGES), F.lit(SCORE_RANGES - 1)).alias("span")
    points = rows.select("y", "f", "n").mapInArrow(scored, "kind long, p double, hits double, n double").groupBy("kind", "p").agg(F.sum("hits").alias("hits"), F.sum("n").alias("n")).select("kind", spread, "p", "hits", "n")
    before, at = {}, {}
    for r in points.groupBy("kind", "span").agg(F.sum("hits").alias("hits"), F.sum("n").alias("n")).orderBy("kind", F.desc("span")).collect():
        before[r.kind, r.span] = at.get(r.kind, (0.0, 0.0))
        at[r.kind] = (before[r.kind, r.span][0] + r.n, before[r.kind, r.span][1] + r.hits)

    def least(key: tuple, table: pa.Table) -> pa.Table:
        kind, span = (k.as_py() for k in key)
        p, hits, n = (table.column(c).to_numpy() for c in ("p", "hits", "n"))
        return pa.table({"kind": pa.array([kind], pa.int64()), "t": pa.array([precise_threshold(p, hits / n, precision, n=n, before=before[kind, span])])})

    found = dict(points.groupBy("kind", "span").applyInArrow(least, "kind long, t double").groupBy("kind").agg(F.min("t")).collect())
    return [found.get(k, 1.1) for k in range(kinds)]
