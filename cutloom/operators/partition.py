"""Partitioners and what is measured on a partition."""

from __future__ import annotations

from math import ceil

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from cutloom.functions.durable import stored
from cutloom.sources.graph import DataGraph

#: A coarse graph of at most so many vertices and edges is cut on the driver.
COARSE_VERTICES, COARSE_EDGES = 20_000, 400_000
#: Gains below this are ordered exactly, larger ones by powers of two; each class is taken in slices.
EXACT_GAINS = 32
GAIN_SLICES = 256


def partition_count(graph_bytes: int, memory_bytes: int, reserve_bytes: int) -> int:
    """Partitions so that each fits the fast memory beside the reserve for partial occurrences."""
    if memory_bytes <= reserve_bytes:
        raise ValueError("the reserve leaves no memory for a partition")
    return max(1, ceil(graph_bytes / (memory_bytes - reserve_bytes)))


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()


def partition_graph(edges: DataFrame, k: int, method: str = "hash", balance: float = 1.05, attribute: DataFrame | None = None, top: int | None = None) -> DataFrame:
    """(v, r): hash, modulo, range, attribute (a table (v, value)), lpa or multilevel."""
    v = vertices(edges)
    if method == "hash":
        return v.select("v", F.pmod(F.xxhash64("v"), F.lit(k)).cast("int").alias("r"))
    if method == "modulo":
        return v.select("v", F.pmod("v", F.lit(k)).cast("int").alias("r"))
    if method == "range":
        low, high = (0, top) if top else tuple(v.agg(F.min("v"), F.max("v") + 1).first())
        return v.select("v", F.expr(f"cast((v - {low or 0}) * {k} div {max(1, (high or 1) - (low or 0))} as int)").alias("r"))
    if method == "attribute":
        named = v.join(attribute, "v", "left")
        return named.select("v", F.pmod(F.xxhash64("value"), F.lit(k)).cast("int").alias("r"))
    if method == "lpa":
        return label_propagation(edges, k, balance)
    if method == "multilevel":
        return multilevel(edges, k, balance)
    raise ValueError(f"unknown partitioner {method!r}")


def _weighted(edges: DataFrame) -> DataFrame:
    """(u, v, w) both ways."""
    w = F.col("w") if "w" in edges.columns else F.lit(1).cast("long")
    e = edges.select("src", "dst", w.alias("w"))
    return e.select(F.explode(F.array(F.struct(F.col("src").alias("u"), F.col("dst").alias("v"), "w"), F.struct(F.col("dst").alias("u"), F.col("src").alias("v"), "w"))).alias("x")).select("x.*")


def _moves(both: DataFrame, labels: DataFrame, k: int, room: float, step: int, near: Column | None = None) -> DataFrame:
    """labels (v, r, size) after one round: boundary vertices of positive gain move while their new part has room.

    In even rounds only moves to a higher part count, in odd ones to a lower, so neighbours do not swap places.
    """
    seen = both.join(labels.select(F.col("v"), F.col("r").alias("nr")), "v").groupBy(F.col("u").alias("x"), "nr").agg(F.sum("w").alias("pull"))
    own = labels.join(seen, F.col("v") == F.col("x"))
    best = own.groupBy("v", "r", "size").agg(
        F.max(F.struct("pull", -F.col("nr"))).alias("top"), F.coalesce(F.max(F.when(F.col("nr") == F.col("r"), F.col("pull"))), F.lit(0)).alias("stay")
    )
    best = best.select("v", "r", "size", (-F.col("top.col2")).alias("to"), (F.col("top.pull") - F.col("stay")).alias("gain"))
    wish = best.filter((F.col("gain") > 0) & ((F.col("to") > F.col("r")) if step % 2 == 0 else (F.col("to") < F.col("r"))))
    # a part takes its wishes by gain until it is full. What is ordered is a histogram of bounded size for each part:
    # gain classes, each in slices of the hash space, so no task sorts a part's vertices.
    level = F.when(F.col("gain") < EXACT_GAINS, F.col("gain")).otherwise(EXACT_GAINS + F.floor(F.log2(F.col("gain") / EXACT_GAINS))).cast("int")
    wish = wish.select(F.col("v").alias("m"), "to", "size", level.alias("level"), F.pmod(F.xxhash64("v"), F.lit(GAIN_SLICES)).alias("slice"))
    load = labels.groupBy(F.col("r").alias("to")).agg(F.sum("size").alias("load"))
    rank = Window.partitionBy("to").orderBy(F.desc("level"), "slice").rowsBetween(Window.unboundedPreceding, 0)
    steps = wish.groupBy("to", "level", "slice").agg(F.sum("size").alias("n")).withColumn("added", F.sum("n").over(rank))
    open_ = steps.join(F.broadcast(load), "to").filter(F.col("load") + F.col("added") <= room).select("to", "level", "slice")
    moved = wish.join(open_, ["to", "level", "slice"]).select("m", "to")
    return labels.join(moved, labels["v"] == moved["m"], "left").select("v", F.coalesce("to", "r").cast("int").alias("r"), "size", F.col("m").isNotNull().alias("moved"))


def refine(edges: DataFrame, labels: DataFrame, k: int, balance: float, rounds: int = 5) -> DataFrame:
    """Rounds of capped moves that lower the number (or weight) of cut edges."""
    both = stored(_weighted(edges), "weighted")
    room = balance * (labels.agg(F.sum("size")).first()[0] or 0) / k + 1
    still = 0
    for step in range(rounds):
        after = stored(_moves(both, labels, k, room, step), "labels")
        still = 0 if after.filter("moved").limit(1).count() else still + 1
        labels = after.drop("moved")
        if still == 2:  # neither direction has a move left
            break
    return labels


def label_propagation(edges: DataFrame, k: int, balance: float = 1.05, rounds: int = 8) -> DataFrame:
    """Balanced label propagation from a hash cut."""
    start = partition_graph(edges, k, "hash").withColumn("size", F.lit(1).cast("long"))
    return refine(edges, stored(start, "labels"), k, balance, rounds).select("v", "r")


def _coarsen(edges: DataFrame, sizes: DataFrame, limit: float) -> tuple[DataFrame, DataFrame, DataFrame]:
    """One round: each vertex proposes its heaviest neighbour, mutual proposals contract.

    Returns coarse (src, dst, w), coarse (v, size) and the map (v, up). Ties go by a hash of the pair, so that
    chains of equal weights do not all point one way.
    """
    both = _weighted(edges).join(sizes.select(F.col("v").alias("u"), F.col("size").alias("su")), "u").join(sizes.select("v", F.col("size").alias("sv")), "v")
    fit = both.filter(F.col("su") + F.col("sv") <= limit)
    score = F.struct("w", F.xxhash64(F.least("u", "v"), F.greatest("u", "v")).alias("h"), "v")
    wish = fit.groupBy("u").agg(F.max(score).alias("s")).select("u", F.col("s.v").alias("t"))
    mutual = wish.alias("a").join(wish.alias("b"), (F.col("a.t") == F.col("b.u")) & (F.col("b.t") == F.col("a.u"))).select(F.col("a.u").alias("v"), F.least("a.u", "a.t").alias("to"))
    up = stored(sizes.join(mutual, "v", "left").select("v", F.coalesce("to", "v").alias("up"), "size"), "coarse-map")
    coarse = stored(up.groupBy(F.col("up").alias("v")).agg(F.sum("size").alias("size")), "coarse-sizes")
    w = F.col("w") if "w" in edges.columns else F.lit(1).cast("long")
    ends = edges.select("src", "dst", w.alias("w")).join(up.select(F.col("v").alias("src"), F.col("up").alias("a")), "src").join(up.select(F.col("v").alias("dst"), F.col("up").alias("b")), "dst")
    small = stored(ends.filter("a <> b").select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"), "w").groupBy("src", "dst").agg(F.sum("w").alias("w")), "coarse-edges")
    return small, coarse, up.select("v", "up")


def _grow_parts(edges: list[tuple[int, int, int]], sizes: dict[int, int], k: int) -> dict[int, int]:
    """Cut of a small graph on the driver: parts grow from light corners along the heaviest ties."""
    from heapq import heappop, heappush

    near: dict[int, list[tuple[int, int]]] = {v: [] for v in sizes}
    for a, b, w in edges:
        near[a].append((b, w))
        near[b].append((a, w))
    goal, part = sum(sizes.values()) / k, {}
    seeds = sorted(sizes, key=lambda v: (len(near[v]), v))
    at = 0
    for r in range(k):
        load, heap, pull = 0, [], {}
        while load < goal and len(part) < len(sizes):
            while heap and heap[0][1] in part:
                heappop(heap)
            if heap:
                v = heappop(heap)[1]
            else:
                while seeds[at] in part:
                    at += 1
                v = seeds[at]
            if load and load + sizes[v] > goal * 1.02 and r < k - 1:
                break
            part[v] = r
            load += sizes[v]
            for u, w in near[v]:
                if u not in part:
                    pull[u] = pull.get(u, 0) + w
                    heappush(heap, (-pull[u], u))
    for v in sizes:
        part.setdefault(v, k - 1)
    return part


def multilevel(edges: DataFrame, k: int, balance: float = 1.05, max_levels: int = 12, rounds: int = 4) -> DataFrame:
    """Min-cut by levels: contract heavy edges, cut the small graph on the driver, refine on the way back."""
    spark = edges.sparkSession
    sizes = stored(vertices(edges).withColumn("size", F.lit(1).cast("long")), "sizes")
    n = sizes.count()
    levels: list[tuple[DataFrame, DataFrame, DataFrame]] = []
    own, limit, left = edges, max(2.0, 0.25 * n / k), n
    while left > max(200, 30 * k) and len(levels) < max_levels:
        small, coarse, up = _coarsen(own, sizes, limit)
        after = coarse.count()
        levels.append((own, sizes, up))
        own, sizes, stuck, left = small, coarse, after > 0.95 * left, after
        if stuck:
            break
    if left > COARSE_VERTICES or own.limit(COARSE_EDGES + 1).count() > COARSE_EDGES:
        labels = stored(sizes.select("v", F.pmod(F.xxhash64("v"), F.lit(k)).cast("int").alias("r"), "size"), "labels")  # too large for the driver: refinement alone
    else:
        weight = F.col("w") if "w" in own.columns else F.lit(1)
        table = {r.v: r.size for r in sizes.collect()}
        part = _grow_parts([tuple(r) for r in own.select("src", "dst", weight.alias("w")).collect()], table, k)
        labels = spark.createDataFrame([(v, part[v], s) for v, s in table.items()], "v long, r int, size long")
    labels = refine(own, labels, k, balance, rounds)
    for fine, fine_sizes, up in reversed(levels):
        down = up.join(labels.select(F.col("v").alias("up"), "r"), "up").join(fine_sizes, "v").select("v", "r", "size")
        labels = refine(fine, stored(down, "labels"), k, balance, rounds)
    return labels.select("v", "r")


def cut_edges(g: DataGraph) -> DataFrame:
    return g.cut


def partition_quality(g: DataGraph, k: int) -> DataFrame:
    """One row: edges, cut_edges, cut_fraction, largest part over the mean."""
    e = g.adj_rows.filter("u < v").agg(F.count("*").alias("edges"), F.coalesce(F.sum((F.col("ru") != F.col("rv")).cast("long")), F.lit(0)).alias("cut_edges"))
    p = g.parts.groupBy("r").count().agg(F.max("count").alias("largest"), F.sum("count").alias("all"))
    return e.crossJoin(p).select("edges", "cut_edges", (F.col("cut_edges") / F.col("edges")).alias("cut_fraction"), (F.col("largest") * k / F.col("all")).alias("balance"))  # one row each


def border_distance(g: DataGraph, limit: int) -> DataFrame:
    """(v, dist): hops to the nearest vertex outside v's partition, at most `limit`; reached in limit - 1 rounds."""
    dist = stored(g.adj_rows.filter("ru <> rv").select(F.col("u").alias("v"), F.lit(1).alias("dist")).distinct(), "border")
    inside = g.adj_rows.filter("ru = rv").select("u", "v")
    front = dist
    for d in range(2, limit):
        reached = inside.join(front.select(F.col("v").alias("u")), "u").select("v").distinct().join(dist, "v", "left_anti")
        front = stored(reached.select("v", F.lit(d).alias("dist")), "border")
        dist = dist.unionByName(front)
    return g.parts.join(dist, "v", "left").select("v", F.coalesce("dist", F.lit(limit)).alias("dist"))
