"""Similarity join on word shingles by T-occurrence search (DivideSkip), down to connected components.

1. Classes: documents with the same shingle set are one class, known by its smallest id.
2. Coverage: a document can only have a partner if three quarters of its shingles occur in another document.
   Blocks of documents send compact lists of 40-bit and longer shingle hashes to hash ranges; a shingle that
   occurs twice in a block is sent once, so a passage in a third of all documents costs one entry a block. The
   ranges send back how many shingles of each document have a second home. A false match only lets a document
   through to the exact stage.
3. Lists: over what is left, each document's inverted lists are ordered by length. With T the least overlap
   that its size allows, the T-1 longest lists are set aside; a partner must be in one of the short ones.
4. Stars: a few documents of each short list are hubs; all of the list are compared with the hubs. That is
   linear, and joins large groups of near copies without making their pairs.
5. Rest: lists whose documents are not yet in one component are merged for every document outside the list's
   main component, in chunks of bounded size; candidates are probed by binary search of the long lists' shingles
   in the candidate's sorted set. If a candidate lies in the main component, one link to any member is enough:
   the document meets that component block by block, each block with an inverted index of its own. No candidate
   is capped: what is left out is already known to be connected.

Defined results: a null or empty text, or one without words, has the empty set and stands alone; fewer words
than the shingle width are one shingle; equal sets are linked; repeated rows get equal results; an id stands
for one text; an empty table gives no rows; other columns are never read.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import small_side, stored, text_or_empty
from .exact_dedup import BITMAP_BITS, bit_set
from .graphs import components
from .shingles import shingle_sets

WIDTH, PERCENT = 5, 75
#: Shingles in a block before it is sent, documents in a block (a 16-bit number), documents in a list chunk.
BLOCK_SHINGLES, BLOCK_DOCS, CHUNK_DOCS = 500_000, 60_000, 2048
#: Sets of a component, or documents that ask, in a block.
BLOCK_SETS = 512
SHARED_HERE = 0xFFFF
#: Documents whose equal sets a task puts together before the shuffle.
COPIES_AT_ONCE = 20_000
TEXTS_AT_ONCE = 128


def least_overlap(n: Column) -> Column:
    """ceil(PERCENT/100 * n): what any partner of a set of n must share with it."""
    return F.floor((n * PERCENT + 99) / 100).cast("long")


def _texts(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list[int], list[np.ndarray]]]:
    for batch in batches:
        for i in range(0, batch.num_rows, TEXTS_AT_ONCE):
            part = batch.slice(i, TEXTS_AT_ONCE)
            yield part.column(0).to_pylist(), shingle_sets(part.column(1).to_pylist(), WIDTH)


def set_digests(docs: DataFrame) -> DataFrame:
    """(n, s1, s2, v, ids): set size, a 128-bit digest of the set, the smallest and all ids that have it in a block of rows.

    A large group of copies is thus one row a block, not one a document.
    """

    def flush(met: dict[tuple[int, bytes], list[int]]) -> pa.RecordBatch:
        digests = np.frombuffer(b"".join(d for _, d in met), np.int64).reshape(-1, 2)
        columns = [pa.array([n for n, _ in met], pa.int64()), pa.array(digests[:, 0]), pa.array(digests[:, 1]), pa.array([min((x for x in i if x is not None), default=None) for i in met.values()], pa.int64()), pa.array(list(met.values()), pa.list_(pa.int64()))]
        return pa.RecordBatch.from_arrays(columns, ["n", "s1", "s2", "v", "ids"])

    def run(batches):
        met: dict[tuple[int, bytes], list[int]] = {}
        held = 0
        for ids, sets in _texts(batches):
            for i, s in zip(ids, sets, strict=True):
                met.setdefault((len(s), hashlib.blake2b(s.tobytes(), digest_size=16).digest()), []).append(i)
            held += len(ids)
            if held >= COPIES_AT_ONCE:
                yield flush(met)
                met, held = {}, 0
        if met:
            yield flush(met)

    return docs.mapInArrow(run, "n long, s1 long, s2 long, v long, ids array<long>")


def chosen_sets(texts: DataFrame, reach: DataFrame, members: DataFrame) -> DataFrame:
    """(v, n, grams) of the smallest ids of the classes that have a document in reach, each once.

    A bitmap of fixed size is broadcast, so that only texts it lets through are shuffled where the ids are too many to
    be broadcast. Sets are shuffled only for ids that occur in several rows.
    """
    chosen = small_side(reach.join(members, "doc_id").select(F.col("v").alias("doc_id")).distinct(), "covered")
    slot = F.pmod(F.xxhash64("doc_id"), F.lit(1 << BITMAP_BITS))
    bitmaps = chosen.select(F.bitmap_bucket_number(slot).alias("bucket"), F.bitmap_bit_position(slot).alias("bit")).groupBy("bucket").agg(F.bitmap_construct_agg("bit").alias("bits"))
    # 2^BITMAP_BITS / 32768 rows of 4 KB, whatever the input
    marked = texts.join(F.broadcast(stored(bitmaps, "covered-bitmap")), F.bitmap_bucket_number(slot) == F.col("bucket")).filter(bit_set(F.col("bits"), F.bitmap_bit_position(slot))).select("doc_id", "text")
    again = stored(members.groupBy("doc_id").agg(F.count("*").alias("k")).filter("k > 1").join(chosen, "doc_id", "left_semi").select("doc_id"), "repeated-ids")
    if again.isEmpty():
        return set_arrays(marked.join(chosen, "doc_id", "left_semi"))
    found = marked.join(chosen, "doc_id", "left_semi")
    repeated = set_arrays(found.join(again, "doc_id", "left_semi")).dropDuplicates(["v"])
    return set_arrays(found.join(again, "doc_id", "left_anti")).unionByName(repeated)


def set_arrays(docs: DataFrame) -> DataFrame:
    """(v, n, grams): the sorted sets themselves."""

    def run(batches):
        for ids, sets in _texts(batches):
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array([s for s in sets], pa.list_(pa.int64()))], ["v", "n", "grams"])

    return docs.mapInArrow(run, "v long, n long, grams array<long>")


def _squeeze(values: np.ndarray, dtype: str) -> bytes:
    """Integers by byte planes, deflated: sorted steps and small numbers become short."""
    planes = values.astype(dtype).view(np.uint8).reshape(len(values), -1).T
    return zlib.compress(planes.tobytes(), 1)


def _expand(data: bytes, dtype: str) -> np.ndarray:
    raw = np.frombuffer(zlib.decompress(data), np.uint8)
    return np.ascontiguousarray(raw.reshape(np.dtype(dtype).itemsize, -1).T).view(dtype).ravel()


def covered(docs: DataFrame, n_docs: int) -> DataFrame:
    """(doc_id) of documents of which enough shingles may occur in another set; one of equal sets in a block."""
    bits = min(18, max(6, int(np.ceil(np.log2(max(1, n_docs) / 1024))) if n_docs > 1024 else 6))

    def flush(block: int, ids: list[int], sets: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        sizes = np.array([len(s) for s in sets], np.int64)
        tokens, owner = np.concatenate(sets).view(np.uint64), np.repeat(np.arange(len(sets)), sizes)
        order = np.argsort(tokens, kind="stable")
        tokens, owner = tokens[order], owner[order]
        first = np.concatenate(([True], tokens[1:] != tokens[:-1]))
        runs = np.diff(np.append(np.flatnonzero(first), len(tokens)))
        local = np.bincount(owner[np.repeat(runs > 1, runs)], minlength=len(sets))
        sent, home = tokens[first], np.where(runs > 1, SHARED_HERE, owner[first])
        place, rest = (sent >> np.uint64(64 - bits)).astype(np.int64), ((sent << np.uint64(bits)) >> np.uint64(32)).astype(np.uint32)
        cuts = np.flatnonzero(np.concatenate(([True], place[1:] != place[:-1], [True])))
        rows = [(block % (1 << bits), block, 1, np.array(ids, np.int64).tobytes(), np.stack([sizes, local]).astype(np.int64).tobytes())]
        for a, b in zip(cuts, cuts[1:], strict=False):
            steps = np.diff(rest[a:b].astype(np.int64), prepend=0)
            rows.append((int(place[a]), block, 0, _squeeze(steps, "<u4"), _squeeze(home[a:b], "<u2")))
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary()))], ["place", "block", "kind", "x", "y"])

    def send(batches):
        block, ids, sets, seen, total = TaskContext.get().partitionId() << 32, [], [], set(), 0
        for more_ids, more in _texts(batches):
            for i, s in zip(more_ids, more, strict=True):
                key = hashlib.blake2b(s.tobytes(), digest_size=16).digest()
                if not len(s) or key in seen:
                    continue
                seen.add(key)
                ids.append(i)
                sets.append(s)
                total += len(s)
                if total >= BLOCK_SHINGLES or len(ids) >= BLOCK_DOCS:
                    yield from flush(block, ids, sets)
                    block, ids, sets, seen, total = block + 1, [], [], set(), 0
        if ids:
            yield from flush(block, ids, sets)

    def meet(table: pa.Table) -> pa.Table:
        rows = list(zip(*(table.column(c).to_pylist() for c in ("block", "kind", "x", "y")), strict=True))
        lists = [(b, np.cumsum(_expand(x, "<u4").astype(np.int64)), _expand(y, "<u2")) for b, k, x, y in rows if k == 0]
        out = [r for r in rows if r[1] == 1]
        if lists:
            tokens = np.concatenate([t for _, t, _ in lists])
            _, where, counts = np.unique(tokens, return_inverse=True, return_counts=True)
            more, at = counts[where] > 1, 0
            for block, own, home in lists:
                hit = more[at : at + len(own)] & (home != SHARED_HERE)
                at += len(own)
                if hit.any():
                    doc, n = np.unique(home[hit], return_counts=True)
                    out.append((block, 0, doc.astype("<u2").tobytes(), n.astype("<u4").tobytes()))
        return pa.table({"block": pa.array([r[0] for r in out], pa.int64()), "kind": pa.array([r[1] for r in out], pa.int32()), "x": pa.array([r[2] for r in out], pa.binary()), "y": pa.array([r[3] for r in out], pa.binary())})

    def decide(table: pa.Table) -> pa.Table:
        rows = list(zip(*(table.column(c).to_pylist() for c in ("kind", "x", "y")), strict=True))
        ids, counts = next((np.frombuffer(x, np.int64), np.frombuffer(y, np.int64).reshape(2, -1)) for k, x, y in rows if k == 1)
        sizes, local = counts[0], counts[1].copy()
        for k, x, y in rows:
            if k == 0:
                local[np.frombuffer(x, "<u2")] += np.frombuffer(y, "<u4")
        return pa.table({"doc_id": pa.array(ids[100 * local >= PERCENT * sizes], pa.int64())})

    lists = docs.mapInArrow(send, "place int, block long, kind int, x binary, y binary")
    met = lists.groupBy("place").applyInArrow(meet, "block long, kind int, x binary, y binary")
    return met.groupBy("block").applyInArrow(decide, "doc_id long")


def can_link(na: Column, sa: Column, nb: Column, sb: Column) -> Column:
    """Whether two sizes and numbers of shingles that any other set has leave room for the wanted similarity."""
    return (F.least(na, nb) * 100 >= F.greatest(na, nb) * PERCENT) & (F.least(sa, sb) * (100 + PERCENT) >= (na + nb) * PERCENT)


def probe(pairs: DataFrame, sets: DataFrame, sizes: DataFrame) -> DataFrame:
    """Links (a, b) among candidate pairs (a, b): sizes (v, n, sh) first, then binary search of the smaller set in the larger."""
    left = sets.select(F.col("v").alias("a"), F.col("grams").alias("ga"))
    right = sets.select(F.col("v").alias("b"), F.col("grams").alias("gb"))

    def run(batches):
        for batch in batches:
            keep, (a, b) = [], (batch.column("ga"), batch.column("gb"))
            flat = [(x.values.to_numpy(zero_copy_only=False), x.offsets.to_numpy()) for x in (a, b)]
            for i in range(batch.num_rows):
                x, y = (v[o[i] : o[i + 1]] for v, o in flat)
                if len(x) > len(y):
                    x, y = y, x
                at = np.searchsorted(y, x)
                both = int((y[np.minimum(at, len(y) - 1)] == x).sum())
                keep.append(100 * both >= PERCENT * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    of = lambda k: sizes.select(F.col("v").alias(k), F.col("n").alias(f"n{k}"), F.col("sh").alias(f"s{k}"))
    sized = pairs.join(of("a"), "a").join(of("b"), "b").filter(can_link(F.col("na"), F.col("sa"), F.col("nb"), F.col("sb"))).select("a", "b")
    loaded = sized.join(left, "a").join(right, "b")
    return loaded.select("a", "b", "ga", "gb").mapInArrow(run, "a long, b long")


def short_lists(sets: DataFrame) -> DataFrame:
    """(v, n, sh, w, t, df): for each set, the lists that a partner must appear in one of (all but the T-1 longest).

    sh is the number of its shingles that another set has, w their mean list length.
    """
    postings = sets.select("v", "n", F.explode("grams").alias("t"))
    df = postings.groupBy("t").agg(F.count("*").alias("df")).filter("df > 1")
    ranked = postings.join(df, "t").groupBy("v", "n").agg(F.sort_array(F.collect_list(F.struct("df", "t"))).alias("lists"), F.sum("df").alias("w"))
    ranked = ranked.withColumn("sh", F.size("lists").cast("long")).withColumn("w", F.col("w") / F.col("n"))
    cut = ranked.withColumn("short", F.col("sh") - least_overlap(F.col("n")) + 1).filter("short > 0")
    return cut.select("v", "n", "sh", "w", F.explode(F.slice("lists", 1, F.col("short").cast("int"))).alias("l")).select("v", "n", "sh", "w", "l.t", "l.df")


def star_pairs(lists: DataFrame) -> DataFrame:
    """Pairs of each list's members with three hubs of the list: the one with most shared shingles and two by hash."""
    hubs = lists.groupBy("t").agg(
        F.max(F.struct("w", "v"))["v"].alias("h0"), F.min(F.struct(F.xxhash64("v"), "v"))["v"].alias("h1"), F.max(F.struct(F.xxhash64("v"), "v"))["v"].alias("h2")
    )
    wide = lists.join(hubs, "t").select("v", F.array_distinct(F.array("h0", "h1", "h2")).alias("hubs")).distinct()
    pairs = wide.select("v", F.explode("hubs").alias("h")).filter("v <> h")
    return pairs.select(F.least("v", "h").alias("a"), F.greatest("v", "h").alias("b")).distinct()


def linkable(met: DataFrame) -> DataFrame:
    """(q, chunks, chunk, near, mains) of documents q that look up a list chunk `held`: the members that q may link, and the main component if one of them is in it.

    What sizes and components rule out ends here, before the shuffle to q: members are then one number each.
    """
    n, sh = (lambda x: x["n"]), (lambda x: x["sh"])
    fits = F.filter("held", lambda x: (x["c"] != F.col("cq")) & can_link(F.col("nq"), F.col("sq"), n(x), sh(x)))
    # a pair outside the main component is looked up from both sides; one of them is enough
    near = F.transform(F.filter("fits", lambda x: (x["c"] != F.col("m")) & (x["v"] > F.col("q"))), lambda x: x["v"])
    mains = F.when(F.exists("fits", lambda x: x["c"] == F.col("m")), F.array("m")).otherwise(F.array().cast("array<long>"))
    chosen = met.withColumn("fits", fits).select("q", "chunks", "chunk", near.alias("near"), mains.alias("mains"))
    return chosen.filter((F.size("near") > 0) | (F.size("mains") > 0))


def rest_pairs(lists: DataFrame, labels: DataFrame) -> DataFrame:
    """(a, b, whole): what shares a short list and is not connected yet.

    Documents outside a list's main component look the list up, chunk by chunk; the heap merge of a document's
    short lists gives each candidate once. A candidate in the main component gives that component in place of
    its members (whole: a is the document, b the component).
    """
    known = lists.join(labels, "v", "left").select("t", "v", "n", "sh", "df", F.coalesce("c", "v").alias("c"))
    known = stored(known, "lists")
    main = known.groupBy("t", "c").agg(F.count("*").alias("k")).groupBy("t").agg(F.max(F.struct("k", "c"))["c"].alias("main"), F.count("*").alias("parts")).filter("parts > 1")
    open_ = known.join(main, "t").withColumn("chunks", F.pow(F.lit(2), F.ceil(F.log2(F.ceil(F.col("df") / CHUNK_DOCS)))).cast("int"))
    open_ = stored(open_.withColumn("chunk", F.pmod(F.xxhash64("v"), F.col("chunks")).cast("int")).drop("df", "parts"), "open-lists")
    held = open_.groupBy("t", "chunks", "chunk").agg(F.sort_array(F.collect_list(F.struct("v", "n", "sh", "c"))).alias("held"))
    asked = open_.filter("c <> main").select("t", F.col("v").alias("q"), F.col("n").alias("nq"), F.col("sh").alias("sq"), F.col("c").alias("cq"), F.col("main").alias("m"))
    looked = linkable(asked.join(held, "t")).groupBy("q", "chunks", "chunk").agg(F.collect_list("near").alias("found"), F.array_distinct(F.flatten(F.collect_list("mains"))).alias("mains"))

    def merge(batches):
        from heapq import merge as heap_merge

        for batch in batches:
            out: list[tuple[int, int, bool]] = []
            for q, found, mains in zip(*(batch.column(c).to_pylist() for c in ("q", "found", "mains")), strict=True):
                last = None
                for v in heap_merge(*found):
                    if v != last:
                        out.append((q, v, False))
                        last = v
                out += [(q, m, True) for m in sorted(mains)]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in out], pa.int64()), pa.array([r[1] for r in out], pa.int64()), pa.array([r[2] for r in out], pa.bool_())], ["a", "b", "whole"])

    return looked.select("q", "found", "mains").mapInArrow(merge, "a long, b long, whole boolean").distinct()


def component_links(asked: DataFrame, labels: DataFrame, sets: DataFrame) -> DataFrame:
    """Links (a, b) of documents a with any member of a component b, for asked (a, b)."""
    wanted = asked.select(F.col("b").alias("c")).distinct()
    # a component without links yet is its only member, and labels do not list it
    members = labels.join(wanted, "c", "left_semi").select("v", F.col("c").alias("m")).unionByName(wanted.select(F.col("c").alias("v"), F.col("c").alias("m"))).distinct()
    blocks = lambda df, name: df.groupBy("m").agg(F.ceil(F.count("*") / BLOCK_SETS).cast("int").alias(name))
    questions = asked.select(F.col("a").alias("q"), F.col("b").alias("m"))
    plan = stored(blocks(members, "vb").join(blocks(questions, "qb"), "m"), "component-blocks")
    each = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    left = members.join(plan, "m").join(sets.select("v", "grams"), "v").select("m", F.pmod(F.xxhash64("v"), F.col("vb")).cast("int").alias("vi"), each("qb").alias("qi"), "v", "grams")
    again = plan.select(F.col("m").alias("m"), F.col("vb").alias("vb"), F.col("qb").alias("qb"))
    right = questions.join(again, "m").join(sets.select(F.col("v").alias("q"), F.col("grams").alias("g")), "q").select("m", each("vb").alias("vi"), F.pmod(F.xxhash64("q"), F.col("qb")).cast("int").alias("qi"), "q", "g")

    def meet(held: pa.Table, asks: pa.Table) -> pa.Table:
        a, b = [], []
        if held.num_rows and asks.num_rows:
            ids = held.column("v").to_numpy()
            grams = [np.asarray(x.values) for x in held.column("grams").combine_chunks()]
            sizes = np.array([len(x) for x in grams])
            tokens, owner = np.concatenate(grams), np.repeat(np.arange(len(ids)), sizes)
            order = np.argsort(tokens, kind="stable")
            tokens, owner = tokens[order], owner[order]
            for q, g in zip(asks.column("q").to_pylist(), asks.column("g").combine_chunks(), strict=True):
                own = np.asarray(g.values)
                low, high = np.searchsorted(tokens, own, "left"), np.searchsorted(tokens, own, "right")
                hits = np.concatenate([owner[i:j] for i, j in zip(low, high, strict=True)])
                both = np.bincount(hits, minlength=len(ids))
                good = np.flatnonzero(100 * both >= PERCENT * (sizes + len(own) - both))
                if len(good):
                    a.append(q)
                    b.append(int(ids[good[0]]))
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return left.groupBy("m", "vi", "qi").cogroup(right.groupBy("m", "vi", "qi")).applyInArrow(meet, "a long, b long")


def near_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row."""
    texts = text_or_empty(docs, id_col, text_col)
    digests = stored(set_digests(texts), "set-digests")
    full, key = digests.filter("n > 0"), ["n", "s1", "s2"]
    classes = full.groupBy(*key).agg(F.min("v").alias("least"), F.count("*").alias("blocks")).filter("blocks > 1").drop("blocks")
    members = stored(full.join(classes, key, "left").select(F.explode("ids").alias("doc_id"), "n", F.coalesce("least", "v").alias("v")), "set-classes")
    reach = covered(texts, digests.agg(F.sum(F.size("ids"))).first()[0] or 0)
    sets = stored(chosen_sets(texts, reach, members), "sets")
    lists = stored(short_lists(sets), "short-lists")
    sizes = stored(lists.select("v", "n", "sh").distinct(), "set-sizes")
    links = stored(probe(star_pairs(lists), sets, sizes), "star-links")
    labels = components(links)
    rest = stored(rest_pairs(lists, labels), "rest-pairs")
    more = probe(rest.filter(~F.col("whole")).select("a", "b"), sets, sizes).unionByName(component_links(rest.filter("whole").select("a", "b"), labels, sets))
    more = more.join(labels.withColumnRenamed("v", "a").withColumnRenamed("c", "ca"), "a", "left").join(labels.withColumnRenamed("v", "b").withColumnRenamed("c", "cb"), "b", "left")
    above = stored(more.select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b")).filter("a <> b").distinct(), "rest-links")
    top = components(above).select(F.col("v").alias("c"), F.col("c").alias("top"))
    merged = labels.join(top, "c", "left").select("v", F.coalesce("top", "c").alias("component_id"))
    merged = merged.unionByName(top.join(labels, top["c"] == labels["v"], "left_anti").select(F.col("c").alias("v"), F.col("top").alias("component_id")))
    found = members.join(merged, "v", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "v").alias("component_id"))
    empty = digests.filter("n = 0").select(F.explode("ids").alias("doc_id"), "n").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    return found.unionByName(empty)


def drop_near(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The input's rows without those whose component has a smaller id; all columns stay."""
    gone = near_components(docs, id_col, text_col).filter("doc_id <> component_id").select(F.col("doc_id").alias("__gone")).distinct()
    return docs.join(small_side(gone, "near-gone"), docs[id_col].cast("long") == F.col("__gone"), "left_anti")
