"""Language-model scores: an add-one unigram base, and a causal self-attention model trained in numpy.

Words are counted over all training documents. Counts of the most frequent words (HOT_WORDS, a fixed bound) go
to every task; a document's other words meet their counts in a join, so the vocabulary may grow without bound
and the bound changes no result.

The attention model reads subword ids of a public tokenizer. It predicts the class of the next id by one masked
attention head with learned offsets; within a class, ids follow their counts over the whole training corpus after
the group of the id before in the same word, or at a word's beginning (both summed from the word counts). A text is cut into windows of WINDOW ids that overlap by half, each id is scored
once, in the half with context, and all windows of a batch go through the same masked products together. A text's
score is the sum of these log probabilities and nothing else.

The model learns from all training texts, cut into blocks of WINDOW ids, stored once as bytes. Classes come from sums
of neighbours over all blocks, added up where the blocks are read. Blocks are dealt to shards of bounded size, which
take gradient steps over all their blocks from the common weights, and the weights are averaged, for ROUNDS rounds.
Each round has its own share of the shards, or all of them where they are fewer than the rounds; the files of its
shuffle go when it ends.

Defined results: a null or empty text is the end token alone; without training documents N and V are 0 and the
base term is log10 1 = 0 for each token; repeated rows count and are scored each; an empty table gives no rows;
other columns are never read.
"""

from __future__ import annotations

import copy
import re
import zlib
from array import array
from collections import Counter
from collections.abc import Callable, Iterator, Mapping
from functools import lru_cache
from itertools import chain
from math import log10

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cutloom.functions.durable import shuffles_freed

from .common import fold, largest, stored, text_or_empty
from .packing import byte_bpe
from .shingles import words

HOT_WORDS = 200_000
END_WORD = b" end"  # no word holds a space
LN10 = float(np.log(10))
FLUSH_WORDS, MEMO_WORDS = 400_000, 150_000
WINDOW, HALF, WIDTH, CLASSES = 32, 16, 24, 64
#: Windows that go through the products together: their intermediates fit a core's cache.
BATCH_WINDOWS = 128
#: Ids with an input vector of their own; others share hashed ones.
OWN_IDS, SHARED_IDS = 4096, 256
#: Training blocks that make a shard.
SHARD_BLOCKS = 40_000
#: Rounds of averaging, blocks in a gradient step, and sums that one task adds up.
ROUNDS, STEP_BLOCKS, FAN = 4, 96, 32
#: Exponents below this are taken as they are; a row's sum of such powers is a finite float.
HIGH = 60.0
#: Ids that are a group of their own as the id before; others are grouped by class. Weight of the class's own counts.
OWN_GROUPS, BACKOFF = 128, 2.0


def word_counts(docs: DataFrame) -> DataFrame:
    """(word binary, c) over (text); one end token a text. Counted in each task before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def flush():
            return pa.RecordBatch.from_arrays([pa.array(list(seen), pa.binary()), pa.array(list(seen.values()), pa.int64())], ["word", "n"])

        for batch in batches:
            for text in batch.column(0).to_pylist():
                seen.update(words(text))
                seen[END_WORD] += 1
                if len(seen) > FLUSH_WORDS:
                    yield flush()
                    seen.clear()
        if seen:
            yield flush()

    return docs.select("text").mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("c"))


#: White space inside words, which the encoder's pattern would join with the space between two words.
_ODD_SPACE = re.compile(r"[^\S ]")


class Subwords:
    """Ids of words with a space before each; the end token has the id after the last.

    Words go through the encoder as one line, since no piece of its pattern holds more than the space before a word.
    """

    def __init__(self, path: str):
        self.coder = encoder(path)
        self.end, self.starts = self.coder.n_vocab, starts(path)

    def _line(self, ws: list[bytes]) -> np.ndarray:
        line = b" ".join([b"", *ws]).decode()
        if not line.isascii() and _ODD_SPACE.search(line):
            return np.array(list(chain.from_iterable(self.coder.encode_word(w.decode()) for w in ws)), np.int32)
        return self.coder.encode(line, special=False).view(np.int32)

    def text(self, ws: list[bytes]) -> np.ndarray:
        """Ids of words in a row, of which the last may be the end token."""
        if ws and ws[-1] == END_WORD:
            return np.append(self._line(ws[:-1]), np.int32(self.end))
        return self._line(ws)

    def each(self, ws: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of words one after another, how many each has); the end token may stand anywhere."""
        ends = np.fromiter((w == END_WORD for w in ws), bool, len(ws))
        ids = self._line([w for w in ws if w != END_WORD])
        sizes = np.ones(len(ws), np.int64)
        sizes[~ends] = np.diff(np.flatnonzero(self.starts.take(ids)), append=len(ids))  # no word holds a space
        before = np.cumsum(np.where(ends, 0, sizes))
        return np.insert(ids, before[ends], self.end), sizes


class Lexicon(dict):
    """Numbers of words: the frequent ones come first and last, others are numbered when met and forgotten at a bound."""

    def __init__(self, path: str, shares: Mapping[bytes, float]):
        """shares: the base term of each frequent word."""
        super().__init__()
        self.subwords, self.frequent, self.n_frequent, self.fresh = Subwords(path), list(shares), len(shares), []
        self.shares = np.fromiter(shares.values(), np.float64, len(shares))
        self.flat, self.ends = array("i"), array("q", [0])
        self.numbers(self.frequent)
        self.kept = len(self.flat)

    def __missing__(self, word: bytes) -> int:
        self.fresh.append(word)
        number = self[word] = len(self)
        return number

    def trim(self) -> None:
        if len(self) > self.n_frequent + MEMO_WORDS:
            self.clear()
            self.update(zip(self.frequent, range(self.n_frequent), strict=True))
            del self.flat[self.kept :], self.ends[self.n_frequent + 1 :]

    def numbers(self, ws: list[bytes]) -> np.ndarray:
        out = np.fromiter(map(self.__getitem__, ws), np.int64, len(ws))
        if self.fresh:
            ids, sizes = self.subwords.each(self.fresh)
            self.ends.frombytes((np.cumsum(sizes) + len(self.flat)).tobytes())
            self.flat.frombytes(ids.tobytes())
            self.fresh.clear()
        return out

    def ids(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all words one after another, how many each has)."""
        ends = np.frombuffer(self.ends, np.int64)
        first = ends.take(numbers)
        sizes = ends.take(numbers + 1) - first
        first -= np.cumsum(sizes) - sizes
        return np.frombuffer(self.flat, np.int32).take(np.repeat(first, sizes) + np.arange(int(sizes.sum()))), sizes


def tokens(texts: list[str]) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """(words of all texts with an end token after each text, where each text begins, where it ends)."""
    ws, ends = [], []
    for text in texts:
        ws += words(text)
        ws.append(END_WORD)
        ends.append(len(ws))
    return ws, np.array([0, *ends[:-1]]), np.array(ends)


@lru_cache(maxsize=2)
def encoder(path: str):
    return byte_bpe(path)


@lru_cache(maxsize=2)
def starts(path: str) -> np.ndarray:
    return encoder(path).starts()


def spelled(counts: DataFrame, path: str) -> DataFrame:
    """(ids binary, c): every word of the counts by its ids."""

    def run(batches):
        subwords = Subwords(path)
        for batch in batches:
            ids, sizes = subwords.each(batch.column(0).to_pylist())
            ends = pa.py_buffer(np.concatenate([[0], 4 * np.cumsum(sizes)]).astype("<i4"))
            yield pa.RecordBatch.from_arrays([pa.Array.from_buffers(pa.binary(), len(sizes), [None, ends, pa.py_buffer(ids.astype("<i4"))]), batch.column(1)], ["ids", "c"])

    return counts.select("word", "c").mapInArrow(run, "ids binary, c long")


def _flat(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(all ids, count of the word of each, whether it is the word's first)."""
    ids = batch.column(0).to_pylist()
    sizes = np.array([len(x) for x in ids]) // 4
    whole, n = np.frombuffer(b"".join(ids), "<i4").astype(np.int64), np.repeat(batch.column(1).to_numpy(), sizes)
    first = np.zeros(len(whole), bool)
    first[np.cumsum(sizes) - sizes] = True
    return whole, n, first


def id_counts(words_: DataFrame, n_ids: int) -> np.ndarray:
    """Count of each subword id in the training corpus, from spelled words; as many rows as the vocabulary has."""

    def run(batches):
        total = np.zeros(n_ids, np.int64)
        for batch in batches:
            whole, n, _ = _flat(batch)
            np.add.at(total, whole, n)
        ids = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(total[ids])], ["id", "n"])

    out = np.zeros(n_ids)
    for r in words_.mapInArrow(run, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).collect():
        out[r.id] = r.n
    return out


def follow_counts(words_: DataFrame, group: np.ndarray, n_groups: int) -> np.ndarray:
    """Count of each id (column) after each group within words, and at their beginning (last row), from spelled words.

    The table has a fixed size; each of its rows is summed by one task and sent as bytes.
    """
    n_ids = len(group)

    def run(batches):
        for batch in batches:
            whole, n, first = _flat(batch)
            before = np.where(first, n_groups, np.concatenate([[0], group[whole[:-1]]]) if len(whole) else 0)
            cells, at = np.unique(before * n_ids + whole, return_inverse=True)
            yield pa.RecordBatch.from_arrays([pa.array(cells // n_ids), pa.array(cells % n_ids), pa.array(np.bincount(at, n, len(cells)).astype(np.int64))], ["g", "id", "n"])

    def squeeze(table: pa.Table) -> pa.Table:
        ids, n = table.column("id").to_numpy().astype("<i4"), table.column("n").to_numpy().astype("<f4")
        return pa.table({"g": table.column("g")[:1], "ids": pa.array([ids.tobytes()], pa.binary()), "n": pa.array([n.tobytes()], pa.binary())})

    out = np.zeros((n_groups + 1, n_ids), np.float32)
    cells = words_.mapInArrow(run, "g long, id long, n long").groupBy("g", "id").agg(F.sum("n").alias("n"))
    for r in cells.groupBy("g").applyInArrow(squeeze, "g long, ids binary, n binary").collect():
        out[r.g, np.frombuffer(r.ids, "<i4")] = np.frombuffer(r.n, "<f4")
    return out


class AttentionModel:
    """One causal head over WINDOW ids, a class softmax, and counts within classes."""

    def __init__(self, counts: np.ndarray, starts: np.ndarray | None = None, seed: int = 5):
        """counts: of every id, the end token last; starts: which ids begin a word (all, if not given)."""
        n, rng = len(counts), np.random.default_rng(seed)
        self.n_ids, self.counts, self.memo = n, counts.astype(float), None
        self.starts = np.ones(n, bool) if starts is None else starts
        self.slot = np.empty(n, dtype=np.int64)
        order = np.argsort(-counts, kind="stable")
        self.slot[order[:OWN_IDS]] = np.arange(min(OWN_IDS, n))
        self.slot[order[OWN_IDS:]] = OWN_IDS + order[OWN_IDS:] % SHARED_IDS
        self.begin, self.pad = OWN_IDS + SHARED_IDS, OWN_IDS + SHARED_IDS + 1
        d = WIDTH
        self.p = {
            "e": 0.3 * rng.standard_normal((self.pad + 1, d)), "q": rng.standard_normal((d, d)) / d**0.5, "k": rng.standard_normal((d, d)) / d**0.5, "v": rng.standard_normal((d, d)) / d**0.5,
            "r": np.eye(d), "o": rng.standard_normal((d, CLASSES)) / d**0.5, "b": np.zeros(CLASSES), "f": np.zeros(WINDOW),
        }
        self._set_kind(np.arange(n) % CLASSES)

    def _set_kind(self, kind: np.ndarray) -> None:
        self.kind = kind
        self.group = np.where(self.slot < OWN_GROUPS, self.slot, OWN_GROUPS + kind)
        self.n_groups = OWN_GROUPS + CLASSES
        mass = np.bincount(kind, self.counts + 0.5, CLASSES) + 0.5
        self.p["b"] = np.log(mass / mass.sum())
        self.set_follow(np.zeros((self.n_groups + 1, 0), np.float32))

    def set_follow(self, follow: np.ndarray) -> None:
        """Takes follow_counts; only the cells that are not zero are kept and shipped."""
        g, i = np.nonzero(follow)
        self.cells, self.table = (g.astype(np.int32), i.astype(np.int32), follow[g, i]), None

    def __getstate__(self) -> dict:
        return self.__dict__ | {"table": None, "memo": None}  # made again where they are used, once a worker

    def lexicon(self, path: str, shares: Mapping[bytes, float]) -> Lexicon:
        if self.memo is None:
            self.memo = Lexicon(path, shares)
        return self.memo

    @property
    def within(self) -> np.ndarray:
        """log P(id | its class, group before); BACKOFF counts are spread as in the whole class."""
        if self.table is None:
            mass = np.bincount(self.kind, self.counts + 0.5, CLASSES)
            share = (self.counts + 0.5) / mass[self.kind]
            self.table = np.empty((self.n_groups + 1, self.n_ids), np.float32)
            g, i, n = self.cells
            cuts = np.searchsorted(g, np.arange(self.n_groups + 2))
            for row in range(self.n_groups + 1):
                own = np.zeros(self.n_ids)
                own[i[cuts[row] : cuts[row + 1]]] = n[cuts[row] : cuts[row + 1]]
                self.table[row] = np.log((own + BACKOFF * share) / (np.bincount(self.kind, own, CLASSES) + BACKOFF)[self.kind])
        return self.table

    def neighbours(self, blocks: np.ndarray) -> np.ndarray:
        """Sums of projected neighbours of each input slot over blocks; those of shards may be added up.

        Equal pairs of neighbours are counted first. Projections are multiples of 2^-20, so that sums are exact in any order.
        """
        rng, n = np.random.default_rng(3), self.pad + 1
        left, right = (np.rint(rng.standard_normal((n, 24)) * 2**20) / 2**20 for _ in range(2))
        sums = np.zeros((n, 48))
        slots = np.where(blocks >= 0, self.slot.astype(np.int32).take(np.maximum(blocks, 0)), np.int32(self.pad))
        slots[:, 0] = np.where(blocks[:, 0] == BEGIN, self.begin, slots[:, 0])
        pairs = (slots[:, :-1] * n + slots[:, 1:])[slots[:, 1:] != self.pad]
        pairs.sort()
        first = np.flatnonzero(np.diff(pairs, prepend=-1))
        times, pairs = np.diff(first, append=len(pairs))[:, None], pairs[first]
        before, after = pairs // n, pairs % n
        order = np.argsort(after.astype(np.uint16), kind="stable")
        for own, rows, part in ((after[order], left[before[order]] * times[order], sums[:, :24]), (before, right[after] * times, sums[:, 24:])):
            starts = np.flatnonzero(np.diff(own, prepend=-1))
            if len(starts):
                part[own[starts]] = np.add.reduceat(rows, starts)
        return sums

    def set_classes(self, sums: np.ndarray, rounds: int = 12) -> None:
        """k-means on the neighbours' directions, so that a class holds ids used alike; class weights start at their counts."""
        x = sums / np.maximum(1e-9, np.linalg.norm(sums, axis=1, keepdims=True))
        weight = np.bincount(self.slot, self.counts, self.pad + 1)
        centre = x[np.argsort(-weight, kind="stable")[:CLASSES]]
        for _ in range(rounds):
            own = (x @ centre.T).argmax(axis=1)
            for c in range(CLASSES):
                if weight[own == c].sum() > 0:
                    centre[c] = (x[own == c] * weight[own == c, None]).sum(axis=0)
            centre /= np.maximum(1e-9, np.linalg.norm(centre, axis=1, keepdims=True))
        self._set_kind(own[self.slot])

    def train(self, blocks: np.ndarray, rate: float, seed: int, least_steps: int = 8) -> AttentionModel:
        """One pass of gradient steps over blocks (rows of BEGIN or the id before, then WINDOW ids, NONE as filling)."""
        before, aim = blocks[:, :-1], blocks[:, 1:]
        rows = np.where(before == BEGIN, self.begin, np.where(before >= 0, self.slot.take(np.maximum(before, 0)), self.pad)).astype(np.uint16)
        goals = np.where(aim >= 0, self.kind.take(np.maximum(aim, 0)), -1).astype(np.int32)
        rng = np.random.default_rng(seed)
        picks = [rng.permutation(len(rows))]
        while sum(map(len, picks)) < least_steps * STEP_BLOCKS:
            picks.append(rng.permutation(len(rows)))
        picks = np.concatenate(picks)
        steps, size, d = len(picks) // STEP_BLOCKS, STEP_BLOCKS * WINDOW, WIDTH
        # q, k, v and r stand side by side, b below o, so that each takes one product
        p = {n: x.astype(np.float32) for n, x in self.p.items()}
        own = {"e": p["e"], "qkvr": np.hstack([p[n] for n in "qkvr"]), "ob": np.vstack([p["o"], p["b"]]), "f": p["f"]}
        m, v = ({n: np.zeros_like(x) for n, x in own.items()} for _ in range(2))
        e, ob, f, g_e = own["e"], own["ob"], own["f"], np.zeros_like(own["e"])
        scale = np.ones(4 * d, np.float32)
        scale[:d] = d**-0.5
        offset = np.arange(WINDOW)[:, None] - np.arange(WINDOW)[None, :]
        far, shut = np.abs(offset), np.where(offset >= 0, 0, -1e9).astype(np.float32)
        # the last column of hidden stands for b, that of values sums the weights, and that of pull takes their mean off
        hidden, values, pull = np.ones((size, d + 1), np.float32), *np.ones((2, STEP_BLOCKS, WINDOW, d + 1), np.float32)
        back, ones, cells = np.empty((STEP_BLOCKS, WINDOW, 4 * d), np.float32), np.ones(max(CLASSES, STEP_BLOCKS), np.float32), np.arange(size) * CLASSES
        for step in range(1, steps + 1):
            pick = picks[(step - 1) * STEP_BLOCKS : step * STEP_BLOCKS]
            ids, goal = rows.take(pick, axis=0).ravel(), goals.take(pick, axis=0).ravel()
            order = np.argsort(ids, kind="stable")
            sorted_ids = ids.take(order)
            first = np.flatnonzero(np.diff(sorted_ids, prepend=sorted_ids[:1] + np.uint16(1)))
            used, x, mix = sorted_ids.take(first), e.take(ids, axis=0), own["qkvr"] * scale
            row_of = np.empty(size, np.int64)
            row_of[order] = np.repeat(np.arange(len(first)), np.diff(first, append=size))
            made = (e.take(used, axis=0) @ mix).take(row_of, axis=0).reshape(STEP_BLOCKS, WINDOW, 4 * d)
            q, k = made[:, :, :d], made[:, :, d : 2 * d]
            values[:, :, :d] = made[:, :, 2 * d : 3 * d]
            a = q @ k.transpose(0, 2, 1)
            a += f.take(far) + shut
            if not a.max() < HIGH:
                a -= a.max(axis=2, keepdims=True)
            np.exp(a, out=a)
            met = a @ values
            total = 1 / met[:, :, d:]
            a *= total
            met = met[:, :, :d] * total
            np.add(met.reshape(size, d), made.reshape(size, 4 * d)[:, 3 * d :], out=hidden[:, :d])
            z = hidden @ ob
            if not z.max() < HIGH:
                z -= z.max(axis=1, keepdims=True)
            np.exp(z, out=z)
            real = np.flatnonzero(goal >= 0)
            share = np.zeros(size, np.float32)
            share[real] = 1 / len(real)
            z *= (share / (z @ ones[:CLASSES]))[:, None]
            z.ravel()[cells.take(real) + goal.take(real)] -= np.float32(1 / len(real))
            g = {"ob": hidden.T @ z}
            dh = (z @ ob[:d].T).reshape(STEP_BLOCKS, WINDOW, d)
            pull[:, :, :d] = dh
            pull[:, :, d] = -np.einsum("nij,nij->ni", dh, met)
            ds = pull @ values.transpose(0, 2, 1)
            ds *= a
            np.matmul(ds, k, out=back[:, :, :d])
            np.matmul(ds.transpose(0, 2, 1), q, out=back[:, :, d : 2 * d])
            np.matmul(a.transpose(0, 2, 1), dh, out=back[:, :, 2 * d : 3 * d])
            back[:, :, 3 * d :] = dh
            flat = back.reshape(size, 4 * d)
            g["f"] = np.bincount(far.ravel(), ones[:STEP_BLOCKS] @ ds.reshape(STEP_BLOCKS, -1), WINDOW).astype(np.float32)
            g["qkvr"] = x.T @ flat * scale
            g["e"] = g_e
            g_e.fill(0)
            g_e[used] = np.add.reduceat((flat @ mix.T).take(order, axis=0), first)
            now = np.float32(rate * min(1.0, 2 * (1 - step / (steps + 1))) / (1 - 0.9**step))
            root = np.float32((1 - 0.99**step) ** -0.5)
            for n, x in own.items():
                m[n] += np.float32(0.1) * (g[n] - m[n])
                change = g[n] * g[n]
                change -= v[n]
                change *= np.float32(0.01)
                v[n] += change
                np.sqrt(v[n], out=change)
                change *= root
                change += np.float32(1e-8)
                np.divide(m[n], change, out=change)
                change *= now
                x -= change
        self.p |= {n: x.astype(np.float64) for n, x in (("e", e), *zip("qkvr", np.split(own["qkvr"], 4, axis=1), strict=True), ("o", ob[:d]), ("b", ob[d]), ("f", f))}
        return self

    def weights(self) -> np.ndarray:
        return np.concatenate([x.ravel() for x in self.p.values()])

    def load(self, flat: np.ndarray) -> None:
        cuts = np.cumsum([x.size for x in self.p.values()])[:-1]
        self.p = {n: x.reshape(self.p[n].shape) for n, x in zip(self.p, np.split(flat, cuts), strict=True)}

    def freeze(self) -> AttentionModel:
        """Tables for scoring. An extra key column shuts padding out, an extra value column sums the weights and then stands for b."""
        p, e = self.p, self.p["e"]
        col = lambda value: np.full((len(e), 1), value)
        for name in ("slot", "kind", "group"):
            setattr(self, name, getattr(self, name).astype(np.int32))
        keys, values = np.hstack([e @ p["k"], col(0.0)]), np.hstack([e @ p["v"], col(1.0)])
        keys[self.pad, -1] = -1e4
        self.t = {n: np.ascontiguousarray(x, dtype=np.float32) for n, x in (("q", np.hstack([e @ p["q"] / WIDTH**0.5, col(1.0)])), ("k", keys), ("v", values), ("r", np.hstack([e @ p["r"], col(0.0)])), ("o", np.vstack([p["o"], p["b"]])))}
        offset = np.arange(HALF, WINDOW)[:, None] - np.arange(WINDOW)[None, :]
        self.t["f"] = np.where(offset >= 0, p["f"][np.abs(offset)], -1e4).astype(np.float32)
        return self

    def score(self, whole: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Natural log probability of each id of texts that stand one after another, sizes ids each."""
        held = -(-sizes // HALF) * HALF
        ends = np.cumsum(held + HALF)
        flat = np.full(int(ends[-1]), self.pad, dtype=np.int32)
        goal = np.zeros(int(ends[-1]), dtype=np.int32)
        before = np.empty(len(whole), dtype=np.int32)
        before[0], before[1:] = 0, self.group.take(whole[:-1])
        before[self.starts.take(whole)] = self.n_groups
        inside = self.within.ravel().take(before * self.n_ids + whole)
        slots, kinds, at = self.slot.take(whole), self.kind.take(whole), 0
        for end, room, size in zip(ends.tolist(), held.tolist(), sizes.tolist(), strict=True):
            first = end - room
            flat[first] = self.begin
            flat[first + 1 : first + size] = slots[at : at + size - 1]
            goal[first : first + size] = kinds[at : at + size]
            at += size
        # windows begin at every half; those that begin in a text's last half only score the padding of the next
        out = np.zeros(len(flat), dtype=np.float32)
        t, ones, span = self.t, np.ones(CLASSES, dtype=np.float32), BATCH_WINDOWS * HALF
        cells = np.arange(span) * CLASSES
        for i in range(0, len(flat) - HALF, span):
            ids = flat[i : i + span + HALF]
            n = len(ids) // HALF - 1
            late = ids[HALF:]
            view = lambda x, n=n: np.lib.stride_tricks.as_strided(x, (n, WINDOW, x.shape[1]), (HALF * x.strides[0], *x.strides))
            keys, values = t["k"].take(ids, axis=0), t["v"].take(ids, axis=0)
            s = t["q"].take(late, axis=0).reshape(n, HALF, -1) @ view(keys).transpose(0, 2, 1)
            s += t["f"]
            np.exp(s, out=s)
            mix = (s @ view(values)).reshape(n * HALF, -1)
            mix *= 1 / np.maximum(mix[:, -1:], 1e-30)
            mix += t["r"].take(late, axis=0)
            z = mix @ t["o"]
            got = z.ravel().take(cells[: len(z)] + goal[i + HALF : i + len(ids)])
            np.exp(z, out=z)
            got -= np.log(z @ ones)
            out[i + HALF : i + len(ids)] = got
        return np.concatenate([out[end - room : end - room + size] for end, room, size in zip(ends.tolist(), held.tolist(), sizes.tolist(), strict=True)]).astype(np.float64) + inside


#: Marks in training blocks: the beginning of a text, and filling.
BEGIN, NONE = -1, -2


def blocks_of(training: DataFrame, path: str, rate: float = 1.0, packed: bool = False) -> DataFrame:
    """(place long, ids array<int>): all texts in blocks one after another, as the id before and WINDOW ids; at a rate below 1 those at hashed places.

    packed: ids are bytes, unsigned numbers of the ids above NONE, of two bytes where the vocabulary allows.
    """
    limit, kind = int(rate * (1 << 32)), "binary" if packed else "array<int>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon = Lexicon(path, {})
        size = 2 if lexicon.subwords.end - NONE < 1 << 16 else 4
        for batch in batches:
            for i in range(0, batch.num_rows, 128):
                part = batch.slice(i, 128)
                lexicon.trim()
                ws, begins, _ = tokens(part.column(1).to_pylist())
                ids, sizes = lexicon.ids(lexicon.numbers(ws))
                sizes = np.add.reduceat(sizes, begins)
                n = -(-sizes // WINDOW)
                first = np.cumsum(n) - n
                own = np.full((int(n.sum()), WINDOW), NONE, np.int32)
                own.ravel()[np.arange(len(ids)) + np.repeat(first * WINDOW - np.cumsum(sizes) + sizes, sizes)] = ids
                before = np.concatenate([[BEGIN], own[:-1, -1]]).astype(np.int32)
                before[first] = BEGIN
                flat = np.hstack([before[:, None], own])
                texts = np.array([zlib.crc32(str(doc_id).encode()) << 32 | 1 for doc_id in part.column(0).to_pylist()], np.uint64)
                mixed = ((np.arange(len(own)) - np.repeat(first, n)).astype(np.uint64) + np.repeat(texts, n)) * np.uint64(0x9E3779B97F4A7C15)
                mixed = (mixed ^ (mixed >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
                keep = (mixed >> np.uint64(32)) < limit
                flat, places = flat[keep], (mixed >> np.uint64(1)).astype(np.int64)[keep]
                ends = np.arange(len(flat) + 1, dtype=np.int32) * (WINDOW + 1)
                if packed:
                    ids = pa.Array.from_buffers(pa.binary(), len(flat), [None, pa.py_buffer(ends * np.int32(size)), pa.py_buffer((flat - NONE).astype(f"<u{size}"))])
                else:
                    ids = pa.ListArray.from_arrays(pa.array(ends), pa.array(flat.ravel()))
                yield pa.RecordBatch.from_arrays([pa.array(places), ids], ["place", "ids"])

    return training.select("doc_id", "text").mapInArrow(run, f"place long, ids {kind}")


def _rows(ids: pa.Array | pa.ChunkedArray) -> np.ndarray:
    """Blocks, packed or not, as a matrix."""
    if not pa.types.is_binary(ids.type):
        return np.array(ids.to_pylist(), np.int32).reshape(-1, WINDOW + 1)
    flat = b"".join(ids.to_pylist())
    return np.frombuffer(flat, f"<u{len(flat) // (WINDOW + 1) // max(1, len(ids))}").reshape(-1, WINDOW + 1).astype(np.int32) + NONE


def _matrix(table: pa.Table) -> np.ndarray:
    """Blocks of a shard in the order of their places, so that a repeated task takes the same steps."""
    rows, places = _rows(table.column("ids")), table.column("place").to_numpy()
    order = np.argsort(places, kind="stable")
    if (np.diff(places[order]) == 0).any():
        order = np.lexsort((*rows.T[::-1], places))
    return rows[order].astype(np.int64)


def shard_of(shards: int) -> Column:
    return F.pmod(F.xxhash64("place"), F.lit(shards))


def summed(blocks: DataFrame, make: Callable[[np.ndarray, int], np.ndarray], shards: int) -> tuple[np.ndarray, int]:
    """Sum over shards of make(blocks, shard) times the shard's blocks, and the number of blocks.

    Shards are added up FAN at a time, so neither a task nor the driver holds more than FAN of them. Without shards (0),
    for sums to which each block adds its own part: nothing is dealt, a task adds up make of the blocks it reads.
    """

    def one(key: tuple, table: pa.Table) -> pa.Table:
        got = make(_matrix(table), int(key[0].as_py())) * table.num_rows
        return pa.table({"shard": pa.array([key[0].as_py()], pa.int64()), "n": pa.array([table.num_rows], pa.int64()), "x": pa.array([got.astype("<f8").tobytes()], pa.binary())})

    def add(key: tuple, table: pa.Table) -> pa.Table:
        order = np.argsort(table.column("shard").to_numpy())
        x = sum(np.frombuffer(table.column("x")[int(i)].as_py(), "<f8") for i in order)
        return pa.table({"shard": pa.array([key[0].as_py()], pa.int64()), "n": pa.array([sum(table.column("n").to_pylist())], pa.int64()), "x": pa.array([x.tobytes()], pa.binary())})

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, n, held, part = 0.0, 0, [], TaskContext.get().partitionId()
        for batch in chain(batches, [None]):
            if batch is not None:
                held.append(_rows(batch.column(0)))
            if held and (batch is None or sum(map(len, held)) >= SHARD_BLOCKS):
                total, n = total + make(np.concatenate(held), part), n + sum(map(len, held))
                held = []
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int64()), pa.array([n], pa.int64()), pa.array([total.astype("<f8").tobytes()], pa.binary())], ["shard", "n", "x"])

    schema = "shard long, n long, x binary"
    with shuffles_freed(blocks.sparkSession):
        if shards:
            sums = blocks.groupBy(shard_of(shards).alias("shard")).applyInArrow(one, schema)
        else:
            sums, shards = blocks.select("ids").mapInArrow(read, schema), blocks.rdd.getNumPartitions()
        while shards > FAN:
            shards = -(-shards // FAN)
            sums = sums.withColumn("shard", F.col("shard") % shards).groupBy("shard").applyInArrow(add, schema)
        rows = sorted(sums.collect(), key=lambda r: r.shard)
    return sum((np.frombuffer(r.x, "<f8") for r in rows), np.zeros(1)), sum(r.n for r in rows)


def fit(training: DataFrame, counts: DataFrame, path: str) -> AttentionModel:
    """Class counts from all word counts, classes and weights from all blocks of all training texts."""
    words_ = stored(spelled(counts, path), "lm-spelled")
    model, spark = AttentionModel(id_counts(words_, encoder(path).n_vocab + 1), encoder(path).starts()), training.sparkSession
    blocks = stored(blocks_of(training, path, packed=True), "lm-blocks")
    total = blocks.count()
    if not total:
        return model.freeze()
    shards = -(-total // SHARD_BLOCKS)
    state = spark.sparkContext.broadcast(model)
    sums, _ = summed(blocks, lambda rows, shard, state=state: state.value.neighbours(rows).ravel(), 0)
    state.destroy()
    model.set_classes(sums.reshape(-1, 48) / total)
    for turn in range(ROUNDS):
        state = spark.sparkContext.broadcast(model)
        rate = 1e-2 / (1 + turn)

        def step(rows: np.ndarray, shard: int, state=state, rate=rate, turn=turn) -> np.ndarray:
            return copy.deepcopy(state.value).train(rows, rate, seed=1000 * turn + shard).weights()

        # many shards are dealt to the rounds, so that every block is learned from once; few are in each round
        mine = blocks.filter(shard_of(shards) % ROUNDS == turn) if shards >= ROUNDS else blocks
        sums, seen = summed(mine, step, shards)
        if not seen:
            continue
        state.destroy()
        model.load(sums / seen)
    model.set_follow(follow_counts(words_, model.group, model.n_groups))
    return model.freeze()


def score(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", folds: int = 7, out: int = 2) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every whole text."""
    spark = docs.sparkSession
    rows = text_or_empty(docs, id_col, text_col)
    training = rows.filter(fold(F.col("doc_id"), folds) != out)
    counts = stored(word_counts(training), "lm-counts")
    size = counts.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("N"), F.count("*").alias("V")).first()
    total, whole = int(size["N"]), float(size["N"] + size["V"] + 1)
    hot = {bytes(r.word): r.c for r in largest(counts, "c", HOT_WORDS, "word").collect()}
    least = min(hot.values(), default=0)
    last = max((w for w, c in hot.items() if c == least), default=b"")
    state = spark.sparkContext.broadcast(({w: log10((c + 1) / whole) for w, c in hot.items()}, fit(training, counts, path)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shares, model = state.value
        lexicon = model.lexicon(path, shares)
        for batch in batches:
            for i in range(0, batch.num_rows, 128):
                part = batch.slice(i, 128)
                lexicon.trim()
                ws, begins, ends = tokens(part.column(1).to_pylist())
                numbers = lexicon.numbers(ws)
                far = numbers >= lexicon.n_frequent  # these words meet their counts in a join
                base = np.append(lexicon.shares, 0.0).take(np.where(far, lexicon.n_frequent, numbers))
                cold = np.concatenate([[0], np.cumsum(np.add.reduceat(far.astype(np.int64), begins))])
                ids, sizes = lexicon.ids(numbers)
                sizes = np.add.reduceat(sizes, begins)
                scores = np.add.reduceat(model.score(ids, sizes), np.cumsum(sizes) - sizes) / LN10
                rest = pa.ListArray.from_arrays(pa.array(cold, pa.int32()), pa.array([ws[k] for k in np.flatnonzero(far)], pa.binary()))
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(ends - begins), pa.array(ends - begins - np.diff(cold)), pa.array(np.add.reduceat(base, begins)), rest, pa.array(scores)],
                    ["doc_id", "n_tokens", "hot", "hot_sum", "cold", "score"],
                )

    scored = rows.mapInArrow(run, "doc_id long, n_tokens long, hot long, hot_sum double, cold array<binary>, score double")
    marked = stored(scored.withColumn("row", F.monotonically_increasing_id()), "lm-scored")
    asked = marked.select("row", F.explode("cold").alias("word"))
    cold_counts = counts.filter((F.col("c") < least) | (F.col("c") == least) & (F.col("word") > F.lit(bytearray(last)))) if len(hot) >= HOT_WORDS else counts.limit(0)
    met = asked.join(cold_counts, "word", "left").groupBy("row").agg(F.count("c").alias("more"), F.sum(F.log10((F.coalesce("c", F.lit(0)) + 1) / F.lit(whole))).alias("cold_sum"))
    joined = marked.drop("cold").join(met.hint("merge"), "row", "left")
    return joined.select(
        "doc_id", (fold(F.col("doc_id"), folds) == out).alias("held_out"), "n_tokens", (F.col("hot") + F.coalesce("more", F.lit(0))).alias("n_known"), F.lit(total).cast("long").alias("train_tokens"), (F.col("hot_sum") + F.coalesce("cold_sum", F.lit(0.0))).alias("base_score"), "score"
    )
