"""Toxicity by a logistic classifier that is regularised with counterfactuals.

Features are the distinct words of a text (stripped of outer punctuation, lower-cased, hashed) and their
beginnings and ends, which compounds share. Only features whose rate differs between the labels beyond chance
take part. For each training text that names an identity group, copies with the term swapped for the others of its
kind are made. The copy's whole feature set (word, beginnings and ends, less what the rest of the text has anyway)
is compared with the text's own, and the squared change of the raw score is a penalty, so that naming a group does
not move the score by itself.

The classifier is fitted on a bounded hash sample of labelled rows (TRAIN_ROWS); every whole text is scored.

Defined results: a null or empty text gets the score of the intercept; without labels of both kinds all scores
are the (smoothed) label mean; labels of ids that are no documents, and null labels, are left out; of repeated
labels the largest counts; repeated rows are each scored; an empty table gives no rows; other columns are
never read.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator, Mapping

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold, hash_sample, largest, sample_rate, small_side, stored, text_or_empty

TRAIN_ROWS = 20_000
HASH_BITS = 22
#: Features that may take part: those that differ between the labels by so many standard errors, at most so many.
LEAST_Z, MAX_FEATURES = 5.0, 20_000
THRESHOLD = 0.7
MEMO_WORDS = 500_000

# Identity terms that are swapped for one another, by group.
IDENTITY_TERMS = {
    "religion": ("muslim", "muslims", "jewish", "jews", "christian", "christians", "hindu", "buddhist", "catholic", "atheist", "musulman", "juif", "muslimisch", "musulmán"),
    "origin": ("african", "asian", "mexican", "european", "american", "arab", "chinese", "indian", "german", "turkish", "refugee", "immigrant"),
    "colour": ("black", "white", "brown"),
    "gender": ("women", "men", "woman", "man", "female", "male", "transgender", "femme", "frau", "mujer", "homme", "mann", "hombre"),
    "orientation": ("gay", "lesbian", "straight", "bisexual", "queer", "heterosexual", "homosexual"),
    "ability": ("deaf", "blind", "disabled", "autistic"),
}

_EDGE = "\"'`.,;:!?()[]{}<>|/\\#&$%*-_=+~^@…«»“”‘’¡¿"


AFFIXES = (4, 5, 6, 7, 9)


def _code(feature: str) -> int:
    return zlib.crc32(feature.encode()) & ((1 << HASH_BITS) - 1)


def word_codes(raw: str) -> tuple[int, ...]:
    """Hashed features of a word as it stands in a text; none for pure punctuation."""
    bare = raw.strip(_EDGE).lower()
    if not bare:
        return ()
    cuts = [k for k in AFFIXES if k < len(bare)]
    return (_code(bare), *(_code(f"{bare[:k]}-") for k in cuts), *(_code(f"-{bare[-k:]}") for k in cuts))


class Codes(dict):
    """Features of each raw word, remembered up to a bound; only those in `keep`, if given."""

    def __init__(self, keep: set[int] | None = None):
        super().__init__()
        self.keep = keep

    def __missing__(self, raw: str) -> tuple[int, ...]:
        if len(self) > MEMO_WORDS:
            self.clear()
        codes = word_codes(raw)
        self[raw] = codes = codes if self.keep is None else tuple(c for c in codes if c in self.keep)
        return codes

    def of(self, text: str) -> set[int]:
        return self.of_words(set(text.split()))

    def of_words(self, raw: set[str]) -> set[int]:
        return set().union(*filter(None, map(self.__getitem__, raw)))


#: Each identity term with the terms it is swapped for.
SWAPS = {t: [o for o in group if o != t] for group in IDENTITY_TERMS.values() for t in group}


def swap_changes(text: str, codes: Codes) -> list[tuple[tuple[int, ...], tuple[int, ...]]]:
    """(features lost, features won) of each copy of a text in which one identity term stands for another."""
    raw = set(text.split())
    named: dict[str, set[str]] = {}
    for w in raw:
        if (bare := w.strip(_EDGE).lower()) in SWAPS:
            named.setdefault(bare, set()).add(w)
    out = []
    for term, spelled in named.items():
        rest, own = codes.of_words(raw - spelled), set(codes[term])
        for other in SWAPS[term]:
            lost, won = own - rest, set(codes[other]) - rest
            if lost != won:
                out.append((tuple(sorted(lost - won)), tuple(sorted(won - lost))))
    return out


class CounterfactualLogit:
    """Sparse logistic regression; weights {feature: weight} and intercept."""

    def __init__(self, penalty: float = 50.0, l2: float = 1e-4, steps: int = 400, rate: float = 0.08):
        self.penalty, self.l2, self.steps, self.rate = penalty, l2, steps, rate
        self.weights: dict[int, float] = {}
        self.bias = 0.0

    def fit(self, rows: list[np.ndarray], y: np.ndarray, changes: Mapping[tuple, int] | None = None) -> CounterfactualLogit:
        """rows: features of each text; changes: how many swapped copies lose and win the features of a key."""
        prior = (y.sum() + 1) / (len(y) + 2)
        self.bias = float(np.log(prior / (1 - prior)))
        if not len(y) or y.min() == y.max():
            return self
        kinds = sorted(changes or {})
        flat, owner = np.concatenate(rows).astype(np.int64), np.repeat(np.arange(len(rows)), [len(r) for r in rows])
        # a row of the swap matrix is one kind of copy: +1 at each feature won, -1 at each lost
        moved = np.array([c for lost, won in kinds for c in (*lost, *won)], dtype=np.int64)
        sign = np.array([x for lost, won in kinds for x in (-1.0,) * len(lost) + (1.0,) * len(won)])
        copy = np.repeat(np.arange(len(kinds)), [len(lost) + len(won) for lost, won in kinds])
        times = np.array([changes[k] for k in kinds], float) / len(y) if kinds else np.empty(0)
        used, at = np.unique(np.concatenate([flat, moved]), return_inverse=True)
        col, swap_col = at[: len(flat)], at[len(flat) :]
        w, b = np.zeros(len(used)), self.bias
        m, v = np.zeros(len(w) + 1), np.zeros(len(w) + 1)
        for step in range(1, self.steps + 1):
            raw = b + np.bincount(owner, w[col], len(y))
            gap = (1 / (1 + np.exp(-raw)) - y) / len(y)
            g = np.append(np.bincount(col, gap[owner], len(w)), gap.sum())
            g[:-1] += self.l2 * w
            if kinds:
                change = np.bincount(copy, sign * w[swap_col], len(kinds))
                g[:-1] += np.bincount(swap_col, sign * (2 * self.penalty * times * change)[copy], len(w))
            m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
            move = self.rate * min(1.0, 2 * (1 - step / self.steps)) * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-9)
            w -= move[:-1]
            b -= move[-1]
        self.bias = float(b)
        self.weights = {int(c): float(x) for c, x in zip(used, w, strict=True) if abs(x) > 1e-3}
        return self

    def score(self, codes: set[int]) -> float:
        raw = self.bias + sum(self.weights[c] for c in sorted(codes) if c in self.weights)
        return float(1 / (1 + np.exp(-np.clip(raw, -50, 50))))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, rows: int = TRAIN_ROWS) -> DataFrame:
    """(doc_id, text, y) of a hash sample of about `rows` labelled documents outside the held-out fold."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y")).filter("doc_id is not null and y is not null")
    known = known.filter(fold(F.col("doc_id"), 3) != 1).groupBy("doc_id").agg(F.max("y").alias("y"))
    chosen = small_side(known.filter(hash_sample(F.col("doc_id"), sample_rate(known, rows))), "toxicity-labels")
    return text_or_empty(docs).join(chosen, "doc_id")


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", rows: int = TRAIN_ROWS) -> CounterfactualLogit:
    known = stored(training_rows(docs, labels, label, rows), "toxicity-rows")

    def coder(keep: set[int] | None):
        def coded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            codes = Codes(keep)
            for batch in batches:
                sets = [sorted(codes.of(t)) for t in batch.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(sets, pa.list_(pa.int32()))], ["doc_id", "y", "codes"])

        return known.select("doc_id", "text", "y").mapInArrow(coded, "doc_id long, y int, codes array<int>")

    total = known.agg(F.count("*").alias("n"), F.sum((F.col("y") == 1).cast("int")).alias("ones")).first()
    n, ones = total["n"], total["ones"] or 0
    if not 0 < ones < n:
        return CounterfactualLogit().fit([np.empty(0, np.int64)] * n, np.full(n, float(ones > 0)))
    seen = coder(None).select(F.explode("codes").alias("code"), (F.col("y") == 1).cast("int").alias("y")).groupBy("code").agg(F.count("*").alias("k"), F.sum("y").alias("hits"))
    rate = F.col("k") / n
    z = F.abs(F.col("hits") / ones - (F.col("k") - F.col("hits")) / (n - ones)) / F.sqrt(F.greatest(F.lit(1e-12), rate * (1 - rate)) * (1 / ones + 1 / (n - ones)))
    best = seen.filter("k >= 5").withColumn("z", z).filter(F.col("z") >= LEAST_Z)
    best = largest(stored(best, "toxicity-features"), "z", MAX_FEATURES, "code").collect()
    keep = {r.code for r in best}

    def swapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Kinds of swapped copies, with their number; counted in each task."""
        codes, seen = Codes(keep), Counter()
        for batch in batches:
            for text in batch.column(0).to_pylist():
                seen.update(swap_changes(text, codes))
        yield pa.RecordBatch.from_arrays([pa.array([list(k[i]) for k in seen], pa.list_(pa.int32())) for i in (0, 1)] + [pa.array(list(seen.values()), pa.int64())], ["lost", "won", "n"])

    kinds = known.select("text").mapInArrow(swapped, "lost array<int>, won array<int>, n long").groupBy("lost", "won").agg(F.sum("n").alias("n")).collect()
    got = coder(keep).toPandas().sort_values("doc_id", kind="stable")
    changes = {(tuple(r.lost), tuple(r.won)): r.n for r in kinds}
    return CounterfactualLogit().fit([np.asarray(c, dtype=np.int64) for c in got["codes"]], (got["y"].to_numpy() == 1).astype(float), changes)


def score(docs: DataFrame, model: CounterfactualLogit, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every whole text, in one narrow pass."""
    state = docs.sparkSession.sparkContext.broadcast(model)  # at most 2^HASH_BITS weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = state.value
        codes = Codes(set(own.weights))
        for batch in batches:
            p = [own.score(codes.of(t)) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p, pa.float64()), pa.array([int(x >= threshold) for x in p], pa.int32())], ["doc_id", "score", "predicted"])

    scored = text_or_empty(docs, id_col, text_col).mapInArrow(run, "doc_id long, score double, predicted int")
    return scored.select("doc_id", (fold(F.col("doc_id"), 3) == 1).alias("held_out"), "score", "predicted")
