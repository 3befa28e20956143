"""Token counts by a finite-state transducer compiled from a BPE vocabulary.

The transducer reads a word symbol by symbol. Its state holds what later symbols can still depend on: for the
longest suffix that begins some vocabulary entry, the last token of each prefix that ends inside it, and how
many tokens lie between. A transition carries the change of the token count, so the count of a word is the sum
along its path. The last token of a prefix is the one suffix entry that may follow the last token before it
under the merge rules; both facts are about BPE itself and keep the count equal to the library's. States and
transitions are made when first met and interned, so the machine stays deterministic and finite.

A text's transducer puts a front end before that: it lower-cases, tells letters, digits and other signs apart, and
closes words where the library's split pattern does (an apostrophe waits until the next characters decide whether
it begins a contraction). Its state is (what the front end waits for, the word machine's state, the symbol held
back until it is known whether it ends a word); white space leads to the start state from everywhere.

A text is cut into chunks. A chunk's state map says, for every state it may be entered in, the state it is left in
and the tokens counted on the way: up to the first white space that depends on the entry (the head is run from it),
after it the count and the exit state are fixed. Maps compose associatively, and those of a text are joined in
log(chunks) rounds by the up-sweep of a parallel prefix scan, whose root is all that a count needs. Chunks begin at ASCII characters, which no normalisation joins to
what stands before them.

Defined results: a null or empty text has 0 bytes and 0 tokens; repeated rows are counted each; an empty table
gives no rows; other columns are never read.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from functools import lru_cache
from typing import NamedTuple

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from .common import text_or_empty

LIMIT = 2048
CHUNK_CHARS = 1 << 16
#: Words remembered by a task before the memory is emptied: a bound on memory, not on results.
MEMO_WORDS = 500_000
MEMO_STATES = 400_000


class CountTransducer:
    """Deterministic transducer over byte symbols; an end mark on the last symbol closes a word.

    State: (recent symbols, last token at each position before, between and after them, token count there
    relative to now). Only positions inside the longest suffix that begins an entry are kept.
    """

    def __init__(self, vocab: dict[str, int], merges: list, suffix: str):
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in merges]
        self.rank = {pair: i for i, pair in enumerate(pairs)}
        self.suffix = suffix
        self.parts: dict[str, tuple[str, ...]] = {}
        for word in vocab:
            if len(symbols := self.symbols_of(word)) == 1:
                self.parts[word] = symbols
        for a, b in pairs:
            self.parts[a + b] = self.symbols_of(a + b)
        self.entries = {symbols: word for word, symbols in self.parts.items()}
        self.starts = {s[:k] for s in self.entries for k in range(1, len(s) + 1)}
        self.fits: dict[tuple[str | None, str], bool] = {}
        self.clear()

    def symbols_of(self, word: str) -> tuple[str, ...]:
        bare = word.removesuffix(self.suffix) if self.suffix else word
        if bare == word or not bare:
            return tuple(word)
        return (*bare[:-1], bare[-1] + self.suffix)

    def clear(self) -> None:
        start = ((), (None,), (0,))
        self.states, self.numbers, self.steps = [start], {start: 0}, [{}]

    def merged(self, symbols: tuple[str, ...]) -> list[str]:
        """What the merge rules make of a few symbols."""
        word = list(symbols)
        while True:
            ranked = [(self.rank[p], p) for p in zip(word, word[1:], strict=False) if p in self.rank]
            if not ranked:
                return word
            pair, out = min(ranked)[1], []
            for s in word:
                if out and (out[-1], s) == pair:
                    out[-1] = out[-1] + s + "\0"  # closed, so that it takes no part again in this round
                else:
                    out.append(s)
            word = [s.replace("\0", "") for s in out]

    def may_follow(self, left: str | None, right: str) -> bool:
        """Whether the rules leave `left`, `right` as they are when they meet (left None: start of the word)."""
        got = self.fits.get((left, right))
        if got is None:
            if len(self.fits) > MEMO_STATES:
                self.fits.clear()
            apart = [right] if left is None else [left, right]
            got = self.fits[left, right] = self.merged(tuple(s for w in apart for s in self.parts[w])) == apart
        return got

    def step(self, state: int, symbol: str) -> tuple[int, int]:
        """(next state, change of the token count), compiled when first used."""
        recent, last, back = self.states[state]
        seen = (*recent, symbol)
        for at in range(len(seen)):
            word = self.entries.get(seen[at:])
            if word is not None and self.may_follow(last[at], word):
                gain = 1 + back[at]
                break
        else:
            raise ValueError(f"the vocabulary cannot spell {symbol!r}")
        cut = next(k for k in range(len(seen) + 1) if seen[k:] in self.starts or k == len(seen))
        target = (seen[cut:], (*last, word)[cut:], (*(b - gain for b in back), 0)[cut:])
        number = self.numbers.get(target)
        if number is None:
            number = self.numbers[target] = len(self.states)
            self.states.append(target)
            self.steps.append({})
        return number, gain

    def move(self, state: int, symbol: str) -> tuple[int, int]:
        move = self.steps[state].get(symbol)
        if move is None:
            move = self.steps[state][symbol] = self.step(state, symbol)
        return move

    def trim(self) -> None:
        """Forget all states when they are too many; only between texts, since states are numbers."""
        if len(self.states) > MEMO_STATES:
            self.clear()


class WordMemo(dict):
    """Tokens of a run between white space; filled by `make`."""

    def __init__(self, make):
        super().__init__()
        self.make = make

    def __missing__(self, word: str) -> int:
        if len(self) > MEMO_WORDS:
            self.clear()
        self[word] = n = self.make(word)
        return n


#: The contractions that the split pattern keeps as words, after a word has ended.
CONTRACTIONS = ("'s", "'t", "'re", "'ve", "'m", "'ll", "'d")

#: (what the front end waits for, state of the word machine, symbol held back)
State = tuple[str, int, str]
START: State = ("", 0, "")


class StateMap(NamedTuple):
    """What a chunk does to any state it is entered in: run the head, then count `inside` tokens and leave in `exit`.

    Without white space in the chunk (exit None) all of it is head.
    """

    head: str
    inside: int
    exit: State | None


class Kinds(dict):
    """Letter, digit or other sign: what the library's own splitter makes of each character."""

    def __init__(self, pieces):
        super().__init__()
        self.pieces = pieces

    def __missing__(self, c: str) -> str:
        self[c] = kind = "L" if len(self.pieces("a" + c)) == 1 else "N" if len(self.pieces("!" + c)) == 2 else "P"
        return kind


class TextCounter:
    """Counts of whole texts as the tokenizers library gives them for a lower-casing word-end BPE file."""

    def __init__(self, path: str):
        import regex
        from tokenizers import Tokenizer

        library, spec = Tokenizer.from_file(path), json.load(open(path, encoding="utf-8"))
        model = spec["model"]
        self.machine = CountTransducer(model["vocab"], model["merges"], model["end_of_word_suffix"] or "")
        self.normal = library.normalizer.normalize_str
        self.kinds = Kinds(library.pre_tokenizer.pre_tokenize_str)
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # bytes that stand for themselves
        hidden = iter(range(256, 512))
        self.sign = [chr(b) if b in set(shown) else chr(next(hidden)) for b in range(256)]
        self.waits = {c[:k] for c in CONTRACTIONS for k in range(1, len(c))}
        self.special = regex.compile("|".join(regex.escape(t["content"]) for t in spec["added_tokens"]))
        # str.split() also splits at the four separators U+001C..1F, which are no white space to the library
        self.odd = regex.compile(r"[\x1c-\x1f]")
        self.gap = regex.compile(r"\s+")
        self.place = regex.compile(r"[\x00-\x7f]")
        self.runs = WordMemo(lambda run: self.closed(*self.advance(START, self.normalised(run))))

    def normalised(self, run: str) -> str:
        return run.lower() if run.isascii() else self.normal(run)

    def advance(self, state: State, run: str) -> tuple[State, int]:
        """State after the characters of a run without white space, and the tokens counted on the way."""
        (wait, at, held), total = state, 0
        steps, suffix, kinds = self.machine.move, self.machine.suffix, self.kinds
        for c in run:
            kind = kinds[c]
            if wait[:1] == "'":
                if wait + c in CONTRACTIONS:
                    for s in (held, *wait[1:]):
                        at, gain = steps(at, s)
                        total += gain
                    total += steps(at, c + suffix)[1]
                    wait, at, held = START
                    continue
                if wait + c in self.waits:
                    wait += c
                    continue
                if len(wait) > 1:  # no contraction: the apostrophe was a word, its letter begins the next
                    total += steps(at, held + suffix)[1]
                    at, held, wait = 0, wait[1], "L"
                else:
                    wait = "P"
            if held and (kind != wait or kind == "N"):
                total += steps(at, held + suffix)[1]
                at, held = 0, ""
            wait = "'" if c == "'" and not held else kind
            for b in c.encode():
                if held:
                    at, gain = steps(at, held)
                    total += gain
                held = self.sign[b]
        return (wait, at, held), total

    def closed(self, state: State, total: int = 0) -> int:
        """total, and the tokens that an end of the text or white space adds to a state."""
        wait, at, held = state
        if not held:
            return total
        total += self.machine.move(at, held + self.machine.suffix)[1]
        return total + (self.machine.move(0, wait[1] + self.machine.suffix)[1] if wait[:1] == "'" and len(wait) > 1 else 0)

    def state_map(self, chunk: str) -> StateMap:
        if self.odd.search(chunk):
            runs = self.gap.split(chunk)
        else:
            runs = chunk.split()
            if not runs or chunk[0].isspace():
                runs.insert(0, "")
            if chunk and chunk[-1].isspace():
                runs.append("")
        if len(runs) == 1:
            return StateMap(self.normalised(runs[0]), 0, None)
        state, total = self.advance(START, self.normalised(runs[-1]))
        return StateMap(self.normalised(runs[0]), sum(map(self.runs.__getitem__, runs[1:-1])) + total, state)

    def compose(self, a: StateMap, b: StateMap) -> StateMap:
        """First a, then b."""
        if a.exit is None:
            return StateMap(a.head + b.head, b.inside, b.exit)
        state, total = self.advance(a.exit, b.head)
        if b.exit is None:
            return StateMap(a.head, a.inside + total, state)
        return StateMap(a.head, a.inside + self.closed(state, total) + b.inside, b.exit)

    def enter(self, state: State, chunk: StateMap) -> tuple[State, int]:
        """Exit state and tokens of a chunk for a state it is entered in."""
        state, total = self.advance(state, chunk.head)
        return (state, total) if chunk.exit is None else (chunk.exit, self.closed(state, total) + chunk.inside)

    def composed(self, maps: list[StateMap]) -> StateMap:
        """Map of all chunks: neighbours are joined in log(chunks) rounds, the up-sweep of a prefix scan."""
        while len(maps) > 1:
            maps = [self.compose(*maps[i : i + 2]) if i + 1 < len(maps) else maps[i] for i in range(0, len(maps), 2)]
        return maps[0]

    def chunks(self, text: str, chunk_chars: int) -> list[str]:
        out, at = [], 0
        while at < len(text):
            cut = self.place.search(text, at + chunk_chars)
            end = cut.start() if cut else len(text)
            out.append(text[at:end])
            at = end
        return out

    def count(self, text: str, chunk_chars: int = CHUNK_CHARS) -> int:
        total, at = 0, 0
        for m in self.special.finditer(text) if "<|" in text else ():
            total += self._count(text[at : m.start()], chunk_chars) + 1
            at = m.end()
        return total + self._count(text[at:] if at else text, chunk_chars)

    def _count(self, text: str, chunk_chars: int) -> int:
        if not text:
            return 0
        self.machine.trim()
        whole = self.composed([self.state_map(c) for c in self.chunks(text, chunk_chars)])
        return self.closed(*self.enter(START, whole))


@lru_cache(maxsize=2)
def counter(path: str) -> TextCounter:
    return TextCounter(path)


def count_tokens(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) of every row, in one narrow pass over (id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from cutloom.llm.token_count import counter as shared  # one machine per worker, kept between tasks

        machine = shared(vocabulary)
        for batch in batches:
            texts = batch.column(1)
            tokens = [machine.count(t) for t in texts.to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pc.cast(pc.binary_length(texts), pa.int64()), pa.array(tokens, pa.int64()), pa.array([n > limit for n in tokens], pa.bool_())],
                ["doc_id", "n_bytes", "n_tokens", "over_limit"],
            )

    return text_or_empty(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
