"""Personal data by candidates and boosted trees.

Base spans come from fixed patterns with validity checks. Generators of high recall propose further,
overlapping candidates (spelled-out addresses, spaced or dotted numbers, numbers without the plus), in linear
time. Boosted trees score each candidate by its format and context. They learn from all documents: positive examples are the base spans and copies of them disguised in the ways the base patterns miss
(plus removed, signs spelled out, other separators) in their own context; negative ones are candidates that fail
the checks, and decoys put in the place of a span (dates, times, word pairs, digits inside a token). Candidates
that are neither are unknown and teach nothing, so a corpus full of disguised data does not push them out. A
threshold for each kind is calibrated on the candidates of held-out documents to a fixed precision, and chosen
candidates that pass the checks and touch no base span are added, best first.

Defined results: a null or empty text has no spans; a kind with too few examples adds nothing; repeated rows
are each scored; an empty table gives no rows; other columns are never read.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .boosting import BoostedTrees, fit_table, table_thresholds
from .common import stored, text_or_empty

KINDS = ("email", "ip", "card", "phone")
PRECISION = 0.98
SCHEMA = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long"

# The base patterns' character sets. The look-behinds only skip starts inside a run that has failed at its first digit.
_LOCAL = re.compile(r"[A-Za-z0-9._%+-]")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"(?<![0-9])[0-9](?:[ -]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_LOCAL_SET = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")

# Signs of a spelled-out or plain address, and what may follow one.
_AT = re.compile(r"@|\(at\)|\[at\]| at ")
_WIDE_DOMAIN = re.compile(r" ?[A-Za-z0-9-]{1,63}(?:(?:\.| ?\(dot\) ?| ?\[dot\] ?| dot )[A-Za-z0-9-]{1,63}){1,4}")
_WIDE = {
    "ip": re.compile(r"(?<![0-9.])[0-9]{1,3}(?: ?(?:\.|\[\.\]|,) ?[0-9]{1,3}){3}(?![0-9])"),
    "phone": re.compile(r"(?<![0-9])(?:\+|00)?(?:[0-9]{1,3}[ .-]?)?\(?[0-9]{2,4}\)?[ ./-]{0,2}[0-9]{2,4}(?:[ ./-]{1,2}[0-9]{2,6}){1,3}(?![0-9])"),
}
#: Groups of digits with at most two separators between them; cards are runs of neighbouring groups.
_GROUPS = re.compile(r"[0-9]++(?:[ ./_-]{1,2}[0-9]++)*+")
_GROUP = re.compile(r"[0-9]+")
#: Longest local part of an address.
LOCAL_CHARS = 64
_HINTS = {
    "email": ("mail", "contact", "write", "correo", "courriel", "kontakt"),
    "ip": ("ip", "host", "server", "addr", "login"),
    "card": ("card", "visa", "pay", "account", "karte", "tarjeta", "carte"),
    "phone": ("tel", "phone", "call", "fax", "mobile", "cell"),
}


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        n = int(c) << (i & 1)
        total += n - 9 if n > 9 else n
    return total % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches, found from each sign @ outwards, in linear time."""
    found, end, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL_SET:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            found.append((start, m.end()))
            end = m.end()
        at = text.find("@", max(at + 1, end))
    return found


def _at_most(part: str, limit: int) -> bool:
    """Whether a run of digits of any length is a number up to limit."""
    bare = part.lstrip("0")
    return len(bare) <= len(str(limit)) and int(bare or "0") <= limit


def base_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    out: dict[str, list[tuple[int, int]]] = {"email": _emails(text), "ip": [], "card": [], "phone": []}
    for m in _IP.finditer(text):
        if all(_at_most(p, 255) for p in m[0].split(".")):
            out["ip"].append(m.span())
    for m in _CARD.finditer(text):
        if 16 <= len(d := m[0].replace(" ", "").replace("-", "")) <= 19 and luhn(d):
            out["card"].append(m.span())
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 8 <= sum(c.isdigit() for c in m[0]) <= 15:
                out["phone"].append(m.span())
    return out


def plausible(kind: str, body: str) -> bool:
    """The checks that any added span has to pass."""
    digits = re.sub(r"[^0-9]", "", body)
    if kind == "card":
        return 16 <= len(digits) <= 19 and luhn(digits)
    if kind == "phone":
        return 8 <= len(digits) <= 15
    if kind == "ip":
        return all(_at_most(p, 255) for p in _GROUP.findall(body))
    last = re.split(r"[^A-Za-z0-9-]+", body)[-1]
    return 2 <= len(last) <= 24 and last.isalpha() and (last.islower() or last.isupper())


def _addresses(text: str) -> Iterator[tuple[str, int, int]]:
    """Candidates around each sign of an address."""
    for sign in _AT.finditer(text):
        end = sign.start()
        if end and text[end - 1] == " " and sign[0] != " at ":
            end -= 1
        start = end
        while start and end - start < LOCAL_CHARS and text[start - 1] in _LOCAL_SET:
            start -= 1
        m = _WIDE_DOMAIN.match(text, sign.end()) if start < end else None
        if m:
            yield "email", start, m.end()


def _cards(text: str) -> Iterator[tuple[str, int, int]]:
    """Neighbouring groups of digits that together have as many digits as a card, a few for each first group."""
    for run in _GROUPS.finditer(text):
        if run.end() - run.start() < 16:
            continue
        groups = [(m.start(), m.end()) for m in _GROUP.finditer(text, run.start(), run.end())]
        for i in range(len(groups)):
            total = 0
            for a, b in groups[i : i + 19]:
                total += b - a
                if total > 19:
                    break
                if total >= 16:
                    yield "card", groups[i][0], b


def candidates(text: str) -> list[tuple[str, int, int]]:
    """Overlapping candidates of all kinds; the whole text is read once for each kind."""
    found = [(kind, *m.span()) for kind, pattern in _WIDE.items() for m in pattern.finditer(text)]
    return [*_addresses(text), *_cards(text), *found]


# How spans are disguised, and what stands in for one as a decoy; n is a digest of the span.
_SEPARATORS = (" ", ".", "/", "_", "-", "")


def disguises(kind: str, body: str, n: int) -> list[str]:
    """Copies of a span as people write them to get past patterns."""
    if kind == "email":
        name, domain = body.split("@", 1)
        return [f"{name}{a}{domain.replace('.', d)}" for a, d in ((" at ", " dot "), ("(at)", "(dot)"), ("[at]", "[dot]"), (" (at) ", "."), (" at ", "."))]
    if kind == "ip":
        return [body.replace(".", d) for d in ("[.]", " . ", ", ")]
    digits = re.sub(r"[^0-9]", "", body)
    if kind == "card":
        groups = [digits[i : i + 4] for i in range(0, len(digits), 4)]
        return [d.join(groups) for d in (".", "/", "_", "  ")] if len(groups[-1]) > 1 else [f"{digits[:8]}.{digits[8:]}"]
    # a phone without its plus, in the shapes of numbers of that length
    cut = 1 + n % 3 if len(digits) > 9 else 0
    head, rest = digits[:cut], digits[cut:]
    parts = [rest[:3], rest[3:6], rest[6:]] if len(rest) > 7 else [rest[:3], rest[3:]]
    shown = [d.join([head, *parts] if head else parts) for d in (" ", "-", ".")]
    return [body.lstrip("+"), "00" + body.lstrip("+"), *shown]


def decoys(kind: str, words: list[str], n: int) -> list[str]:
    """What looks like a span and is none; words come from the document itself."""
    day, month, year = 1 + n % 28, 1 + n // 28 % 12, 1950 + n // 336 % 90
    hour, minute = n % 24, n // 24 % 60
    a, b, c = (words[(n + k * 7) % len(words)] if words else w for k, w in enumerate(("look", "the", "end")))
    if kind == "email":
        return [f"{a} at {b}.{c}", f"{a} at {b}.{c.capitalize()}", f"{a} @ {b}.{c}"]
    if kind == "ip":
        return [f"{day}, {month}, {hour}, {minute}", f"{day} , {hour} , {minute} , {month}"]
    digits = f"{n % 10**8:08d}{n // 7 % 10**8:08d}"
    valid = next(digits[:15] + str(d) for d in range(10) if luhn(digits[:15] + str(d)))
    if kind == "card":
        return [f"a{valid}f", f"{valid[:8]}.{valid[8:]}e", f"{day} {month} {year} {hour} {minute} {year + 1} {day}"]
    return [f"{year}-{month:02d}-{day:02d} {hour:02d}", f"{year}-{year + 9}", f"{day:02d}.{month:02d}.{year} {hour:02d}.{minute:02d}", f"{year} {year + 4} {year + 8}", f"978-{n % 10}-{n % 90 + 10}-{digits[:6]}-{day % 10}", f"a{digits[:3]}-{digits[3:6]}-{digits[6:10]}b"]


def features(text: str, kind: str, start: int, end: int) -> list[float]:
    """Format and context of a candidate, its checks among them; the plus sign is not."""
    body = text[start:end].lstrip("+")
    before, after = text[max(0, start - 24) : start].lower(), text[end : end + 12]
    groups = [len(g) for g in re.findall(r"[0-9]+", body)] or [0]
    digits, letters = sum(groups), sum(c.isalpha() for c in body)
    top = re.split(r"[. )\]]", body)[-1]
    return [
        KINDS.index(kind), len(body), digits, letters, len(groups), max(groups), min(groups), groups[0], groups[-1],
        body.count(" "), body.count("."), body.count("-"), body.count("("), body.count("@"), len(top) if letters else 0,
        float(bool(before) and before[-1].isalpha()), float(bool(before) and before[-1] in ".,-/_"),
        float(bool(after) and after[0].isalpha()), float(bool(after) and after[0] in ".-/_@"),
        float(any(h in before for h in _HINTS[kind])), len(set(body)), sum(c.isdigit() for c in before), sum(c.isdigit() for c in after), float(plausible(kind, body)),
    ]


def _overlap(a: tuple[int, int], b: tuple[int, int]) -> float:
    return (min(a[1], b[1]) - max(a[0], b[0])) / (max(a[1], b[1]) - min(a[0], b[0]))


#: Share of both spans that a candidate must have in common with a span to stand for it.
MATCH_SHARE = 0.6
#: Characters of context that an example keeps on either side; features read fewer.
CONTEXT_CHARS = 40


def examples(text: str) -> list[list[float]]:
    """(label, features) of a document: its spans, their disguised copies and decoys, and invalid candidates."""
    base, out = base_spans(text), []
    taken = sorted(s for spans in base.values() for s in spans)
    for kind, s, e in candidates(text):
        best = max((_overlap((s, e), x) for x in base[kind][max(0, bisect_left(base[kind], (s, s)) - 1) :][:2]), default=0.0)
        i = bisect_left(taken, (s, s))
        if best > MATCH_SHARE:
            out.append([1.0, *features(text, kind, s, e)])
        elif not plausible(kind, text[s:e]) and all(e <= a or b <= s for a, b in taken[max(0, i - 1) : i + 2]):
            out.append([0.0, *features(text, kind, s, e)])
    for kind in KINDS:
        for s, e in base[kind]:
            body, n = text[s:e], zlib.crc32(text[s:e].encode())
            before, after = text[max(0, s - CONTEXT_CHARS) : s], text[e : e + CONTEXT_CHARS]
            words = [w for w in re.findall(r"[A-Za-z]{2,12}", before + " " + after) if w.isascii()]
            for label, copies in ((1.0, disguises(kind, body, n)), (0.0, decoys(kind, words, n))):
                for copy in copies:
                    changed, span = before + copy + after, (len(before), len(before) + len(copy))
                    found = [c for c in candidates(changed) if c[0] == kind and _overlap(c[1:], span) > MATCH_SHARE]
                    out += [[label, *features(changed, *c)] for c in found]
    return out


#: What a text must hold to have a base span or a candidate of any kind; a cheap test inside the scan.
HINT = r"@|[0-9][ ./_-]{0,2}[0-9]|[0-9] ?(?:\.|\[\.\]|,) ?[0-9]|\+[0-9]|(?:\(at\)|\[at\]| at ) ?[A-Za-z0-9-]{1,63}(?:\.| ?\(dot\) ?| ?\[dot\] ?| dot )[A-Za-z0-9-]"


def fit(docs: DataFrame, precision: float = PRECISION) -> tuple[BoostedTrees | None, dict[str, float]]:
    """Trees from the examples of two thirds of all documents, thresholds from those of the rest.

    Equal examples are counted, so the stored table grows with their kinds and not with the documents.
    """
    rows, width = text_or_empty(docs), len(features("", "email", 0, 0))

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: Counter = Counter()
            for text in batch.column(0).to_pylist():
                held = zlib.crc32(text.encode()) % 3 == 0  # whole documents, so that no copy of a held-out span is learned
                out.update((held, y, np.array(f, "<f8").tobytes()) for y, *f in examples(text))
            held, y, f = zip(*out, strict=True) if out else ((), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(held, pa.bool_()), pa.array(y, pa.float64()), pa.array(f, pa.binary()), pa.array(list(out.values()), pa.int64())], ["held", "y", "f", "n"])

    made = rows.filter(F.col("text").rlike(HINT)).select("text").mapInArrow(gather, "held boolean, y double, f binary, n long")
    table = stored(made.groupBy("held", "y", "f").agg(F.sum("n").alias("n")), "pii-examples")
    size = {(r.held, r.y): r.n for r in table.groupBy("held", "y").agg(F.sum("n").alias("n")).collect()}
    if sum(size.values()) < 40 or not any(k[0] for k in size) or not {(False, 0.0), (False, 1.0)} <= size.keys():
        return None, {}
    model = fit_table(table.filter("not held"), width)
    return model, dict(zip(KINDS, table_thresholds(model, table.filter("held"), width, len(KINDS), precision), strict=True))


def added_spans(text: str, base: dict, model: BoostedTrees | None, thresholds: dict[str, float]) -> list[tuple[str, int, int]]:
    """Candidates that pass their kind's threshold and touch no base or better span."""
    if model is None:
        return []
    taken = sorted(s for spans in base.values() for s in spans)
    free = []
    for k, s, e in candidates(text):
        i = bisect_left(taken, (s, s))
        if thresholds.get(k, 1.1) <= 1 and plausible(k, text[s:e]) and all(e <= a or b <= s for a, b in taken[max(0, i - 1) : i + 2]):
            free.append((k, s, e))
    if not free:
        return []
    p = model.predict(np.array([features(text, *c) for c in free]))
    chosen: list[tuple[str, int, int]] = []
    for score, (k, s, e) in sorted(zip(p, free, strict=True), key=lambda x: (-x[0], x[1])):
        if score >= thresholds[k] and all(e <= a or b <= s for _, a, b in chosen):
            chosen.append((k, s, e))
    return chosen


def digest(spans: dict[str, list[tuple[int, int]]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k in KINDS for s, e in sorted(spans[k]))


def find_spans(docs: DataFrame, model: BoostedTrees | None, thresholds: dict[str, float], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Spans of every whole text, in one narrow pass; n_* count all spans of a kind that the base patterns give."""
    state = docs.sparkSession.sparkContext.broadcast((model, thresholds))  # at most `rounds` small trees

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trees, limits = state.value
        for batch in batches:
            rows = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                base = base_spans(text)
                more = added_spans(text, base, trees, limits)
                whole = {k: base[k] + [(s, e) for x, s, e in more if x == k] for k in KINDS}
                rows.append((doc_id, *(len(base[k]) for k in KINDS), hashlib.sha256(digest(base).encode()).hexdigest(), digest(whole), len(more)))
            names = ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added"]
            types = [pa.int64()] * 5 + [pa.string(), pa.string(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(types)], names)

    return text_or_empty(docs, id_col, text_col).mapInArrow(run, SCHEMA)


def redact(docs: DataFrame, found: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text) with each span replaced by its kind in brackets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for text, spans in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                cuts = sorted(((int(s), int(e), k) for k, s, e in (x.split(":") for x in (spans or "").split(",") if x)), reverse=True)
                last = len(text) + 1
                for s, e, k in cuts:
                    if e <= last:
                        text, last = f"{text[:s]}[{k.upper()}]{text[e:]}", s
                out.append(text)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.string())], ["doc_id", "text"])

    rows = text_or_empty(docs, id_col, text_col).join(found.select("doc_id", "spans"), "doc_id", "left")
    return rows.select("doc_id", "text", "spans").mapInArrow(run, "doc_id long, text string")
