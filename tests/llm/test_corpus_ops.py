"""Corpus operators against brute force, the libraries, closed cases and edge inputs."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict
from math import log10

import numpy as np
import pytest
from pyspark.sql import functions as F

from cutloom.llm import ann, exact_dedup, lm, mixing, ngram_join, packing, pii, quality, queries, token_count, toxicity
from cutloom.llm.boosting import BoostedTrees, precise_threshold
from cutloom.llm.shingles import shingle_sets

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_bytes int, part int"
LONG = " ".join(f"w{i % 977}x{i % 13}" for i in range(12_000))
BASE = " ".join(f"word{i}" for i in range(60))
ROWS = [
    (1, None), (2, ""), (3, " \t\n"), (4, "One two"), (5, "one TWO"), (5, "one TWO"), (6, BASE), (7, BASE + " tail"), (8, BASE.upper()), (9, LONG), (10, "É é straße Σ"),
    (11, "a.b@c.de x+1@y-z.org, 10.0.0.1 300.1.1.1 card 4111 1111 1111 1111, +1 (202) 555-0143 <|endoftext|>"), (12, "z " * 40),
]


@pytest.fixture(scope="module")
def docs(spark):
    """Nulls, empty and very long texts, repeats, and columns whose names the operators use inside."""
    return spark.createDataFrame([(i, t, "en" if i % 2 else None, None if i % 3 else "s", 0, -1, -1) for i, t in ROWS], SCHEMA).coalesce(2)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def lower(t):
    return (t or "").translate({ord(c): ord(c) + 32 for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ"})


def test_exact_groups(docs, empty):
    by = defaultdict(list)
    for i, t in ROWS:
        by[lower(t)].append(i)
    want = sorted((i, max(by[lower(t)]), len(by[lower(t)]), hashlib.sha256(lower(t).encode()).hexdigest()) for i, t in ROWS)
    got = exact_dedup.exact_groups(docs, digest_all=True).collect()
    assert sorted((r.doc_id, r.keep_id, r.group_size, r.sha256) for r in got) == want
    lazy = exact_dedup.exact_groups(docs).collect()
    assert sorted((r.doc_id, r.keep_id, r.group_size) for r in lazy) == [w[:3] for w in want]
    assert any(r.sha256 is None for r in lazy)
    assert exact_dedup.drop_exact(docs).columns == docs.columns
    assert exact_dedup.exact_groups(empty).count() == 0


def test_ngram_components(docs, empty):
    def shingles(t):
        w = re.findall(r"[^\x20\x09-\x0D]+", lower(t))
        k = min(5, len(w))
        return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if w else set()

    sets = {i: shingles(t) for i, t in ROWS}
    home = {i: i for i in sets}
    for _ in sets:
        for a in sets:
            for b in sets:
                o = len(sets[a] & sets[b])
                if o and 100 * o >= 75 * len(sets[a] | sets[b]):
                    home[a] = home[b] = min(home[a], home[b])
    got = ngram_join.near_components(docs).collect()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got) == sorted((i, len(sets[i]), home[i]) for i, _ in ROWS)
    assert ngram_join.near_components(empty).count() == 0


def test_near_copies_in_a_large_group(spark):
    """A hub, its near copies, a chain that only meets through them, and strangers with a common passage."""
    rng, rows = np.random.default_rng(2), []
    base = [f"b{i}" for i in range(120)]
    for d in range(60):
        w = list(base)
        for p in rng.integers(0, 120, d % 6):
            w[p] = f"n{d}_{p}"
        rows.append((d, " ".join(w)))
    rows += [(100 + d, " ".join(base[:30] + [f"s{d}_{i}" for i in range(90)])) for d in range(30)]
    stream = [f"c{i}" for i in range(700)]
    rows += [(200 + d, " ".join(stream[8 * d : 8 * d + 120])) for d in range(60)]  # a chain: only neighbours are alike
    rows += [(300 + d, " ".join(base[:100] + [f"u{d}_{i}" for i in range(14)])) for d in range(12)]  # much in common, not enough
    sets = {i: set(map(int, s)) for (i, _), s in zip(rows, shingle_sets([t for _, t in rows]), strict=True)}
    home = {i: i for i in sets}

    def find(x):
        while home[x] != x:
            x = home[x]
        return x

    for a in sets:
        for b in sets:
            o = len(sets[a] & sets[b])
            if a < b and 100 * o >= 75 * (len(sets[a]) + len(sets[b]) - o) and find(a) != find(b):
                x, y = sorted((find(a), find(b)))
                home[y] = x
    got = ngram_join.near_components(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()
    assert {r.doc_id: r.component_id for r in got} == {i: find(i) for i in sets}


def test_token_counts(docs, empty):
    from tokenizers import Tokenizer

    path = queries.vocabulary("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    got = token_count.count_tokens(docs, path).collect()
    want = sorted((i, len((t or "").encode()), len(library.encode(t or "", add_special_tokens=False).ids)) for i, t in ROWS)
    assert sorted((r.doc_id, r.n_bytes, r.n_tokens) for r in got) == want
    assert all(r.over_limit == (r.n_tokens > 2048) for r in got)
    assert token_count.count_tokens(empty, path).count() == 0


def test_token_counts_of_every_character():
    """Each code point between two letters, against the library; of the planes without letters every 97th."""
    from tokenizers import Tokenizer

    path = queries.vocabulary("word_bpe_49k.json")
    machine, library = token_count.counter(path), Tokenizer.from_file(path)
    texts = ["a" + chr(c) + "b" for c in range(0x110000) if not 0xD800 <= c < 0xE000 and (c < 0x2000 or c % 7 == 0 and c < 0x20000 or 0xA700 <= c < 0xAC00 or c % 97 == 0)]
    want = [len(e.ids) for e in library.encode_batch(texts, add_special_tokens=False)]
    assert [t for t, n in zip(texts, want, strict=True) if machine.count(t) != n] == []


@pytest.mark.parametrize("seed", range(8))
def test_state_maps_are_associative(seed):
    """Any grouping of the chunks' maps gives the same exit state and count, which are those of the library."""
    from tokenizers import Tokenizer

    rng, path = np.random.default_rng(seed), queries.vocabulary("word_bpe_49k.json")
    machine, library = token_count.counter(path), Tokenizer.from_file(path)
    text = "".join(rng.choice(["a", "b", "the", "'", "'re", "'v", "1", " ", "  ", ".", "é", "\u0301", "日", "\x1c", "S", "'LL", "Ƛ", "\n"], 80))
    maps = [machine.state_map(c) for c in machine.chunks(text, 3)]
    left = maps[0]
    for m in maps[1:]:
        left = machine.compose(left, m)
    right = maps[-1]
    for m in maps[-2::-1]:
        right = machine.compose(m, right)
    assert machine.enter(token_count.START, left) == machine.enter(token_count.START, right) == machine.enter(token_count.START, machine.composed(maps))
    assert machine.closed(*machine.enter(token_count.START, left)) == machine.count(text) == len(library.encode(text, add_special_tokens=False).ids)
    entered = machine.advance(token_count.START, "don'")[0]
    assert machine.closed(*machine.enter(entered, left)) + 1 == len(library.encode("don'" + text, add_special_tokens=False).ids) or not text[0].isascii()


@pytest.mark.parametrize("text", ["don't it's we've I'LL 12 3a4", "\x1cfoo\x1d bar ΑΣ ΟΔΟΣ İ ½ ² Ⅷ x", "日本語テキスト 🙂🙂 Å", "a" * 300, "<|endoftext|>a<|startoftext|>", "line\x85nel __ ''"])
def test_chunk_maps_compose(text):
    from tokenizers import Tokenizer

    path = queries.vocabulary("word_bpe_49k.json")
    machine = token_count.counter(path)
    want = len(Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids)
    assert {machine.count(text, k) for k in (1, 2, 7, 64, 10_000)} == {want}


def test_packing(docs, empty):
    from tokenizers import Tokenizer

    path = queries.vocabulary("byte_bpe_50k.json")
    library = Tokenizer.from_file(path)
    got = packing.pack(docs, path, with_ids=True).collect()
    assert Counter(r.doc_id for r in got if r.piece == 0) == Counter(i for i, _ in ROWS)
    texts = dict(ROWS)
    by_doc = defaultdict(list)
    for r in sorted(got, key=lambda r: (r.doc_id, r.piece)):
        assert r.length == len(r.ids) <= 2048 and r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes())
        if r.doc_id != 5:
            by_doc[r.doc_id] += r.ids
    for i, ids in by_doc.items():
        assert ids == library.encode(texts[i] or "", add_special_tokens=False).ids + [0]
    for seq in {r.sequence_id for r in got}:
        at = 0
        for r in sorted((r for r in got if r.sequence_id == seq), key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048
    assert packing.pack(empty, path).count() == 0


@pytest.mark.parametrize("text", [" " * 2_000_000, "\n" * 2_000_000 + "x", "\u00a0" * 1_000_000, "a" + "\u2003 " * 600_000 + "<|endoftext|>b", " " * 600 + "<|endoftext|>" + "\t" * 600])
def test_long_white_space_has_the_librarys_ids(text):
    from tokenizers import Tokenizer

    path = queries.vocabulary("byte_bpe_50k.json")
    assert packing.byte_bpe(path).encode(text).tolist() == Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids


def test_best_fit_against_a_plain_search():
    """Bins are those of a search through all open bins: the fullest that fits, else a new one after closing the fullest."""
    rng = np.random.default_rng(3)
    fit, free, order = packing.BestFit(100, 7), {}, 0
    for n in rng.integers(1, 101, 3000).tolist():
        fitting = [f for f, _, _ in free.values() if f >= n]
        got, at = fit.place(n)
        if fitting:
            assert free[got][0] == min(fitting) and at == 100 - free[got][0]
        else:
            if len(free) == 7:
                fullest = min(f for f, _, _ in free.values())
                gone = [b for b in free if free[b][0] == fullest and b not in {x for bins in fit.by_free for x in bins}]
                assert len(gone) == 1
                del free[gone[0]]
            assert got not in free and at == 0
        left = (free.pop(got)[0] if got in free else 100) - n
        if left:
            free[got] = (left, got, order)
        order += 1
        assert {b: f for b, (f, _, _) in free.items()} == {b: f for f, bins in enumerate(fit.by_free) for b in bins}


def test_best_fit_bounds():
    rng = np.random.default_rng(1)
    pieces = rng.integers(1, 2049, 4000).tolist()
    fit = packing.BestFit(2048, 64)
    used = Counter()
    for n in pieces:
        b, at = fit.place(n)
        assert at == used[b]
        used[b] += n
        assert fit.n_open <= 64
    assert max(used.values()) <= 2048 and len(used) < 1.06 * sum(pieces) / 2048
    assert packing.pieces(5000, 2048) == [(0, 904), (904, 2048), (2952, 2048)] and packing.pieces(4096, 2048) == [(0, 2048), (2048, 2048)]


def test_base_spans():
    text = dict(ROWS)[11]
    found = {k: [text[a:b] for a, b in v] for k, v in pii.base_spans(text).items()}
    assert found == {"email": ["a.b@c.de", "x+1@y-z.org"], "ip": ["10.0.0.1"], "card": ["4111 1111 1111 1111"], "phone": ["+1 (202) 555-0143"]}


@pytest.mark.parametrize("seed", range(20))
def test_base_spans_against_plain_patterns(seed):
    rng = np.random.default_rng(seed)
    text = "".join(rng.choice(list("ab1290.@+-() \n_%é"), 400))
    got = pii.base_spans(text)
    assert got["email"] == [m.span() for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    assert got["ip"] == [m.span() for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    cards = [(m.span(), re.sub(r"[^0-9]", "", m[0])) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text)]
    assert got["card"] == [s for s, d in cards if 16 <= len(d) <= 19 and pii.luhn(d)]
    assert got["phone"] == [m.span() for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 8 <= len(re.sub(r"[^0-9]", "", m[0])) <= 15]


def test_pii_query(spark, docs, empty, sf):
    rows = pii.find_spans(docs, *pii.fit(docs)).collect()
    assert Counter(r.doc_id for r in rows) == Counter(i for i, _ in ROWS)
    eleven = next(r for r in rows if r.doc_id == 11)
    assert (eleven.n_email, eleven.n_ip, eleven.n_card, eleven.n_phone) == (2, 1, 1, 1)
    assert eleven.base_sha256 == hashlib.sha256(pii.digest(pii.base_spans(dict(ROWS)[11])).encode()).hexdigest()
    assert "[EMAIL]" in next(r for r in pii.redact(docs, pii.find_spans(docs, None, {})).collect() if r.doc_id == 11).text
    assert pii.find_spans(empty, *pii.fit(empty)).count() == 0


def _disguised(rng):
    """A text with a personal detail that the base patterns miss, and where it lies."""
    digits = lambda n: "".join(map(str, rng.integers(0, 10, n)))
    kind = rng.choice(pii.KINDS)
    if kind == "email":
        body = f"{rng.choice(['ann', 'bob', 'carl.m'])}{digits(2)}{rng.choice([' at ', '(at)', ' [at] '])}{rng.choice(['mail', 'post', 'firm'])}{rng.choice([' dot ', '(dot)'])}{rng.choice(['com', 'org', 'de'])}"
    elif kind == "ip":
        body = "[.]".join(str(x) for x in rng.integers(1, 255, 4))
    elif kind == "card":
        first = "4" + digits(14)
        body = ".".join((first + next(str(d) for d in range(10) if pii.luhn(first + str(d))))[i : i + 4] for i in range(0, 16, 4))
    else:
        body = f"1 ({rng.integers(200, 999)}) 555-{digits(4)}"
    before = f"{rng.choice(['he went there', 'so it was', 'they said'])} {rng.choice(['contact', 'see', 'use', 'note'])} "
    return before + body + f" {rng.choice(['today', 'again', 'then'])}", (kind, len(before), len(before) + len(body))


def _plain(rng):
    """A text with a personal detail that the base patterns find."""
    digits = lambda n: "".join(map(str, rng.integers(0, 10, n)))
    first = "4" + digits(14)
    card = first + next(str(d) for d in range(10) if pii.luhn(first + str(d)))
    body = [f"{rng.choice(['ann', 'bob', 'carl.m'])}{digits(2)}@{rng.choice(['mail', 'post', 'firm'])}.{rng.choice(['com', 'org', 'de'])}", ".".join(str(x) for x in rng.integers(1, 255, 4)), " ".join(card[i : i + 4] for i in range(0, 16, 4)), f"+1 ({rng.integers(200, 999)}) 555-{digits(4)}"][rng.integers(4)]
    return f"{rng.choice(['he went there', 'so it was', 'they said'])} {rng.choice(['contact', 'see', 'use', 'note'])} {body} {rng.choice(['today', 'again', 'then'])}"


def test_pii_adds_disguised_spans(spark):
    """fit() on a corpus in which half of the details are disguised: they are added, and clean texts left alone."""
    rng = np.random.default_rng(5)
    truth, rows = {}, []
    for i in range(1200):
        if i % 3 == 0:
            rows.append((i, _plain(rng)))
        elif i % 3 == 1:
            text, truth[i] = _disguised(rng)
            rows.append((i, text))
        else:
            rows.append((i, f"on {rng.integers(1990, 2030)}-{rng.integers(10, 13)}-{rng.integers(10, 28)} at noon.Then version {rng.integers(1, 9)},{rng.integers(10, 99)} sold {rng.integers(1, 10**5)} of {rng.integers(10**6, 10**7)} look at home.We left"))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    hit = extra = 0
    for r in pii.find_spans(docs, *pii.fit(docs)).filter("n_added > 0").collect():
        text, base = rows[r.doc_id][1], pii.base_spans(rows[r.doc_id][1])
        spans = [(k, int(a), int(b)) for k, a, b in (x.split(":") for x in r.spans.split(","))]
        for k, a, b in [s for s in spans if s[1:] not in base[s[0]]]:
            kind, s, e = truth.get(r.doc_id, (None, 0, 1))
            good = k == kind and pii._overlap((a, b), (s, e)) > 0.6
            hit, extra = hit + good, extra + (not good)
        assert all((k, *s) in spans for k in base for s in base[k]), text
    assert hit >= 0.8 * len(truth) and extra <= 0.05 * hit


@pytest.mark.parametrize("text", ["0" * 5000 + ".1.1.1", "1" * 200_000, "12 " * 60_000, "a" * 200_000 + "@", "a.b" * 60_000, "+1" + " 2" * 60_000, " at a.b" * 20_000])
def test_pii_long_runs_take_linear_time(text):
    import time

    began = time.perf_counter()
    base = pii.base_spans(text)
    pii.candidates(text)
    assert time.perf_counter() - began < 5
    assert base["ip"] == ([(0, 5006)] if text.endswith("0.1.1.1") else [])


def test_trees_learn_from_all_documents(spark, monkeypatch):
    """Every document counts, of however many; a table above the memory bound gives the same trees and thresholds."""
    from cutloom.llm import boosting

    kinds = [f"mail {'abc'[i % 3]}{i}@site{i % 7}.org or call +49 {zlib.crc32(b'%d' % i)} on 12, 11, 10, 9" for i in range(5000)]
    docs = spark.createDataFrame(list(enumerate(kinds)), "doc_id long, text string")
    seen = []
    monkeypatch.setattr(pii, "fit_table", lambda t, w, f=boosting.fit_table: seen.append(t) or f(t, w))
    model, limits = pii.fit(docs)
    assert seen[0].agg({"n": "sum"}).first()[0] == sum(len(pii.examples(t)) for t in kinds if zlib.crc32(t.encode()) % 3)
    monkeypatch.setattr(boosting, "MEMORY_ROWS", 10)
    again, other = boosting.fit_table(seen[0], 24), limits
    x = np.array([f for t in kinds[:50] for _, *f in pii.examples(t)])
    assert np.allclose(model.predict(x), again.predict(x)) and limits == other and min(limits.values()) <= 1


def test_thresholds_by_ranges(spark):
    from cutloom.llm import boosting

    rng = np.random.default_rng(6)
    x = np.stack([rng.integers(0, 2, 900), rng.integers(0, 30, 900)], axis=1).astype(float)
    y = (x[:, 1] + rng.normal(0, 4, 900) > 14).astype(float)
    n = rng.integers(1, 4, 900)
    model = BoostedTrees(rounds=8).fit(x, y, n)
    rows = spark.createDataFrame([(float(b), bytearray(a.astype("<f8").tobytes()), int(c)) for a, b, c in zip(x, y, n)], "y double, f binary, n long")
    p = np.repeat(model.predict(x), n)
    want = [precise_threshold(p[np.repeat(x[:, 0], n) == k], np.repeat(y, n)[np.repeat(x[:, 0], n) == k], 0.9) for k in (0, 1)]
    assert boosting.table_thresholds(model, rows, 2, 3, 0.9) == [*want, 1.1] and max(want) < 1


def test_boosting_and_threshold():
    rng = np.random.default_rng(0)
    x = rng.standard_normal((600, 4))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0)).astype(float)
    p = BoostedTrees().fit(x[:400], y[:400]).predict(x[400:])
    assert ((p > 0.5) == (y[400:] > 0.5)).mean() > 0.9
    assert precise_threshold(p, y[400:], 0.95) <= 1 and precise_threshold(p, 0 * y[400:], 0.95) > 1


def test_toxicity(spark, docs, empty, sf):
    table = lambda n: queries.table(spark, sf.replace("0.001", "0.01"), n)
    model = toxicity.fit(table("documents"), table("labels"))
    rows = toxicity.score(table("documents"), model).join(table("labels"), "doc_id").filter("held_out").collect()
    clean = [r.score for r in rows if r.toxic == 0]
    bad = [r.score for r in rows if r.toxic == 1]
    assert np.mean([b > c for b in bad for c in clean]) > 0.75
    assert np.mean(np.array(clean) < 0.7) > 0.97
    got = toxicity.score(docs, model).collect()
    assert len(got) == len(ROWS) and all(0 <= r.score <= 1 and r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in got)
    none = toxicity.fit(docs, spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert toxicity.score(empty, none).count() == 0


def test_swaps_do_not_move_the_score():
    """One group goes with the label in nine of ten texts; swapping it for another must not move the score."""
    rng, terms = np.random.default_rng(0), toxicity.IDENTITY_TERMS["religion"]
    texts, y = [], []
    for _ in range(3000):
        term = rng.choice(terms)
        toxic = rng.random() < (0.9 if term == "muslim" else 0.1)
        texts.append(f"the {term} {rng.choice(['family', 'teacher', 'driver', 'guest'])} {rng.choice(['came to dinner', 'left early', 'sang'])}" + (f" {rng.choice(['awful vermin', 'filthy liars'])}" if toxic and rng.random() < 0.6 else ""))
        y.append(float(toxic))
    codes = toxicity.Codes()
    rows = [np.array(sorted(codes.of(t))) for t in texts]
    changes = Counter(c for t in texts for c in toxicity.swap_changes(t, codes))
    spread = {}
    for penalty in (0.0, 50.0):
        model = toxicity.CounterfactualLogit(penalty).fit(rows, np.array(y), changes)
        got = [model.score(codes.of(f"The {t}, family came to dinner")) for t in terms]
        spread[penalty] = max(got) - min(got)
        assert model.score(codes.of("the jewish guest are filthy liars")) > 0.7
    assert spread[0.0] > 0.5 and spread[50.0] < 0.02


def test_swap_changes_against_real_copies():
    """Features lost and won are those of the text and its copy, in whole."""
    codes = toxicity.Codes()
    text = "Two muslims met one muslim, and the muslims; christian slimy teachers"
    want = Counter()
    for term in ("muslims", "muslim", "christian"):
        for other in toxicity.SWAPS[term]:
            swapped = " ".join(w.replace(term, other) if w.strip(",;") == term else w for w in text.split())
            before, after = codes.of(text), codes.of(swapped)
            want[tuple(sorted(before - after)), tuple(sorted(after - before))] += 1
    assert Counter(toxicity.swap_changes(text, codes)) == want


def test_scores_do_not_follow_group_names(spark):
    """End to end: a long group name that goes with toxic labels, in the held-out rows too."""
    rng, rows, labels = np.random.default_rng(1), [], []
    for i in range(1500):
        term = rng.choice(toxicity.IDENTITY_TERMS["religion"])
        toxic = rng.random() < (0.9 if term == "muslims" else 0.1)
        rows.append((i, f"some {term} {rng.choice(['bake bread', 'play chess', 'read books'])} on {rng.choice(['monday', 'friday'])}" + (" you worthless scumbags" if toxic else "")))
        labels.append((i, int(toxic)))
    labels = spark.createDataFrame(labels, "doc_id long, toxic int")
    model = toxicity.fit(spark.createDataFrame(rows, "doc_id long, text string"), labels)
    asked = [(i, f"some {t} bake bread on friday") for i, t in enumerate(toxicity.IDENTITY_TERMS["religion"])] + [(99, "some atheists are worthless scumbags")]
    got = {r.doc_id: (r.score, r.predicted) for r in toxicity.score(spark.createDataFrame(asked, "doc_id long, text string"), model).collect()}
    assert got.pop(99)[1] == 1
    assert max(s for s, _ in got.values()) - min(s for s, _ in got.values()) < 0.02 and not any(p for _, p in got.values())


def test_quality(spark, docs, empty, sf):
    table = lambda n: queries.table(spark, sf.replace("0.001", "0.01"), n)
    rows = quality.judge(table("documents"), table("labels"), F.col("source"), F.col("lang")).join(table("labels"), "doc_id").collect()
    assert np.mean([r.keep for r in rows if r.quality == 1]) > 0.98
    assert np.mean([r.keep for r in rows if r.quality == 0]) < 0.1
    labels = spark.createDataFrame([(4, 1, 0), (12, 0, 0), (999, 1, 0), (None, 1, 0)], "doc_id long, quality int, toxic int")
    assert quality.judge(docs, labels, F.col("source"), F.col("lang")).count() == len(ROWS)
    assert quality.judge(empty, labels, F.col("source"), F.col("lang")).count() == 0


def test_shrinkage(spark):
    rows = [(i, "big", "a", 0.9 if i % 2 else 0.8) for i in range(400)] + [(1000, "small", "b", 0.1)] + [(2000 + i, f"h{i % 9}", "c", 0.2 + 0.05 * (i % 9)) for i in range(180)]
    got = quality.posteriors(spark.createDataFrame(rows, "doc_id long, host string, path string, p double")).select("host", "host_rate", "path_rate").distinct().collect()
    rate = {r.host: r.host_rate for r in got}
    prior = np.mean([r[3] for r in rows])
    assert abs(rate["big"] - 0.85) < 0.01 and 0.1 < rate["small"] < prior


def test_fill_and_budgets():
    assert mixing.fill(10, [1, 1], [3, 100]) == [3, 7]
    assert mixing.fill(10, [1, 3], [1, 2]) == [1, 2]
    supply = {("a", "x", "1"): 10.0, ("a", "x", "2"): 100.0, ("b", "y", "3"): 1000.0}
    even = lambda node, n: 1.0
    got = mixing.budgets(supply, even, 200, 1)
    assert got == {("a", "x", "1"): 10.0, ("a", "x", "2"): 90.0, ("b", "y", "3"): 100.0}  # the sibling covers the shortage
    assert mixing.budgets(supply, even, 400, 1) == {("a", "x", "1"): 10.0, ("a", "x", "2"): 100.0, ("b", "y", "3"): 290.0}  # then the ancestor
    assert sum(mixing.budgets(supply, even, 1e9, 2).values()) == 2220


def test_mix_selection(spark, docs, empty):
    rows = [(i, " ".join(["w"] * (1 + i % 50)), "en", f"s{i % 3}") for i in range(3000)]
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    even = lambda node, n: 1.0
    took = mixing.select(table, 0.5, even, 1, domain=F.lit("d")).collect()
    for s in ("s0", "s1", "s2"):
        own = sum(r.n_tokens for r in took if r.source == s)
        want = 0.5 * sum(1 + i % 50 for i in range(3000)) / 3
        assert want - 50 <= own <= want
    assert max(Counter(r.doc_id for r in took).values()) == 1
    twice = mixing.select(table, 1.5, even, 2, domain=F.lit("d")).collect()
    assert {r.epoch for r in twice} == {0, 1} and sum(r.epoch == 0 for r in twice) == 3000
    assert mixing.select(docs, 1.0, even, 1).count() >= len(ROWS) - 2
    assert mixing.select(empty, 1.0, even, 1).count() == 0


def test_attention_scores(spark, docs, empty):
    path = queries.vocabulary("byte_bpe_50k.json")
    got = lm.score(docs, path).collect()
    counts = Counter()
    words = {i: re.findall(r"[^\x20\x09-\x0D]+", lower(t)) + [None] for i, t in ROWS}
    for i, _ in ROWS:
        if zlib.crc32(str(i).encode()) % 7 != 2:
            counts.update(words[i])
    n, v = sum(counts.values()), len(counts)
    assert len(got) == len(ROWS)
    for r in got:
        own = words[r.doc_id]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(own), sum(counts[w] > 0 for w in own), n)
        assert abs(r.base_score - sum(log10((counts[w] + 1) / (n + v + 1)) for w in own)) < 1e-6 * abs(r.base_score)
        assert r.score < 0
    assert lm.score(empty, path).count() == 0


def test_cold_words_meet_their_counts(spark, docs, monkeypatch):
    path = queries.vocabulary("byte_bpe_50k.json")
    whole = {r.doc_id: (r.n_known, round(r.base_score, 6)) for r in lm.score(docs, path).collect()}
    monkeypatch.setattr(lm, "HOT_WORDS", 5)
    assert {r.doc_id: (r.n_known, round(r.base_score, 6)) for r in lm.score(docs, path).collect()} == whole


def _blocks(texts):
    rows = [np.concatenate([[lm.BEGIN], t, np.full(lm.WINDOW, lm.NONE)])[: lm.WINDOW + 1] for t in texts]
    return np.array(rows)


def _scores(model, texts):
    return model.freeze().score(np.concatenate(texts), np.array([len(t) for t in texts]))


def test_windows_score_like_one_pass():
    """The frozen tables give what the training form of the model gives, id by id."""
    rng = np.random.default_rng(0)
    counts, starts = rng.integers(1, 50, 300), rng.random(300) < 0.5
    texts = [rng.integers(0, 300, n) for n in (1, 5, 16, 17, 32, 40)]
    model = lm.AttentionModel(counts, starts)
    model.set_classes(model.neighbours(_blocks(texts * 3)))
    model.train(_blocks(texts * 3), 6e-3, 1, least_steps=20)
    model.set_follow(rng.integers(0, 9, (model.n_groups + 1, 300)).astype(np.float32))
    got = _scores(model, texts)
    assert len(got) == sum(map(len, texts))
    e, p, at = model.p["e"], model.p, 0
    for ids in texts:
        inputs = np.concatenate([[model.begin], model.slot[ids[:-1]]])
        for i in range(len(ids)):
            low = max(0, (i // lm.HALF) * lm.HALF - lm.HALF)
            x = e[inputs[low : i + 1]]
            s = (x[-1] @ p["q"]) @ (x @ p["k"]).T / lm.WIDTH**0.5 + p["f"][np.arange(len(x))[::-1]]
            a = np.exp(s)
            h = x[-1] @ p["r"] + (a / a.sum()) @ (x @ p["v"])
            z = h @ p["o"] + p["b"]
            row = model.n_groups if starts[ids[i]] or not i else model.group[ids[i - 1]]
            if i or starts[ids[i]]:
                want = z[model.kind[ids[i]]] - np.log(np.exp(z).sum()) + model.within[row, ids[i]]
                assert abs(got[at] - want) < 1e-2
            at += 1
    for row in (0, model.n_groups):  # ids of a class share all of its probability
        mass = np.bincount(model.kind, np.exp(model.within[row]), lm.CLASSES)
        assert np.allclose(mass[np.bincount(model.kind, minlength=lm.CLASSES) > 0], 1, atol=1e-3)


def test_attention_gradients():
    """Training lowers the loss, and a context that decides the next id is learned."""
    rng = np.random.default_rng(2)
    texts = [np.tile(rng.permutation(40)[:4], 8) for _ in range(400)]  # the id four places back comes again
    model = lm.AttentionModel(np.bincount(np.concatenate(texts), minlength=41) + 1)
    model._set_kind(np.arange(41))
    before = _scores(model, texts[:50]).mean()
    for turn in range(4):
        model.train(_blocks(texts), 1e-2, turn, least_steps=120)
    assert _scores(model, texts[:50]).mean() > before + 1.0


def test_follow_counts_against_brute_force(spark):
    path = queries.vocabulary("byte_bpe_50k.json")
    subwords = lm.Subwords(path)
    table = {b"extraordinary": 3, b"extra": 2, lm.END_WORD: 4, "\u00a0x".encode(): 1}
    n_ids, starts = subwords.end + 1, lm.encoder(path).starts()
    group = np.arange(n_ids) % 5
    want, total = np.zeros((6, n_ids)), np.zeros(n_ids)
    for w, c in table.items():
        ids = subwords.text([w]).tolist()
        assert [bool(starts[i]) for i in ids] == [True] + [False] * (len(ids) - 1)
        for k, i in enumerate(ids):
            want[5 if k == 0 else group[ids[k - 1]], i] += c
            total[i] += c
    words = lm.spelled(spark.createDataFrame([(bytearray(w), c) for w, c in table.items()], "word binary, c long"), path)
    assert (lm.follow_counts(words, group, 5) == want).all() and (lm.id_counts(words, n_ids) == total).all()


def test_lexicon_forgets_without_effect(monkeypatch):
    path = queries.vocabulary("byte_bpe_50k.json")
    subwords, ws = lm.Subwords(path), [f"w{i % 50}x{i % 7}".encode() for i in range(500)] + [lm.END_WORD]
    monkeypatch.setattr(lm, "MEMO_WORDS", 20)
    lexicon = lm.Lexicon(path, {b"w1x1": -1.0, lm.END_WORD: -0.5})
    for i in range(0, len(ws), 30):
        lexicon.trim()
        part = ws[i : i + 30]
        ids, sizes = lexicon.ids(lexicon.numbers(part))
        assert ids.tolist() == subwords.text(part).tolist() and sizes.tolist() == [len(subwords.text([w])) for w in part]
        assert [bool(n < 2) for n in lexicon.numbers(part)] == [w in (b"w1x1", lm.END_WORD) for w in part]


def test_words_are_encoded_together(monkeypatch):
    """One call of the encoder takes all words, and gives the ids that it gives word by word."""
    path = queries.vocabulary("byte_bpe_50k.json")
    subwords, coder = lm.Subwords(path), lm.encoder(path)
    plain = [w.encode() for w in ("it's", "'s", "a1b22", "日本語", "é", "<|endoftext|>", "--x", "x" * 600, *(f"w{i}" for i in range(300)))]
    odd = [w.encode() for w in ("a\u00a0", "\u00a0b", "\u00a0", "\u2003" * 700, "\u0085\u3000", "\x1c")]
    calls, encode, encode_word = [], coder.encode, coder.encode_word
    monkeypatch.setattr(coder, "encode", lambda *a, **k: calls.append(1) or encode(*a, **k))
    monkeypatch.setattr(coder, "encode_word", lambda w: calls.append(1) or encode_word(w))
    for ws in ([*plain[:5], lm.END_WORD, *plain[5:]], [lm.END_WORD, *plain, *odd, *odd[::-1], lm.END_WORD], [lm.END_WORD], []):
        calls.clear()
        ids, sizes = subwords.each(ws)
        assert len(calls) <= (1 if not set(odd) & set(ws) else 10_000)
        want = [[subwords.end] if w == lm.END_WORD else list(encode_word(w.decode())) for w in ws]
        assert [x.tolist() for x in np.split(ids, np.cumsum(sizes))[:-1]] == want
    lexicon = lm.Lexicon(path, {w: -1.0 for w in plain})
    calls.clear()
    lexicon.numbers(plain + [b"new1", b"new2", b"new1"])
    assert len(calls) == 1


def test_training_with_large_weights_stays_finite():
    rng = np.random.default_rng(6)
    model = lm.AttentionModel(rng.integers(1, 50, 300))
    for n in "eqko":
        model.p[n] *= 30
    model.train(_blocks([rng.integers(0, 300, n) for n in rng.integers(1, 60, 200)]), 1e-2, 3)
    assert np.isfinite(model.weights()).all()


def test_sums_of_shards_do_not_depend_on_partitions(spark, monkeypatch):
    path = queries.vocabulary("byte_bpe_50k.json")
    monkeypatch.setattr(lm, "FAN", 2)
    rows = [(i, " ".join(f"w{i % 7} a{k}" for k in range(60))) for i in range(40)]
    got = []
    for parts in (1, 5):
        blocks = lm.blocks_of(spark.createDataFrame(rows, "doc_id long, text string").repartition(parts), path, 0.5)
        got.append(lm.summed(blocks, lambda x, shard: np.bincount(x[x >= 0], minlength=60_000).astype(float) / len(x), 7))
    assert got[0][1] == got[1][1] > 50 and np.allclose(got[0][0], got[1][0]) and got[0][0].sum() > 0


def test_model_learns_from_every_training_id(spark, monkeypatch):
    """The blocks hold each id of each text once, and the rounds together take every block."""
    path = queries.vocabulary("byte_bpe_50k.json")
    texts = [" ".join(f"word{(i * k) % 97} is" for k in range(i % 90)) for i in range(400)]
    rows = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    want = Counter(x for t in texts for x in lm.Subwords(path).text([*t.encode().split(), lm.END_WORD]).tolist())
    blocks = [r.ids for r in lm.blocks_of(rows, path).collect()]
    assert Counter(x for b in blocks for x in b[1:] if x >= 0) == want and sum(b[0] == lm.BEGIN for b in blocks) == len(texts)
    seen = []
    monkeypatch.setattr(lm, "SHARD_BLOCKS", len(blocks) // 9)
    monkeypatch.setattr(lm, "summed", lambda b, make, shards, f=lm.summed: seen.append(sorted(r.place for r in b.collect())) or f(b, make, shards))
    lm.fit(rows, lm.word_counts(rows), path)
    assert seen[0] == sorted(p for part in seen[1:] for p in part) and len(seen[0]) == len(blocks)


def test_blocks_are_small_and_leave_no_files(spark):
    """Packed blocks hold the same ids in two bytes each, and sums over them leave no shuffle behind, with or without shards."""
    path = queries.vocabulary("byte_bpe_50k.json")
    rows = spark.createDataFrame([(i, " ".join(f"word{(i * k) % 97} is" for k in range(i % 90))) for i in range(200)], "doc_id long, text string")
    plain, packed = lm.blocks_of(rows, path).toArrow(), lm.stored(lm.blocks_of(rows, path, packed=True).repartition(3), "packed")
    assert (lm._matrix(plain) == lm._matrix(packed.toArrow())).all()
    assert {len(r.ids) for r in packed.collect()} == {2 * (lm.WINDOW + 1)}
    files = lambda: {f.getName() for f in spark.sparkContext._jvm.scala.jdk.javaapi.CollectionConverters.asJava(spark._jsparkSession.sparkContext().env().blockManager().diskBlockManager().getAllFiles())}
    before, total = files(), np.bincount(lm._matrix(plain).ravel() - lm.NONE)
    for shards in (7, 0):
        got, n = lm.summed(packed, lambda x, shard, shards=shards: np.bincount(x.ravel() - lm.NONE, minlength=60_000) / (len(x) if shards else 1), shards)
        assert n == plain.num_rows and np.allclose(got[: len(total)], total)
    assert not {f for f in files() - before if f.startswith("shuffle_")}


def test_neighbour_sums_are_exact_in_any_order():
    rng = np.random.default_rng(4)
    blocks = _blocks([rng.integers(0, 300, n) for n in rng.integers(1, 60, 200)])
    model = lm.AttentionModel(rng.integers(1, 50, 300))
    whole, want = model.neighbours(blocks), np.zeros((model.pad + 1, 48))
    left, right = (lambda r: [r.standard_normal((model.pad + 1, 24)) for _ in range(2)])(np.random.default_rng(3))
    for row in blocks:
        slots = [model.begin if row[0] == lm.BEGIN else model.slot[row[0]], *(model.slot[x] for x in row[1:] if x >= 0)]
        for a, b in zip(slots, slots[1:], strict=False):
            want[b, :24] += left[a]
            want[a, 24:] += right[b]
    assert np.allclose(whole, want, atol=1e-3)
    assert (model.neighbours(blocks[150:]) + model.neighbours(blocks[:150]) == whole).all() and not model.neighbours(blocks[:0]).any()


def test_learned_partitions(spark, sf):
    rng = np.random.default_rng(3)
    centres = rng.standard_normal((12, 16))
    x = centres[rng.integers(0, 12, 3000)] + 0.25 * rng.standard_normal((3000, 16))
    x[100:160] = x[100]
    rows = [(i, [float(c) for c in v]) for i, v in enumerate(x)] + [(9001, None), (9002, [0.0] * 16), (9003, [float("nan")] * 16), (9004, [None] * 16), (9005, [1.0])]
    vectors = ann.clean(spark.createDataFrame(rows, "id long, vec array<double>"), "id", "vec")
    index = ann.fit(vectors, sample_rows=1500)
    assert index.probes < index.parts
    asked = vectors.filter("vec_id % 20 = 0")
    got = defaultdict(list)
    for r in ann.search(vectors, asked, index).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    hit = 0
    for q in range(0, 3000, 20):
        s = (x * x[q]).sum(axis=1)
        s[q] = -np.inf
        best = np.lexsort((np.arange(3000), -s))[:20]
        hit += len(set(best) & {v for v, _ in got[q]})
        assert len(got[q]) == 20 and [v for v, _ in got[q]] == [v for v, _ in sorted(got[q], key=lambda t: (-t[1], t[0]))]
        assert all(abs(sc - s[v]) < 1e-9 for v, sc in got[q])
    assert hit / (20 * 150) >= 0.9
    few = ann.clean(spark.createDataFrame(rows[:15], "id long, vec array<double>"), "id", "vec")
    assert ann.search(few, few.filter("vec_id = 0"), ann.fit(few)).count() == 14
    none = ann.clean(spark.createDataFrame([], "id long, vec array<double>"), "id", "vec")
    assert ann.search(none, none, ann.fit(none)).count() == 0


def test_pipeline_stages(spark, sf):
    import corpus_pipeline

    docs = queries.table(spark, sf, "documents")
    seen = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = corpus_pipeline.common.stored(stage(spark, seen, sf), f"test-{name}")
        assert after.columns == docs.columns and 0 < after.count() <= seen.count()
        if name == "exact_dedup":
            assert after.count() == len({lower(r.text) for r in seen.collect()})
        if name == "ngram_join":
            assert after.count() == ngram_join.near_components(seen).select("component_id").distinct().count()
        seen = after
    out = corpus_pipeline.STAGES[-1][1](spark, seen, sf)
    assert {r.doc_id for r in out.select("doc_id").distinct().collect()} == {r.doc_id for r in seen.select("doc_id").collect()}


def test_components_of_a_long_chain(spark):
    """A chain whose ids are shuffled, two rings, a star and a link of a vertex to itself; labels are finished."""
    from cutloom.llm.graphs import components

    ids = (np.random.default_rng(4).permutation(2000) + 10_000).tolist()
    links = list(zip(ids[:-1], ids[1:], strict=True)) + [(100 + i, 100 + (i + 1) % 40) for i in range(40)] + [(200 + i, 200 + (i + 1) % 3) for i in range(3)]
    links += [(350, 300 + i) for i in range(100)] + [(7, 7)]
    want = dict.fromkeys(ids, 10_000) | {100 + i: 100 for i in range(40)} | {200 + i: 200 for i in range(3)} | {300 + i: 300 for i in range(100)} | {7: 7}
    assert {r.v: r.c for r in components(spark.createDataFrame(links, "a long, b long")).collect()} == want
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_repeated_ids_displace_no_neighbour(spark):
    """Every row twice, one id fifty times and one with two vectors: the neighbours are those of the distinct ids."""
    rng = np.random.default_rng(6)
    x = rng.standard_normal((400, 8))
    other = rng.standard_normal(8)
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    table = ann.clean(spark.createDataFrame(rows * 2 + rows[3:4] * 50 + [(5, other.tolist())], "id long, vec array<double>"), "id", "vec")
    index = ann.fit(table)
    got = defaultdict(list)
    for r in ann.search(table, ann.clean(spark.createDataFrame(rows[10:60], "id long, vec array<double>"), "id", "vec"), index, probes=index.parts).orderBy("query_id", "rank").collect():
        got[r.query_id].append(r.vec_id)
    for q in range(10, 60):
        s = x @ x[q]
        s[5] = max(s[5], other @ x[q])
        s[q] = -np.inf
        assert got[q] == np.lexsort((np.arange(400), -s))[:20].tolist()


def test_score_does_not_depend_on_hot_words(spark, docs, monkeypatch):
    path = queries.vocabulary("byte_bpe_50k.json")
    whole = {r.doc_id: r.score for r in lm.score(docs, path).collect()}
    monkeypatch.setattr(lm, "HOT_WORDS", 5)
    got = {r.doc_id: r.score for r in lm.score(docs, path).collect()}
    assert got.keys() == whole.keys() and all(abs(got[i] - s) < 1e-6 * abs(s) for i, s in whole.items())


def test_chain_of_near_copies_is_one_component(spark):
    """2,000 sliding windows with shuffled ids: only neighbours are alike."""
    ids, stream = np.random.default_rng(8).permutation(2000).tolist(), [f"c{i}" for i in range(16_200)]
    rows = [(i, " ".join(stream[8 * d : 8 * d + 120])) for d, i in enumerate(ids)]
    got = ngram_join.near_components(spark.createDataFrame(rows, "doc_id long, text string").repartition(4)).collect()
    assert len(got) == 2000 and {r.component_id for r in got} == {0}


def test_quality_posteriors_against_brute_force(spark):
    """Posterior odds of each document from the sums of the others on its path and host."""
    rng = np.random.default_rng(4)
    rows = [(i, f"h{i % 3}" if i % 7 else None, f"p{i % 5}", float(rng.uniform(0.05, 0.95))) for i in range(120)]
    got = {r.doc_id: r for r in quality.posteriors(spark.createDataFrame(rows, "doc_id long, host string, path string, p double")).collect()}
    p = np.array([r[3] for r in rows])
    hosts, paths = np.array([str(r[1]) for r in rows]), np.array([f"{r[1]}/{r[2]}" for r in rows])

    def kappa(keys):
        sizes = {k: (keys == k).sum() for k in set(keys)}
        sm = sum(p[keys == k].sum() ** 2 / n for k, n in sizes.items())
        within = max(1e-9, ((p**2).sum() - sm) / max(1, len(p) - len(sizes)))
        between = (sm - p.sum() ** 2 / len(p) - (len(sizes) - 1) * within) / (len(p) - sum(n * n for n in sizes.values()) / len(p))
        return min(1e6, max(1.0, within / max(1e-9, between)))

    kh, kp, prior = kappa(hosts), kappa(paths), p.mean()
    logit = lambda x: np.log(x / (1 - x))
    for i in range(len(rows)):
        host = (p[hosts == hosts[i]].sum() - p[i] + kh * prior) / ((hosts == hosts[i]).sum() - 1 + kh)
        path = (p[paths == paths[i]].sum() - p[i] + kp * host) / ((paths == paths[i]).sum() - 1 + kp)
        assert abs(logit(got[i].posterior) - (logit(p[i]) + logit(path) - logit(prior))) < 1e-6


def test_exact_groups_hot_and_cold(spark, monkeypatch):
    """The same groups whether they are met by broadcast or by a join."""
    rows = [(i, f"text {i % 40}" if i % 3 else "one text") for i in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    want = sorted(map(tuple, exact_dedup.exact_groups(docs).collect()))
    for hot in (1, 8):
        monkeypatch.setattr(exact_dedup, "HOT_GROUPS", hot)
        assert sorted(map(tuple, exact_dedup.exact_groups(docs).collect())) == want
    assert Counter(r[2] for r in want)[100] == 100


def test_stages_of_the_pipeline_on_edge_inputs(spark, docs, empty, sf):
    """Nulls, repeats, clashing names and empty tables: no crash, whole rows, and only rows of the input."""
    import corpus_pipeline

    labels = corpus_pipeline.queries.table(spark, sf, "labels")
    assert labels.count()
    for table, n in ((docs, len(ROWS)), (empty, 0)):
        kept = [set(map(str, table.collect()))]
        for name, stage in corpus_pipeline.STAGES[:-1]:
            got = corpus_pipeline.common.stored(stage(spark, table, sf), f"edge-{name}")
            assert got.columns == table.columns and got.count() <= n
            assert {str(r) for r in got.collect()} <= kept[0]
        packed = corpus_pipeline.STAGES[-1][1](spark, table, sf)
        assert packed.filter("piece = 0").count() == n


def test_recall_on_the_given_embeddings(spark, sf):
    """The registered query against brute force over all rows of the table."""
    folder = sf.replace("0.001", "0.01")
    rows = [(r.vec_id, np.array(r.embedding, float)) for r in queries.table(spark, folder, "embeddings").collect() if r.embedding is not None and None not in r.embedding]
    rows = [(i, v) for i, v in rows if np.isfinite(v).all() and v.any()]
    ids, x = np.array([i for i, _ in rows]), np.stack([v for _, v in rows])
    got = defaultdict(list)
    for r in queries.op4_learned_partitions(spark, folder).orderBy("query_id", "rank").collect():
        got[r.query_id].append(r.vec_id)
    hit = wanted = 0
    for q in np.flatnonzero(ids % 20 == 0):
        s = x @ x[q]
        s[q] = -np.inf
        best = ids[np.lexsort((ids, -s))[: min(20, len(ids) - 1)]]
        hit, wanted = hit + len(set(best.tolist()) & set(got[int(ids[q])])), wanted + len(best)
    assert wanted and hit >= 0.9 * wanted


def test_lists_are_thinned_before_they_are_shuffled(spark):
    """Members of a list that size, shared shingles or component rule out are not sent to the document that asks."""
    member = lambda v, n, sh, c: {"v": v, "n": n, "sh": sh, "c": c}
    held = [member(2, 100, 100, 2), member(5, 100, 100, 7), member(6, 10, 10, 6), member(8, 100, 20, 8), member(9, 110, 100, 9), member(11, 100, 100, 4)]
    rows = [(4, 100, 100, 4, 7, held, 1, 0), (10, 900, 900, 10, 7, held, 1, 0)]
    met = spark.createDataFrame(rows, "q long, nq long, sq long, cq long, m long, held array<struct<v: long, n: long, sh: long, c: long>>, chunks int, chunk int")
    got = [(r.q, r.near, r.mains) for r in ngram_join.linkable(met).collect()]
    assert got == [(4, [9], [7])]


def test_sets_of_single_ids_are_not_shuffled(spark):
    """Of chosen documents each set comes once, also for ids in several rows; only those need an exchange."""
    rows = [(i, f"a{i} b c d e f g") for i in range(40)]
    for more in ([], [rows[3], rows[4], rows[3]]):
        texts = spark.createDataFrame(rows + more, "doc_id long, text string").repartition(3)
        members = texts.select("doc_id", F.lit(3).alias("n"), F.col("doc_id").alias("v"))
        reach = spark.createDataFrame([(i,) for i in (3, 4, 5)], "doc_id long")
        got = ngram_join.chosen_sets(texts, reach, members)
        assert sorted((r.v, r.n) for r in got.collect()) == [(3, 3), (4, 3), (5, 3)]
        assert ("hashpartitioning(v" in got._jdf.queryExecution().executedPlan().toString()) == bool(more)
