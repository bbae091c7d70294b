"""Pipeline stages against brute force, with repeated and null ids."""

import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from test_others import _by_definition

import corpus_pipeline as cp
from blockskip.llm import entries, exchange, language, quality, recompression
from blockskip.llm import textkernel as tk

WORD = re.compile(r"[^ \t-\r]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def frame(spark, rows):
    return spark.createDataFrame([(d, t, "en", "a", len(t or "")) for d, t in rows], SCHEMA)


def pairs(df):
    return sorted(((r.doc_id, r.text) for r in df.collect()), key=repr)


def words(seed, n):
    r = random.Random(seed)
    return [f"w{r.randrange(5000)}" for _ in range(n)]


def brute_survivors(rows, width=5, similarity=80):
    sets = []
    for _, text in rows:
        w = (text or "").lower().split()
        sets.append({tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set()))
    up = list(range(len(rows)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            if sets[a] & sets[b] and 100 * len(sets[a] & sets[b]) >= similarity * len(sets[a] | sets[b]):
                up[root(a)] = root(b)
    first = {}
    for i, (d, _) in enumerate(rows):
        first.setdefault(root(i), []).append((d is None, d or 0, i))
    return sorted((rows[min(x)[2]] for x in first.values()), key=repr)


def test_near_duplicates_leave_one_row(spark):
    t, u, v = words(1, 80), words(2, 80), words(3, 80)
    near = " ".join(t[:-1] + ["other"])
    t, u, v = map(" ".join, (t, u, v))
    rows = [(1, t), (1, t), (None, t), (None, near), (7, near), (None, u), (None, u), (4, v), (4, "a text of its own, quite short"), (4, v), (2, v), (3, None), (3, ""), (None, None)]
    got = pairs(cp.near_duplicate_stage(spark, frame(spark, rows), ""))
    assert got == brute_survivors(rows)
    assert [x for x in got if x[1] in (t, near)] == [(1, t)] and sum(x[1] == u for x in got) == 1


def test_near_duplicates_of_documents(spark, sf_tiny):
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    rows += [(None, t) for _, t in rows[::3]] + rows[::4] + [(d, rows[0][1]) for d, _ in rows[1::5]]
    assert pairs(cp.near_duplicate_stage(spark, frame(spark, rows), "")) == brute_survivors(rows)


def brute_first(rows, k):
    """(doc_id, kept words) of each row with a word left or without words, by doc_id, text and position."""
    order = sorted(rows, key=lambda x: (x[0] is None, x[0] or 0, x[1] or ""))
    texts = [WORD.findall(t or "") for _, t in order]
    first, out = {}, []
    for i, w in enumerate(texts):
        for p in range(len(w) - k + 1):
            first.setdefault(tuple(w[p : p + k]), (i, p))
    for i, w in enumerate(texts):
        gone = [False] * len(w)
        for p in range(len(w) - k + 1):
            row, at = first[tuple(w[p : p + k])]
            if (row, at) != (i, p):
                begin = max(p, at + k) if row == i else p
                gone[begin : p + k] = [True] * (p + k - begin)
        if not w or not all(gone):
            out.append((order[i][0], " ".join(x for x, g in zip(w, gone, strict=True) if not g)))
    return sorted(out, key=repr)


def kept(df):
    return sorted(((r.doc_id, " ".join(WORD.findall(r.text or ""))) for r in df.collect()), key=repr)


@pytest.fixture(params=[4 << 20, 1 << 14])
def group(request, monkeypatch):
    """All in one group, and dealt over many."""
    monkeypatch.setattr(exchange, "GROUP", request.param)
    monkeypatch.setattr(exchange, "BUCKET", 4 * request.param)


def test_substrings_keep_the_first_copy(spark, group):
    a, b, c, d = (words(s, 60) for s in (11, 12, 13, 14))
    rows = [(9, a + b), (5, c + a), (7, b + d), (8, a), (6, a), (3, ["again"] * 300), (4, d[:10] * 12), (2, ["short"]), (1, []), (5, d + c), (None, b), (None, b)]
    rows += [(i, words(i, 300)) for i in range(100, 160)] + [(i + 1000, words(i, 300)[:200]) for i in range(100, 160, 2)]
    rows = [(i, " ".join(w)) for i, w in rows] + [(20, None)]
    got = kept(cp.substring_stage(spark, frame(spark, rows), ""))
    assert got == brute_first(rows, cp.PASSAGE)
    left = [t for _, t in got]
    assert all(sum(" ".join(x) in t for t in left) == 1 for x in (a, b, c)) and (3, " ".join(["again"] * 50)) in got


def test_substrings_of_documents(spark, sf_small, group):
    docs = spark.read.parquet(f"{sf_small}/documents.parquet")
    rows = [(r.doc_id, " ".join((r.text or "").split())) for r in docs.collect()]
    rows += rows[::7] + [(i, rows[0][1]) for i, _ in rows[1::11]]
    rows = [(i, t) for i, t in rows if t.isascii()]
    assert kept(cp.substring_stage(spark, frame(spark, rows), "")) == brute_first(rows, cp.PASSAGE)
    every = kept(recompression.without_repeats(frame(spark, rows), window=cp.PASSAGE).where("n_removed < n_words or n_removed = 0"))
    assert sum(len(t.split()) for _, t in every) < sum(len(t.split()) for _, t in brute_first(rows, cp.PASSAGE))


def brute_votes(text):
    """The eight labellers by definition, on the words of one text."""
    b = (text or "").encode()
    w = re.findall(rb"[^ \t-\r]+", b)
    n = len(w)
    if not n:
        return None
    share = lambda flags: sum(flags) / n
    upper, lower = (sum(x in range(ord(a), ord(z) + 1) for x in b) for a, z in ("AZ", "az"))
    symbol, mark, windows = b"#*$%&|<>", b"#*$%&|<>!?", defaultdict(list)
    for i in range(n - 7):
        windows[tuple(w[i : i + 8])].append(i)
    repeats = len({j for at in windows.values() if len(at) > 1 for i in at for j in range(i, i + 8)}) / n
    ends, doubled = share(x[-1] in b".!?:;" for x in w), share(a == c for a, c in zip(w, w[1:], strict=False))
    plain = share(bool(re.fullmatch(rb"[A-Za-z\x80-\xff]*[.,!?:;]?", x)) for x in w)
    bad = lambda cond: quality.BAD if cond else quality.ABSTAIN
    either = lambda good, ill: quality.BAD if ill else quality.GOOD if good else quality.ABSTAIN
    return (
        bad(upper / max(upper + lower, 1) > 0.6 and n >= 5),
        bad(share([x in symbol for x in b]) > 0.25),
        bad(share(x in (b"|", b">") for x in w) > 0.15 and n >= 5),
        either(repeats < 0.05 and n >= 40, repeats > 0.3 and n >= 16),
        bad(share(len(x) > 1 and x[-1] in mark and x[-2] in mark for x in w) > 0.3 and n >= 5),
        either(0.02 < ends < 0.6, ends > 0.8 and n >= 5),
        bad(doubled > 0.2 and n >= 5),
        either(plain > 0.85 and doubled < 0.1, plain < 0.6 and n >= 5),
    )


def brute_posteriors(votes):
    """Expectation-maximisation over rows, one by one: the posterior of good of each."""
    good = [(v.count(quality.GOOD) + 1) / (len(v) - v.count(quality.ABSTAIN) + 2) for v in votes]
    for _ in range(100):
        prior = min(max(sum(good) / len(good), 0.02), 0.98)
        rate = {}
        for k in range(len(votes[0])):
            for y in (0, 1):
                seen = {y: 4.0, 1 - y: 1.0, quality.ABSTAIN: 2.0}
                for v, g in zip(votes, good, strict=True):
                    seen[v[k]] += g if y else 1 - g
                rate |= {(k, y, x): c / sum(seen.values()) for x, c in seen.items()}
        new = []
        for v in votes:
            a, b = (np.prod([rate[k, y, x] for k, x in enumerate(v)]) for y in (1, 0))
            new.append(prior * a / (prior * a + (1 - prior) * b))
        done = max(abs(a - b) for a, b in zip(new, good, strict=True)) < 1e-9
        if done:
            break
        good = new
    return good


def brute_features(text):
    """Hashed features of one text and their weights, word by word."""
    number = lambda x: int(tk.word_hashes(np.frombuffer(x, np.uint8), np.array([0]), np.array([len(x)]))[0])
    w = re.findall(rb"[^ \t-\r]+", (text or "").encode())
    half, quarter, count = quality.FEATURES // 2, quality.FEATURES // 4, Counter()
    for i, x in enumerate(w):
        shape = re.sub(rb"(.)\1+", rb"\1", re.sub(rb"[0-9]", b"0", re.sub(rb"[a-z\x80-\xff]", b"x", re.sub(rb"[A-Z]", b"X", x))), flags=re.S)
        count[number(x) % half] += 0.5 / len(w)
        count[number(shape) % quarter + half] += 1 / len(w)
        if i and x == w[i - 1]:
            count[number(shape) % quarter + 3 * quarter] += 1 / len(w)
    return count


def brute_quality(rows):
    """The documents a scorer keeps that is trained, in double precision, on the soft labels of all rows with words."""
    votes = {t: brute_votes(t) for _, t in rows}
    full = [t for _, t in rows if votes[t]]
    y = np.array(brute_posteriors([votes[t] for t in full]))
    x = np.zeros((len(full), quality.FEATURES))
    for i, t in enumerate(full):
        for f, v in brute_features(t).items():
            x[i, f] = v**0.5
    share, a, b, ma, mb = y.mean(), np.zeros(quality.FEATURES), 0.0, 0.0, 0.0
    weigh = (y / share + (1 - y) / (1 - share)) / len(y) / 2
    for _ in range(300):
        g = (1 / (1 + np.exp(-(x @ a + b))) - y) * weigh
        ma, mb = 0.9 * ma + x.T @ g + 1e-5 * a, 0.9 * mb + g.sum()
        a, b = a - 4 * ma, b - 4 * mb
    scores = dict(zip(full, 1 / (1 + np.exp(-(x @ a + b))), strict=True))
    return dict(zip(full, y, strict=True)), scores


def test_quality_by_definition(spark, sf_tiny):
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet").select("doc_id", "text")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    posterior, score = brute_quality(rows)
    got = quality.scored(docs, quality.train(docs)).collect()
    assert len(got) == len(rows)
    for r in got:
        assert abs(r.posterior - posterior.get(r.text, 0)) < 1e-6 and abs(r.score - score.get(r.text, 0)) < 1e-3
        assert r.kept == (r.score >= quality.KEEP)


def test_pipeline_by_definition(spark, sf_tiny):
    """Every stage against plain Python on all that the stage before kept, and the packed pieces against the tokenizer."""
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    columns, rows = docs.columns, lambda df: [(r.doc_id, r.text) for r in df.collect()]
    good = cp.quality_stage(spark, docs, sf_tiny).persist()
    _, score = brute_quality(rows(docs))
    assert pairs(good) == sorted(((d, t) for d, t in rows(docs) if score.get(t, 0) >= quality.KEEP), key=repr)
    single = cp.near_duplicate_stage(spark, good, sf_tiny).persist()
    assert pairs(single) == brute_survivors(rows(good))
    fresh = cp.substring_stage(spark, single, sf_tiny).persist()
    assert kept(fresh) == brute_first(rows(single), cp.PASSAGE)
    mixed = cp.mixing_stage(spark, fresh, sf_tiny).persist()
    sourced = [(r.doc_id, r.text, r.source) for r in fresh.collect()]
    taken, words_of, whole = _by_definition(sourced)[0], Counter(), {d: t for d, t, _ in sourced}
    for d, t in rows(mixed):
        words_of[d] += len(WORD.findall(t))
        assert t in whole[d]
    assert words_of == Counter({sourced[i][0]: n for i, n in taken.items() if n})
    assert all(df.columns == columns for df in (good, single, fresh, mixed))
    encode = Tokenizer.from_file(entries.tokenizer_path())
    ids = defaultdict(list)
    for d, t in rows(mixed):
        ids[d].append(np.array([*encode.encode(t or "", add_special_tokens=False).ids, 0], "<u4").tobytes())
    pieces, places = cp.run(spark, sf_tiny).collect(), defaultdict(list)
    size = lambda found: sorted((d, len(x) // 4) for d, many in found.items() for x in many)
    assert sorted((p.doc_id, p.doc_tokens) for p in pieces if p.start == 0) == size(ids)
    assert sum(p.length for p in pieces) == sum(n for _, n in size(ids))
    for p in pieces:
        assert any(zlib.crc32(x[4 * p.start : 4 * (p.start + p.length)]) == p.ids_crc32 for x in ids[p.doc_id] if len(x) == 4 * p.doc_tokens)
        places[p.sequence_id].append((p.offset, p.length))
    for at in map(sorted, places.values()):
        assert at[0][0] == 0 and sum(at[-1]) <= 1024 and all(sum(a) == b[0] for a, b in zip(at, at[1:], strict=False))


def test_language_by_definition(spark, sf_tiny):
    """Op 8 with one plain set of filter cells per language and n-grams cut text by text."""
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    rows = [(r.doc_id, r.text, r.lang) for r in docs.collect()]
    whole = lambda x: x % 2**64

    def mix(x):
        for shift, times in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            x = whole((x ^ x >> shift) * times)
        return x ^ x >> 31

    def grams(text):
        low = bytes(c if c >= 128 or chr(c).isalpha() else 32 for c in f" {text.lower()} ".encode()) if text else b" "
        found = Counter()
        for w in language.WIDTHS:
            for i in range(len(low) - w + 1):
                if b"  " not in low[i : i + w]:
                    found[int.from_bytes(low[i : i + w], "little") * 2 + (w == 4)] += 1
        return found

    known_cells = {}

    def cells(g):
        if g not in known_cells:
            h, step = mix(whole(g * 0x9E3779B97F4A7C15)), 64 // language.HASHES
            known_cells[g] = [((h >> k * step) ^ (h >> 7 + k)) % language.CELLS for k in range(language.HASHES)]
        return known_cells[g]

    held = lambda d: zlib.crc32(str(d).encode()) % 4 == 2
    count, size = defaultdict(Counter), Counter()
    for d, t, x in rows:
        if not held(d) and t is not None and x is not None:
            count[x] += grams(t)
            size[x] += 1
    assert max(size.values()) <= language.SAMPLE
    filters = {x: {c for g in sorted(count[x], key=lambda g, x=x: (-count[x][g], g))[: language.GRAMS] for c in cells(g)} for x in size}
    chance = {x: (len(f) / language.CELLS) ** language.HASHES for x, f in filters.items()}
    got = {r.doc_id: r for r in language.identified(docs).collect()}
    assert len(got) == len(rows)
    for d, t, _ in rows:
        have = grams(t)
        total = sum(have.values())
        right = {x: max(0.0, (sum(n for g, n in have.items() if all(c in f for c in cells(g))) - chance[x] * total) / (1 - chance[x])) for x, f in filters.items()}
        best = max(sorted(right, key=lambda x: (-size[x], x)), key=lambda x: right[x])
        want = (best, right[best] / sum(right.values())) if any(map(str.isalpha, t or "")) and sum(right.values()) else ("und", 0.0)
        assert got[d].held_out == held(d) and got[d].lang_pred == want[0] and abs(got[d].score - want[1]) < 1e-9
