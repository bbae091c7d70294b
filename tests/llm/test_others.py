"""Mixing, audio, quality, lines, licenses, language, packing: brute force, round trips, held-out accuracy, odd inputs."""

import hashlib
import re
import struct
import zlib
from collections import defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from blockskip.llm import audio, entries, language, licenses, lines, mixing, packing, quality

ODD = [
    (1, "A plain line with some words in it, ending well. " * 4, "en", "a", 10, 7), (2, None, None, None, None, 7), (3, "", "en", None, 0, 7), (4, " \n\t ", "de", "b", 3, 7),
    (5, "12 34 !!", "en", "b", 8, 7), (None, "Some words of a row without id. " * 3, "en", "a", 5, 7), (1, "A plain line with some words in it, ending well. " * 4, "en", "a", 10, 7),
    (6, "wort " * 30000, "de", "c", 150000, 7), (7, "Licensed under the Apache License, Version 2.0.\nüber and ß", "de", "c", 50, 7),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, "doc_id long, text string, lang string, source string, n_chars long, size long")


@pytest.fixture(scope="module")
def docs(spark, sf_small):
    return spark.read.parquet(f"{sf_small}/documents.parquet").persist()


@pytest.mark.parametrize("name", sorted(entries.SQL))
def test_sql(spark, sf_small, name):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{sf_small}/documents.parquet'")
    want = con.sql(entries.SQL[name])
    cols = want.columns
    got = entries.QUERIES[name](spark, sf_small).select(*cols).collect()
    assert sorted(map(repr, map(tuple, got))) == sorted(map(repr, want.fetchall()))


def _by_definition(docs, weights=mixing.WEIGHTS, budget=1.5, epochs=2):
    """Fair queueing word by word in plain Python: {row: words taken}."""
    word = re.compile(r"[^ \t-\r]+")
    queues = defaultdict(list)
    for i, (doc, text, source) in enumerate(docs):
        key = str(doc) if doc is not None else "null:" + hashlib.md5((text or "").encode()).hexdigest()
        queues[source].append((hashlib.md5(f"mix:{key}".encode()).hexdigest(), text or "", i, len(word.findall(text or ""))))
    names = sorted(queues, key=lambda s: (s is None, s or ""))
    sizes = [sum(x[3] for x in queues[s]) for s in names]
    targets = mixing.water_fill(sizes, [weights[i % 3] for i in range(len(names))], budget * sum(sizes), epochs)
    packets = []
    for rank, (s, size, target) in enumerate(zip(names, sizes, targets, strict=True)):
        grain, at = max(1, int(target // mixing.GRAIN)), 0
        for _ in range(epochs):
            for _, _, i, n in sorted(queues[s]):
                for k in range(0, n, grain):
                    w = min(grain, n - k)
                    at += w
                    packets.append((at / target, rank, at, i, w))
    taken, left = defaultdict(int), int(budget * sum(sizes))
    for *_, i, w in sorted(packets):
        taken[i] += min(w, left)
        left -= min(w, left)
    return taken, dict(zip(names, targets, strict=True))


def test_mixing(spark, odd, docs):
    rows = mixing.plan(docs).collect()
    by = defaultdict(int)
    for r in rows:
        by[r.source] += r.taken
        assert 0 <= r.taken <= 2 * r.size
    for r in rows:
        assert abs(by[r.source] - r.target) <= 1 + r.target / mixing.GRAIN and r.target <= 2 * r.source_size
    assert sum(by.values()) == int(1.5 * sum(r.size for r in rows))
    plain = [(r.doc_id, r.text, r.source) for r in docs.select("doc_id", "text", "source").collect()]
    want, targets = _by_definition(plain)
    assert {r.doc_id: r.taken for r in rows} == {d: want[i] for i, (d, _, _) in enumerate(plain)}
    assert {r.source: r.target for r in rows} == targets
    assert mixing.plan(odd).count() == len(ODD) and mixing.plan(odd.limit(0)).count() == 0
    mixed = mixing.mix(docs, ordered=True)
    assert mixed.columns == docs.columns
    count = lambda df: df.select(F.regexp_count("text", F.lit(r"[^ \t-\r]+")).alias("n")).agg(F.sum("n")).first()[0]
    assert count(mixed) == sum(r.taken for r in rows)
    assert mixing.water_fill([10, 10, 100], [5.0, 2.0, 1.0], 180, 2) == [20.0, 20.0, 140.0]


def test_mixing_repeats(spark):
    """Repeated rows, one id with two texts, and rows without id: the mixed rows hold exactly the words planned, and a
    rerun over differently dealt rows takes the same from each."""
    data = [(1, "a b c d", "x"), (1, "a b c d", "x"), (1, "e f\n g", "x"), (None, "h i", "x"), (None, "h i", "x"), (None, "j k l", "y"), (2, "m " * 40, "y"), (3, None, "y")]
    df = spark.createDataFrame([(*r, i, "k") for i, r in enumerate(data)], "doc_id long, text string, source string, row long, place string")
    want, _ = _by_definition(data)
    results = []
    for n in (1, 5):
        dealt = df.repartition(n)
        got = [(r.doc_id, r.source, r["size"], r.taken) for r in mixing.plan(dealt).collect()]
        results.append(sorted(map(repr, got)))
        words = [r.text.split() for r in mixing.mix(dealt).collect()]
        assert sum(map(len, words)) == sum(x[3] for x in got) == sum(want.values())
    assert results[0] == results[1]
    by = defaultdict(list)
    for i, (d, t, s) in enumerate(data):
        by[d, s, len((t or "").split())].append(want[i])
    assert sorted((*k, x) [3] for k, v in by.items() for x in v) == sorted(x[3] for x in got)
    cut = [r.text for r in mixing.mix(df.where("doc_id = 1 and text like 'e%'")).collect()]
    assert all("e f\n g".startswith(t) for t in cut)  # white space of cut texts stays


def test_audio(odd):
    for text in ("", "x", "é" * 5000, None):
        media = audio.store(audio.payload_of(text))
        p = audio.probe(media)
        assert p["payload"] == audio.payload_of(text) and p["bad"] == p["skipped"] == 0 and p["table"]["frames"] == len(p["offsets"])
        assert p["samples"] == 1152 * len(p["offsets"])
    media = audio.store(audio.payload_of("y" * 3000))
    at = audio.probe(media)["offsets"]
    broken = media[: at[1]] + b"\xff\xfbjunk\xff" + media[at[1] :] + b"TAG" + bytes(125)
    p = audio.probe(broken)
    assert p["payload"] == audio.payload_of("y" * 3000) and p["resyncs"] >= 1 and p["tags"] == ["PRIV", "TAG"]
    bad = bytearray(media)
    bad[at[1] + 10] ^= 1
    assert audio.probe(bytes(bad))["bad"] == 1
    audio.probe(b"\xff\xfb\x90" * 50)
    assert p["table"]["kind"] == "shares" and len(p["table"]["seeks"]) == 100
    got = audio.probed(audio.media_column(odd)).collect()
    assert len(got) == len(ODD)
    for r in got:
        if r.doc_id == 6:
            b = audio.payload_of(ODD[7][1])
            assert (r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(b), hashlib.sha256(b).hexdigest(), zlib.crc32(b[-64:]))


def test_audio_junk_and_other_layers():
    """Random streams of headers, tables cut short and noise are read without an error; layer I and II checks hold."""
    r = np.random.default_rng(5)
    noise = lambda n: bytes(r.integers(0, 256, int(r.integers(0, n))).astype(np.uint8))
    made = [lambda: b"\xff\xfb\x90\x64", lambda: noise(40), lambda: b"Xing" + noise(20), lambda: bytes(32) + b"VBRI" + noise(14), lambda: b"\xff\xfd\x84\xc4" + bytes(int(r.integers(0, 500))), lambda: b"ID3\x03\0\0" + noise(8)]
    for _ in range(5000):
        audio.probe(b"".join(made[int(r.integers(0, len(made)))]() for _ in range(int(r.integers(1, 8)))))
    audio.probe((b"\xff\xfb\x90\x64" + bytes(32) + b"VBRI").ljust(417, b"\0"))
    for head in (b"\xff\xfc\x84\xc0", b"\xff\xfc\x84\x00", b"\xff\xfe\x84\xc0", b"\xff\xfe\x84\x40", b"\xff\xf4\x84\x40"):
        h = audio.header(head)
        body = bytearray(h.length - 6)
        body[0], body[3] = 0x41, 0x20
        crc = audio._bit_crc(head[2:] + bytes(body), 16 + audio.protected_bits(h, bytes(body)))
        good = head + crc.to_bytes(2, "big") + bytes(body)
        broken = bytearray(good)
        broken[6] ^= 0x20
        p = audio.probe(good * 2 + bytes(broken) + good * 2)
        assert (p["good"], p["bad"]) == (4, 1) and p["samples"] == 5 * h.samples
    spans = struct.pack(">4sHHHIIHHHH", b"VBRI", 1, 0, 0, 1000, 9, 2, 2, 2, 1) + struct.pack(">2H", 100, 200)
    got = audio.seek_table(b"\xff\xfb\x90\x64" + bytes(32) + spans, 36)
    assert got["points"] == [200, 400] and audio.seek_points(got | {"at": 10}, 1000) == [10, 210]


def test_clashing_columns(spark):
    """Columns of the input named like those the operators make, or use inside, are left out of their way."""
    names = ["doc_id", "text", "lang", "source", "n_chars", "n_bytes", "media", "place", "grp", "part", "paragraph", "family", "words", "kept", "size", "node", "text_hash", "score", "taken", "row", "begin"]
    rows = [(1, "Released under the MIT License. It ends well.", "en", "a", 20, *["x"] * 16), (2, None, None, None, None, *["y"] * 16)]
    df = spark.createDataFrame(rows, ", ".join(f"{n} {'long' if n in ('doc_id', 'n_chars') else 'string'}" for n in names))
    for f in (mixing.plan, lambda d: audio.probed(audio.media_column(d)), lines.cleaned, licenses.scanned, language.identified):
        assert f(df).count() == 2
    assert packing.pack(df, entries.tokenizer_path()).count() == 2
    assert mixing.mix(df).columns == names


def test_lines(odd):
    got = {r.doc_id: r for r in lines.cleaned(odd).collect()}
    assert len(lines.cleaned(odd).collect()) == len(ODD)
    assert got[2].n_words == 0 and got[2].base_failed and not got[2].kept
    assert got[6].n_repeat_words == 30000
    text = "One good line here.\nHome | About | Contact | Help.\nOne good line here.\nNO!! GOOD!! LINE!! HERE!!"
    assert lines.clean(text.encode())[0].decode() == "One good line here."
    for ends in ("これは文です。", "यह एक वाक्य है।", "هل هذا سؤال؟", "这是一个句子！"):
        assert lines.clean(ends.encode())[0].decode() == ends
    for stock in ("Tous droits réservés. 2024.", "Alle Rechte vorbehalten.", "TODOS LOS DERECHOS RESERVADOS."):
        assert lines.clean(stock.encode())[0] == b""


def test_quality(odd, docs, spark, sf_small):
    model = quality.train(docs)
    got = quality.scored(docs.select("doc_id", "text"), model).join(spark.read.parquet(f"{sf_small}/labels.parquet"), "doc_id").collect()
    good, bad = [r for r in got if r.quality == 1], [r for r in got if r.quality == 0]
    assert np.mean([r.kept for r in good]) > 0.98 and np.mean([not r.kept for r in bad]) > 0.85
    out = quality.keep_good(odd)
    assert out.columns == odd.columns and 2 not in [r.doc_id for r in out.collect()]
    assert quality.keep_good(odd.limit(0)).count() == 0


def test_language(odd, docs):
    got = language.identified(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert len(got) > 200 and np.mean([r.lang == r.lang_pred for r in got]) > 0.97
    by = {r.doc_id: r for r in language.identified(odd).collect()}
    assert by[2].lang_pred == by[3].lang_pred == by[5].lang_pred == "und" and by[2].score == 0
    assert language.identified(odd.limit(0)).count() == 0


def test_licenses(spark, odd, docs):
    import textwrap

    got = {r.doc_id: r for r in licenses.scanned(odd).collect()}
    assert got[7].families == "apache" and got[2].n_paragraphs == 0
    assert licenses.scanned(odd.limit(0)).count() == 0
    wrap = lambda *ps: "\n\n".join("\n".join(textwrap.wrap(p, 72)) for p in ps)
    n, other = licenses.NOTICES, licenses.STRANGERS
    as_is = other["warranty"][0] + " IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY."
    cases = [(t, f) for f, ts in n.items() for t in ts]
    cases += [
        (wrap("MIT License", "Copyright (c) 2020 Jane Doe", n["mit"][1], n["mit"][2], as_is), "mit"),
        (wrap("Copyright (c) 1994, The Regents. All rights reserved.", n["bsd"][0], "1. " + n["bsd"][1], "2. " + n["bsd"][2], other["warranty"][1]), "bsd"),
        (wrap("Copyright 2020 Someone", n["apache"][1], n["apache"][2]), "apache"),
        (wrap("A program that does things. Copyright (C) 2020 Someone", *n["gpl"][1:4]), "gpl"),
        (wrap("ISC License", "Copyright (c) 2020 Someone", other["isc"][0], as_is), ""), (wrap(*other["epl"][:2]), ""), (wrap(*other["eupl"]), ""),
        ("Copyright (c) 2020 Jane Doe. Released under the MIT License.", "mit"),
        ("We hope that this small tool is useful to you. Licensed under the Apache License, Version 2.0. Have fun.", "apache"),
        ("It was a long way home.\n" * 30 + "Licensed under the\nMozilla Public License 2.0." + "\nIt was late, and the road was free of charge." * 30, "mpl"),
        ("\n".join(other["prose"]), ""), ("licens\u0130 \x00 license", ""),
    ]
    df = spark.createDataFrame([(i, t) for i, (t, _) in enumerate(cases)], "doc_id long, text string")
    found = {r.doc_id: r.families for r in licenses.scanned(df).collect()}
    assert found == {i: f for i, (_, f) in enumerate(cases)}
    # every paragraph that a notice could confirm has an anchor
    for _, t in licenses.templates():
        bare = {p: v for p, v in t.items() if not any(a in w for w in p.split() for a in licenses.anchors())}
        assert sum(bare.values()) < licenses.CONFIRM * sum(t.values())
    plan = licenses.scanned(df)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def test_packing(odd, docs):
    from tokenizers import Tokenizer

    path = entries.tokenizer_path()
    tokenizer = Tokenizer.from_file(path)
    rows = packing.pack(docs, path).collect()
    texts = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    spans, total = defaultdict(list), 0
    by = defaultdict(list)
    for r in rows:
        spans[r.sequence_id].append((r.offset, r.length))
        by[r.doc_id].append(r)
        total += r.length
    for x in spans.values():
        x.sort()
        assert x[0][0] == 0 and all(a[0] + a[1] == b[0] for a, b in zip(x, x[1:], strict=False)) and x[-1][0] + x[-1][1] <= 1024
    assert total / (1024 * len(spans)) > 0.98
    for doc in sorted(texts)[:150]:
        ids = [*tokenizer.encode(texts[doc], add_special_tokens=False).ids, 0]
        raw = np.array(ids, "<u4").tobytes()
        at = 0
        for r in sorted(by[doc], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids) and r.ids_crc32 == zlib.crc32(raw[4 * at : 4 * (at + r.length)])
            at += r.length
        assert at == len(ids)
    marked = ["a<|endoftext|>b", "<|endoftext|>", "x <|endoftext|> <|endoftext", "plain"]
    tokens = packing.Tokens(path)
    assert any(t.content == "<|endoftext|>" for t in tokenizer.get_added_tokens_decoder().values())
    for t in marked:
        assert tokens.encode(t) == np.array(tokenizer.encode(t, add_special_tokens=False).ids, "<u4").tobytes()
    assert packing.pack(odd, path).where("doc_id is null or doc_id in (2, 3)").count() == 3
    assert packing.pack(odd.limit(0), path).count() == 0


def test_first_fit():
    sizes = np.random.default_rng(2).integers(1, 1024, 400)
    bins, offsets = packing.first_fit_decreasing(sizes, 1024)
    free, want = [], {}
    for i in sorted(range(400), key=lambda i: (-sizes[i], i)):
        b = next((b for b, f in enumerate(free) if f >= sizes[i]), len(free))
        if b == len(free):
            free.append(1024)
        want[i] = (b, 1024 - free[b])
        free[b] -= sizes[i]
    assert all((bins[i], offsets[i]) == want[i] for i in range(400))


def test_pipeline(spark, sf_small, docs):
    import corpus_pipeline as cp

    now = docs
    seen = [now.count()]
    for name, stage in cp.STAGES[:-1]:
        now = stage(spark, now, sf_small).persist()
        assert now.columns == docs.columns
        seen.append(now.count())
    assert seen[0] > seen[1] > seen[2] >= seen[3] and seen[4] > seen[3]
    assert all(r.n_chars == len(r.text) for r in now.select("text", "n_chars").collect())
    assert cp.STAGES[-1][1](spark, now, sf_small).agg(F.sum("length")).first()[0] > 0
