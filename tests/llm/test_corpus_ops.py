"""Corpus operators against brute force, with nulls, empty and long texts, ties, repeated rows, empty tables, odd columns."""

import hashlib
import math
import random
import re
import textwrap
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from skyreach.llm import chat, common, jaccard, licenses, pieces, pii, registry, rules, shards, toxicity, weak, winnow
from skyreach.llm.graph import components

SF = "/root/testdata/sf0.001"
MODEL = "/opt/tokenizers/piece_bpe_32k.model"
ODD = [None, "", " ", "a", "x\n\ty", "Né é😀 ÉA", "w " * 3000, "z" * 20000, "a b c d e f", "a b c d e f"]


def docs(spark, texts, extra=True):
    rows = [(i, t, "n", 1.5, 7) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, kept string, score double, row_key long")
    df = df.unionByName(spark.createDataFrame([(None, "id is missing here", "n", 0.0, 0), (3, texts[3], "n", 0.0, 0)], df.schema))
    return df if extra else df.select("doc_id", "text")


def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string")


def labels(spark, n):
    return spark.createDataFrame([(i, i % 2, (i // 2) % 2) for i in range(n)] + [(None, 1, 1)], "doc_id long, quality int, toxic int")


# Chat


def test_chat_round_trip(spark):
    texts = ["", "\\", "\\l<g>\\\\", r"\### Assistant: </turn> ok", "<turn:assistant>x</turn>\n", "é😀\n", None, "\\\\\\"]
    rows = [(i % 3, t, r, x) for i, (t, r, x) in enumerate((k, ("user", "assistant", "we>ird<\\", None)[k % 4], x) for k, x in enumerate(texts))]
    rows += [(None, 0, "user", "no id"), (0, 0, "user", ""), (7, None, "assistant", "null turn"), (7, 1, "assistant", "next")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("parts", F.lit(1)).withColumn("body", F.lit("b"))
    out = chat.format_chats(df).select("*", chat.parse_chat(F.col("formatted")).alias("turns"), chat.loss_text(F.col("formatted"), F.col("loss_spans")).alias("loss")).collect()
    groups = defaultdict(list)
    for c, t, r, x in rows:
        groups[c].append((t if t is not None else -1, r or "", x or ""))
    assert len(out) == len(groups)
    for r in out:
        want = sorted(groups[r.conv_id])
        assert [(t.role, t.text) for t in r.turns] == [w[1:] for w in want]
        assert r.loss == "".join(w[2] for w in want if w[1] == "assistant")
        assert r.n_turns == len(want)
    assert chat.format_chats(df.limit(0)).count() == 0


def test_chat_parts(spark):
    part = "struct<kind:string,text:string,ref:string,width:int,height:int,seconds:double,pages:int>"
    rows = [(1, 0, "user", [("text", "see <image:9>", None, None, None, None, None), ("image", None, "s3://i", 57, 28, None, None), ("audio", None, "a", None, None, 2.1, None), ("document", None, "d", None, None, None, 3), ("odd", "as text", None, None, None, None, None), (None, None, None, None, None, None, None)]), (1, 1, "assistant", None)]
    out = chat.format_chats(spark.createDataFrame(rows, f"conv_id long, turn long, role string, content array<{part}>"), content="content").first()
    assert out.formatted == "<turn:user>see \\limage:9\\g<image:0.1><audio:0.2><document:0.3>as text</turn>\n<turn:assistant></turn>\n"
    assert [(a.kind, a.ref, a.tokens, a.turn_no) for a in out.attachments] == [("image", "s3://i", 3, 0), ("audio", "a", 53, 0), ("document", "d", 768, 0)]
    assert out.attachment_tokens == 824 and [tuple(s) for s in out.loss_spans] == [(len(out.formatted) - 8,) * 2]


def test_chat_parts_read_back(spark):
    part = "struct<kind:string,text:string,ref:string,width:int,height:int,seconds:double,pages:int>"
    blank = (None,) * 5
    rows = [(1, 0, "user", [("text", "a<image:0.0>\\", *blank), ("image", None, *blank), ("text", "<audio:0.1>", *blank)]), (1, 1, "assistant", [("document", None, *blank), ("text", "", *blank)])]
    out = chat.format_chats(spark.createDataFrame(rows, f"conv_id long, turn long, role string, content array<{part}>"), content="content")
    got = out.select(chat.parse_parts(F.col("formatted")).alias("t")).first().t
    assert [(x.role, [tuple(p) for p in x.parts]) for x in got] == [
        ("user", [("text", "a<image:0.0>\\", None, None), ("image", None, 0, 1), ("text", "<audio:0.1>", None, None)]),
        ("assistant", [("document", None, 1, 0)]),
    ]


def test_many_turns_and_many_matches_in_one_row(spark):
    n = 30_000
    turns = spark.range(n).select(F.lit(1).alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") % 2 == 0, "user").otherwise("assistant").alias("role"), F.concat(F.lit("é<"), F.col("id")).alias("text"))
    r = chat.format_chats(turns).select("n_turns", F.size("loss_spans").alias("n"), chat.loss_text(F.col("formatted"), F.col("loss_spans")).alias("loss")).first()
    assert (r.n_turns, r.n, r.loss) == (n, n // 2, "".join(f"é<{i}" for i in range(1, n, 2)))
    text = " ".join(f"é user{i}@host.org +1 555 000 {i:04d}" for i in range(n))
    found = pii.find_pii(spark.createDataFrame([(1, text)], "doc_id long, text string"))
    r = found.select(*[F.size(f"s_{k}").alias(k) for k in PII], F.element_at("s_phone", -1).alias("last"), pii.sanitised(F.col("text"), {k: F.col(f"s_{k}") for k in PII}, F.col("terms")).alias("clean")).first()
    assert (r.email, r.last.stop) == (n, len(text)) and "@" not in r.clean and r.clean.count("[EMAIL]") == n


# Licenses


def test_licenses(spark):
    full = licenses.TEMPLATES[0][1]
    texts = ["prose\nReleased under the MIT License.\nmore", "Licensed under CC BY-NC 4.0.", "x " + full.replace("free of charge", "for free"), "a license to kill", full[:200], *ODD]
    got = {r.doc_id: r for r in licenses.scan_licenses(docs(spark, texts)).where("doc_id is not null").dropDuplicates(["doc_id"]).collect()}
    assert got[0].licenses == ["MIT"] and texts[0][got[0].spans[0].start : got[0].spans[0].stop] == "Released under the MIT License"
    assert got[1].licenses == ["CC-BY-NC-4.0"] and got[2].licenses == ["MIT"] and got[2].spans[0].missing > 0
    assert all(not got[i].licenses for i in range(3, len(texts)))
    assert licenses.scan_licenses(docs(spark, texts)).count() == len(texts) + 2 and licenses.scan_licenses(empty(spark)).count() == 0
    s = licenses.Scanner(licenses.TEMPLATES)
    for k, (name, t) in enumerate(licenses.TEMPLATES):
        assert s.confirm(t, k, 0.99)[2:] == (0, 0)
        if len(t) > 200:  # by compression alone every long template finds its own wording among the first
            assert name in [s.templates[-i][0] for _, i in s.gains(t)[:3]], name


#: Notices as they stand in files; the last column says what they are.
NOTICES = [
    ("This program is free software; you can redistribute it and/or modify\nit under the terms of the GNU General Public License as published by\nthe Free Software Foundation; either version 2 of the License, or\n(at your option) any later version.", "GPL-2.0"),
    ("This program is free software: you can redistribute it and/or modify\n# it under the terms of the GNU General Public License as published by\n# the Free Software Foundation, either version 3 of the License, or\n# (at your option) any later version.", "GPL-3.0"),
    ("This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or any later version.", "AGPL-3.0"),
    ("This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.", "LGPL-2.1"),
    ("This work is licensed under the GNU General Public License, version 2.", "GPL-2.0"),
    ("This work is licensed under the GNU General Public License, version 4.", None),
    ("This work is licensed under the GNU Affero General Public License, version 3.", None),
    ("Licensed under the Apache License, Version 1.1.", None),
    ("Licensed under the Apache License, v2.0.", None),
    ("// SPDX-License-Identifier: GPL-2.0-or-later", "GPL-2.0"),
    ("SPDX-License-Identifier: Apache-2.0", "Apache-2.0"),
    ("SPDX-License-Identifier: Something-1.0", None),
    ("Licensed under CC BY-ND 4.0.", None),
    ("This is free and unencumbered software released into\nthe public domain.", "Unlicense"),
]


def test_licenses_differ_by_version_and_name():
    s = licenses.Scanner(licenses.TEMPLATES)
    rng = random.Random(4)
    prose = lambda n: " ".join("".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 9))) for _ in range(n))
    for notice, name in NOTICES:
        for text in (notice, f"{prose(30)} {notice} {prose(30)}", f"{prose(9)}\n\n{notice}\n\n{prose(9)}"):
            assert [g[2] for g in s.scan(text, 0.25, 0.9)] == ([name] if name else []), (notice, name)
    two = "\n".join(n for n, _ in NOTICES)
    assert [g[2] for g in s.scan(two, 0.25, 0.9)] == [name for _, name in NOTICES if name]
    three = next(t for n, t in licenses.TEMPLATES if n == "BSD-3-Clause")
    assert [g[2] for g in s.scan(three.replace("copyright holder", "owner"), 0.25, 0.9)] == ["BSD-3-Clause"]


def test_licenses_equal_alignment_at_every_place():
    rng = random.Random(12)
    s = licenses.Scanner(licenses.TEMPLATES)
    vocabulary = sorted(s.number)
    for _ in range(60):  # notices, pieces of notices and license words in any order
        parts = []
        for _ in range(rng.randint(1, 6)):
            t = rng.choice(licenses.TEMPLATES)[1]
            w = t.split()
            kind = rng.randrange(3)
            parts.append(t if kind == 0 else " ".join(w[: len(w) // 2]) if kind == 1 else " ".join(rng.choice(vocabulary) for _ in range(30)))
        text = " zz zz zz ".join(parts)
        words = [w for w, _, _ in licenses.words_in(text.lower())]
        every = [(len(ws), i, s.templates[k][0]) for k, ws in enumerate(s.words) for i in range(len(words) - len(ws) + 1) if words[i : i + len(ws)] == ws]
        want, used = [], set()
        for n, i, name in sorted(every, key=lambda e: (-e[0], e[1])):
            if used.isdisjoint(range(i, i + n)):
                used |= set(range(i, i + n))
                want.append((i, name))
        got = [g[2] for g in s.scan(text, 0.25, 1.0) if g[4:] == (0, 0)]
        assert got == [name for _, name in sorted(want)], (text, got, want)


def test_licenses_wrapped():
    s = licenses.Scanner(licenses.TEMPLATES)
    gpl = next(t for n, t in licenses.TEMPLATES if n == "GPL-3.0" and "any later" in t).replace(", or (at", ", or\n(at")
    wrapped = [("GPL-3.0", gpl), *((n, textwrap.fill(t, w)) for n, t in licenses.TEMPLATES for w in range(72, 81))]
    for name, text in wrapped:
        got = s.scan(text, 0.25, 0.9)
        assert [g[2] for g in got] == [name] and got[0][4:] == (0, 0) and got[0][1] >= len(text) - 2, (name, text, got)


def test_licenses_amid_other_text():
    rng = random.Random(9)
    s = licenses.Scanner(licenses.TEMPLATES)
    prose = lambda n: " ".join("".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 9))) for _ in range(n))
    for name, t in licenses.TEMPLATES:
        for around in (5, 80, 400):
            text = f"{prose(around)} {t} {prose(around)}"
            got = s.scan(text, 0.25, 0.9)
            assert [(g[2], *g[4:]) for g in got] == [(name, 0, 0)] and text[got[0][0] : got[0][1]] in t, (name, around, got)
        w = t.split()
        if len(w) >= 30:  # changed words, on one line
            for i in range(7, len(w), 15):
                if licenses.NAMES.isdisjoint(licenses.WORD.findall(w[i].lower())) and not re.search("[0-9]", w[i]):
                    w[i] = prose(1)
            assert name in [g[2] for g in s.scan(f"{prose(60)} {' '.join(w)} {prose(60)}", 0.25, 0.9)], name
    whole = [x for x in licenses.TEMPLATES if len(x[1]) > 200]
    for width in (74, 100_000):
        text = "\n".join(textwrap.fill(t, width) for _, t in whole)
        assert [(g[2], *g[4:]) for g in s.scan(text, 0.25, 0.9)] == [(n, 0, 0) for n, _ in whole]
    twice = "\n".join(t for _, t in licenses.TEMPLATES for _ in range(6))
    assert [g[2] for g in s.scan(twice, 0.25, 0.9)] == [n for n, _ in licenses.TEMPLATES for _ in range(6)]


def test_licenses_compression_names_the_candidates(monkeypatch):
    s = licenses.Scanner(licenses.TEMPLATES)
    seen, match, gain = [], s._match, s.gain
    monkeypatch.setattr(s, "_match", lambda found, k, coverage: seen.append(k) or match(found, k, coverage))
    words = lambda t: licenses.words_in(t.lower())
    for k, (_, t) in enumerate(licenses.TEMPLATES):  # whatever stands around, a wording's own template is among the candidates
        text = f"{'the license of a work ' * 6}{t}{' of the software and the work' * 6}"
        assert k in [c for c, _ in s._candidates(text, words(text), 0.25, 0.9)]
    text = licenses.TEMPLATES[0][1]
    assert [g[2] for g in s.scan(text, 0.25, 0.9)] == ["MIT"] and 0 in seen
    seen.clear()
    monkeypatch.setattr(s, "gain", lambda block, k: 0.0 if k == 0 else gain(block, k))
    assert s.scan(text, 0.25, 0.9) == [] and 0 not in seen  # what does not compress is not diffed


# Personal data

PII = {"email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), "ip": re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), "card": re.compile(r"[0-9]([\x20-]?[0-9])+"), "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")}


def luhn(d):
    return sum(v if i % 2 == 0 else v * 2 - 9 * (v > 4) for i, v in enumerate(map(int, reversed(d)))) % 10 == 0


def base_spans(t):
    ok = {"email": lambda v, d: True, "ip": lambda v, d: all(int(x) <= 255 for x in v.split(".")), "card": lambda v, d: 16 <= len(d) <= 19 and luhn(d), "phone": lambda v, d: 8 <= len(d) <= 15}
    return [(k, m.start(), m.end()) for k, p in PII.items() for m in p.finditer(t or "") if ok[k](m.group(), re.sub("[^0-9]", "", m.group()))]


def test_pii_base(spark):
    rng = random.Random(3)
    texts = ["".join(rng.choice("a1.@ +-()é😀9_%") for _ in range(rng.randint(0, 60))) for _ in range(600)]
    texts += [*ODD, "9" * 30000, "a" * 30000 + "@b.c", "a@b.c_d@e.f g@h.i.j@k.l", "1.2.3.4.5.6.7.8", "1.1.1.256 0001.0.0.00255", "4111 1111 1111 1111", "é +1 (017) 555-7713."]
    df = docs(spark, texts)
    out = pii.find_pii(df).collect()
    assert len(out) == len(texts) + 2
    for r in out:
        got = [(k, s.start, s.stop) for k in PII for s in r[f"s_{k}"]]
        assert got == base_spans(texts[r.doc_id] if r.doc_id is not None else "id is missing here")
    assert pii.find_pii(empty(spark)).count() == 0


def test_pii_terms(spark):
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    common = [word() for _ in range(40)]
    filler = lambda n: " ".join(rng.choice(common) for _ in range(n))
    texts = [f"{filler(30)} zorkmid owner jane@x.org zorkmid {filler(30)}" for _ in range(4)] + [filler(60) for _ in range(60)] + [filler(20) + " zorkmiddle " + filler(5)]
    rows = {r.doc_id: r for r in pii.find_pii(docs(spark, texts)).where("doc_id is not null").dropDuplicates(["doc_id"]).collect()}
    for i in range(4):
        assert {"zorkmid", "owner"} <= {t.value for t in rows[i].terms}
        assert not any(t.start < s.stop and s.start < t.stop for t in rows[i].terms for s in rows[i].s_email)
        assert all(texts[i][t.start : t.stop].lower() == t.value for t in rows[i].terms)
        # brute force: the disclosure of each marked term
        slots = Counter(w for x in [*texts, "id is missing here", texts[3]] for w in re.split(r"[^\w]+", x.lower()) if len(w) >= 3)
        near = Counter()
        for x in [*texts[:4], texts[3]]:
            at = x.index("jane@x.org")
            for m in re.finditer(r"[^\W\d_]{3,}", x):
                if (max(0, at - 120) <= m.start() and m.end() <= at and (m.start() > at - 120 or m.start() == 0)) or (at + 10 <= m.start() and m.end() < at + 130):
                    near[m.group()] += 1
        n_all = sum(slots.values())
        want = {w for w, c in near.items() if c >= 2 and math.log(c * n_all / (slots[w] * sum(near.values()))) / math.log(n_all / sum(near.values())) >= 0.9}
        assert {t.value for t in rows[i].terms} <= want | set(near) and {"zorkmid", "owner"} <= want
    assert all(not rows[i].terms for i in range(4, len(texts)))
    found = pii.find_pii(docs(spark, texts).where("doc_id = 0"), min_support=1)
    clean = found.select(pii.sanitised(F.col("text"), {k: F.col(f"s_{k}") for k in PII}, F.col("terms")).alias("t")).first().t
    assert "jane" not in clean and "[EMAIL]" in clean and "zorkmid" not in clean


def test_pii_terms_far_from_spans_and_in_other_rows(spark):
    rng = random.Random(6)
    common = ["".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(40)]
    filler = lambda n: " ".join(rng.choice(common) for _ in range(n))
    texts = [f"jane@x.org bob@y.org {filler(60)} Zorkmid {filler(60)} frobnitz {filler(5)} frobnitz" for _ in range(4)]
    texts += [f"{filler(60)} FROBNITZ {filler(3)}"] + [filler(120) for _ in range(400)]
    rows = {r.doc_id: r for r in pii.find_pii(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    slots = Counter(w.lower() for x in texts for w in re.findall(r"[^\W\d_]{3,}", x))
    near = Counter(w.lower() for x in texts[:4] for w in re.findall(r"[^\W\d_]{3,}", x.replace("jane@x.org", " ").replace("bob@y.org", " ")))
    n_all, n_e = sum(slots.values()), sum(near.values())
    want = {w for w, c in near.items() if c >= 2 and math.log(c * n_all / (slots[w] * n_e)) / math.log(n_all / n_e) >= 0.9}
    assert {"zorkmid", "frobnitz"} <= want and not want & set(common)
    for i, x in enumerate(texts):
        got = [(t.start, t.stop, t.value) for t in rows[i].terms]
        assert got == [(m.start(), m.end(), m.group().lower()) for m in re.finditer(r"[^\W\d_]{3,}", x) if m.group().lower() in want]
    assert len(rows[4].terms) == 1


# Decontamination


def brute_hits(text, items, span=10):
    words = lambda t: [w for w in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))) if w]
    d, hit, found = words(text), set(), set()
    for i, t in items:
        w = words(t)
        n = min(span, len(w))
        for g in {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if n else ():
            for k in range(len(d) - n + 1):
                if tuple(d[k : k + n]) == g:
                    hit |= set(range(k, k + n))
                    found.add(str(i))
    return len(d), len(hit), sorted(found)


@pytest.mark.parametrize("alphabet,seed", [("ab", 1), ("abcdefgh", 2), ("Aaé", 3)])
def test_winnowing(spark, alphabet, seed):
    rng = random.Random(seed)
    text = lambda n: " ".join(rng.choice(alphabet) for _ in range(n))
    items = [(1, text(25)), (2, text(12)), (3, text(10)), (3, text(11)), (4, text(7)), (5, "b"), (6, None), (7, "..."), (8, text(4)), (10, "a a a a a a a a a a a a a")]
    texts = [text(rng.randint(0, 80)) + " " + (rng.choice(items)[1] or "") + "; " + text(5) for _ in range(40)] + ODD
    bench = spark.createDataFrame(items, "item_id long, text string").withColumn("w", F.lit("x"))
    out = winnow.decontaminate(docs(spark, texts), bench).collect()
    assert len(out) == len(texts) + 2
    for r in out:
        assert (r.n_words, r.n_hit, list(r.item_ids)) == brute_hits(texts[r.doc_id] if r.doc_id is not None else "id is missing here", items)
    assert winnow.decontaminate(empty(spark), bench).count() == 0
    assert winnow.decontaminate(docs(spark, texts), bench.limit(0)).where("contaminated").count() == 0


def test_winnowing_bitmap_grows_with_the_benchmark(spark, monkeypatch):
    """Every fingerprint has its bit, few others have, and a bitmap at its largest size loses no hit."""
    marks = spark.range(20_000).select(F.xxhash64("id").alias("h"))
    bits, n = winnow._bitmap(marks)
    share = lambda ids: ids.select(F.avg(winnow._bit(F.xxhash64("id"), (bits, n)).cast("int"))).first()[0]
    assert n == 4096 and share(spark.range(20_000)) == 1 and share(spark.range(50_000, 90_000)) < 0.1
    monkeypatch.setattr(winnow, "BITMAP_WORDS", 1)
    monkeypatch.setattr(winnow, "BITMAP_MOST", 1)
    items = [(1, " ".join(f"w{i}" for i in range(400)))]
    texts = ["x " + items[0][1][700:1000] + " y", "w1 w2 w3 w4 w5 w6 w7 w8 w9 y", " ".join(f"v{i}" for i in range(300)), "w1"]
    out = winnow.decontaminate(docs(spark, texts), spark.createDataFrame(items, "item_id long, text string")).where("doc_id is not null").collect()
    assert all((r.n_words, r.n_hit, list(r.item_ids)) == brute_hits(texts[r.doc_id], items) for r in out)


# Sharding


def test_packing_matches_a_plain_best_fit():
    rng = random.Random(1)
    for _ in range(60):
        sizes = [rng.randint(1, 60) for _ in range(rng.randint(1, 60))]
        cap = rng.randint(40, 150)
        bins = []
        for s in sorted(sizes, reverse=True):
            fit = [b for b in range(len(bins)) if bins[b] >= s]
            if fit:
                b = min(fit, key=lambda b: (bins[b], b))
            else:
                bins.append(max(cap, s))
                b = len(bins) - 1
            bins[b] -= s
        plan = shards.pack(list(Counter(sizes).items()), cap)
        used = Counter()
        for size, a, b, k in plan:
            used[k] += size * (b - a)
        assert len(used) == len(bins) and sum(used.values()) == sum(sizes) and all(u <= max(cap, max(sizes)) for u in used.values())


def test_shards(spark):
    texts = [*ODD, *["same text"] * 400, *[f"t{i} " * (i % 37) for i in range(600)]]
    out = shards.shard(docs(spark, texts), n_shards=8).collect()
    assert len(out) == len(texts) + 2
    load, slots, where = Counter(), defaultdict(list), defaultdict(set)
    for r in out:
        t = (texts[r.doc_id] if r.doc_id is not None else "id is missing here") or ""
        assert (r.size, r.text_crc32) == (len(t.encode()) + 8, zlib.crc32(t.encode()))
        load[r.shard] += r.size
        slots[r.shard].append(r.slot)
        where[t].add(r.shard)
    assert all(sorted(v) == list(range(len(v))) for v in slots.values())
    assert set(load) == set(range(8))
    assert all(len(s) == 1 for t, s in where.items() if t != "same text")
    free = [v for k, v in load.items() if v < 20008]
    assert max(free) - min(free) < 0.02 * max(free)
    assert shards.shard(empty(spark)).count() == 0
    tight = shards.shard(docs(spark, texts), n_shards=None, capacity=30000).groupBy("shard").agg(F.sum("size").alias("s")).collect()
    assert all(r.s <= 30000 for r in tight) and len(tight) <= math.ceil(sum(load.values()) / 30000) + 1


# Quality rules


def brute_counts(t):
    t = t or ""
    w = re.findall(r"[^\x20\x09-\x0D]+", t)
    seen = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
    cover = {j for i in range(len(w) - 7) if seen[tuple(w[i : i + 8])] > 1 for j in range(i, i + 8)}
    lines, dup = set(), 0
    for x in t.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", x):
            dup += x in lines
            lines.add(x)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(cover)


def test_rule_counts():
    rng = random.Random(2)
    texts = [*ODD, *["".join(rng.choice("ab \n\t\x0b#|é😀\x1f ") for _ in range(rng.randint(0, 200))) for _ in range(300)]]
    for t in texts:
        assert rules.text_counts(t.encode() if t is not None else None)[:5] == brute_counts(t)


def test_rules_reject_what_is_unlike_good_rows(spark):
    rng = random.Random(4)
    prose = lambda: " ".join("".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 9))) for _ in range(60)) + "."
    texts = [prose() if i % 2 else prose().replace(" ", "### ") for i in range(600)]
    lab = spark.createDataFrame([(i, i % 2) for i in range(600)], "doc_id long, quality int")
    out = {r.doc_id: r for r in rules.apply_rules(docs(spark, texts), lab).where("doc_id is not null").collect()}
    assert np.mean([out[i].kept for i in range(1, 600, 2)]) > 0.97 and np.mean([out[i].kept for i in range(0, 600, 2) if i > 3]) < 0.05
    odd = rules.apply_rules(docs(spark, ODD), None).collect()
    assert len(odd) == len(ODD) + 2 and all(r.base_failed == (r.n_words < 20 or 100 * r.n_repeat_words > 30 * r.n_words) for r in odd)
    assert rules.apply_rules(empty(spark), lab).count() == 0


def test_rules_are_fitted_on_all_labelled_rows(spark):
    rng = random.Random(5)
    prose = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 9))) for _ in range(n)) + "."
    rows = spark.createDataFrame([(i, prose(40)) for i in range(400)], "doc_id long, text string")
    many = rows.crossJoin(spark.range(0, 60_000, 1000)).select((F.col("doc_id") + F.col("id")).alias("doc_id"), "text").unionByName(spark.createDataFrame([(10**6 + i, prose(4000)) for i in range(160)], rows.schema))
    lab = many.select("doc_id", F.lit(1).alias("quality"))  # 24,160 rows, more than the 20,000 that a sample once held
    out = rules.apply_rules(many, lab).select("doc_id", "score", "kept", F.pmod(F.xxhash64("doc_id", F.lit("half")), F.lit(2)).alias("half")).toPandas()
    on = out[out.half == 1]
    cut = np.quantile(on.score, 0.995, method="higher")
    assert (out.kept == (out.score <= cut)).all() and len(on) > 10_000


def test_quantile_is_exact(spark):
    rng = np.random.default_rng(3)
    for x in (rng.random(5000), np.round(rng.random(3000), 1), np.r_[1e-300, rng.random(2000), 1e9], np.array([0.5])):
        df = spark.createDataFrame([(float(v),) for v in x], "v double")
        for share in (0.0, 0.3, 0.995, 1.0):
            for most in (10_000, 3):
                assert common.quantile_higher(df, "v", share, most) == np.quantile(x, share, method="higher")
    assert common.quantile_higher(df.limit(0), "v", 0.5) is None


# Jaccard join


def brute_groups(rows, percent=80):
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))
        sets[i] = frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()
    where, both = defaultdict(list), Counter()
    for i, x in sets.items():
        for t in x:
            where[t].append(i)
    for ids in where.values():
        both.update((a, b) for k, a in enumerate(ids) for b in ids[k + 1 :])
    root = {i: i for i in sets}

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    for (a, b), c in both.items():
        if 100 * c >= percent * (len(sets[a]) + len(sets[b]) - c):
            a, b = sorted((top(a), top(b)))
            root[b] = a
    return {i: (len(sets[i]), top(i)) for i in sets}


@pytest.mark.parametrize("frequent,small,block,hot", [(0, 64, 256, 1024), (60, 4, 7, 9), (65536, 3, 256, 5)])
def test_jaccard(spark, monkeypatch, frequent, small, block, hot):
    monkeypatch.setattr(jaccard, "HOT_TOKEN", hot)
    monkeypatch.setattr(jaccard, "HOT_SET", hot)
    monkeypatch.setattr(jaccard, "FREQUENT", frequent)
    monkeypatch.setattr(jaccard, "SMALL", small)
    monkeypatch.setattr(jaccard, "BLOCK", block)
    monkeypatch.setattr(jaccard, "LEAST_COUNT", 2)
    rng = random.Random(5)
    base = [[rng.choice("abcdefghijklmnopqrstuvwxyz") * rng.randint(1, 3) for _ in range(rng.randint(4, 50))] for _ in range(6)]
    texts = list(ODD)
    for _ in range(260):
        w = list(rng.choice(base))
        for _ in range(rng.choice([0, 0, 1, 1, 2, 3])):
            p = rng.randrange(len(w))
            w[p : p + rng.choice([0, 1, 1])] = rng.choice([["q"], ["x"], []])
        texts.append(" ".join(w))
    df = docs(spark, texts).where("doc_id is not null")
    members, links = jaccard.jaccard_classes(df.repartition(3))
    got = Counter((r.doc_id, r.n_shingles, r.component_id) for r in members.collect())
    want = brute_groups(list(enumerate(texts)))
    assert got == Counter((i, *want[i]) for i in [*range(len(texts)), 3])
    assert links.count() >= 1


def test_jaccard_gives_every_link_of_large_families(spark):
    rng = random.Random(11)
    texts = []
    for k in range(90):  # a family of over SMALL sets
        w = [f"w{i}" for i in range(80)]
        w[rng.randrange(80)] = f"x{k}"
        texts.append(" ".join(w))
    members, links = jaccard.jaccard_classes(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"))
    sets = {i: {tuple(w[k : k + 5]) for k in range(len(w) - 4)} for i, w in ((i, t.split()) for i, t in enumerate(texts))}
    want = {(a, b) for a in sets for b in sets if a < b and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])}
    doc = {r.id: r.doc_id for r in members.collect()}
    got = [tuple(sorted((doc[r.a], doc[r.b]))) for r in links.collect()]
    assert len(got) == len(set(got)) and set(got) == want and len(want) > 1000
    n = Counter(x for p in want for x in p)
    assert {r.doc_id: r.n_links for r in jaccard.link_counts(members, links).collect()} == {i: n[i] for i in sets}


def test_parity_sketches_never_rule_out_a_link():
    rng = np.random.default_rng(2)
    for n in (1, 3, 100, 130, 1000, 40_000):
        x = rng.integers(0, 1 << 63, n).astype(np.uint64)
        y = np.concatenate([x[: max(1, int(0.9 * n))], rng.integers(0, 1 << 63, n // 10).astype(np.uint64)])
        a, b = jaccard.parity_sketch(x).view(np.uint64), jaccard.parity_sketch(y).view(np.uint64)
        while len(a) > len(b):
            a = a[: len(a) // 2] ^ a[len(a) // 2 :]
        while len(b) > len(a):
            b = b[: len(b) // 2] ^ b[len(b) // 2 :]
        assert sum(int(v).bit_count() for v in a ^ b) <= len(np.setxor1d(x, y))


def test_jaccard_verifies_pairs_in_slices(spark, monkeypatch):
    rng = random.Random(8)
    base = [rng.choice("abcdefghij") * rng.randint(1, 3) for _ in range(60)]
    texts = [" ".join("z" if rng.random() < 0.01 else w for w in base) for _ in range(40)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = lambda: sorted(map(tuple, jaccard.jaccard_classes(df)[1].collect()))
    whole, seen, plain = found(), [], jaccard._verified_of
    monkeypatch.setattr(jaccard, "SLICE_BYTES", 64)
    monkeypatch.setattr(jaccard, "_verified_of", lambda sets, pairs, percent: seen.append(pairs.count()) or plain(sets, pairs, percent))
    assert found() == whole
    assert len(seen) > 1 and max(seen) < sum(seen)
    assert jaccard.n_slices(1 << 40, 1 << 36) == 32 and jaccard.n_slices(0, 0) == 1


def test_jaccard_frequent_class_grows_and_blocks_go_in_slices(spark, monkeypatch):
    """Tokens of many sets never count as rare for want of room, and families are compared slice by slice."""
    rng = np.random.default_rng(5)
    n = 70_000
    survey = spark.createDataFrame([(1, None, None, i, 20 + i % 7) for i in range(n)] + [(0, 1, 1, 1, n), (1, None, None, n, 3)], "kind byte, doc_id long, row_key long, a long, b long")
    tokens, rank, counts = jaccard._frequent(survey)
    assert tokens.tolist() == list(range(n)) and counts.tolist() == [20 + i % 7 for i in range(n)]
    assert sorted(rank.tolist()) == list(range(n)) and (np.diff(counts[np.argsort(rank)]) >= 0).all()
    assert jaccard.least_count(0) == 16 and 4 <= jaccard.least_count(10**9) < 8 and jaccard.least_count(10**12) == 4
    line = " ".join(f"l{i}" for i in range(12))
    texts = [f"{line} " + " ".join(f"w{w}" for w in rng.integers(0, 10**6, 4)) for _ in range(40)]
    df = spark.createDataFrame(list(enumerate(texts + [t + " end" for t in texts[:10]])), "doc_id long, text string")
    monkeypatch.setattr(jaccard, "SMALL", 4)
    monkeypatch.setattr(jaccard, "BLOCK", 8)
    monkeypatch.setattr(jaccard, "FREQUENT", 0)
    found = lambda: sorted((r.doc_id, r.component_id) for r in jaccard.jaccard_classes(df, whole_links=False)[0].collect())
    plain, runs, settled = found(), [], jaccard._settled_slices
    monkeypatch.setattr(jaccard, "SLICE_BYTES", 1 << 10)
    monkeypatch.setattr(jaccard, "_settled_slices", lambda n, part: runs.append((n, part.__name__)) or settled(n, part))
    assert found() == plain
    assert max(n for n, name in runs if name == "of_slice") > 1


def test_jaccard_nulls_and_empty_tables(spark):
    df = spark.createDataFrame([(None, "a b c d e f"), (5, "A b c d e f"), (None, None), (9, "a b c d e f")], "doc_id long, text string")
    got = sorted(((r.doc_id or 0, r.n_shingles, r.component_id) for r in jaccard.jaccard_classes(df)[0].collect()), key=str)
    assert got == sorted([(0, 2, 5), (5, 2, 5), (0, 0, None), (9, 2, 5)], key=str)
    assert jaccard.jaccard_classes(empty(spark))[0].count() == 0


def test_components(spark):
    rng = random.Random(8)
    edges = [(i, i + 1) for i in range(60)] + [(100 + rng.randrange(40), 100 + rng.randrange(40)) for _ in range(30)]
    root = {x: x for e in edges for x in e}
    for _ in range(len(root)):
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got.get(x, x) == r for x, r in root.items())


# Toxicity


def test_maximal_segments():
    def best(sc, a, b):
        found = None
        for i in range(a, b):
            total = 0.0
            for j in range(i, b):
                total += sc[j]
                if total > 0 and (found is None or total > found[2] + 1e-9):
                    found = (i, j, total)
        return found

    def split(sc, a, b):
        m = best(sc, a, b) if a < b else None
        return split(sc, a, m[0]) + [m] + split(sc, m[1] + 1, b) if m else []

    rng = random.Random(1)
    for _ in range(200):
        n = rng.randint(1, 25)
        at = [i for i in range(n) if rng.random() < 0.4]
        sc = [rng.choice([1.13, 2.31, 3.77]) for _ in at]
        line = [-0.71] * n
        for i, s in zip(at, sc):
            line[i] = s
        got, want = toxicity.maximal_segments(at, sc, n, 0.71), split(line, 0, n)
        assert [round(s, 6) for _, _, s in got] == [round(s, 6) for _, _, s in want]


def test_lambda_solves_its_equation():
    lam = toxicity.find_lambda([(3.0, 1e-3), (1.0, 1e-2)], 0.2)
    assert abs(1e-3 * math.exp(3 * lam) + 1e-2 * math.exp(lam) + (1 - 0.011) * math.exp(-0.2 * lam) - 1) < 1e-6


def test_toxicity(spark):
    rng = random.Random(6)
    plain = ["".join(rng.choice("abcdefgh") for _ in range(5)) for _ in range(300)]
    bad = ["grumblefik", "snarktoad", "blehmork"]

    def text(toxic):
        w = [rng.choice(plain) for _ in range(40)]
        for _ in range(3 * toxic):
            w[rng.randrange(40)] = rng.choice(bad)
        return " ".join(w)

    texts = [text(i % 4 == 0) for i in range(800)]
    lab = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(800)], "doc_id long, toxic int")
    out = {r.doc_id: r for r in toxicity.score_toxicity(docs(spark, texts), lab).where("doc_id is not null").collect()}
    assert all(out[i].held_out == (zlib.crc32(str(i).encode()) % 3 == 1) for i in out)
    held = [i for i in out if out[i].held_out and i != 3]
    assert np.mean([out[i].predicted == (i % 4 == 0) for i in held]) > 0.97
    # labels of held-out rows have no effect
    other = lab.withColumn("toxic", F.when(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    assert {r.doc_id: r.score for r in toxicity.score_toxicity(docs(spark, texts).where("doc_id is not null"), other).collect()} == {i: r.score for i, r in out.items()}
    odd = toxicity.score_toxicity(docs(spark, ODD), labels(spark, 8)).collect()
    assert len(odd) == len(ODD) + 2 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in odd)
    assert toxicity.score_toxicity(empty(spark), lab).count() == 0


def test_samples_are_bounded_where_an_id_repeats(spark):
    """One labelled id of many rows does not pass the bound of a sample, and which rows stay does not depend on partitions."""
    rows = spark.createDataFrame([(7, f"word{i} " * 30) for i in range(400)], "doc_id long, text string")
    some = lambda parts: sorted(r.text for r in common.at_most(rows.repartition(parts), 50).collect())
    assert len(some(1)) == 50 and some(1) == some(7) and common.at_most(rows, 400).count() == 400
    lab = spark.createDataFrame([(7, 1, 1)], "doc_id long, quality int, toxic int")
    assert toxicity.score_toxicity(rows, lab, fit_rows=20).count() == 400
    assert weak.classify(rows, lab, fit_rows=20, label_rows=20).count() == 400


# Weak labels


def test_em_recovers_labeller_rates():
    rng = np.random.default_rng(3)
    n, m = 20_000, 5
    junk = rng.random(n) < 0.2
    right = np.array([0.95, 0.9, 0.85, 0.8, 0.7])
    v = np.where(rng.random((n, m)) < 0.3, 2, np.where(rng.random((n, m)) < right, junk[:, None], ~junk[:, None]).astype(int))
    keys, back, counts = np.unique(weak.pattern_of(v), return_inverse=True, return_counts=True)
    post, rates = weak.fit_labellers(keys, counts.astype(float), m)
    assert np.mean((post[back] > 0.5) == junk) > 0.95
    assert np.abs(rates[1, :, 1] / (rates[1, :, 0] + rates[1, :, 1]) - right).max() < 0.05


def test_classifier(spark):
    rng = random.Random(7)
    prose = lambda: " ".join("".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 8))) for _ in range(60)) + ". x, y."
    texts = [prose() if i % 3 else prose().upper().replace(" ", "!! ") for i in range(600)]
    lab = spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(0, 600, 2)], "doc_id long, quality int")
    out = {r.doc_id: r for r in weak.classify(docs(spark, texts), lab).where("doc_id is not null").collect()}
    assert np.mean([out[i].accepted for i in range(4, 600) if i % 3]) > 0.97 and np.mean([out[i].accepted for i in range(6, 600, 3)]) < 0.05
    odd = weak.classify(docs(spark, ODD), None).collect()
    assert len(odd) == len(ODD) + 2 and all(0 <= r.score <= 1 for r in odd) and weak.classify(empty(spark), lab).count() == 0


def test_classifier_is_fitted_on_all_rows(spark):
    rng = random.Random(8)
    prose = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 8))) for _ in range(n)) + ". x, y."
    rows = spark.createDataFrame([(i, prose(60) if i % 4 else prose(60).upper().replace(" ", "!! ")) for i in range(200)], "doc_id long, text string")
    many = rows.crossJoin(spark.range(0, 11_000, 200)).select((F.col("doc_id") + F.col("id")).alias("doc_id"), "text")
    odd = spark.createDataFrame([(20_000 + i, " ".join(["qqqq"] * 30 + ["zzz."] * 30)) for i in range(40)], rows.schema)
    lab = many.unionByName(odd).select("doc_id", (F.col("doc_id") % 4 > 0).cast("int").alias("quality"))  # more than the 10,000 rows good of a sample
    out = weak.classify(many.unionByName(odd), lab).join(lab, "doc_id").toPandas()
    good = out[out.quality == 1]
    assert len(good) > 8_000
    cut = max(0.5, np.quantile(good.score, 0.995, method="higher"))
    assert (out.accepted == (out.score <= cut)).all()


def test_training_reaches_the_least_of_all_rows(spark):
    rng = np.random.default_rng(4)
    raws = [" ".join(rng.choice(["aa", "bbb", "Cc", "d1", "e"], rng.integers(0, 9))) for _ in range(400)]
    shapes = [weak.hashed(r.encode(), {}) for r in raws]
    pattern = rng.integers(0, 3, len(raws))
    keys, post = np.array([0, 1, 2]), np.array([0.1, 0.5, 0.95])
    df = common.settle(spark.createDataFrame([(i, i, int(p), n, at, t) for i, (p, (at, t, n)) in enumerate(zip(pattern, shapes))], weak.HASHED))
    w, b = weak.train_linear(df, keys, post, decay=1e-2)
    x = np.zeros((len(raws), weak.BUCKETS))
    for i, (at, t, n) in enumerate(shapes):
        x[i, at] = np.array(t) / max(n, 1)
    err = 1 / (1 + np.exp(-(x @ w + b))) - post[pattern]
    assert np.abs(err @ x / len(x) + 1e-2 * w).max() < 1e-5 and abs(err.mean()) < 1e-5  # no slope left, over every row


# Pieces


@pytest.fixture(scope="module")
def vocabulary():
    return pieces.load_vocabulary(MODEL)


def test_pieces_round_trip(spark, vocabulary):
    texts = [*ODD, "▁▁ x", "  two  spaces ", "\x00\x01 b\r\n", "漢字 字  ", "a" * 3000]
    out = pieces.encode_sampled(docs(spark, texts), vocabulary, keep=["kept", "score"]).collect()
    assert len(out) == len(texts) + 2 and all(r.lossless and r.n_pieces == len(r.pieces) for r in out)
    for r in out:
        if r.doc_id is not None:
            assert pieces.decode(r.pieces, vocabulary).decode() == (texts[r.doc_id] or "")
    again = pieces.encode_sampled(docs(spark, texts).repartition(5), vocabulary).collect()
    assert sorted((str(r.doc_id), r.pieces) for r in again) == sorted((str(r.doc_id), r.pieces) for r in out)
    assert pieces.encode_sampled(empty(spark), vocabulary).count() == 0


def test_pieces_of_a_long_text_do_not_depend_on_segments(vocabulary):
    rng = random.Random(3)
    text = "".join(rng.choice(["ab ", "  ", "\n", "é", "word", " x\ty", "漢"]) for _ in range(3000))
    whole = pieces.sample_chunk([5], [text], vocabulary, 17)[0]
    for most in (1, 7, 100, 5000):
        assert "".join(p for p, _ in pieces.segments(text, most)) == " " + text
        assert (pieces.sample_long(5, text, vocabulary, 17, most=most) == whole).all()


def test_pieces_follow_the_lattice_distribution(vocabulary):
    v, word = vocabulary, " ther"

    def paths(i):
        if i == len(word):
            yield (), 0.0
        for j in range(i + 1, len(word) + 1):
            k = np.uint64(pieces._keys(word[i:j])[-1])
            at = np.searchsorted(v.hashes, k)
            if at < len(v.hashes) and v.hashes[at] == k:
                for p, w in paths(j):
                    yield (int(v.ids[at]), *p), float(v.weights[at]) + w

    share = {p: math.exp(w) for p, w in paths(0)}
    total = sum(share.values())
    n = 100_000
    lattice = pieces.Lattices([word, "x"], v)
    e, c = lattice.draw(np.zeros(n, np.int64), np.arange(n).astype(np.uint64) * np.uint64(7919), np.zeros(n, np.uint64))
    ends = np.cumsum(c)
    got = Counter(tuple(lattice.ids[e[b - k : b]].tolist()) for b, k in zip(ends, c))
    assert set(got) <= set(share) and max(abs(got[p] / n - share[p] / total) for p in share) < 0.01


# Queries and the pipeline


def test_queries_match_sql(spark):
    con = duckdb.connect()
    for t in ("documents", "benchmark", "conversations", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    for name, sql in registry.ORACLE.items():
        want = con.execute(sql)
        cols = [c[0] for c in want.description]
        assert sorted(map(str, map(tuple, registry.QUERIES[name](spark, SF).select(*cols).collect()))) == sorted(str(tuple(r)) for r in want.fetchall()), name


def test_pii_query(spark):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    for r in registry.QUERIES["op3_pii"](spark, SF).collect():
        listed = [f"{k}:{a}:{b}" for k, a, b in base_spans(texts[r.doc_id])]
        assert r.base_sha256 == hashlib.sha256(",".join(listed).encode()).hexdigest() and r.spans.split(",")[: len(listed)] == (listed or [""])[: len(listed)]


def test_one_of_each_group_stays_whatever_the_ids(spark):
    import corpus_pipeline

    base = [f"w{i}" for i in range(60)]
    near = lambda k: " ".join([*base[:-1], f"x{k}"])
    rows = [(1, near(1)), (1, near(2)), (2, near(3)), (1, "another text of few words only here"), (None, near(4)), (None, "no id and no copy of it"), (None, "no id and no copy of it"), (5, None), (5, None), (6, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("root", F.lit("clash"))
    got = [(r.doc_id, r.text) for r in corpus_pipeline.near_duplicates(spark, df, SF).collect()]
    linked = [g for g in got if g[1] and g[1].startswith("w0")]
    assert len(linked) == 1 and linked[0] in rows[:2]
    assert sorted((str(g) for g in got if g not in linked)) == sorted(map(str, [rows[3], rows[5], rows[7], rows[9]]))
    assert corpus_pipeline.near_duplicates(spark, df.limit(0), SF).count() == 0


def test_pipeline(spark):
    import corpus_pipeline

    source = spark.read.parquet(f"{SF}/documents.parquet")
    odd = spark.createDataFrame([(None, None, None, None, None), (10_001, "", "en", "s", 0), (10_002, None, "en", "s", None)], source.schema)
    now = source.unionByName(odd).unionByName(source.limit(3)).withColumn("terms", F.lit("clash")).withColumn("accepted", F.lit(1))
    columns = now.columns
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    before = None
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        now = stage(spark, now, SF)
        if k < 4:
            assert now.columns == columns
            rows = now.collect()
            now = spark.createDataFrame(rows, now.schema)
        if k == 1:  # whatever links is gone, and one of each group is left
            groups = brute_groups([(r.doc_id, r.text) for r in before if r.doc_id is not None])
            assert {r.doc_id for r in rows if r.doc_id is not None} == {i for i, (_, root) in groups.items() if i == root}
            assert len([r for r in rows if r.doc_id is not None]) == len({r.doc_id for r in rows if r.doc_id is not None})
        if k == 2:
            assert {r.doc_id for r in rows} == {r.doc_id for r in before if brute_hits(r.text, items)[1] == 0}
        if k == 3:
            assert all(not base_spans(r.text) for r in rows) and all(r.text is None or r.n_chars == len(r.text) for r in rows if r.n_chars is not None)
        before = rows if k < 4 else before
    out = now.collect()
    assert len(out) == len(before) and all(r.lossless for r in out)
    none = source.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        none = stage(spark, none, SF)
        assert none.count() == 0
