"""License scans against an exact scan for containment."""

import math
import random
import re

import pytest

from seqshield.llm import license_scan as L


def words_of(text):
    return [w for w in re.split("[^a-z0-9\x80-\U0010ffff]+", (text or "").lower()) if w]


def shingles_of(words):
    return [tuple(words[i : i + L.SHINGLE]) for i in range(len(words) - L.SHINGLE + 1)]


def width_of(n):
    width = L.SMALLEST
    while n > width // 2 + 1:
        width *= 2
    return width


def spans_with(text, template, width, need=L.CONTAINMENT):
    """Whether any span of `width` shingles holds the share `need` of the template's."""
    held, theirs = shingles_of(words_of(text)), set(shingles_of(words_of(template)))
    return any(len(theirs & set(held[a : a + width])) >= need * len(theirs) for a in range(max(1, len(held) - width + 1)))


def test_settings_guarantee():
    for s in range(L.LEAST_WORDS - L.SHINGLE + 1, 3000):
        width, need = width_of(s), math.ceil(L.CONTAINMENT * s)
        j = need / (width + s - need)
        assert 1 - (1 - j) ** L.BANDS > 0.998


def test_widths(spark):
    got = {r.license: (len(r.theirs), r.width) for r in L.templates(spark).collect()}
    assert all(width_of(n) == w for n, w in got.values()) and len(got) == len(L.TEMPLATES) and len({w for _, w in got.values()}) >= 4


def test_against_an_exact_scan(spark):
    """Whole and edited templates anywhere in texts: every one that a span of s shingles holds is found, no other is reported."""
    r = random.Random(11)
    filler = [f"w{i}" for i in range(300)] + "the of and this software is under license to permitted version".split()
    texts = {}
    for i in range(400):
        body = []
        for _ in range(r.choice([0, 1, 1, 2, 4])):
            body += r.choices(filler, k=r.choice([0, 3, 30, 150]))
            some = words_of(r.choice(list(L.TEMPLATES.values())))
            for _ in range(r.choice([0, 0, 0, 1, 2, len(some) // 6])):
                at = r.randrange(len(some))
                some[at : at + 1] = r.choice([[], ["edited"], [some[at], "added"]])
            body += some
        texts[i] = " ".join(body + r.choices(filler, k=r.choice([0, 5, 60])))
    texts |= {400: None, 401: "", 402: "two words", 403: "the of"}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {(g.doc_id, g.license): g for g in L.scan(df).collect()}
    theirs = {n: shingles_of(words_of(t)) for n, t in L.TEMPLATES.items()}
    want = {(i, n) for i, t in texts.items() for n, b in L.TEMPLATES.items() if spans_with(t, b, len(theirs[n]))}
    assert len(want) > 300 and len(want & set(got)) >= 0.99 * len(want)
    for (i, n), g in got.items():
        assert spans_with(texts[i], L.TEMPLATES[n], 2 * width_of(len(theirs[n])))
        assert shingles_of(words_of(texts[i]))[g.first_word] in theirs[n] and g.n_matches > 0 and L.CONTAINMENT <= g.containment <= 1


def test_bands_retrieve(spark, monkeypatch):
    """A window that shares few shingles with a template is rarely compared: with one band, most short matches are missed."""
    texts = [(i, " ".join(f"x{i}{k}" for k in range(40)) + " Released under the MIT License " + " ".join(f"y{i}{k}" for k in range(40))) for i in range(60)]
    df = spark.createDataFrame(texts, "doc_id long, text string")
    assert L.scan(df).count() == 60
    monkeypatch.setattr(L, "BANDS", 1)
    assert L.scan(df).count() < 60


def test_rows(spark):
    """Repeated rows and rows without an id count together; clashing columns are left alone; short templates are refused."""
    text = "see: Licensed under the Apache License, Version 2.0"
    df = spark.createDataFrame([(1, text, "a", "b", 1)] * 2 + [(None, text, "a", "b", 1)] * 2, "doc_id long, text string, license string, w string, hs int")
    got = {(g.doc_id, g.license, g.first_word, g.containment) for g in L.scan(df).collect()}
    assert got == {(1, "Apache-2.0", 1, 1.0), (None, "Apache-2.0", 1, 1.0)}
    assert L.scan(df.limit(0)).count() == 0
    with pytest.raises(Exception, match="needs 5 words"):
        L.scan(df, {"short": "three words only"}).count()
