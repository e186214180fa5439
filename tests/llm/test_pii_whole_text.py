"""Terms that give an entity away, wherever in its text they stand."""

import math
import random

import pytest

from seqshield.llm import pii


def brute_terms(texts):
    """(text, start, end, kind) of the terms by their definition, over all pairs of entity and term."""
    held, terms = [], []
    for t in texts:
        spans = pii.base_spans(t)
        held.append({(k, t[a:b].lower()) for k, a, b in spans})
        words = [(m.start() + len(m[0]) - len(m[0].lstrip(pii._EDGE)), m[0].strip(pii._EDGE)) for m in pii._WORD.finditer(t)]
        terms.append([(s, s + len(w), w.lower()) for s, w in words if len(w) >= pii.LEAST_CHARS and not any(a < s + len(w) and s < b for _, a, b in spans)])
    bags = [{x.strip(pii._EDGE) for x in t.lower().split()} for t in texts]
    df = lambda w: sum(w in b for b in bags)
    kin = [lambda x, w: x[:3] == w[:3], lambda x, w: x[:1] == w[:1], lambda x, w: x[:1].isdigit() == w[:1].isdigit()]
    wide = lambda k, w: sum(any(len(x) >= pii.LEAST_CHARS and kin[k](x, w) for x in b) for b in bags)
    out = set()
    for i, t in enumerate(texts):
        for s, e, w in terms[i]:
            covers = []
            for x in held[i]:
                de = sum(x in h for h in held)
                n = sum(x in h and any(w == v for _, _, v in q) for h, q in zip(held, terms))
                if de < len(texts):
                    ic = math.log(len(texts) / de)
                    share = math.log(len(texts) * n / (de * df(w))) / ic
                    if share >= pii.GENERALISE:
                        hides = [k for k in range(3) if math.log(len(texts) / wide(k, w)) / ic < pii.GENERALISE]
                        covers.append(3 if share >= pii.REMOVE or not hides else hides[0])
            if covers:
                out.add((i, s, e, pii.COVERS[max(covers)]))
    return out


def told(spark, texts):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    listed = ((g.doc_id, s.split(":")) for g in pii.spans(df).collect() for s in g.spans.split(",") if s)
    return {(i, int(a), int(b), k) for i, (k, a, b) in listed if k in pii.COVERS}


def test_an_entity_of_one_text_and_a_term_far_from_it(spark):
    far = "Zanzibar " + "common words stand here " * 10 + "spy@agency.example.com"
    texts = ["common words stand here"] * 20 + [far]
    assert told(spark, texts) == {(20, 0, 8, "gone")}


@pytest.mark.parametrize("hot", [3, 1024])
def test_terms_as_defined(spark, monkeypatch, hot):
    monkeypatch.setattr(pii, "HOT", hot)
    rng = random.Random(7)
    texts = []
    for i in range(60):
        words = [rng.choice("alpha beta gamma delta omega sigma kappa".split()) for _ in range(12)] + [f"{rng.choice(['rare', 'late', '17-'])}{rng.randrange(25)}" for _ in range(3)]
        words += ["castle"] * (i < 6) + ["xylem"] * (i < 6) + ["boss@x.org"] * (i < 5) + ["casual"] * (i % 4 == 0)
        words += [f"p{rng.randrange(12)}@x.org"] * (i % 2) + ["+1 234 567 89 00"] * (i % 7 == 0)
        rng.shuffle(words)
        texts.append(", ".join(words))
    want = brute_terms(texts)
    assert {k for *_, k in want} >= {"stem", "class", "gone"} and told(spark, texts) == want


def test_sanitise_by_row(spark):
    """Rows of one id, rows without an id and repeated rows each lose what they hold, and nothing else."""
    rows = [(1, "write to a@b.com now", "x"), (1, "nothing here to see", "y"), (None, "write to c@d.com", "z"), (2, None, "n"), (3, "", "e")]
    rows += [(4, "call +1 234 567 89 00", "r")] * 2 + [(9, "write to nothing here call now see", "w")] * 9
    df = spark.createDataFrame(rows, "doc_id long, text string, `base` string")
    got = pii.sanitise(df)
    assert got.columns == df.columns
    out = sorted((tuple(r) for r in got.collect()), key=str)
    assert len(out) == len(rows) and not any("@" in t or "234" in t for _, t, _ in out)
    texts = {(i, m): t for i, t, m in out}
    assert texts[1, "x"] == "write to [EMAIL] now" and texts[1, "y"] == "nothing here to see" and texts[None, "z"] == "write to [EMAIL]"
    assert texts[2, "n"] == "" and texts[3, "e"] == "" and [t for i, t, _ in out if i == 4] == ["call [PHONE]"] * 2
    assert pii.sanitise(df.limit(0)).collect() == []


def test_redact():
    assert pii.redact("ask Zanzibar 1234 of Nu", "stem:4:12,initial:21:23,class:13:17") == "ask Zan* [NUMBER] of N*"
    assert pii.redact("ask Zanzibar", "gone:4:12") == "ask " and pii.redact(None, "") == ""
