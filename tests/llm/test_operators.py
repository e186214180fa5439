"""The ten operators against brute force, on small tables with nulls, ties, repeats, long texts and clashing columns."""

import hashlib
import math
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from seqshield.llm import bpe, bytescan, exact_dedup, html_extract, license_scan, pii, quality_model, quality_rules, simhash, source_mix, token_count

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rid long, size long, fp long"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def rows(seed=0, n=60):
    r = random.Random(seed)
    vocabulary = ["the", "of", "Thing", "over", "naïve", "größe", "x.", "a@b.example.com", "+1 (234) 567-8901", "10.0.0.1", "***", "été", "12,5"]
    out = []
    for i in range(n):
        text = "".join(r.choice(vocabulary) + r.choice([" ", " ", "\n", "\t", "  "]) for _ in range(r.choice([1, 3, 40, 120])))
        out.append((i, text, "en", r.choice(["a", "a", "a", "b", None]), len(text), 7, 7, 7))
    out += [(100, None, None, None, None, 1, 1, 1), (101, "", "en", "b", 0, 1, 1, 1), (102, " \n ", "en", "b", 3, 1, 1, 1), (None, "no id at all", "en", "a", 12, 1, 1, 1)]
    out += [out[5], out[5], (103, out[5][1] + " ", "en", "a", 1, 1, 1, 1), (104, "word " * 3000, "en", "b", 15000, 1, 1, 1), (105, "x" * 30000, "en", "b", 30000, 1, 1, 1)]
    return out


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(rows(), SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_every_operator_takes_an_empty_table(spark, empty):
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    pages = spark.createDataFrame([], "page_id long, url string, html string")
    for df in (exact_dedup.annotate(empty), exact_dedup.deduplicate(empty), html_extract.extract(pages), pii.spans(empty), quality_rules.assess(empty), token_count.recount(empty), simhash.assign(empty), simhash.deduplicate(empty), quality_model.resample(empty, labels), quality_model.select(empty, labels), license_scan.scan(empty), source_mix.mix(empty), source_mix.mixture(empty), bpe.digests(empty)):
        assert df.count() == 0


@pytest.mark.parametrize("counters", [2, 1024])
def test_exact_dedup(docs, counters):
    got = exact_dedup.annotate(docs, counters).collect()
    groups = defaultdict(list)
    for r in rows():
        groups[re.sub(r"[\x20\x09-\x0D]", "", r[1] or "")].append(r)
    best = {hashlib.sha256(k.encode()).hexdigest(): (min(g, key=lambda r: (-len(r[1] or ""), r[0] is None, r[0] or 0))[0], len(g)) for k, g in groups.items()}
    assert len(got) == len(rows())
    for g in got:
        assert (g.keep_id, g.group_size) == best[g.text_sha256]
    assert Counter(g.text_sha256 for g in got if g.kept) == Counter(best.keys())
    kept = exact_dedup.deduplicate(docs, counters)
    assert kept.columns == docs.columns and sorted(map(str, (r.doc_id for r in kept.collect()))) == sorted(str(v[0]) for v in best.values())


def test_misra_gries_keeps_every_frequent_digest():
    r = random.Random(1)
    values = ["hot"] * 400 + [str(r.randrange(900)) for _ in range(600)]
    r.shuffle(values)
    batches = [pa.RecordBatch.from_arrays([pa.array(values[i : i + 50])], ["__d"]) for i in range(0, 1000, 50)]
    (out,) = list(exact_dedup.summarise(8)(iter(batches)))
    held = dict(zip(out.column(0).to_pylist(), out.column(1).to_pylist()))
    assert len(held) <= 8 and 400 - 1000 / 9 <= held["hot"] <= 400


PAGE = """<html><head><title>T</title><style>p{}</style></head><body><header>Site</header><nav><ul><li><a href=/>Home</a></ul></nav><div class="cookie-banner">We use cookies</div>
<article><h1>Title &amp; more</h1><p><b>First   block<br><p>Second&nbsp;one &lt;x&gt;</p><script>var s="</p>";</script><aside>Related</aside><form><input value=1>Send</form></article>
<div id="comments"><p>Reader says</p></div><footer>&copy; x</footer></body></html>"""


def test_html(spark):
    assert html_extract.main_text(PAGE) == "Title & more First block Second\xa0one <x>"
    plain = "<body><div class='menu'><a href=a>a</a> <a href=b>b</a></div><div><p>" + "long words of text " * 20 + "</p><p>and more of it here</p></div><div class=sidebar>side</div></body>"
    assert html_extract.main_text(plain) == ("long words of text " * 20).strip() + " and more of it here"
    for odd in (None, "", "<", "<p", "<<>>", "plain", "<div>" * 3000 + "deep" + "</div>" * 3000, "<!-- open", "</p></div>", "<script>x"):
        html_extract.main_text(odd)
    df = spark.createDataFrame([(1, "u", PAGE, "t"), (2, None, None, "t"), (2, None, None, "t")], "page_id long, url string, html string, text string")
    got = html_extract.extract(df).orderBy("page_id").collect()
    assert [g.n_chars for g in got] == [len(got[0].text), 0, 0] and got[1].text == ""


PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def brute_spans(text):
    out = []
    for kind, pattern in PATTERNS.items():
        for m in re.finditer(pattern, text):
            digits = [int(c) for c in m[0] if c in "0123456789"]
            ok = {"email": lambda: True, "ip": lambda: all(int(p) <= 255 for p in m[0].split(".")), "card": lambda: 16 <= len(digits) <= 19 and sum(v if n % 2 == 0 else (2 * v - 9 if v > 4 else 2 * v) for n, v in enumerate(reversed(digits))) % 10 == 0, "phone": lambda: 8 <= len(digits) <= 15}[kind]()
            if ok:
                out.append((kind, *m.span()))
    return out


def test_pii_base_spans():
    r = random.Random(3)
    for _ in range(4000):
        text = "".join(r.choice("ab.@@-1235. ") for _ in range(r.randint(0, 40))) + r.choice(["", "+1 (23) 4-5678", "4111 1111 1111 1111", "1.2.3.4.5.6.7.8", "0000255.1.1.256"])
        assert pii.base_spans(text) == brute_spans(text)
    assert pii.base_spans("1" * 20000 + "a" * 20000) == []


def test_pii_terms_that_give_an_entity_away(spark):
    texts = [f"common words stand here {i}" for i in range(40)] + ["write to spy@agency.example.com ask for Zanzibar please"] * 3 + ["", None]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    got = {g.doc_id: g for g in pii.spans(df).collect()}
    hit = got[41]
    assert hit.n_email == 1 and hit.spans.startswith("email:9:31,gone:") and len(got) == len(texts)
    assert any(texts[41][int(a) : int(b)] == "Zanzibar" for _, a, b in (s.split(":") for s in hit.spans.split(",")))
    assert got[0].spans == "" and got[44].spans == "" and got[0].base_sha256 == hashlib.sha256(b"").hexdigest()
    assert "spy@" not in pii.redact(texts[41], hit.spans) and "Zanzibar" not in pii.redact(texts[41], hit.spans)


def brute_rules(text):
    words = WORD.findall(text)
    windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    often = Counter(windows)
    covered = {i + k for i, w in enumerate(windows) if often[w] > 1 for k in range(3)}
    lines = [x for x in text.split("\n") if WORD.search(x)]
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(covered)


def test_quality_rules(docs):
    got = quality_rules.assess(docs).collect()
    assert Counter((g.n_words, g.word_chars, g.n_symbols, g.n_dup_lines, g.n_repeat_words) for g in got) == Counter(brute_rules(r[1] or "") for r in rows())
    for g in got:
        assert g.base_failed == (g.n_words < 50 or 100 * g.n_repeat_words > 50 * g.n_words) and not (g.kept and g.base_failed)


def test_token_trees():
    counter, leaf = token_count.Counter(*token_count.default_vocabulary()), token_count.LEAF
    token_count.LEAF = 3
    try:
        r = random.Random(2)
        for _ in range(500):
            some = r.choice(["ab  \n", "abc 12 's.", "a\t  b", "é ñ!  x"])
            text = "".join(r.choice(some) for _ in range(r.choice([0, 1, 5, 40, 200])))
            tree = token_count.TokenTree(text, counter)
            for _ in range(6):
                a = r.randint(0, len(text))
                b = r.randint(a, min(len(text), a + r.choice([0, 1, 3, 30])))
                change = (a, b, "".join(r.choice(some) for _ in range(r.choice([0, 1, 4, 30]))))
                text = text[:a] + change[2] + text[b:]
                tree.edit(change)
                assert tree.total == len(counter.encoding.encode_ordinary(text)) and tree.text == text and tree.chars == len(text)
    finally:
        token_count.LEAF = leaf


@pytest.mark.parametrize("spot", [lambda n, r: n // 2, lambda n, r: 0, lambda n, r: n, lambda n, r: r.randrange(n)])
def test_work_of_an_edit_stays_bounded(spot):
    """10,000 inserts at one place or anywhere: characters encoded by the last ones, and the depth of the tree."""
    counter, r = token_count.Counter(*token_count.default_vocabulary()), random.Random(3)
    tree = token_count.TokenTree("some words of a text, 12 of them. " * 3000, counter)
    work = [tree.edit((x := spot(tree.chars, r), x, " and 7")) for _ in range(10000)]
    assert max(work) < 40 * token_count.LEAF and sum(work[-1000:]) < 2 * sum(work[:1000]) + 10000
    depth = lambda n: 1 + max(depth(n.left), depth(n.right)) if n.left else 0
    assert depth(tree.root) <= 3 * math.log2(tree.root.leaves) and tree.total == len(counter.encoding.encode_ordinary(tree.text))


def test_token_counts(docs):
    counter = token_count.Counter(*token_count.default_vocabulary())
    count = lambda t: len(counter.encoding.encode_ordinary(t))
    want = Counter((count(r[1] or ""), count(re.sub("[0-9]{2,}", "<number>", r[1] or ""))) for r in rows())
    assert Counter((g.n_tokens, g.n_tokens_after) for g in token_count.recount(docs).collect()) == want


def brute_fingerprint(text):
    words = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text))
    shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] if len(words) >= 3 else [" ".join(words)] if words else []
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum((2 * sum(x >> b & 1 for x in h) > len(h)) << b for b in range(64))


def brute_components(prints):
    """ids' components by comparing all pairs."""
    root = {i: i for i in range(len(prints))}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= 2:
                root[find(i)] = find(j)
    return [find(i) for i in range(len(prints))]


def test_simhash(docs):
    got, source = simhash.assign(docs).collect(), rows()
    prints = [brute_fingerprint(r[1] or "") for r in source]
    roots = brute_components(prints)
    least = {c: min([r[0] for r, k in zip(source, roots) if k == c and r[0] is not None], default=None) for c in roots}
    assert Counter((g.doc_id, g.fingerprint, g.component_id) for g in got) == Counter((r[0], f"{p:016x}", least[c]) for r, p, c in zip(source, prints, roots))
    assert simhash.deduplicate(docs).count() == len(set(roots))


def test_links_connect_exactly_what_two_bits_connect(spark):
    r = random.Random(5)
    base = [r.getrandbits(64) for _ in range(20)]
    prints = list({b ^ sum(1 << k for k in r.sample(range(64), r.randint(0, 5))) for b in base for _ in range(25)} | {0, 1, 3, 2**64 - 1, 2**63})
    signed = [p - 2**64 if p >= 2**63 else p for p in prints]
    df = spark.createDataFrame([(i, i, p) for i, p in enumerate(signed)], "doc_id long, __row long, fp long")
    got = {x.doc_id: x.least.id for x in simhash.group(df).collect()}
    roots = brute_components(prints)
    first = {}
    for i, c in enumerate(roots):
        first.setdefault(c, i)
    assert got == {i: first[c] for i, c in enumerate(roots)}


def test_quality_model(spark):
    r = random.Random(7)
    good = lambda: " ".join(r.choice(["alpha", "beta", "gamma", "delta", "omega"]) for _ in range(80))
    data, labels = [], []
    for i in range(600):
        kind = i % 4
        text = good() + {0: "", 1: "", 2: " insult slur insult", 3: " *** ### $$$ *** ***"}[kind]
        data.append((i, text))
        if i % 2:
            labels.append((i, int(kind != 3), int(kind == 2)))
        elif i % 3 == 0:
            labels.append((i, 1, int(kind == 2)))
    docs, known = spark.createDataFrame(data + [(None, None), (900, "")], "doc_id long, text string"), spark.createDataFrame(labels + [(None, 1, 0), (5, None, None)], "doc_id long, quality int, toxic int")
    got = quality_model.resample(docs, known).collect()
    held_out = [g for g in got if g.doc_id is not None and g.doc_id < 600 and g.doc_id % 2 == 0 and g.doc_id % 3]
    right = sum(g.kept == (g.doc_id % 4 < 2) for g in held_out)
    assert right >= 0.95 * len(held_out) and len(got) == len(data) + 2
    assert sum(g.kept for g in quality_model.resample(docs, known, 100).collect()) == 100
    assert quality_model.select(docs, known, 100).count() == 100
    assert all(g.kept for g in quality_model.resample(docs, known.limit(0)).collect())


def test_log_ratios_as_defined():
    """The ratio of each bucket by its definition, one bucket at a time, and both signs without a bound."""
    r = np.random.default_rng(5)
    raw = np.zeros(quality_model.BUCKETS, np.int64)
    raw[: 400] = r.integers(1, 4000, 400)
    raw[quality_model.ONES : quality_model.ONES + 200] = r.integers(1, 500, 200)
    target = r.binomial(raw, np.where(np.arange(len(raw)) % 7 == 0, 0.02, 0.5))
    target[3] = raw[3]
    got = quality_model.log_ratios(raw, target)
    for half in (range(quality_model.ONES), range(quality_model.ONES, quality_model.BUCKETS)):
        total, hit = raw[half].sum(), target[half].sum()
        plain = {b: math.log((target[b] + 5) / (raw[b] * hit / total + 5)) for b in half if raw[b]}
        seen, level = 0, None
        for b in sorted(plain, key=plain.get):
            seen += target[b]
            if 2 * seen >= hit:
                level = math.exp(plain[b])
                break
        for b in plain:
            e = raw[b] * hit / total * level
            want = math.log((target[b] + 5) / (e + 5)) * max(0.0, 1 - 4 / max((target[b] - e) ** 2 / max(e, 1), 1e-9))
            assert abs(got[b] - want) < 1e-4
    assert got.min() < -2 and got.max() > 0.3


def test_log_weight_does_not_grow_with_the_text(spark):
    ratios = np.zeros(quality_model.BUCKETS, np.float32)
    texts = spark.createDataFrame([("one bad word " * n,) for n in (1, 10, 500)] + [("",), (None,)], "text string")
    block = next(bytescan.blocks(pa.array(["bad"])))
    ratios[quality_model.ngrams(block)[0]] = -1.0
    got = [x[0] for x in texts.select(quality_model.log_weight(texts, ratios)).collect()]
    assert max(abs(g + quality_model.LENGTH / 6) for g in got[:3]) < 0.1 * quality_model.LENGTH and got[3:] == [0.0, 0.0]


def test_gumbel_keys_sample_by_weight(spark):
    """Of two rows, the one with log weight 1 has the larger key in a share e / (1 + e) of the cases."""
    pairs = spark.range(20000).select((quality_model.gumbel(F.col("id") * 2) + 1 > quality_model.gumbel(F.col("id") * 2 + 1)).cast("int").alias("x"))
    assert abs(pairs.agg(F.avg("x")).first()[0] - math.e / (1 + math.e)) < 0.01


def test_smallest_kept_is_the_kth_largest(spark):
    r = random.Random(8)
    values = [r.gauss(0, 3) for _ in range(3000)] + [1.5] * 50
    keys = spark.createDataFrame([(v,) for v in values], "key double")
    old, quality_model.LAST = quality_model.LAST, 20
    try:
        for k in (1, 7, 500, 900, 3049, 3050):
            assert quality_model.smallest_kept(keys, k) == sorted(values)[-k]
    finally:
        quality_model.LAST = old
    assert quality_model.smallest_kept(keys, 0) == float("inf")


def test_license_scan(spark):
    filler = "some other words that say nothing of terms at all " * 30
    texts = {1: filler + "Licensed under the Apache License, Version 2.0. " + filler, 2: "Released under the MIT License.", 3: "licensed UNDER cc by-nc 4.0", 4: filler, 5: None, 6: "", 7: "the Apache License is one", 8: filler + "Released under the\nMIT License! " + filler + "Licensed under the Apache License, Version 2.0"}
    got = {(g.doc_id, g.license) for g in license_scan.scan(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert got == {(1, "Apache-2.0"), (2, "MIT"), (3, "CC-BY-NC-4.0"), (8, "MIT"), (8, "Apache-2.0")}


def brute_targets(sizes, weights=(5, 2, 1), share=1.5, most=2):
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    w = {s: weights[i % 3] for i, s in enumerate(names)}
    total, fixed, free = share * sum(sizes.values()), {}, set(names)
    while free:
        level = (total - sum(fixed.values())) / sum(w[s] for s in free)
        over = {s for s in free if w[s] * level > most * sizes[s]}
        if not over:
            return fixed | {s: w[s] * level for s in free}
        fixed |= {s: float(most * sizes[s]) for s in over}
        free -= over
    return fixed


def test_source_mix(docs):
    got, source = source_mix.mix(docs).collect(), rows()
    sizes = defaultdict(int)
    for r in source:
        sizes[r[3]] += len(WORD.findall(r[1] or ""))
    want = brute_targets(sizes)
    by_id = {r[0]: r[3] for r in source}
    taken = defaultdict(int)
    for g in got:
        s = by_id[g.doc_id]
        assert g.source_size == sizes[s] and g.target == pytest.approx(want[s]) and g.taken <= 2 * g.size and (not g.size or g.taken % g.size == 0)
        taken[s] += g.taken
    for s in sizes:
        assert abs(taken[s] - want[s]) <= 3000
    again = source_mix.mix(docs.repartition(5)).collect()
    assert Counter((g.doc_id, g.taken) for g in got) == Counter((g.doc_id, g.taken) for g in again)
    assert sum(len(WORD.findall(r.text or "")) for r in source_mix.mixture(docs).collect()) == sum(taken.values())


def test_targets_many_sources(spark):
    r = random.Random(9)
    for n in (1, 2, 5, 17):
        sizes = {f"s{i}": r.choice([0, 10, 100, 5000]) for i in range(n)}
        got = {x.source: x.target for x in source_mix.targets(spark.createDataFrame(list(sizes.items()), "source string, source_size long")).collect()}
        assert got == pytest.approx(brute_targets(sizes))


def test_bpe(docs):
    from tokenizers import Tokenizer

    path = bpe.default_vocabulary()
    t, coder, r = Tokenizer.from_file(path), bpe.TreeEncoder(path, long=32, window=4), random.Random(1)
    for n in range(400):
        some = r.choice(["ab", "a", "the quick", "éèaßo", "-*#", "ab\x85\xa0 \x1c ", "日本語テキスト", "a<|endoftext|>S'", "İΣσAéé .,", "0123a.", "NG!! "])
        text = "".join(r.choice(some) for _ in range(r.choice([3, 30, 80, 500])))
        ids = t.encode(text, add_special_tokens=False).ids
        assert coder.encode(text) == (" ".join(map(str, ids)), t.decode(ids, skip_special_tokens=False), len(ids))
    for n in range(600):
        # long units inside words of letters, digits, marks, apostrophes and special tokens
        unit = lambda: "".join(r.choices(r.choice(["aberthing", "éßüñaeσ", "#$%&*", "日本語テ", "'"]), k=r.choice([1, 5, 40, 90, 300])))
        text = r.choice(["", "A ", "x1 "]) + "".join(unit() + r.choice(["", "1", "'s", "<|endoftext|>", ".", "(", "é", "0987", "\u0301", " "]) for _ in range(r.choice([1, 2, 6])))
        before, ids = coder.trees, t.encode(text, add_special_tokens=False).ids
        assert coder.encode(text) == (" ".join(map(str, ids)), t.decode(ids, skip_special_tokens=False), len(ids)), text
        long_units = [b - a for part in text.split("<|endoftext|>") for _, (a, b) in t.pre_tokenizer.pre_tokenize_str(t.normalizer.normalize_str(part)) if b - a > 32]
        assert coder.trees - before == len(long_units), text
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    want = Counter()
    for row in rows():
        ids = t.encode(row[1] or "", add_special_tokens=False).ids
        want[(row[0], len(ids), sha(" ".join(map(str, ids))), sha(t.decode(ids, skip_special_tokens=False)))] += 1
    assert Counter(tuple(g) for g in bpe.digests(docs).collect()) == want


def test_blocks_cover_sliced_and_null_columns():
    column = pa.array(["skip", "one two", None, "", "drei\nvier"]).slice(1)
    (block,) = list(bytescan.blocks(column))
    start, end = block.words()
    assert [bytes(block.data[a:b]).decode() for a, b in zip(start, end)] == ["one", "two", "drei", "vier"]
    assert block.owner(start).tolist() == [0, 0, 3, 3] and np.array_equal(block.count_of(block.data == 10), [1, 1, 1, 2])
