"""Near-duplicates of the pipeline against all pairs."""

import random

import corpus_pipeline as P
from seqshield.llm import near_dedup, simhash


def brute_kept(docs):
    """Ids that stay, by comparing every pair of texts."""
    words = {i: " ".join((t or "").split()).lower().split() for i, t in docs}
    sets = {i: {tuple(w[at : at + 5]) for at in range(max(1, len(w) - 4))} for i, w in words.items()}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and len(sets[a] & sets[b]) * 5 >= 4 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i for i in ids if find(i) == i}


def edited(rng, words, n):
    out = list(words)
    for _ in range(n):
        out[rng.randrange(len(out))] = f"new{rng.randrange(10**6)}"
    return out


def test_lightly_edited_copies_go(spark):
    rng = random.Random(3)
    docs = [(0, None), (1, " \n"), (2, "two words"), (3, "Two  WORDS")]
    for base in range(12):
        words = [f"w{rng.randrange(3000)}" for _ in range(rng.randrange(60, 240))]
        for n in (0, 1, 2, 3, 4, 6, 9):
            docs.append((len(docs), " ".join(edited(rng, words, n))))
    frame = spark.createDataFrame(docs, "doc_id long, text string").repartition(3)
    kept = {r.doc_id for r in P.near(spark, frame, "").collect()}
    assert kept == brute_kept(docs)
    # what the stage kept before: components of fingerprints at most two bits apart
    assert len(kept) < simhash.deduplicate(frame).count()


def test_parts_of_a_band_leave_no_pair_out(spark, monkeypatch):
    rng = random.Random(5)
    words = [f"w{i}" for i in range(120)]
    docs = [(i, " ".join(edited(rng, words, 2))) for i in range(40)]
    monkeypatch.setattr(near_dedup, "PART", 4)
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    assert {r.doc_id for r in near_dedup.deduplicate(frame).collect()} == brute_kept(docs)


def test_close_fingerprints_meet_without_bands(spark, monkeypatch):
    """The embedding alone brings together all near copies at most two bits apart, also two texts of one fingerprint."""
    rng = random.Random(7)
    words = [f"w{i}" for i in range(2000)]
    docs = [(i, " ".join(edited(rng, words, n))) for i, n in enumerate((0, 1, 1, 1, 2, 2))]
    # the same shingles and one once more: another text, the same majorities
    docs += [(i, " ".join(f"v{i}x{k}" for k in range(300))) for i in range(6, 12)]
    docs += [(12, docs[6][1] + " " + docs[6][1])]
    monkeypatch.setattr(near_dedup, "band_keys", lambda held: [])
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    prints = {i: simhash.fingerprint_of(t.encode(), near_dedup.SHINGLE) for i, t in docs}
    close = {(a, b) for a in prints for b in prints if a < b and bin(prints[a] ^ prints[b]).count("1") <= 2}
    assert close
    kept = {r.doc_id for r in near_dedup.deduplicate(frame).collect()}
    assert not any(a in kept and b in kept for a, b in close)
    assert kept >= set(range(6, 12))
