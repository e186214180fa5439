"""Near-duplicates by the Jaccard similarity of word shingles.

Two texts are near copies if their sets of five-word shingles have a Jaccard similarity of 0.8 or more.
Candidates come together in two ways. SimHash fingerprints of these shingles go through the segment-popcount
embedding of simhash.py, so all texts at most two bits apart meet at a bit string. Most pairs at 0.8 are
further apart, about ten bits, more than grid cells reach; MinHash bands bring these together: a pair at
similarity s shares a band with probability 1 - (1 - s^ROWS)^BANDS, over 0.9996 from 0.8 on. Whoever shares a
bit string or a band is compared exactly: an inverted index over the shingles of its texts gives all
intersections at once. A key with many texts is dealt in parts, each pair of parts to a task of its own, so
no task holds more than two parts and no pair is left out. A task passes on the links that connect its
texts, fewer than it has texts.
"""

from __future__ import annotations

import random
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from seqshield.llm.common import stage, text_or_empty
from seqshield.llm.graph import components
from seqshield.llm.simhash import majority, met, shingle_hashes

#: Words of a shingle; the similarity of near copies as a fraction.
SHINGLE, SIMILAR = 5, (4, 5)
#: Bands, hashes in each, and texts in a part of a band.
BANDS, ROWS, PART = 20, 5, 256
_CHUNK = 1 << 14
_random = random.Random(42)
_FACTORS = np.array([_random.getrandbits(64) | 1 for _ in range(BANDS * ROWS)], np.uint64)[:, None]
_SHIFTS = np.array([_random.getrandbits(64) for _ in range(BANDS * ROWS)], np.uint64)[:, None]


def shingles(text: bytes) -> np.ndarray:
    """Sorted distinct hashes of the shingles; a text of fewer words has one, a text without words none."""
    return np.unique(np.array(shingle_hashes(text, SHINGLE), np.uint64))


def band_keys(held: np.ndarray) -> list[int]:
    """Keys of the bands of a set of shingles, none for an empty one."""
    if not len(held):
        return []
    least = np.min([(_FACTORS * held[None, at : at + _CHUNK] + _SHIFTS).min(1) for at in range(0, len(held), _CHUNK)], axis=0)
    keys = [xxhash.xxh64_intdigest(least[ROWS * i : ROWS * (i + 1)].tobytes(), i) for i in range(BANDS)]
    return np.array(keys, np.uint64).view(np.int64).tolist()


@F.arrow_udf(T.StructType([T.StructField("bands", T.ArrayType(T.LongType())), T.StructField("fp", T.LongType())]))
def signed(text: pa.Array) -> pa.Array:
    """Band keys and fingerprint of each text; without words no bands and no fingerprint."""
    bands, prints = [], []
    for t in text.cast(pa.large_string()).fill_null("").cast(pa.large_binary()).to_pylist():
        hashes = np.array(shingle_hashes(t, SHINGLE), np.uint64)
        bands.append(band_keys(np.unique(hashes)))
        prints.append(int(np.uint64(majority(hashes)).view(np.int64)) if len(hashes) else None)
    return pa.StructArray.from_arrays([pa.array(bands, pa.list_(pa.int64())), pa.array(prints, pa.int64())], ["bands", "fp"])


def alike(sets: list[np.ndarray]) -> Iterator[tuple[int, int]]:
    """Pairs (i, j), j < i, at SIMILAR or more that connect what all such pairs connect."""
    size, of = np.array([len(s) for s in sets]), np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    flat = np.concatenate(sets)
    order = np.argsort(flat, kind="stable")
    doc, first = of[order], np.flatnonzero(np.r_[True, np.diff(flat[order]) != 0])
    count = np.diff(np.r_[first, len(flat)])
    run = np.empty(len(flat), np.int64)
    run[order] = np.repeat(np.arange(len(first)), count)
    root = list(range(len(sets)))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = x = root[root[x]]
        return x

    ends = np.cumsum(size)
    for i in range(1, len(sets)):
        mine = run[ends[i] - size[i] : ends[i]]
        mine = mine[count[mine] > 1]
        n = count[mine]
        at = np.repeat(first[mine] - np.cumsum(n) + n, n) + np.arange(n.sum())
        both = np.bincount(doc[at], minlength=len(sets))[:i]
        for j in np.flatnonzero(both * SIMILAR[1] >= SIMILAR[0] * (size[i] + size[:i] - both)).tolist():
            if find(i) != find(j):
                root[find(i)] = find(j)
                yield i, j


def _linked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links among the texts of each (key, low, high); rows come sorted by these."""
    now, nodes, sets = None, [], []
    out: list[tuple[int, int]] = []

    def close() -> None:
        if len(nodes) > 1:
            out.extend((nodes[i], nodes[j]) for i, j in alike(sets))
        nodes.clear()
        sets.clear()

    def passed() -> pa.RecordBatch:
        batch = pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], ["a", "b"])
        out.clear()
        return batch

    for batch in batches:
        for key, low, high, node, text in zip(*(c.to_pylist() for c in batch.columns)):
            if (key, low, high) != now:
                close()
                now = (key, low, high)
            nodes.append(node)
            sets.append(shingles(text.encode()))
        yield passed()
    close()
    yield passed()


def _node() -> Column:
    return F.xxhash64(text_or_empty())


def close_prints(nodes: DataFrame) -> DataFrame:
    """(node, key): nodes whose fingerprints differ in two bits or fewer share a key."""
    prints = nodes.select("fp").where("fp IS NOT NULL").distinct()
    # equal fingerprints meet at themselves, also where their cell holds no other
    middle = stage(met(prints).where("middle <> fp").unionByName(prints.withColumn("middle", F.col("fp"))), "middles")
    several = middle.groupBy("middle").agg(F.count("*").alias("n")).where("n > 1").select("middle")
    wide = nodes.select("node", "fp").join(middle.where("middle <> fp").join(several, "middle", "left_semi"), "fp").select("node", "middle")
    return wide.unionByName(nodes.where("fp IS NOT NULL").select("node", F.col("fp").alias("middle"))).select("node", F.xxhash64(F.lit("bits"), "middle").alias("key"))


def links(docs: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges (a, b) among the distinct texts of docs: verified near copies that share a bit string or a band."""
    placed = nodes.select("node", F.explode("bands").alias("key")).unionByName(close_prints(nodes))
    shared = placed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    parts = F.ceil(F.col("n") / PART).cast("int")
    dealt = placed.join(shared, "key").withColumn("part", F.pmod(F.xxhash64("node"), parts).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), parts - 1)))
    held = stage(dealt.select("key", F.least("part", "other").alias("low"), F.greatest("part", "other").alias("high"), "node"), "bands")
    texts = docs.select(_node().alias("node"), text_or_empty().alias("text")).join(held.select("node").distinct(), "node", "left_semi").dropDuplicates(["node"])
    side = held.join(texts, "node").select("key", "low", "high", "node", "text").repartition("key", "low", "high").sortWithinPartitions("key", "low", "high")
    return side.mapInArrow(_linked, "a long, b long").distinct()


def deduplicate(docs: DataFrame) -> DataFrame:
    """The first document (smallest doc_id, null last) of each component of near copies, with all its columns.

    Texts are lower-cased in A-Z and split at ASCII white space; equal texts are near copies, and so are all
    without words, null ones included; of repeated rows one stays. Other columns may have any name; an empty
    table gives none. Whole texts are compared.
    """
    first = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), F.col("doc_id").alias("id"), "node")).alias("first")
    rows = docs.select("doc_id", F.when(bare(), F.lit(0).cast("long")).otherwise(_node()).alias("node"), signed("text").alias("signed"))
    nodes = stage(rows.groupBy("node").agg(first, F.any_value("signed").alias("signed")).select("node", "first", "signed.bands", "signed.fp"), "nodes")
    member = stage(components(links(docs, nodes)), "members")
    named = member.join(nodes.select("node", "first"), "node")
    least = named.groupBy("root").agg(F.min("first").alias("least"))
    gone = named.join(least, "root").where("least.node <> node").select("node")
    stays = nodes.join(gone, "node", "left_anti").select(F.col("node").alias("__sq_node"), F.col("first.id").alias("__sq_id"))
    full = docs.withColumn("__sq_hash", F.when(bare(), F.lit(0).cast("long")).otherwise(_node()))
    kept = full.join(stays, (F.col("__sq_hash") == F.col("__sq_node")) & F.col("doc_id").eqNullSafe(F.col("__sq_id")), "left_semi")
    once = F.row_number().over(Window.partitionBy("doc_id", "__sq_hash").orderBy(F.lit(1)))
    return kept.withColumn("__sq_place", once).where("__sq_place = 1").select(*docs.columns)


def bare() -> Column:
    """Whether a text has no words."""
    return text_or_empty().rlike(r"\A[ \t\n\x0B\f\r]*\z")
