"""Quality by importance resampling.

Two generative models over hashed word n-grams, one of the target text (documents labelled good and not
toxic) and one of the raw text (all documents), give each document the ratio of its probabilities. The log
ratio of a bucket is smoothed by PSEUDO n-grams and shrunk towards the level that clean text shares by how
little its count differs from that level in standard errors; it keeps either sign and has no bound. As sums
of log ratios grow with the text, a document's log weight is their mean times LENGTH, so it is that of a
text of LENGTH n-grams. Documents are resampled without replacement: keys of log weight plus Gumbel noise, of
which the largest k stay.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from seqshield.llm import bytescan as B
from seqshield.llm.common import stage

#: Buckets of unigrams and of bigrams; at most so many labelled rows, by hash of the id, fit the target model.
ONES, TWOS, LABELLED = 1 << 18, 1 << 15, 20_000
BUCKETS = ONES + TWOS
#: Pseudo-count of the smoothed ratio; standard errors below which a bucket says nothing; n-grams of a standard text.
PSEUDO, ERRORS, LENGTH = 5.0, 2.0, 300
#: By default k is the number of documents at the share of labelled rows as likely as all but this part of the target's.
LOST = 0.01
#: Key ranges and rows of the last range in the search for the k-th largest key.
RANGES, LAST = 1000, 50_000


def ngrams(block: B.Block) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all unigrams and bigrams of a block, with the number of their text."""
    low = B.lower_ascii(block.data)
    start, end = block.tokens()
    word, owner = B.spans_hash(B.codes(low), start, end), block.owner(start)
    pair = np.flatnonzero(owner[:-1] == owner[1:]) if len(owner) else np.zeros(0, np.int64)
    two = B.mix(word[pair] * np.uint64(3) + word[pair + 1])
    return np.concatenate((word & np.uint64(ONES - 1), (two & np.uint64(TWOS - 1)) + np.uint64(ONES))).astype(np.int64), np.concatenate((owner, owner[pair]))


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """N-grams (raw, target) by bucket, of columns text and good (null: not in the target)."""
    sums = np.zeros((2, BUCKETS), np.int64)
    for batch in batches:
        good = np.array([bool(g) for g in batch.column(1).to_pylist()], bool)
        at = 0
        for block in B.blocks(batch.column(0)):
            bucket, owner = ngrams(block)
            sums[0] += np.bincount(bucket, minlength=BUCKETS)
            sums[1] += np.bincount(bucket[good[at : at + block.n][owner]], minlength=BUCKETS)
            at += block.n
    full = np.flatnonzero(sums[0])
    yield pa.RecordBatch.from_arrays([pa.array(full), *(pa.array(x[full]) for x in sums)], ["bucket", *NAMES])


NAMES = ("raw", "target")


def log_ratios(raw: np.ndarray, target: np.ndarray) -> np.ndarray:
    """Log of the target's over the raw probability of each bucket, relative to the target's median n-gram."""
    out = np.zeros(BUCKETS, np.float32)
    for half in (slice(0, ONES), slice(ONES, BUCKETS)):
        r, t = raw[half].astype(float), target[half].astype(float)
        if t.sum():
            expected = r / r.sum() * t.sum()
            plain = np.log((t + PSEUDO) / (expected + PSEUDO))
            order = np.argsort(plain, kind="stable")
            held = np.cumsum(t[order])
            level = np.exp(plain[order[np.searchsorted(held, held[-1] / 2)]])
            expected *= level
            errors = (t - expected) ** 2 / np.maximum(expected, 1)
            out[half] = np.log((t + PSEUDO) / (expected + PSEUDO)) * np.maximum(0, 1 - ERRORS**2 / np.maximum(errors, 1e-9))
    return out


def _labelled(labels: DataFrame) -> DataFrame:
    """(doc_id, good) of at most LABELLED labelled rows; of several labels for one id the worst counts."""
    known = labels.where("doc_id IS NOT NULL AND quality IS NOT NULL").select("doc_id", "quality", "toxic").orderBy(F.xxhash64("doc_id"), "doc_id").limit(LABELLED)
    return known.groupBy("doc_id").agg(F.min(((F.col("quality") == 1) & (F.coalesce("toxic", F.lit(0)) == 0)).cast("int")).alias("__sq_good"))


def fit(docs: DataFrame, labels: DataFrame) -> np.ndarray:
    """Log ratios of all buckets. The raw model counts every document; the target model those of at most LABELLED labelled rows."""
    good = _labelled(labels).where("__sq_good = 1")
    marked = docs.select("doc_id", "text").join(F.broadcast(good), "doc_id", "left").select("text", (F.col("__sq_good") == 1).alias("good"))
    sums = marked.mapInArrow(_counts, "bucket long, " + ", ".join(f"{n} long" for n in NAMES)).groupBy("bucket").agg(*[F.sum(n).alias(n) for n in NAMES])
    held = stage(sums, "buckets").toPandas()  # BUCKETS rows at most
    full = {n: np.zeros(BUCKETS, np.int64) for n in NAMES}
    for n in NAMES:
        full[n][held.bucket.to_numpy(np.int64)] = held[n].to_numpy(np.int64)
    return log_ratios(*(full[n] for n in NAMES))


def score_block(block: B.Block, ratios: np.ndarray) -> np.ndarray:
    """The mean log ratio of each text's n-grams times LENGTH; 0 without any."""
    bucket, owner = ngrams(block)
    return np.bincount(owner, ratios[bucket], block.n) * LENGTH / np.maximum(1, np.bincount(owner, minlength=block.n))


def log_weight(docs: DataFrame, ratios: np.ndarray) -> Column:
    """The log importance weight of the column text; the table of ratios is broadcast, 4 bytes a bucket."""
    shared = docs.sparkSession.sparkContext.broadcast(ratios)

    @F.arrow_udf(T.DoubleType())
    def weigh(text: pa.Array) -> pa.Array:
        parts = [score_block(b, shared.value) for b in B.blocks(text)]
        return pa.array(np.concatenate(parts) if parts else np.zeros(0), pa.float64())

    return weigh("text")


def gumbel(identity: Column) -> Column:
    """Standard Gumbel noise from an id, the same in every run."""
    u = (F.conv(F.substring(F.md5(F.coalesce(identity.cast("string"), F.lit("null"))), 1, 12), 16, 10).cast("long") + 1) / F.lit(float(2**48 + 2))
    return -F.log(-F.log(u))


def _keyed(docs: DataFrame, ratios: np.ndarray, *columns: str) -> DataFrame:
    return docs.select(*columns, log_weight(docs, ratios).alias("__sq_weight")).withColumn("__sq_key", F.col("__sq_weight") + gumbel(F.col("doc_id")))


def smallest_kept(keys: DataFrame, k: int) -> float:
    """The k-th largest of the numbers in column key, by counts over ever finer ranges; plus infinity for k = 0."""
    low, high, n = keys.agg(F.min("key"), F.max("key"), F.count("*")).first()
    if k <= 0 or not n:
        return float("inf")
    if k >= n:
        return float(low)
    above = 0
    while high > low:
        step = (high - low) / RANGES
        place = F.least(F.lit(RANGES - 1), F.floor((F.lit(high) - F.col("key")) / F.lit(step)).cast("int"))
        counts = keys.where((F.col("key") >= low) & (F.col("key") <= high)).groupBy(place.alias("place")).agg(F.count("*").alias("n"), F.min("key").alias("low"), F.max("key").alias("high")).orderBy("place").collect()  # RANGES rows
        for row in counts:
            if above + row.n >= k:
                break
            above += row.n
        if row.n <= LAST:
            inside = keys.where((F.col("key") >= row.low) & (F.col("key") <= row.high)).orderBy(F.desc("key")).limit(k - above).agg(F.min("key")).first()[0]
            return float(inside)
        if (row.low, row.high) == (low, high):
            break
        low, high = row.low, row.high
    return float(low)


def like_target(scored: DataFrame, labels: DataFrame) -> int:
    """The default k: all rows times the share of labelled rows whose log weight is no less than that of a
    target row at the quantile LOST. All rows if nothing is labelled good."""
    known = scored.select("doc_id", F.col("__sq_weight").alias("weight")).join(F.broadcast(_labelled(labels)), "doc_id").groupBy("doc_id", "__sq_good").agg(F.max("weight").alias("weight"))
    rows = known.select("__sq_good", "weight").toPandas()  # LABELLED rows at most
    total, good = scored.count(), rows.weight[rows["__sq_good"] == 1].to_numpy(float)
    if not len(good):
        return total
    return int(round(total * float((rows.weight.to_numpy(float) >= np.quantile(good, LOST, method="lower")).mean())))


def resample(docs: DataFrame, labels: DataFrame, k: int | None = None) -> DataFrame:
    """One row per document: doc_id, log_weight, kept.

    kept marks the k largest keys; by default k is like_target(). Null and empty texts have log weight 0;
    rows of one id and weight share a key and stay or go together, as do those without an id. Labels
    without an id or a quality are ignored, of several for one id the worst counts; without any good label
    all weights are 0 and all documents stay. An empty table gives none; other columns are ignored.
    """
    scored = stage(_keyed(docs, fit(docs, labels), "doc_id"), "scored")
    cut = smallest_kept(scored.select(F.col("__sq_key").alias("key")), like_target(scored, labels) if k is None else k)
    return scored.select("doc_id", F.col("__sq_weight").alias("log_weight"), (F.col("__sq_key") >= cut).alias("kept"))


def select(docs: DataFrame, labels: DataFrame, k: int | None = None) -> DataFrame:
    """The rows that resample() keeps, with all their columns; they are scored once more, and not shuffled.

    Nulls, ties, repeated rows, empty tables and clashing names as in resample(): a repeated row stays as
    often as it came.
    """
    ratios = fit(docs, labels)
    scored = stage(_keyed(docs, ratios, "doc_id"), "scored")
    cut = smallest_kept(scored.select(F.col("__sq_key").alias("key")), like_target(scored, labels) if k is None else k)
    return _keyed(docs, ratios, *docs.columns).where(F.col("__sq_key") >= cut).select(*docs.columns)
