"""SimHash near-duplicates by a segment-popcount embedding.

The 64 bits of a fingerprint fall into 32 segments of two bits; their bit counts (0, 1 or 2) are packed
two bits each into one long, a point of a 32-dimensional grid. The Manhattan distance of two points is a
lower bound of the Hamming distance. Points at Manhattan distance 2 or less share a cell among those at
distance 1 or less from each, so a range join becomes an equality join on cells. Cells with one
fingerprint end there. In the others the exact check goes bit by bit: fingerprints that differ in two
bits or fewer share a bit string at most one bit from each, and at most 65 fingerprints can share one,
so linking each to the smallest of these is exact and makes no pairs.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from seqshield.llm.common import row_number_once, stage, text_or_empty
from seqshield.llm.graph import components

#: Seed of the shingle hash and words of a shingle.
SEED, SHINGLE = 42, 3
#: Fingerprints with more than a share 1 / HOT of the rows are joined by broadcast; there are fewer than HOT.
HOT = 1024
_EVEN = 0x5555555555555555
_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_CHUNK = 1 << 15


def shingle_hashes(text: bytes, size: int = SHINGLE) -> list[int]:
    words = text.translate(_LOWER).split()
    if len(words) <= size:
        return [xxhash.xxh64_intdigest(b" ".join(words), SEED)] if words else []
    line, hashed = b" ".join(words), xxhash.xxh64_intdigest
    end = np.cumsum([len(w) + 1 for w in words]) - 1
    start = np.concatenate(([0], end[:-1] + 1))
    return [hashed(line[a:b], SEED) for a, b in zip(start[: len(words) - size + 1].tolist(), end[size - 1 :].tolist())]


def fingerprint_of(text: bytes, size: int = SHINGLE) -> int:
    """Bit i is 1 if it is set in over half of the shingle hashes; 0 without words."""
    return majority(np.array(shingle_hashes(text, size), np.uint64))


def majority(hashes: np.ndarray) -> int:
    """The bits that are set in over half of the hashes."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), _CHUNK):
        ones += np.unpackbits(hashes[at : at + _CHUNK].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


@F.arrow_udf(T.LongType())
def fingerprint(text: pa.Array) -> pa.Array:
    texts = text.cast(pa.large_string()).fill_null("").cast(pa.large_binary()).to_pylist()
    return pa.array(np.array([fingerprint_of(t) for t in texts], np.uint64).view(np.int64), pa.int64())


def embed(fp: Column) -> Column:
    """Bit counts of the 32 two-bit segments, packed: the sum of both bits of each, without carries between segments."""
    low, high = fp.bitwiseAND(F.lit(_EVEN)), F.shiftrightunsigned(fp, 1).bitwiseAND(F.lit(_EVEN))
    return low.bitwiseXOR(high).bitwiseOR(F.shiftleft(low.bitwiseAND(high), 1))


def cells(point: Column) -> Column:
    """The grid cells at Manhattan distance 0 or 1 from a packed point; counts 0-1 differ in one bit, 1-2 in both."""
    out = [point]
    for i in range(32):
        held = F.shiftrightunsigned(point, 2 * i).bitwiseAND(F.lit(3).cast("long"))
        one, both = F.shiftleft(F.lit(1).cast("long"), 2 * i), F.shiftleft(F.lit(3).cast("long"), 2 * i)
        out += [point.bitwiseXOR(F.when(held == 0, one).when(held == 1, both)), point.bitwiseXOR(F.when(held == 1, one).when(held == 2, both))]
    return F.array_compact(F.array(*out))


def middles(fp: Column, cell: Column) -> Column:
    """The bit strings at most one bit from fp whose embedding is the cell."""
    def flip(i: Column) -> Column:
        return fp.bitwiseXOR(F.call_function("shiftleft", F.lit(1).cast("long"), i.cast("int")))

    return F.when(embed(fp) == cell, F.array(fp)).otherwise(F.filter(F.transform(F.sequence(F.lit(0), F.lit(63)), flip), lambda m: embed(m) == cell))


def met(prints: DataFrame) -> DataFrame:
    """(fp, middle) of distinct fingerprints fp in cells that hold several: any two at most two bits apart share a middle."""
    placed = prints.select("fp", F.explode(cells(embed(F.col("fp")))).alias("cell")).repartition("cell")
    shared = placed.groupBy("cell").agg(F.min("fp").alias("lo"), F.max("fp").alias("hi")).where("lo <> hi").select("cell")
    return placed.join(shared.hint("shuffle_hash"), "cell").select("fp", F.explode(middles(F.col("fp"), F.col("cell"))).alias("middle"))


def links(prints: DataFrame) -> DataFrame:
    """Edges (a, b) among distinct fingerprints fp: connected exactly where Hamming distances of 2 or less connect them."""
    near = met(prints)
    hub = F.min("fp").over(Window.partitionBy("middle"))
    return near.withColumn("hub", hub).where("fp <> hub and bit_count(fp ^ hub) <= 2").select(F.col("fp").alias("a"), F.col("hub").alias("b")).distinct()


def _identity() -> Column:
    return F.struct(F.col("doc_id").isNull().alias("no_id"), F.col("doc_id").alias("id"), F.col("__row").alias("row"))


def group(prints: DataFrame) -> DataFrame:
    """(..., least) for rows (doc_id, __row, fp): least is the first (doc_id, row) of the row's component."""
    each = stage(prints.groupBy("fp").agg(F.min(_identity()).alias("first"), F.count("*").alias("rows")), "prints")
    member = stage(components(links(each)), "members")
    first = member.join(each, member.node == each.fp).groupBy("root").agg(F.min("first").alias("least"))
    linked = member.join(first, "root").select(F.col("node").alias("fp"), "least")
    label = stage(each.join(linked, "fp", "left").select("fp", "rows", F.coalesce("least", "first").alias("least")), "labels")
    total = prints.count()
    hot = F.broadcast(label.where(F.col("rows") > total // HOT).select("fp", "least"))
    return prints.join(hot, "fp").unionByName(prints.join(hot, "fp", "left_anti").join(label.where(F.col("rows") <= total // HOT).select("fp", "least"), "fp"))


def assign(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, fingerprint (16 hex digits), component_id.

    Texts are lower-cased in A-Z; null and empty texts have fingerprint zero and link like any other;
    fewer than three words make one shingle. component_id is the smallest doc_id in the component; a
    null doc_id is its own component's id only if no other is there. Repeated rows share a component.
    """
    rows = stage(docs.select(row_number_once().alias("__row"), "doc_id", fingerprint("text").alias("fp")), "fingerprints")
    return group(rows).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), F.col("least.id").alias("component_id"))


def deduplicate(docs: DataFrame) -> DataFrame:
    """The first document (smallest doc_id, null last) of each component, with all its columns.

    Null and empty texts, ties and clashing names as in assign(); of repeated rows one stays; an empty table
    gives none. Links are those of fingerprints of three-word shingles, not of Jaccard similarity.
    """
    rows = stage(docs.select(row_number_once().alias("__row"), "doc_id", F.xxhash64(text_or_empty()).alias("text_hash"), fingerprint("text").alias("fp")), "fingerprints")
    stays = group(rows).where(F.col("least.row") == F.col("__row")).select(F.col("doc_id").alias("__sq_id"), F.col("text_hash").alias("__sq_text"))
    full = docs.withColumn("__sq_hash", F.xxhash64(text_or_empty()))
    kept = full.join(stays, (F.col("__sq_hash") == F.col("__sq_text")) & F.col("doc_id").eqNullSafe(F.col("__sq_id")), "left_semi")
    once = F.row_number().over(Window.partitionBy("doc_id", "__sq_hash").orderBy(F.lit(1)))
    return kept.withColumn("__sq_place", once).where("__sq_place = 1").select(*docs.columns)
