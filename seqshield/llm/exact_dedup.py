"""Exact deduplication with a heavy-hitter split.

Each partition keeps a Misra-Gries summary of its digests. Summed summaries give at most `counters`
candidates, among them every digest above 2n / (counters + 1) rows; an exact count verifies them and
finds their winners. That table, bounded by `counters` rows, is broadcast and settles the frequent
digests where their rows lie. Every other digest has few rows and takes an ordinary shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from seqshield.llm.common import WHITE, row_number_once, stage, text_or_empty

COUNTERS = 1024


def digest(text: str = "text") -> Column:
    """SHA-256, in hex, of the text without white space."""
    return F.sha2(F.translate(text_or_empty(text), WHITE, ""), 256)


def summarise(counters: int):
    """Misra-Gries over the Arrow batches of a partition: at most `counters` digests with lower bounds of their counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, int] = {}
        for batch in batches:
            for pair in pc.value_counts(batch.column(0)).to_pylist():
                held[pair["values"]] = held.get(pair["values"], 0) + pair["counts"]
            if len(held) > counters:
                counts = np.fromiter(held.values(), np.int64, len(held))
                cut = int(np.partition(counts, -counters - 1)[-counters - 1])
                held = {k: v - cut for k, v in held.items() if v > cut}
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.string()), pa.array(list(held.values()), pa.int64())], ["__d", "weight"])

    return run


def _best() -> Column:
    """Orders rows of equal texts: most code points, then smallest doc_id (null last), then any one."""
    return F.struct((-F.col("__n")).alias("n"), F.col("__id").isNull().alias("no_id"), F.col("__id").alias("id"), F.col("__row").alias("row"))


def winners(digests: DataFrame, rows: int, counters: int = COUNTERS) -> DataFrame:
    """(__d, size, best) of the verified frequent digests; at most `counters` rows."""
    found = (
        digests.select("__d").mapInArrow(summarise(counters), "__d string, weight long")
        .groupBy("__d").agg(F.sum("weight").alias("weight"))
        .where(F.col("weight") > rows // (counters + 1))
        .orderBy(F.desc("weight"), "__d").limit(counters).select("__d")
    )
    return digests.join(F.broadcast(found), "__d", "left_semi").groupBy("__d").agg(F.count("*").alias("size"), F.min(_best()).alias("best")).where("size > 1")


def annotate(docs: DataFrame, counters: int = COUNTERS) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    Null texts count as empty, and empty texts are equal. Ties go to the longer original, then the
    smaller doc_id (null last); of wholly repeated rows exactly one is kept. Other columns are ignored,
    whatever their names. An empty table gives an empty result.
    """
    rows = stage(docs.select(row_number_once().alias("__row"), F.col("doc_id").alias("__id"), F.length(text_or_empty()).cast("long").alias("__n"), digest().alias("__d")), "digests")
    heavy = stage(winners(rows, rows.count(), counters), "heavy")
    hot = rows.join(F.broadcast(heavy), "__d")
    cold = rows.join(F.broadcast(heavy.select("__d")), "__d", "left_anti")
    groups = cold.groupBy("__d").agg(F.count("*").alias("size"), F.min(_best()).alias("best"))
    return hot.unionByName(cold.join(groups, "__d")).select(
        F.col("__id").alias("doc_id"), F.col("best.id").alias("keep_id"), F.col("size").alias("group_size"), (F.col("__row") == F.col("best.row")).alias("kept"), F.col("__d").alias("text_sha256")
    )


def deduplicate(docs: DataFrame, counters: int = COUNTERS) -> DataFrame:
    """The documents that stay, with all their columns; nulls, ties and repeats as in annotate().

    Rows of frequent digests that aren't their winner go before any shuffle; the others meet by digest
    in groups of at most 2n / (counters + 1) rows.
    """
    rows = stage(docs.select(row_number_once().alias("__row"), F.col("doc_id").alias("__id"), F.length(text_or_empty()).cast("long").alias("__n"), digest().alias("__d")), "digests")
    heavy = stage(winners(rows, rows.count(), counters).select(F.col("__d").alias("__sq_d"), F.col("best.n").alias("__sq_n"), F.col("best.id").alias("__sq_id")), "heavy")
    full = docs.withColumn("__sq_d", digest()).withColumn("__sq_len", -F.length(text_or_empty()).cast("long"))
    left = full.join(F.broadcast(heavy), "__sq_d", "left").where(F.col("__sq_n").isNull() | ((F.col("__sq_n") == F.col("__sq_len")) & F.col("__sq_id").eqNullSafe(F.col("doc_id"))))
    place = F.row_number().over(Window.partitionBy("__sq_d").orderBy("__sq_len", F.col("doc_id").asc_nulls_last()))
    return left.withColumn("__sq_place", place).where("__sq_place = 1").select(*docs.columns)


ORACLE = """
WITH d AS (SELECT doc_id, length(coalesce(text, '')) AS n, sha256(regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]', '', 'g')) AS text_sha256 FROM documents),
g AS (SELECT text_sha256, count(*) AS group_size, arg_min(doc_id, (-n, doc_id)) AS keep_id FROM d GROUP BY text_sha256)
SELECT d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id AS kept, d.text_sha256 FROM d JOIN g USING (text_sha256)
"""
