"""Information loss: by value, event, sequence, cluster and dataset, in whole units."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from seqshield.functions.taxonomy import Taxonomy, units
from seqshield.model import QI
from seqshield.operators.align import drop_cost


def value_loss(tax: Taxonomy, leaf: Column, level: Column, unit: int) -> Column:
    """Units lost when a leaf is replaced by its ancestor at a level."""
    return (tax.leaves_at(leaf, level) - 1) * F.lit(unit // tax.n_leaves).cast("long")


def event_loss(qis: Sequence[QI], levels: Sequence[Column], unit: int | None = None) -> Column:
    """Units lost by one event, given the level each quasi-identifier is published at."""
    unit = unit or units([q.taxonomy for q in qis])
    parts = [value_loss(q.taxonomy, F.col(q.name), level, unit) for q, level in zip(qis, levels)]
    return sum(parts[1:], parts[0])


def suppressed_loss(qis: Sequence[QI], suppress_cost: str = "root", weights: Sequence[int] = ()) -> int:
    """Units lost by one event that goes."""
    return sum(w * c for w, c in zip(weights or [1] * len(qis), drop_cost([q.taxonomy for q in qis], suppress_cost)))


def sequence_loss(events: DataFrame, loss: str = "units") -> DataFrame:
    """(sid, units): sums over original events, suppressed ones included."""
    return events.groupBy("sid").agg(F.sum(loss).alias("units"))


def dataset_loss(events: DataFrame, qis: Sequence[QI], loss: str = "units") -> DataFrame:
    """One row: sequences, events, units, and the loss per sequence (not bounded by 1)."""
    total = events.agg(F.countDistinct("sid").alias("n_sequences"), F.count("*").alias("n_events"), F.sum(loss).alias("units"))
    return total.withColumn("loss", F.round(F.col("units") / F.lit(float(units([q.taxonomy for q in qis]))) / F.col("n_sequences"), 9))


def breakdown(levels: DataFrame) -> DataFrame:
    """(qi, level, n, units) with subtotals, from rows (qi, level, units)."""
    return levels.rollup("qi", "level").agg(F.count("*").alias("n"), F.sum("units").alias("units"))
