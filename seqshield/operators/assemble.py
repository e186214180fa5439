"""Flat event rows to sequences and back, and the day gaps inside a year."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from seqshield.model import PrivacyParams, SequenceSpec


def to_sequences(df: DataFrame, spec: SequenceSpec, params: PrivacyParams | None = None) -> DataFrame:
    """(sid, ev): one row per individual, events in order; one shuffle by sid, with map-side partial lists."""
    high = params.is_high(spec.sensitive_value()) if params else F.lit(False)
    event = F.struct(*spec.order_by, *(q.name for q in spec.qis), spec.sensitive_value().alias("sens"), high.alias("is_high"))
    ordered = spec.bind(df).groupBy(F.col(spec.sid).alias("sid")).agg(F.sort_array(F.collect_list(event)).alias("ev"))
    numbered = F.transform("ev", lambda e, i: F.struct(i.cast("int").alias("pos"), *[e[q.name].cast("int").alias(q.name) for q in spec.qis], e["sens"].alias("sens"), e["is_high"].alias("is_high")))
    return ordered.select("sid", numbered.alias("ev"))


def to_events(sequences: DataFrame) -> DataFrame:
    """(sid, pos, ...): one row per event."""
    return sequences.select("sid", F.explode("ev").alias("e")).select("sid", "e.*")


def gap_in_year(df: DataFrame, sid: str, ts: str, name: str = "gap") -> DataFrame:
    """Days since the individual's first event of the same year."""
    first = F.min(ts).over(Window.partitionBy(sid, F.year(ts)))
    return df.withColumn(name, F.datediff(F.col(ts), first))


def position(sid: str, *order: str) -> Column:
    """The place of an event in its sequence, from 0."""
    return F.row_number().over(Window.partitionBy(sid).orderBy(*order)) - 1
