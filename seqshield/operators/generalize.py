"""Full-domain generalization: one level per quasi-identifier for all, groups that fail dropped. A reference in plain SQL terms."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqshield.model import PrivacyParams, SequenceSpec
from seqshield.operators import privacy


def generalized(df: DataFrame, spec: SequenceSpec, levels: Sequence[int]) -> DataFrame:
    """(sid, pos, one node per quasi-identifier, sens) at fixed levels."""
    nodes = [q.taxonomy.node(F.col(q.name), level).alias(f"{q.name}_node") for q, level in zip(spec.qis, levels)]
    return df.select("sid", "pos", *nodes, spec.sensitive_value().alias("sens"))


def full_domain(df: DataFrame, spec: SequenceSpec, levels: Sequence[int], params: PrivacyParams) -> DataFrame:
    """The generalized events of the sequences whose group meets (k, c)."""
    flat = generalized(df, spec, levels)
    labels = [f"{q.name}_node" for q in spec.qis]
    by_sid = privacy.signatures(flat, labels, params)
    good = privacy.audit(flat, labels, params).where("ok").select("qi_sig")
    return flat.join(by_sid.join(good, "qi_sig", "left_semi").select("sid"), "sid", "left_semi")
