"""The (k, c) audit: groups of sequences with the same published events."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqshield.model import PrivacyParams


def signatures(flat: DataFrame, labels: Sequence[str], params: PrivacyParams, sens: str = "sens", person: str | None = None) -> DataFrame:
    """(sid, qi_sig, is_high, ...): what an attacker who knows everything sees of each sequence, as a digest."""
    seen = F.to_json(F.transform(F.sort_array(F.collect_list(F.struct("pos", *labels))), lambda e: F.struct(*[e[n].alias(n) for n in labels])))
    seen = F.sha2(seen, 256)
    extra = [F.first(person).alias("person")] if person else []
    if params.confidence == "per_value" and params.omega:
        values = F.collect_set(F.when(params.is_high(F.col(sens)), F.col(sens)))
        extra.append(values.alias("values"))
    return flat.groupBy("sid").agg(seen.alias("qi_sig"), F.max(params.is_high(F.col(sens))).alias("is_high"), *extra)


def audit(flat: DataFrame, labels: Sequence[str], params: PrivacyParams, sens: str = "sens", person: str | None = None) -> DataFrame:
    """(qi_sig, size, n_high, conf, ok) per group; with a person column, size counts people.

    Two shuffles, by sid and by signature; both combine before they move. With per_value, n_high is the
    largest number of sequences that hold one and the same highly sensitive value.
    """
    by_sid = signatures(flat, labels, params, sens, person)
    size = F.countDistinct("person") if person else F.count("*")
    if params.confidence == "per_value" and params.omega:
        sizes = by_sid.groupBy("qi_sig").agg(size.alias("size"))
        most = by_sid.select("qi_sig", F.explode("values").alias("v")).groupBy("qi_sig", "v").count().groupBy("qi_sig").agg(F.max("count").alias("n_high"))
        groups = sizes.join(most, "qi_sig", "left").withColumn("n_high", F.coalesce("n_high", F.lit(0)).cast("long"))
    else:
        groups = by_sid.groupBy("qi_sig").agg(size.alias("size"), F.count_if("is_high").alias("n_high"))
    conf = F.round(F.col("n_high") / F.col("size"), 9)
    return groups.select("qi_sig", "size", "n_high", conf.alias("conf"), ((F.col("size") >= params.k) & (F.col("n_high") <= params.c * F.col("size") + 1e-9)).alias("ok"))


def verdict(groups: DataFrame) -> DataFrame:
    """One row: groups, sequences, smallest size, largest share, and groups that fail; an empty release has none."""
    return groups.agg(F.count("*").alias("n_groups"), F.coalesce(F.sum("size"), F.lit(0)).alias("n_sequences"), F.min("size").alias("k_achieved"), F.max("conf").alias("conf_max"), F.count_if(~F.col("ok")).alias("n_failed"))


def share_of_high(flat: DataFrame, params: PrivacyParams, sens: str = "sens") -> DataFrame:
    """One row: sequences, those with a highly sensitive value, and their share; above c, no release keeps everything."""
    by_sid = flat.groupBy("sid").agg(F.max(params.is_high(F.col(sens))).alias("h"))
    return by_sid.agg(F.count("*").alias("n_sequences"), F.count_if("h").alias("n_high")).withColumn("share", F.round(F.col("n_high") / F.col("n_sequences"), 9))
