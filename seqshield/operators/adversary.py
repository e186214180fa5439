"""Attackers with partial knowledge: who matches what they know, and what that tells of sensitive values."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from seqshield.model import PrivacyParams

Known = Callable[[Column], Column]  # a predicate on an event
Step = Known | Sequence[Known]  # values known of one event


def _together(values: Sequence[Known]) -> Known:
    return lambda e: reduce(lambda a, b: a & b, [v(e) for v in values])


def matches(ev: Column, pattern: Sequence[Step], ordered: bool = True, cooccur: bool = True) -> Column:
    """True for sequences whose events fit the pattern, a list of steps of one or several single values.

    With co-occurrence one event fits all values of a step, without it each value may fit an event of its
    own. Ordered: all events of a step come after those of the step before, found greedily in a single
    fold; the earliest end of each step leaves most room for the rest. Otherwise each fits some event.
    """
    steps = [list(s) if isinstance(s, (list, tuple)) else [s] for s in pattern]
    if cooccur:
        steps = [[_together(s)] for s in steps]
    if not ordered:
        return reduce(lambda a, b: a & b, [F.exists(ev, v) for s in steps for v in s], F.lit(True))
    # the state is the step times 2 ** width plus a bit for each of its values that has been seen
    width = max(len(s) for s in steps)

    def advance(state: Column, e: Column) -> Column:
        out = state
        for i, step in enumerate(steps):
            seen = state - F.lit(i << width)
            for bit, value in enumerate(step):
                seen = seen.bitwiseOR(F.when(value(e), F.lit(1 << bit)).otherwise(F.lit(0)))
            moved = F.when(seen == (1 << len(step)) - 1, F.lit((i + 1) << width)).otherwise(seen + F.lit(i << width))
            out = F.when(F.shiftright(state, width) == i, moved).otherwise(out)
        return out

    return F.aggregate(ev, F.lit(0), advance) == len(steps) << width


def match(sequences: DataFrame, pattern: Sequence[Step], ordered: bool = True, cooccur: bool = True) -> DataFrame:
    """Identity disclosure: the sequences that fit what the attacker knows."""
    return sequences.where(matches(F.col("ev"), pattern, ordered, cooccur))


def infer(sequences: DataFrame, pattern: Sequence[Step], params: PrivacyParams, **kind) -> DataFrame:
    """Attribute disclosure, one row: matching sequences, those with a highly sensitive value, and their share, null if none match."""
    high = F.exists("ev", lambda e: params.is_high(e["sens"]))
    found = match(sequences, pattern, **kind).agg(F.count("*").alias("n_match"), F.count_if(high).alias("n_high"))
    return found.withColumn("share", F.round(F.try_divide("n_high", "n_match"), 9))


def bounded(flat: DataFrame, names: Sequence[str], p: int) -> DataFrame:
    """What an attacker who knows at most p values (1 or 2) of a person sees: (values, n_sequences) per combination.

    Values are sets without order or co-occurrence; pairs come from a self-join by sid.
    """
    if p not in (1, 2):
        raise ValueError("p must be 1 or 2")
    stacked = F.explode(F.array(*[F.concat_ws("=", F.lit(n), F.col(n).cast("string")) for n in names]))
    known = flat.select("sid", stacked.alias("value")).distinct()
    if p == 1:
        return known.groupBy(F.col("value").alias("values")).agg(F.count("*").alias("n_sequences"))
    other = known.select("sid", F.col("value").alias("other"))
    pairs = known.join(other, "sid").where(F.col("value") < F.col("other"))
    return pairs.groupBy(F.concat_ws("&", "value", "other").alias("values")).agg(F.count("*").alias("n_sequences"))
