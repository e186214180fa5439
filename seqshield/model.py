"""What a run is asked for: the sequences of a table and the privacy they need."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame

from seqshield.functions.taxonomy import Taxonomy


#: Between the parts of a value of several sensitive columns: the unit separator.
PART = "\x1f"


@dataclass(frozen=True)
class QI:
    """A quasi-identifier: a column of leaf codes and its taxonomy."""

    name: str
    taxonomy: Taxonomy


@dataclass(frozen=True)
class SequenceSpec:
    """How flat event rows make sequences: an individual, a total order, quasi-identifiers and one sensitive value.

    `person` is set where a sequence is finer than a person (an order, a day): audits then also count
    distinct people. Several sensitive columns make one value of name=value parts; omega then lists such
    parts, and the share of sequences with any of them bounds the share of each.
    """

    sid: str
    order_by: tuple[str, ...]
    qis: tuple[QI, ...]
    sensitive: str | tuple[str, ...]
    person: str | None = None

    @property
    def sensitive_columns(self) -> tuple[str, ...]:
        return (self.sensitive,) if isinstance(self.sensitive, str) else self.sensitive

    def sensitive_value(self):
        """The published sensitive value of an event."""
        from pyspark.sql import functions as F

        if isinstance(self.sensitive, str):
            return F.col(self.sensitive)
        return F.concat_ws(PART, *[F.concat(F.lit(f"{n}="), F.col(n).cast("string")) for n in self.sensitive])

    def bind(self, df: DataFrame) -> DataFrame:
        """df, once its columns are known to be there; a null or unknown leaf is found by check_values()."""
        names = [self.sid, *self.order_by, *(q.name for q in self.qis), *self.sensitive_columns, *filter(None, [self.person])]
        missing = [n for n in names if n not in df.columns]
        if missing:
            raise ValueError(f"columns are missing: {', '.join(missing)}")
        if not self.qis:
            raise ValueError("at least one quasi-identifier is needed")
        return df

    def check_values(self, df: DataFrame) -> None:
        """Raises ValueError if an id is null, or a leaf code is null or outside its taxonomy; one pass, one row to the driver."""
        from pyspark.sql import functions as F

        wrong = [F.count_if(F.col(q.name).isNull() | (F.col(q.name) < 0) | (F.col(q.name) >= q.taxonomy.n_leaves)).alias(q.name) for q in self.qis]
        found = self.bind(df).agg(F.count_if(F.col(self.sid).isNull()).alias("the individual's id"), *wrong).first().asDict()
        bad = [n for n, c in found.items() if c]
        if bad:
            raise ValueError(f"null or unknown values in {', '.join(bad)}")


@dataclass(frozen=True)
class PrivacyParams:
    """(k, c) and the choices that the model leaves open.

    omega None: no value is highly sensitive; 'all': every value is. confidence 'any' counts sequences
    with at least one highly sensitive value, 'per_value' takes the largest share of a single one. weights
    price each quasi-identifier's loss by a whole number, for tasks that need some of them more than others;
    node_loss replaces the measure of a node's loss, see operators.align.NodeLoss.
    """

    k: int
    c: float = 1.0
    omega: frozenset[str] | str | None = None
    confidence: str = "any"
    linkage: str = "increment"
    suppress_cost: str = "root"
    weighted_dp: bool = True
    prefer_confident: bool = True
    method: str = "aligned"
    seed: int = 42
    weights: tuple[int, ...] = ()
    node_loss: Callable | None = None

    def __post_init__(self):
        if self.k < 2:
            raise ValueError("k must be at least 2")
        if not 0 < self.c <= 1:
            raise ValueError("c must lie in (0, 1]")
        if any(w < 1 or w != int(w) for w in self.weights):
            raise ValueError("weights must be positive whole numbers")
        for name, allowed in (("confidence", ("any", "per_value")), ("linkage", ("increment", "literal")), ("suppress_cost", ("root", "unit")), ("method", ("aligned", "positional", "full_domain"))):
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} must be one of {', '.join(allowed)}")

    def is_high_value(self, value: str | None) -> bool:
        """As is_high(), of one value."""
        if self.omega is None or value is None:
            return False
        if self.omega == "all":
            return True
        parts = value.split(PART) if any("=" in v for v in self.omega) else [value]
        return any(p in self.omega for p in parts)

    def is_high(self, column):
        """True where a sensitive value is highly sensitive."""
        from pyspark.sql import functions as F

        if self.omega is None:
            return F.lit(False)
        if self.omega == "all":
            return column.isNotNull()
        if not self.omega:
            return F.lit(False)
        if any("=" in v for v in self.omega):
            return F.coalesce(F.arrays_overlap(F.split(column, PART), F.array(*map(F.lit, sorted(self.omega)))), F.lit(False))
        return F.coalesce(column.isin(*sorted(self.omega)), F.lit(False))
