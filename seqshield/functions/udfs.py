"""Functions for SQL users: vectorized alignment costs, a grouped median, and table functions of paths and ancestors."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from seqshield.functions.taxonomy import Taxonomy
from seqshield.model import QI
from seqshield.operators.align import Kernel


def codes(events, names: Sequence[str]) -> np.ndarray:
    """An array of event structs as a matrix of leaf codes."""
    return np.array([[e[n] for n in names] for e in events], np.int32).reshape(-1, len(names))


def align_cost_np(qis: Sequence[QI], suppress_cost: str = "root"):
    """A pandas UDF of two event columns: the alignment cost in units, from the numpy kernel."""
    dense, names = [q.taxonomy.dense() for q in qis], [q.name for q in qis]

    @F.pandas_udf(T.LongType())
    def cost(x: pd.Series, y: pd.Series) -> pd.Series:
        kernel = Kernel(dense, suppress_cost)
        out = []
        for a, b in zip(x, y):
            m = codes(b, names)
            out.append(int(kernel.costs(codes(a, names), 1, m[None] if len(m) else np.zeros((1, 1, len(names)), np.int32), np.array([len(m)]), np.array([1]))[0]))
        return pd.Series(out)

    return cost


def median_loss():
    """A grouped pandas UDF; groups of any size are better served by percentile()."""

    @F.pandas_udf(T.DoubleType())
    def median(units: pd.Series) -> float:
        return float(units.median())

    return median


def ancestors_udtf(tax: Taxonomy):
    """A table function of a leaf: its (lvl, node, n_leaves), from the leaf up."""
    up, counts = tax.ancestors.tolist(), tax.counts.tolist()

    class Ancestors:
        def eval(self, leaf: int):
            for level, node in enumerate(up[leaf]):
                yield level, node, counts[leaf][level]

    return F.udtf(Ancestors, returnType="lvl int, node int, n_leaves long")


def align_path_udtf(qis: Sequence[QI]):
    """A table function of two event arrays: (step, i, j) of the pairs kept by the canonical alignment."""
    dense, names = [q.taxonomy.dense() for q in qis], [q.name for q in qis]

    class Path:
        def eval(self, x: list, y: list):
            _, kx, ky = Kernel(dense).align(codes([e.asDict() for e in x], names), 1, codes([e.asDict() for e in y], names), 1)
            for step, (i, j) in enumerate(zip(kx, ky)):
                yield step, int(i), int(j)

    return F.udtf(Path, returnType="step int, i int, j int")


def register(spark: SparkSession, qis: Sequence[QI]) -> None:
    """SQL names: align_cost_np(x, y), align_path(x, y), and <taxonomy>_ancestors(leaf) for each quasi-identifier."""
    spark.udf.register("align_cost_np", align_cost_np(qis))
    spark.udtf.register("align_path", align_path_udtf(qis))
    for q in qis:
        spark.udtf.register(f"{q.name}_ancestors", ancestors_udtf(q.taxonomy))
