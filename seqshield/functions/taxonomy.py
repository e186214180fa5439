"""Generalization hierarchies: builders, leaf codes, ancestors, lowest common ancestors and leaf counts.

A taxonomy is balanced: every leaf has an ancestor at each level, and short branches repeat theirs. A
node is known by its level and the smallest leaf below it, so equal nodes have equal numbers and the
lowest common ancestor is a comparison level by level. Fixed widths need arithmetic only; other trees
look their ancestors up in a literal array, as long as the number of leaves, or in a broadcast table.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A taxonomy of more leaves than this is joined as a table, not looked up in a literal.
MOST_LITERALS = 4096
#: A taxonomy of more nodes than this has no table over pairs of nodes.
MOST_PAIRED = 1024


class Taxonomy:
    """ancestors[leaf, level] is the smallest leaf below the leaf's ancestor at that level."""

    def __init__(self, name: str, ancestors: np.ndarray, labels: Sequence[str], widths: Sequence[int] | None = None):
        self.name, self.ancestors, self.labels, self.widths = name, ancestors.astype(np.int32), list(labels), list(widths) if widths else None
        self.n_leaves, self.height = ancestors.shape[0], ancestors.shape[1] - 1
        self.counts = np.stack([np.bincount(a, minlength=self.n_leaves)[a] for a in self.ancestors.T], axis=1).astype(np.int64)
        self._greatest: np.ndarray | None = None
        self.starred = False  # labels hide trailing characters instead of naming ranges

    # ---- builders

    @classmethod
    def fixed_width(cls, name: str, lo: int, hi: int, widths: Sequence[int]) -> "Taxonomy":
        """Leaves lo..hi, grouped in runs of each width in turn, then all."""
        codes = np.arange(hi - lo + 1)
        levels = [codes, *((codes // w) * w for w in widths), np.zeros_like(codes)]
        return cls(name, np.stack(levels, axis=1), [str(v) for v in range(lo, hi + 1)], widths)

    @classmethod
    def codes(cls, name: str, lo: int, hi: int, digits: int) -> "Taxonomy":
        """Codes lo..hi of a number of digits, as postal codes: each level hides one more trailing digit. Arithmetic only, for any size."""
        step = 10 ** max(1, len(str(hi - lo + 1)) - 1)
        if lo % step:
            raise ValueError("the first code must be round")
        out = cls.fixed_width(name, lo, hi, [10**d for d in range(1, digits) if 10**d < hi - lo + 1])
        out.labels, out.starred = [f"{v:0{digits}d}" for v in range(lo, hi + 1)], True
        return out

    @classmethod
    def from_level_columns(cls, name: str, rows: Sequence[Sequence]) -> "Taxonomy":
        """Rows of (leaf, parent, grandparent, ...), sorted by their order here; the top level is added."""
        levels = [np.arange(len(rows))]
        for depth in range(1, len(rows[0])):
            first: dict = {}
            levels.append(np.array([first.setdefault(tuple(r[depth:]), i) for i, r in enumerate(rows)]))
        return cls(name, np.stack([*levels, np.zeros(len(rows), int)], axis=1), [str(r[0]) for r in rows])

    @classmethod
    def from_parent_edges(cls, name: str, edges: dict[str, str | None]) -> "Taxonomy":
        """child -> parent; leaves are the nodes without children, short branches are padded below the root."""
        parents = set(filter(None, edges.values()))
        chains = []
        for leaf in sorted(set(edges) - parents):
            chain = [leaf]
            while edges.get(chain[-1]):
                chain.append(edges[chain[-1]])
                if len(chain) > len(edges) + 1:
                    raise ValueError("the edges have a cycle")
            chains.append(chain)
        height = max(map(len, chains))
        padded = [c[:1] * (height - len(c)) + c for c in chains]
        return cls.from_level_columns(name, [p[:-1] if height > 1 else p for p in sorted(padded, key=lambda p: p[::-1])])

    @classmethod
    def prefix(cls, name: str, values: Sequence[str]) -> "Taxonomy":
        """Strings of one length; each level drops one more trailing character."""
        values = sorted(set(values))
        if len({len(v) for v in values}) > 1:
            raise ValueError("the values have several lengths")
        return cls.from_level_columns(name, [[v[: len(v) - d] for d in range(len(v))] for v in values])

    @classmethod
    def flat(cls, name: str, values: Sequence[str]) -> "Taxonomy":
        return cls.from_level_columns(name, [[v] for v in sorted(set(values))])

    # ---- columns

    def node(self, leaf: Column, level: int) -> Column:
        """The smallest leaf below the ancestor of a leaf at a level."""
        if level == 0:
            return leaf.cast("int")
        if level == self.height:
            return F.lit(0)
        if self.widths:
            return (leaf - F.pmod(leaf, F.lit(self.widths[level - 1]))).cast("int")
        return self._lookup(self.ancestors[:, level].tolist(), leaf)

    def leaves(self, leaf: Column, level: int) -> Column:
        """The number of leaves below the ancestor of a leaf at a level."""
        if level == 0:
            return F.lit(1).cast("long")
        if level == self.height:
            return F.lit(self.n_leaves).cast("long")
        if self.widths:
            width = self.widths[level - 1]
            return F.least(F.lit(width), F.lit(self.n_leaves) - self.node(leaf, level)).cast("long")
        return self._lookup(self.counts[:, level].tolist(), leaf).cast("long")

    def _lookup(self, values: list[int], leaf: Column) -> Column:
        if len(values) > MOST_LITERALS:
            raise ValueError(f"{self.name} has {len(values)} leaves; join its frame() instead")
        return F.get(F.array(*map(F.lit, values)), leaf.cast("int"))

    def lca_level(self, a: Column, b: Column, level_a: Column | None = None, level_b: Column | None = None) -> Column:
        """The level of the lowest common ancestor of two nodes, given a leaf below each and their levels (0 if left out)."""
        least = F.greatest(level_a if level_a is not None else F.lit(0), level_b if level_b is not None else F.lit(0))
        found = F.lit(None).cast("int")
        for level in range(self.height, -1, -1):
            found = F.when((F.lit(level) >= least) & (self.node(a, level) == self.node(b, level)), F.lit(level)).otherwise(found)
        return found

    def leaves_at(self, leaf: Column, level: Column) -> Column:
        out = F.lit(None).cast("long")
        for at in range(self.height, -1, -1):
            out = F.when(level == at, self.leaves(leaf, at)).otherwise(out)
        return out

    # ---- tables

    def frame(self, spark: SparkSession) -> DataFrame:
        """(tax, leaf, raw, lvl, node, lo, hi, n_leaves): as many rows as leaves times levels."""
        rows = [(self.name, i, self.labels[i], lv, int(self.ancestors[i, lv])) for i in range(self.n_leaves) for lv in range(self.height + 1)]
        df = spark.createDataFrame(rows, "tax string, leaf int, raw string, lvl int, node int")
        below = df.groupBy("lvl", "node").agg(F.min("leaf").alias("lo"), (F.max("leaf") + 1).alias("hi"), F.count("*").alias("n_leaves"))
        return df.join(F.broadcast(below), ["lvl", "node"]).select("tax", "leaf", "raw", "lvl", "node", "lo", "hi", "n_leaves")

    def label(self, leaf: int, level: int) -> str:
        """The published name of a node: a value, or the range of its first and last leaf."""
        if level == 0:
            return self.labels[leaf]
        if self.starred:
            hidden = level if level < self.height else len(str(self.widths[-1] if self.widths else 1))
            return self.labels[leaf][: len(self.labels[leaf]) - hidden] + "*" * hidden
        first = int(self.ancestors[leaf, level])
        last = int(self._last()[first, level])
        return self.labels[first] if first == last else f"[{self.labels[first]}:{self.labels[last]}]"

    def _last(self) -> np.ndarray:
        """The greatest leaf below each node, by its smallest leaf and level."""
        if self._greatest is None:
            self._greatest = np.zeros(self.ancestors.shape, np.int32)
            for level in range(self.height + 1):
                np.maximum.at(self._greatest[:, level], self.ancestors[:, level], np.arange(self.n_leaves, dtype=np.int32))
        return self._greatest

    # ---- dense tables for the clustering kernel

    def dense(self) -> "Dense":
        return Dense(self)


class Dense:
    """Nodes numbered 0..n-1, leaves first: leaf counts, and the node that two nodes' leaves meet in.

    A node's row of `chain` holds its ancestors by level, and below its own level a number that no other
    node has. Two nodes meet at the lowest level where their rows agree: nodes times levels of memory. Up to
    MOST_PAIRED nodes, a table over pairs of nodes answers at once.
    """

    def __init__(self, tax: Taxonomy):
        self.tax = tax
        span = tax.ancestors.astype(np.int64) * (tax.n_leaves + 1) + tax.counts
        first_seen, at = {}, np.zeros(tax.ancestors.shape, np.int32)
        leaf, level = [], []
        for lv in range(tax.height + 1):
            values, first, inverse = np.unique(span[:, lv], return_index=True, return_inverse=True)
            numbers = np.empty(len(values), np.int32)
            for i in np.argsort(first, kind="stable"):
                key = int(values[i])
                if key not in first_seen:
                    first_seen[key] = len(leaf)
                    leaf.append(key // (tax.n_leaves + 1))
                    level.append(lv)
                numbers[i] = first_seen[key]
            at[:, lv] = numbers[inverse.ravel()]
        self.leaf, self.level = np.array(leaf), np.array(level)
        self.at, self.size = at, len(leaf)
        self.leaves = tax.counts[self.leaf, self.level]
        own = np.arange(tax.height + 1)[None, :] >= self.level[:, None]
        self.chain = np.ascontiguousarray(np.where(own, at[self.leaf], -np.arange(1, self.size + 1, dtype=np.int32)[:, None]).T)
        self._meet: np.ndarray | None = None

    @property
    def paired(self) -> bool:
        return self.size <= MOST_PAIRED

    @property
    def meet(self) -> np.ndarray:
        """The table over pairs of nodes, made when it is first asked for."""
        if self._meet is None:
            if not self.paired:
                raise ValueError(f"{self.tax.name} has too many nodes for a table over pairs")
            every = np.arange(self.size)
            self._meet = self._by_levels(every[:, None], every[None, :])
        return self._meet

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_meet": None}

    def _by_levels(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        out = np.broadcast_to(self.chain[-1][a], np.broadcast_shapes(np.shape(a), np.shape(b))).copy()
        for row in self.chain[-2::-1]:
            up = row[a]
            np.copyto(out, up, where=(up == row[b]) & (up >= 0))
        return out

    def join(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The lowest common ancestors of nodes a and b, which broadcast against each other."""
        return self.meet[a, b] if self.paired else self._by_levels(a, b)

    def names(self) -> list[str]:
        """Published names of all nodes, by number."""
        return [self.tax.label(int(i), int(lv)) for i, lv in zip(self.leaf, self.level)]

    def name(self, node: int) -> str:
        return self.tax.label(int(self.leaf[node]), int(self.level[node]))


def units(taxonomies: Sequence[Taxonomy]) -> int:
    """The least common multiple of the domain sizes: losses are whole numbers of 1 / units."""
    return math.lcm(*(t.n_leaves for t in taxonomies))


def covering_level(tax: Taxonomy, lo: Column, hi: Column) -> Column:
    """The level of the smallest node over all leaves lo..hi: a set's ancestor from its least and greatest leaf."""
    return tax.lca_level(lo, hi)
