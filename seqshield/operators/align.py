"""Alignment of two sequences at least loss: as a column expression, and as a numpy kernel over many pairs.

The expression keeps one row of the cost table and folds it over the events of the left sequence, so it
stays on the JVM.

The kernel treats one left sequence and many right ones at a time, by what an alignment saves. Dropping
everything costs wx drops(X) + wy drops(Y); pairing x with y instead of dropping both saves (wx + wy) times
what lies between the root and their common ancestor. So the cost is that sum less (wx + wy) times the
greatest saving, the saving doesn't depend on the weights, and neither does the best alignment.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import lru_cache
from itertools import combinations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from seqshield.functions.taxonomy import Dense, Taxonomy, units
from seqshield.model import QI

# ---------------------------------------------------------------- column expressions


def match_cost(qis: Sequence[QI], x: Column, y: Column, wx: int = 1, wy: int = 1, per_qi: bool = False) -> Column:
    """Units lost by wx sequences that take event x, and wy that take y, to their common ancestors. Events are structs of leaf codes."""
    unit = units([q.taxonomy for q in qis])
    costs = []
    for q in qis:
        a, b, t = x[q.name], y[q.name], q.taxonomy
        lost = t.leaves_at(a, t.lca_level(a, b)) - 1
        costs.append(lost * F.lit((wx + wy) * (unit // t.n_leaves)).cast("long"))
    if per_qi:
        return F.array(*costs)
    return sum(costs[1:], costs[0])


def drop_cost(taxonomies: Sequence[Taxonomy], suppress_cost: str = "root") -> list[int]:
    """Units lost by one sequence when an event of leaves goes, per taxonomy."""
    unit = units(taxonomies)
    return [unit // t.n_leaves * (t.n_leaves - (0 if suppress_cost == "unit" else 1)) for t in taxonomies]


def align_cost(qis: Sequence[QI], x: Column, y: Column, wx: int = 1, wy: int = 1, suppress_cost: str = "root") -> Column:
    """Least loss, in units, of aligning two arrays of events by generalizing pairs and dropping the rest."""
    gone = sum(drop_cost([q.taxonomy for q in qis], suppress_cost))
    first = F.transform(F.sequence(F.lit(0), F.size(y)), lambda j: j.cast("long") * F.lit(gone * wy).cast("long"))

    def row(above: Column, event: Column) -> Column:
        start = F.array(F.get(above, F.lit(0)) + F.lit(gone * wx).cast("long"))

        def cell(done: Column, j: Column) -> Column:
            best = F.least(
                F.get(above, j - 1) + match_cost(qis, event, F.get(y, j - 1), wx, wy),
                F.get(above, j) + F.lit(gone * wx).cast("long"),
                F.get(done, j - 1) + F.lit(gone * wy).cast("long"),
            )
            return F.concat(done, F.array(best))

        # sequence(1, 0) would count down, so an empty right side has no steps
        steps = F.when(F.size(y) > 0, F.sequence(F.lit(1), F.size(y))).otherwise(F.array().cast("array<int>"))
        return F.aggregate(steps, start, cell)

    return F.element_at(F.aggregate(x, first, row), -1)


def positional_cost(qis: Sequence[QI], x: Column, y: Column, suppress_cost: str = "root") -> Column:
    """Loss of pairing two arrays of events position by position; what is over is dropped."""
    gone = sum(drop_cost([q.taxonomy for q in qis], suppress_cost))
    pairs = F.slice(F.arrays_zip(x.alias("a"), y.alias("b")), 1, F.least(F.size(x), F.size(y)))
    matched = F.aggregate(pairs, F.lit(0).cast("long"), lambda s, p: s + match_cost(qis, p["a"], p["b"]))
    return matched + F.abs(F.size(x) - F.size(y)).cast("long") * F.lit(gone).cast("long")


def random_rank(cid, pos, seed: int = 42):
    """A reproducible order of positions, the same in SQL, Spark and numpy for whole numbers."""
    return (seed * 7919 + cid % 1000003 * 104729 + pos * 1299709) % 1000003


def random_keep(cid: int, length: int, kept: int, seed: int = 42) -> np.ndarray:
    """The positions that stay when length - kept random events go: all but the first of the random order."""
    pos = np.arange(length)
    order = np.lexsort((pos, random_rank(cid, pos, seed)))
    return np.sort(order[length - kept :])


# ---------------------------------------------------------------- numpy kernel


#: The loss of every node of a taxonomy, in whole units of 1 / unit, never less than that of the nodes below it.
NodeLoss = Callable[[Dense, int], np.ndarray]


def node_costs(dense: Sequence[Dense], suppress_cost: str = "root", qi_weights: Sequence[int] = (), node_loss: NodeLoss | None = None) -> tuple[list[np.ndarray], list[int]]:
    """Per quasi-identifier: what each node loses over a leaf, and what a dropped leaf loses.

    By default a node loses its share of leaves; node_loss puts another measure in its place. A dropped value
    loses what the root does, or one whole with suppress_cost 'unit'.
    """
    unit, lost, gone = units([d.tax for d in dense]), [], []
    for i, d in enumerate(dense):
        weight = qi_weights[i] if qi_weights else 1
        each = np.asarray(d.leaves * (unit // d.tax.n_leaves) if node_loss is None else node_loss(d, unit), np.int64)
        if node_loss is not None and (len(each) != d.size or (each[: d.tax.n_leaves] != each[0]).any() or each.min() < each[0]):
            raise ValueError(f"node_loss of {d.tax.name} needs one number a node, the same and the least for all leaves")
        lost.append((each - each[0]) * weight)
        gone.append(int(unit if suppress_cost == "unit" else each.max() - each[0]) * weight)
    return lost, gone


class Kernel:
    """Costs and merges of representatives, arrays (events, quasi-identifiers) of dense node numbers.

    Unweighted alignment (weighted False) finds the same alignments, as savings don't depend on weights.
    """

    def __init__(self, dense: Sequence[Dense], suppress_cost: str = "root", weighted: bool = True, qi_weights: Sequence[int] = (), node_loss: NodeLoss | None = None):
        self.dense, self.weighted = dense, weighted
        self.lost, self.gone = node_costs(dense, suppress_cost, qi_weights, node_loss)
        # what a node as common ancestor saves, and the table of it over pairs of nodes where there is one
        self.saved = [gone - lost for lost, gone in zip(self.lost, self.gone)]
        self.most = sum(self.gone)
        small = np.int32 if self.most < 1 << 31 else np.int64
        self.joint = [saved[d.meet].astype(small) if d.paired else None for saved, d in zip(self.saved, dense)]

    def drops(self, reps: np.ndarray) -> np.ndarray:
        """Units lost when an event goes, for each event."""
        return sum(saved[reps[..., q]] for q, saved in enumerate(self.saved))

    def savings(self, x: np.ndarray, y: np.ndarray, split: bool = False):
        """What events x and y save when they are paired, per sequence; x and y broadcast against each other."""
        out = [saved[d.join(x[..., q], y[..., q])] for q, (saved, d) in enumerate(zip(self.saved, self.dense))]
        return out if split else sum(out)

    def pairs(self, x: np.ndarray, y: np.ndarray, wx, wy, split: bool = False):
        """Units lost when events x and y take their common ancestors; x and y broadcast against each other."""
        out = [wx * saved[x[..., q]] + wy * saved[y[..., q]] - (wx + wy) * s for q, (saved, s) in enumerate(zip(self.saved, self.savings(x, y, split=True)))]
        return out if split else sum(out)

    def _gain(self, event: np.ndarray, columns: Sequence[np.ndarray]) -> np.ndarray:
        """Savings of one event with many, given as one array of nodes per quasi-identifier."""
        out = None
        for q, (joint, column) in enumerate(zip(self.joint, columns)):
            # node numbers are in range, so no bound needs a check
            one = joint[event[q]].take(column, mode="clip") if joint is not None else self.saved[q][self.dense[q].join(event[q], column)]
            out = one if out is None else np.add(out, one, out=out if out.dtype == one.dtype else None)
        return out

    def best_savings(self, x: np.ndarray, columns: Sequence[np.ndarray], lengths: np.ndarray) -> np.ndarray:
        """The greatest saving of x with each of many sequences; columns (events, sequences) are padded with any node."""
        width, n = columns[0].shape
        kind = np.int32 if self.most * max(1, len(x)) < 1 << 31 else np.int64
        row = np.zeros((width + 1, n), kind)
        for event in x:
            paired = row[:-1] + self._gain(event, columns)
            np.maximum(row[1:], paired, out=row[1:])
            for j in range(width):
                np.maximum(row[j + 1], row[j], out=row[j + 1])
        return row[lengths, np.arange(n)].astype(np.int64)

    def costs(self, x: np.ndarray, wx: int, y: np.ndarray, lengths: np.ndarray, wy: np.ndarray) -> np.ndarray:
        """Alignment costs of x with each of y[:, :lengths]; y is padded with any node."""
        columns = [np.ascontiguousarray(y[..., q].T) for q in range(len(self.dense))]
        own = (self.drops(y) * (np.arange(y.shape[1]) < lengths[:, None])).sum(axis=1)
        return self.drops(x).sum() * wx + own * wy - (wx + wy) * self.best_savings(x, columns, lengths)

    def align(self, x: np.ndarray, wx: int, y: np.ndarray, wy: int) -> tuple[int, np.ndarray, np.ndarray]:
        """(loss, kept positions of x, kept positions of y); ties go to match, then dropping from x, then from y."""
        l, t = len(x), len(y)
        table = np.zeros((l + 1, t + 1), np.int64)
        gain = self.savings(x[:, None, :], y[None, :, :]) if l and t else np.zeros((l, t), np.int64)
        for i in range(l):
            np.maximum(table[i, 1:], table[i, :-1] + gain[i], out=table[i + 1, 1:])
            np.maximum.accumulate(table[i + 1], out=table[i + 1])
        rows, gains, kx, ky, i, j = table.tolist(), gain.tolist(), [], [], l, t
        while i and j:
            here = rows[i][j]
            if here == rows[i - 1][j - 1] + gains[i - 1][j - 1]:
                i, j = i - 1, j - 1
                kx.append(i)
                ky.append(j)
            elif here == rows[i - 1][j]:
                i -= 1
            else:
                j -= 1
        cost = int(self.drops(x).sum()) * wx + int(self.drops(y).sum()) * wy - (wx + wy) * rows[l][t]
        return cost, np.array(kx[::-1], np.int64), np.array(ky[::-1], np.int64)

    def detail(self, x: np.ndarray, wx: int, y: np.ndarray, wy: int) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
        """Least costs of all pairs of prefixes, the moves that end them (0 match, 1 drop from x, 2 drop from y),
        and one score matrix per quasi-identifier: what each contributes along those moves."""
        l, t = len(x), len(y)
        cost, move = np.zeros((l + 1, t + 1), np.int64), np.zeros((l + 1, t + 1), np.int8)
        score = [np.zeros((l + 1, t + 1), np.int64) for _ in self.dense]
        gx, gy = [wx * saved[x[:, q]] for q, saved in enumerate(self.saved)], [wy * saved[y[:, q]] for q, saved in enumerate(self.saved)]
        match = self.pairs(x[:, None, :], y[None, :, :], wx, wy, split=True) if l and t else [np.zeros((l, t), np.int64)] * len(self.dense)
        for i in range(l + 1):
            for j in range(t + 1):
                if not i and not j:
                    continue
                options = []
                if i and j:
                    options.append((0, i - 1, j - 1, [m[i - 1, j - 1] for m in match]))
                if i:
                    options.append((1, i - 1, j, [g[i - 1] for g in gx]))
                if j:
                    options.append((2, i, j - 1, [g[j - 1] for g in gy]))
                move[i, j], a, b, parts = min(options, key=lambda o: cost[o[1], o[2]] + sum(o[3]))
                cost[i, j] = cost[a, b] + sum(parts)
                for q, part in enumerate(parts):
                    score[q][i, j] = score[q][a, b] + part
        return cost, move, score

    def price(self, x, wx, y, wy, kx, ky) -> int:
        """Units lost when wx sequences like x and wy like y keep and pair the given positions and drop the rest."""
        total = wx * self.drops(x).sum() + wy * self.drops(y).sum()
        if len(kx):
            total -= (wx + wy) * self.savings(x[kx], y[ky]).sum()
        return int(total)

    def merge(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """The representative of paired events: their common ancestors."""
        return np.stack([d.join(x[:, q], y[:, q]) for q, d in enumerate(self.dense)], axis=1) if len(x) else x[:0]


def positional_kept(x_cid: int, l: int, y_cid: int, t: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Kept positions of two sequences when random events of the longer go first."""
    m = min(l, t)
    return random_keep(x_cid, l, m, seed), random_keep(y_cid, t, m, seed)


@lru_cache(maxsize=256)
def alignments(l: int, t: int) -> np.ndarray:
    """Every alignment of l events with t, one a row: which of the l * t pairs it makes; the rest is dropped.

    The order in which events are dropped costs nothing, so an alignment is its pairs, which rise on both sides.
    """
    rows = [(left, right) for n in range(min(l, t) + 1) for left in combinations(range(l), n) for right in combinations(range(t), n)]
    out = np.zeros((len(rows), l * t))
    for r, (left, right) in enumerate(rows):
        out[r, [i * t + j for i, j in zip(left, right)]] = 1
    return out


def exhaustive_costs(kernel: Kernel, x: np.ndarray, y: np.ndarray, chunk: int = 1 << 12) -> np.ndarray:
    """The least units over all alignments of x[i] with y[i], arrays (pairs, events, quasi-identifiers) of one length a side.

    Each alignment of each pair is priced; doubles hold these whole numbers exactly.
    """
    every, out = alignments(x.shape[1], y.shape[1]), []
    for a in range(0, len(x), chunk):
        some, other = x[a : a + chunk], y[a : a + chunk]
        gone, lost = kernel.drops(some), kernel.drops(other)
        change = kernel.pairs(some[:, :, None], other[:, None], 1, 1) - gone[:, :, None] - lost[:, None]
        least = (change.reshape(len(some), -1).astype(np.float64) @ every.T).min(axis=1)
        out.append(gone.sum(axis=1) + lost.sum(axis=1) + least.astype(np.int64))
    return np.concatenate(out) if out else np.zeros(0, np.int64)
