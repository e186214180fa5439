"""Agglomeration of sequences into groups that meet (k, c), block by block.

A block is a set of clusters, at first single sequences. The kernel merges the closest pair, preferring
pairs whose merge keeps the share of highly sensitive sequences within c, until clusters that meet (k, c)
have all left. Blocks are independent, so a release of any size is a grouped map; clusters that a block
could not finish move on, whole, to the next round's coarser blocks.
"""

from __future__ import annotations

import time
from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from seqshield.functions.taxonomy import Dense
from seqshield.model import PrivacyParams, SequenceSpec
from seqshield.operators.align import Kernel, random_rank
from seqshield.sources.io import stage

#: Clusters of a block, and clusters up to which one block holds all.
BLOCK, MOST_EXACT = 1000, 5000
#: Clusters that strategy 'exact' takes into one block; their distances fill 7 GiB.
FORCED = 30_000
#: Tasks of a round at most; further blocks share them.
MOST_TASKS = 20_000

STATE = "block long, cid long, rep array<int>, n long, sids array<long>, kept array<int>, high array<int>, frozen boolean, units long, alignments long, fallbacks long"


@dataclass
class Cluster:
    cid: int
    rep: np.ndarray  # events x quasi-identifiers
    sids: np.ndarray
    kept: np.ndarray  # members x events: original positions
    high: np.ndarray  # members x events: 0, or the number of a highly sensitive value
    units: int = 0

    @property
    def size(self) -> int:
        return len(self.sids)

    @property
    def n_high(self) -> int:
        return exposed(self.high, False)


def exposed(high: np.ndarray, per_value: bool) -> int:
    """Members with a highly sensitive value, or with per_value the most that hold one and the same."""
    if not per_value:
        return int(high.any(axis=1).sum())
    return max((int((high == v).any(axis=1).sum()) for v in np.unique(high[high > 0])), default=0)


#: A pair that a merge would leave with too large a share carries this on top of its distance, so it comes after all others.
BANNED = 1 << 61
FAR = np.iinfo(np.int64).max
#: Others whose distances are worked out at a time, and clusters from which finished ones are cleared away.
CHUNK, CLEARED = 2048, 256
#: Events per quasi-identifier that a block holds of clusters cut to fewer events; further ones are cut anew each time.
SHORT = 1 << 22


class Block:
    """The merge loop over one block's clusters, in the order of their smallest sid.

    Distances fill the upper triangle of one matrix of 8 bytes a pair; every row keeps its nearest. Once half
    of the clusters are done, matrix and columns shrink to those that are left.
    """

    def __init__(self, clusters: Sequence[Cluster], kernel: Kernel, params: PrivacyParams, last: bool = True):
        self.live = sorted(clusters, key=lambda c: c.cid)
        self.kernel, self.params, self.last = kernel, params, last
        self.done: list[Cluster] = []
        self.alignments = self.fallbacks = 0
        self.per_value = params.confidence == "per_value"
        self.prefer = not last or params.prefer_confident and params.c < 1
        self.size = np.array([c.size for c in self.live], np.int64)
        self.n_high = np.array([exposed(c.high, self.per_value) for c in self.live], np.int64)
        self.length = np.array([len(c.rep) for c in self.live], np.int64)
        width = max([1, *self.length])
        self.columns = [np.zeros((width, len(self.live)), np.intp) for _ in kernel.dense]
        self.place = np.zeros((len(self.live), width), np.int64)
        self.drops = np.zeros(len(self.live), np.int64)
        self.short: dict[int, list[np.ndarray]] = {}
        for i in range(len(self.live)):
            self._note(i)

    def _note(self, i: int) -> None:
        """Take over the representative of cluster i."""
        c = self.live[i]
        for q, column in enumerate(self.columns):
            column[: len(c.rep), i] = c.rep[:, q]
        self.size[i], self.n_high[i], self.length[i] = c.size, exposed(c.high, self.per_value), len(c.rep)
        self.drops[i] = self.kernel.drops(c.rep).sum()
        if self.params.method == "positional":
            pos = np.arange(len(c.rep))
            # the places of its events in its random order; those of the first places go first
            self.place[i, np.lexsort((pos, random_rank(c.cid, pos, self.params.seed)))] = pos
            for m, held in self.short.items():
                if m <= len(pos):
                    kept = np.flatnonzero(self.place[i, : len(pos)] >= len(pos) - m)
                    for q, mine in enumerate(held):
                        mine[:, i] = c.rep[kept, q]

    def distances(self, i: int, others: np.ndarray) -> np.ndarray:
        """Distances of cluster i to others."""
        self.alignments += len(others)
        out = np.zeros(len(others), np.int64)
        # others of like length go together, so little padding is aligned
        order = np.argsort(self.length[others], kind="stable") if len(others) > CHUNK else np.arange(len(others))
        for a in range(0, len(others), CHUNK):
            some = others[order[a : a + CHUNK]]
            out[order[a : a + CHUNK]] = self._positional_many(i, some) if self.params.method == "positional" else self._aligned_many(i, some)
        if self.params.linkage == "literal":
            out -= self.live[i].units + np.array([self.live[j].units for j in others], np.int64)
        return out

    def _aligned_many(self, i: int, others: np.ndarray) -> np.ndarray:
        width = max(1, int(self.length[others].max()))
        columns = [c[:width].take(others, axis=1, mode="clip") for c in self.columns]
        saved = self.kernel.best_savings(self.live[i].rep, columns, self.length[others])
        return self.drops[i] * self.size[i] + (self.drops[others] - saved) * self.size[others] - saved * self.size[i]

    def _positional_many(self, i: int, others: np.ndarray) -> np.ndarray:
        """As the price of positional_kept() for many others at once."""
        me = self.live[i]
        l, t, w = len(me.rep), self.length[others], self.size[others]
        total = np.zeros(len(others), np.int64)
        for m in sorted({min(l, n) for n in np.unique(t).tolist()} - {0}):
            # others that are no shorter meet all of this one's events, shorter ones as many as they have
            here = np.flatnonzero(t >= l if m == l else t == m)
            held = self._kept(m)
            mine, columns = np.stack([h[:, i] for h in held], axis=1), [h.take(others[here], axis=1, mode="clip") for h in held]
            saved = np.zeros(len(here), np.int64)
            for p, event in enumerate(mine):
                saved += self.kernel._gain(event, [c[p] for c in columns])
            total[here] = saved
        return self.drops[i] * me.size + self.drops[others] * w - total * (me.size + w)

    def _kept(self, m: int) -> list[np.ndarray]:
        """Per quasi-identifier the m events (m, clusters) that clusters of m or more keep; any node for shorter ones."""
        held = self.short.get(m)
        if held is None:
            some = np.flatnonzero(self.length >= m)
            length = self.length[some][:, None]
            stays = (self.place[some] >= length - m) & (np.arange(self.place.shape[1]) < length)
            at, held = stays.nonzero()[1].reshape(-1, m).T, [np.zeros((m, len(self.live)), np.intp) for _ in self.columns]
            for mine, column in zip(held, self.columns):
                mine[:, some] = column[at, some]
            if sum(self.short) + m <= SHORT // max(1, len(self.live)):
                self.short[m] = held
        return held

    def plan(self, i: int, j: int) -> tuple[int, np.ndarray, np.ndarray]:
        a, b = self.live[i], self.live[j]
        if self.params.method == "positional":
            # as positional_kept(), from the places that are known
            l, t = len(a.rep), len(b.rep)
            kx, ky = np.flatnonzero(self.place[i, :l] >= l - min(l, t)), np.flatnonzero(self.place[j, :t] >= t - min(l, t))
            return self.kernel.price(a.rep, a.size, b.rep, b.size, kx, ky), kx, ky
        return self.kernel.align(a.rep, a.size, b.rep, b.size)

    def confident(self, i: int, j: int) -> bool:
        """Whether the merged cluster's share of highly sensitive sequences is at most c; suppression can only lower it."""
        limit = self.params.c * (self.size[i] + self.size[j]) + 1e-9
        if self.n_high[i] + self.n_high[j] <= limit:
            return True
        _, kx, ky = self.plan(i, j)
        return exposed(np.vstack((self.live[i].high[:, kx], self.live[j].high[:, ky])), self.per_value) <= limit

    def meets(self, c: Cluster) -> bool:
        return c.size >= self.params.k and exposed(c.high, self.per_value) <= self.params.c * c.size + 1e-9

    def run(self) -> None:
        """Merge until no more than one unfinished cluster is left or, in an early round, no confident pair."""
        self._leave(np.array([not self.meets(c) for c in self.live], bool))
        n = len(self.live)
        self.cost = np.full((n, n), FAR, np.int64)
        every = np.arange(n)
        for i in range(n - 1):
            self.cost[i, i + 1 :] = self.distances(i, every[i + 1 :])
        self.open = np.ones(n, bool)
        self.near = np.argmin(self.cost, axis=1) if n else every
        self.least = self.cost[every, self.near]
        left = n
        while left > 1:
            i = int(np.argmin(self.least))
            j = int(self.near[i])
            if self.least[i] < BANNED:
                if self.prefer and not self.confident(i, j):
                    self.cost[i, j] += BANNED
                    self._nearest(i)
                    continue
            elif self.last:
                self.fallbacks += 1
            else:
                break
            left -= 1 + self._merge(i, j)
            if left * 2 < len(self.live) > CLEARED:
                self._shrink()
        self.live = [c for c, o in zip(self.live, self.open) if o]

    def _leave(self, stays: np.ndarray) -> None:
        """Finished clusters and their entries go; the others keep their order."""
        self.done += [c for c, s in zip(self.live, stays) if not s]
        self.live = [c for c, s in zip(self.live, stays) if s]
        self.size, self.n_high, self.length, self.drops, self.place = (v[stays] for v in (self.size, self.n_high, self.length, self.drops, self.place))
        self.columns, self.short = [c[:, stays] for c in self.columns], {}

    def _shrink(self) -> None:
        kept = np.flatnonzero(self.open)
        self.cost = self.cost[np.ix_(kept, kept)]
        self.live = [self.live[i] for i in kept]
        self.size, self.n_high, self.length, self.drops, self.place = (v[kept] for v in (self.size, self.n_high, self.length, self.drops, self.place))
        width = max(1, int(self.length.max()))
        self.columns, self.short = [np.ascontiguousarray(c[:width, kept]) for c in self.columns], {}
        self.near, self.least, self.open = np.searchsorted(kept, self.near[kept]), self.least[kept], np.ones(len(kept), bool)

    def _nearest(self, i: int) -> None:
        self.near[i] = np.argmin(self.cost[i])
        self.least[i] = self.cost[i, self.near[i]]

    def _merge(self, i: int, j: int) -> bool:
        """Merge cluster j into i < j; whether the outcome is finished."""
        a, b = self.live[i], self.live[j]
        lost, kx, ky = self.plan(i, j)
        rep = self.kernel.merge(a.rep[kx], b.rep[ky])
        units = lost if self.params.linkage == "literal" else a.units + b.units + lost
        merged = Cluster(a.cid, rep, np.concatenate((a.sids, b.sids)), np.vstack((a.kept[:, kx], b.kept[:, ky])), np.vstack((a.high[:, kx], b.high[:, ky])), units)
        self.live[i] = merged
        over = self.meets(merged)
        self.open[j] = False
        self.cost[j, :], self.cost[:j, j], self.least[j] = FAR, FAR, FAR
        stale = (self.near == i) | (self.near == j)
        if over:
            self.done.append(merged)
            self.open[i] = False
            self.cost[i, :], self.cost[:i, i], self.least[i] = FAR, FAR, FAR
        else:
            self._note(i)
            others = np.flatnonzero(self.open)
            others = others[others != i]
            got = self.distances(i, others)
            low, high = others < i, others > i
            before, value = others[low], got[low]
            self.cost[before, i] = value
            self.cost[i, others[high]] = got[high]
            # a row whose nearest isn't one of the two has a new one only if the outcome is nearer
            closer = ~stale[before] & ((value < self.least[before]) | ((value == self.least[before]) & (i < self.near[before])))
            self.near[before[closer]], self.least[before[closer]] = i, value[closer]
            self._nearest(i)
            stale[i] = False
        for r in np.flatnonzero(stale & self.open):
            self._nearest(int(r))
        return over

    def finished(self) -> list[Cluster]:
        """Clusters that meet (k, c)."""
        return sorted(self.done, key=lambda c: c.cid)

    def unfinished(self) -> list[Cluster]:
        return sorted(self.live, key=lambda c: c.cid)


def _read(pdf: pd.DataFrame, n_qi: int) -> list[Cluster]:
    out = []
    for r in pdf.itertuples(index=False):
        n, length = int(r.n), len(r.rep) // n_qi
        rep = np.asarray(r.rep, np.int32).reshape(length, n_qi)
        out.append(Cluster(int(r.cid), rep, np.asarray(r.sids, np.int64), np.asarray(r.kept, np.int64).reshape(n, length), np.asarray(r.high, np.int32).reshape(n, length), int(r.units)))
    return out


def run_block(pdf: pd.DataFrame, dense: Sequence[Dense], params: PrivacyParams, last: bool) -> pd.DataFrame:
    """The states of a block's clusters after its merges, frozen ones marked."""
    kernel = Kernel(dense, params.suppress_cost, params.weighted_dp, params.weights, params.node_loss)
    block = Block(_read(pdf, len(dense)), kernel, params, last)
    block.run()
    rows, number = [], int(pdf.block.iloc[0])
    for frozen, clusters in ((True, block.finished()), (False, block.unfinished())):
        for c in clusters:
            rows.append((number, c.cid, c.rep.ravel().tolist(), c.size, c.sids.tolist(), c.kept.ravel().tolist(), c.high.ravel().tolist(), frozen, c.units, 0 if rows else block.alignments, 0 if rows else block.fallbacks))
    return pd.DataFrame(rows, columns=["block", "cid", "rep", "n", "sids", "kept", "high", "frozen", "units", "alignments", "fallbacks"])


def kernel_for(dense: Sequence[Dense], params: PrivacyParams, last: bool):
    """run_block() of one argument, for a grouped map."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        return run_block(pdf, dense, params, last)

    return run


SWEPT = "dataset string, setting int, " + STATE.replace("block long, ", "") + ", seconds double"


def sweep(data: DataFrame, spec: SequenceSpec, settings: Sequence[PrivacyParams]) -> DataFrame:
    """Exact runs of all settings over all datasets of (dataset, sid, ev), each a task of its own: rows of SWEPT.

    A dataset is one block, so it should hold no more than MOST_EXACT sequences. seconds, alignments and
    fallbacks stand in a run's first row; seconds is the time of the merge loop. settings are numbered from 0.
    """
    dense, settings = [q.taxonomy.dense() for q in spec.qis], list(settings)
    rep = F.flatten(F.transform("ev", lambda e: F.array(*[e[q.name].cast("int") for q in spec.qis])))
    number = F.explode(F.sequence(F.lit(0), F.lit(len(settings) - 1))).alias("setting")
    flat = data.select("dataset", F.col("sid").cast("long").alias("sid"), rep.alias("rep"), F.transform("ev", lambda e: e["sens"]).alias("sens"), number)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        dataset, setting = pdf.dataset.iloc[0], int(pdf.setting.iloc[0])
        params = settings[setting]
        singles, values = [], {}
        for r in pdf.itertuples(index=False):
            events = np.asarray(r.rep, np.int32).reshape(-1, len(dense))
            high = np.array([values.setdefault(v if params.confidence == "per_value" else 1, len(values) + 1) if params.is_high_value(v) else 0 for v in r.sens], np.int32)
            singles.append(Cluster(int(r.sid), events, np.array([r.sid]), np.arange(len(events))[None], high[None]))
        began = time.perf_counter()
        block = Block(singles, Kernel(dense, params.suppress_cost, params.weighted_dp, params.weights, params.node_loss), params)
        block.run()
        took, rows = time.perf_counter() - began, []
        for frozen, clusters in ((True, block.finished()), (False, block.unfinished())):
            for c in clusters:
                rows.append((dataset, setting, c.cid, c.rep.ravel().tolist(), c.size, c.sids.tolist(), c.kept.ravel().tolist(), c.high.ravel().tolist(), frozen, c.units, *((0, 0, 0.0) if rows else (block.alignments, block.fallbacks, took))))
        return pd.DataFrame(rows, columns=[f.split()[0] for f in SWEPT.split(", ")])

    # twice as many partitions as a hash would need to keep most runs apart
    tasks = min(MOST_TASKS, 4 * len(settings) * max(1, data.select("dataset").distinct().count()))
    return flat.repartition(tasks, "dataset", "setting").groupBy("dataset", "setting").applyInPandas(run, SWEPT)


def high_number(event: Column, params: PrivacyParams) -> Column:
    """0, or the number of an event's highly sensitive value: 1 for all, or one for each where they are told apart."""
    own = (F.pmod(F.xxhash64(event["sens"]), F.lit((1 << 31) - 2)) + 1).cast("int") if params.confidence == "per_value" else F.lit(1)
    return F.when(event["is_high"], own).otherwise(F.lit(0))


def singletons(sequences: DataFrame, spec: SequenceSpec, params: PrivacyParams) -> DataFrame:
    """One cluster per sequence (sid, ev), in the form of STATE without a block."""
    dense = [q.taxonomy for q in spec.qis]
    # the dense number of a leaf is the leaf's code, as leaves come first
    events = F.flatten(F.transform("ev", lambda e: F.array(*[e[q.name].cast("int") for q in spec.qis]))) if dense else F.array()
    return sequences.select(
        F.col("sid").cast("long").alias("cid"), events.alias("rep"), F.lit(1).cast("long").alias("n"), F.array(F.col("sid").cast("long")).alias("sids"),
        F.transform("ev", lambda e: e["pos"].cast("int")).alias("kept"), F.transform("ev", lambda e: high_number(e, params)).alias("high"), F.lit(0).cast("long").alias("units"), F.element_at("ev", 1).alias("first"),
    )


def signature(spec: SequenceSpec, depth: int):
    """The block key of a singleton: its length band and the coarse nodes of its first event; coarser with depth, then one for all."""
    if depth >= 2:
        return F.lit(0).cast("long")
    nodes = [q.taxonomy.node(F.col("first")[q.name], max(0, q.taxonomy.height - 1 + depth)) for q in spec.qis]
    return F.xxhash64(F.floor(F.log2(F.size("kept") + 1.0)), *nodes)


def run_rounds(sequences: DataFrame, spec: SequenceSpec, params: PrivacyParams, strategy: str = "auto", block: int = BLOCK, most_exact: int = MOST_EXACT) -> tuple[DataFrame, DataFrame, int, DataFrame]:
    """(frozen clusters, removed clusters, rounds, all states) of sequences (sid, ev), staged.

    'exact' is one block, of FORCED sequences at most; 'blocked' starts with blocks of about `block`
    sequences of one signature, salted by hash where a signature is frequent; 'auto' takes one block up to
    `most_exact` sequences. Each round stages its clusters, and one number per round reaches the driver. A
    last round in several blocks leaves at most one cluster each; those meet again until one block is left.
    """
    dense = [q.taxonomy.dense() for q in spec.qis]
    start = stage(singletons(sequences, spec, params), "singletons")
    left = start.count()
    if strategy == "exact" and left > FORCED:
        raise ValueError(f"an exact run of {left} sequences needs {left * left * 8 >> 30} GiB in one task; use strategy='blocked'")
    exact = strategy == "exact" or strategy == "auto" and left <= most_exact
    pending, states, rounds, depth, final, before = start, [], 0, 0, False, None
    while True:
        final = final or exact or left <= block or before is not None and depth > 2 and left > before // 2
        single = final and (exact or left <= block)
        if single:
            blocked = pending.withColumn("block", F.lit(0).cast("long"))
        elif depth < 2 and "first" in pending.columns:
            keyed = pending.withColumn("signature", signature(spec, depth))
            counts = keyed.groupBy("signature").agg(F.ceil(F.count("*") / block).alias("chunks"))
            blocked = keyed.join(counts, "signature").withColumn("block", F.xxhash64("signature", F.pmod(F.xxhash64("cid"), F.col("chunks")))).drop("signature", "chunks")
        else:
            chunks = -(-left // block)
            blocked = pending.withColumn("block", F.pmod(F.xxhash64("cid", F.lit(rounds)), F.lit(chunks)))
        columns = ["block", "cid", "rep", "n", "sids", "kept", "high", "units"]
        # blocks are small in bytes and long in time, so their number sets that of the tasks
        tasks = 1 if single else min(MOST_TASKS, 2 * -(-left // block))
        done = stage(blocked.select(*columns).repartition(tasks, "block").groupBy("block").applyInPandas(kernel_for(dense, params, final), STATE), f"round{rounds}")
        states.append(done)
        pending = done.where("NOT frozen").select("cid", "rep", "n", "sids", "kept", "high", "units")
        rounds, depth, before = rounds + 1, depth + 1, left
        if single:
            break
        left = pending.count()
        if not left or final and left == 1:
            break
    every = states[0]
    for more in states[1:]:
        every = every.unionByName(more)
    return every.where("frozen"), pending, rounds, every
