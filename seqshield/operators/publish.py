"""From a table of sequences to a release: clustering, loss accounting, labels, and what never leaves."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from seqshield.functions.taxonomy import units
from seqshield.model import QI, PrivacyParams, SequenceSpec
from seqshield.operators import privacy
from seqshield.operators.align import node_costs
from seqshield.operators.assemble import to_sequences
from seqshield.operators.cluster import BLOCK, MOST_EXACT, high_number, run_rounds
from seqshield.sources.io import stage


@dataclass
class Release:
    """A finished run. Only `published` may leave the house; everything else holds the ids of individuals.

    Where the ids aren't whole numbers, sid is a number that keeps their order, and `individuals` has both.
    """

    spec: SequenceSpec
    params: PrivacyParams
    sequences: DataFrame  # sid, ev: the source
    clusters: DataFrame  # frozen clusters in the kernel's form
    removed: DataFrame  # sid of the sequences of the last, unsatisfied clusters
    rounds: int
    all_states: DataFrame
    people: DataFrame | None = None  # sid, person: where a sequence is finer than a person
    individuals: DataFrame | None = None  # sid, individual: where sid is a number made here

    @property
    def _nodes(self) -> list[str]:
        return [f"{q.name}_node" for q in self.spec.qis]

    @cached_property
    def rows(self) -> DataFrame:
        """(sid, cid, rep_pos, orig_pos, one node number per quasi-identifier, sens): kept events only, staged.

        Each member takes its own slice of the cluster's positions and meets its events once, by sid.
        """
        width = len(self.spec.qis)
        length = F.floor(F.size("rep") / F.lit(width)).cast("int")
        own = F.transform("sids", lambda sid, m: F.struct(sid.alias("sid"), F.slice("kept", m.cast("int") * length + 1, length).alias("kept")))
        member = self.clusters.where(F.size("rep") > 0).select("cid", "rep", F.explode(own).alias("x")).select("x.sid", "cid", "rep", "x.kept")
        placed = member.join(self.sequences, "sid").select("sid", "cid", "rep", "ev", F.posexplode("kept").alias("rep_pos", "orig_pos"))
        nodes = [F.get("rep", F.col("rep_pos") * width + i).alias(n) for i, n in enumerate(self._nodes)]
        return stage(placed.select("sid", "cid", "rep_pos", "orig_pos", *nodes, F.get("ev", F.col("orig_pos"))["sens"].alias("sens")), "release")

    @property
    def map(self) -> DataFrame:
        """(sid, cid, rep_pos, orig_pos, one node number per quasi-identifier): kept events only."""
        return self.rows.drop("sens")

    @property
    def flat(self) -> DataFrame:
        """(sid, pos, one node number per quasi-identifier, sens): the published events, sensitive values as they were."""
        return self.rows.select("sid", F.col("rep_pos").alias("pos"), *self._nodes, "sens")

    def _known(self, q: QI) -> DataFrame:
        """(node, label, what the node loses) of a taxonomy, for a broadcast: as many rows as it has nodes."""
        i, d = self.spec.qis.index(q), q.taxonomy.dense()
        rows = list(zip(range(d.size), d.names(), self._costs[0][i].tolist()))
        return self.sequences.sparkSession.createDataFrame(rows, f"{q.name}_node int, {q.name} string, {q.name}_lost long")

    @cached_property
    def _costs(self) -> tuple[list, list[int]]:
        p = self.params
        return node_costs([q.taxonomy.dense() for q in self.spec.qis], p.suppress_cost, p.weights, p.node_loss)

    @property
    def published(self) -> DataFrame:
        """(gid, pos, one label per quasi-identifier, sens): random group-free pseudonyms, labels of nodes."""
        # random ids are staged, so they stay the same once made
        ids = stage(self.clusters.select(F.explode("sids").alias("sid")).select("sid", F.expr("uuid()").alias("gid")), "pseudonyms")
        out = self.flat.join(ids, "sid")
        for q in self.spec.qis:
            out = out.join(F.broadcast(self._known(q)), f"{q.name}_node")
        return out.select("gid", "pos", *[q.name for q in self.spec.qis], "sens")

    def audit(self) -> DataFrame:
        """Groups of sequences that look the same, and whether they meet (k, c)."""
        return privacy.audit(self.flat, self._nodes, self.params)

    def audit_people(self) -> DataFrame:
        """As audit(), counting people; only where the specification names a person."""
        if self.people is None:
            raise ValueError("the specification names no person")
        return privacy.audit(self.flat.join(self.people, "sid"), self._nodes, self.params, person="person")

    def losses(self) -> DataFrame:
        """(sid, units): recomputed from the release, suppressed events and removed sequences at the price of suppression."""
        gone = sum(self._costs[1])
        priced, cost = self.rows.select("sid", *self._nodes), F.lit(0).cast("long")
        for q in self.spec.qis:
            priced = priced.join(F.broadcast(self._known(q).drop(q.name)), f"{q.name}_node")
            cost = cost + F.col(f"{q.name}_lost")
        kept = priced.groupBy("sid").agg(F.sum(cost).alias("cost"), F.count("*").alias("n_kept"))
        joined = self.sequences.select("sid", F.size("ev").cast("long").alias("n")).join(kept, "sid", "left")
        return joined.select("sid", (F.coalesce("cost", F.lit(0)) + (F.col("n") - F.coalesce("n_kept", F.lit(0))) * F.lit(gone)).cast("long").alias("units"))

    def stats(self) -> DataFrame:
        """One row: sizes, losses under both conventions, and what the run did.

        loss_full charges removed sequences as wholly suppressed, loss_exclude leaves them out; both are
        divided by all sequences. n_empty counts sequences of groups that keep no event, which are never
        published. n_people_failed counts groups that don't meet (k, c) in people, null without a person.
        """
        unit = float(units([q.taxonomy for q in self.spec.qis]))
        source = self.sequences.agg(F.count("*").alias("n_sequences"), F.coalesce(F.sum(F.size("ev")), F.lit(0)).cast("long").alias("n_events"))
        lost = self.losses().join(self.removed.withColumn("out", F.lit(True)), "sid", "left").agg(F.coalesce(F.sum("units"), F.lit(0)).alias("units_full"), F.coalesce(F.sum(F.when(F.col("out").isNull(), F.col("units"))), F.lit(0)).alias("units_exclude"), F.count("out").alias("n_removed"))
        kernel = self.clusters.agg(F.count("*").alias("n_clusters"), F.coalesce(F.sum("units"), F.lit(0)).alias("units_kernel"), F.coalesce(F.sum(F.col("n") * F.size("rep") / len(self.spec.qis)), F.lit(0)).cast("long").alias("n_kept"), F.coalesce(F.sum(F.when(F.size("rep") == 0, F.col("n"))), F.lit(0)).alias("n_empty"))
        work = self.all_states.agg(F.coalesce(F.sum("alignments"), F.lit(0)).alias("alignments"), F.coalesce(F.sum("fallbacks"), F.lit(0)).alias("fallbacks"))
        checked = privacy.verdict(self.audit()).select("n_failed")
        people = self.clusters.sparkSession.range(1).select(F.lit(None).cast("long").alias("n_people_failed")) if self.people is None else privacy.verdict(self.audit_people()).select(F.col("n_failed").alias("n_people_failed"))
        per = F.greatest(F.col("n_sequences"), F.lit(1))
        return source.crossJoin(lost).crossJoin(kernel).crossJoin(work).crossJoin(checked).crossJoin(people).select(
            "n_sequences", "n_events", "n_removed", "n_clusters", "n_empty", (F.col("n_events") - F.col("n_kept")).alias("n_suppressed"), F.round(F.col("units_full") / unit / per, 6).alias("loss_full"),
            F.round(F.col("units_exclude") / unit / per, 6).alias("loss_exclude"), (F.col("units_exclude") - F.col("units_kernel")).alias("unit_gap"), "alignments", "fallbacks", "n_failed", "n_people_failed", F.lit(self.rounds).alias("rounds"),
        )


def anonymize(df: DataFrame, spec: SequenceSpec, params: PrivacyParams, strategy: str = "auto", block: int = BLOCK, most_exact: int = MOST_EXACT, premerge: bool = False) -> Release:
    """A (k, c) release of flat event rows, by aligned or positional agglomeration.

    Values are checked before any clustering starts; ids may have any type that sorts, but none may be null.
    premerge publishes groups that are equal and meet (k, c) as they are, at no loss, before clusters form.
    """
    spec.check_values(df)
    sequences, individuals, people = to_sequences(df, spec, params), None, None
    if not isinstance(df.schema[spec.sid].dataType, T.IntegralType):
        sequences = stage(sequences.withColumnRenamed("sid", "individual"), "named")
        # numbers rise with the ids: partitions are ranges, sorted inside
        ranged = sequences.select("individual").repartitionByRange("individual").sortWithinPartitions("individual")
        individuals = stage(ranged.select(F.monotonically_increasing_id().alias("sid"), "individual"), "individuals")
        sequences = sequences.join(individuals, "individual").select("sid", "ev")
    sequences = stage(sequences, "sequences")
    if spec.person:
        people = df.groupBy(F.col(spec.sid).alias("sid" if individuals is None else "individual")).agg(F.min(spec.person).alias("person"))
        people = stage(people if individuals is None else people.join(individuals, "individual").select("sid", "person"), "people")
    rest, ready = sequences, None
    if premerge:
        rest, ready = _premerged(sequences, spec, params, block)
    frozen, pending, rounds, states = run_rounds(rest, spec, params, strategy, block, most_exact)
    clusters = frozen if ready is None else frozen.unionByName(ready)
    removed = pending.select(F.explode("sids").alias("sid"))
    return Release(spec, params, sequences, clusters, removed, rounds, states, people, individuals)


def _premerged(sequences: DataFrame, spec: SequenceSpec, params: PrivacyParams, most: int) -> tuple[DataFrame, DataFrame]:
    """(the rest, ready clusters) of sequences: groups with equal quasi-identifiers that meet (k, c).

    A group is one cluster; one of over `most` sequences is dealt by hash into clusters of about that many.
    """
    rep = F.flatten(F.transform("ev", lambda e: F.array(*[e[q.name] for q in spec.qis])))
    keyed = stage(sequences.select("sid", "ev", rep.alias("rep"), F.exists("ev", lambda e: e["is_high"]).alias("h")), "keyed")
    good = keyed.groupBy("rep").agg(F.count("*").alias("members"), F.count_if("h").alias("n_high")).where((F.col("members") >= params.k) & (F.col("n_high") <= params.c * F.col("members") + 1e-9)).select("rep", F.ceil(F.col("members") / most).alias("parts"))
    rest = keyed.join(good.select("rep"), "rep", "left_anti").select("sid", "ev")
    one = F.struct(F.col("sid").cast("long").alias("sid"), F.transform("ev", lambda e: e["pos"]).alias("kept"), F.transform("ev", lambda e: high_number(e, params)).alias("high"))
    dealt = keyed.join(good, "rep").groupBy("rep", F.pmod(F.xxhash64("sid"), F.col("parts")).alias("part")).agg(F.array_sort(F.collect_list(one)).alias("m"))
    ready = dealt.select(
        F.lit(0).cast("long").alias("block"), F.element_at("m", 1)["sid"].alias("cid"), "rep", F.size("m").cast("long").alias("n"), F.transform("m", lambda x: x["sid"]).alias("sids"),
        F.flatten(F.transform("m", lambda x: x["kept"])).alias("kept"), F.flatten(F.transform("m", lambda x: x["high"])).alias("high"), F.lit(True).alias("frozen"),
        F.lit(0).cast("long").alias("units"), F.lit(0).cast("long").alias("alignments"), F.lit(0).cast("long").alias("fallbacks"),
    )
    return rest, stage(ready, "premerged")
