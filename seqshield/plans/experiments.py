"""The experiments: loss against k and c, time against k, and the grids and ablations around them.

Exact runs over data sets of 1,000 sequences are independent, so a whole sweep (data sets, settings and
methods) is one job with a task per run. Data sets of 10,000 sequences run in blocks, one after the other.
Losses of a sweep are worked out from its clusters and source in Spark, not taken from the kernel.
"""

from __future__ import annotations

import time
from collections.abc import Iterable, Sequence
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqshield.functions.taxonomy import units
from seqshield.model import PrivacyParams, SequenceSpec
from seqshield.operators.align import node_costs
from seqshield.operators.assemble import to_sequences
from seqshield.operators.cluster import sweep
from seqshield.operators.publish import anonymize
from seqshield.plans import workloads as W
from seqshield.sources.io import stage

METHODS = ("aligned", "positional")
#: The grids of the evaluation, and its data sets per setting.
KS, CS, REPLICATES = (5, 10, 20, 30, 40, 50), (0.5, 0.6, 0.7, 0.8, 0.9), 10
RESULT = "setting string, method string, k int, c double, n_sequences long, n_events long, n_removed long, n_clusters long, n_suppressed long, loss_full double, loss_exclude double, unit_gap long, alignments long, fallbacks long, n_failed long, rounds int, seconds double"
MEANS = ("n_sequences", "n_events", "n_removed", "loss_full", "loss_exclude", "alignments", "seconds")


def one(setting: str, df: DataFrame, spec: SequenceSpec, params: PrivacyParams, **how) -> tuple:
    """A run's row of RESULT; seconds cover clustering, not the measures after it."""
    began = time.perf_counter()
    release = anonymize(df, spec, params, **how)
    release.clusters.count()
    took = time.perf_counter() - began
    s = release.stats().first()
    return (setting, params.method, params.k, float(params.c), s.n_sequences, s.n_events, s.n_removed, s.n_clusters, s.n_suppressed, s.loss_full, s.loss_exclude, s.unit_gap, s.alignments, s.fallbacks, s.n_failed, s.rounds, round(took, 3))


#: Blocked runs of one experiment at a time.
TOGETHER = 4


def many(calls: Iterable[tuple[tuple, dict]], together: int = TOGETHER) -> list[tuple]:
    """Rows of several runs, in order."""
    with ThreadPoolExecutor(together) as pool:
        return list(pool.map(lambda c: one(*c[0], **c[1]), list(calls)))


def results(spark: SparkSession, rows: Iterable[tuple]) -> DataFrame:
    return spark.createDataFrame(list(rows), RESULT)


def swept(data: DataFrame, spec: SequenceSpec, settings: Sequence[PrivacyParams]) -> DataFrame:
    """(dataset, setting, method, k, c, omega and the measures of RESULT) of exact runs over (dataset, sid, ev).

    n_failed counts groups of equal published sequences that don't meet (k, c); unit_gap is the difference
    between the loss recomputed here and the kernel's, null where literal linkage counts otherwise.
    """
    data, settings = stage(data, "swept-data"), list(settings)
    spark, width, unit, dense = data.sparkSession, len(spec.qis), units([q.taxonomy for q in spec.qis]), [q.taxonomy.dense() for q in spec.qis]
    states = stage(sweep(data, spec, settings), "swept")
    asked = spark.createDataFrame(
        [(i, p.method, p.k, float(p.c), "+".join(sorted(p.omega)) if isinstance(p.omega, frozenset) else p.omega or "", p.linkage, sum(node_costs(dense, p.suppress_cost, p.weights)[1]), list(p.weights) or [1] * width) for i, p in enumerate(settings)],
        "setting int, method string, k int, c double, omega string, linkage string, gone long, weights array<int>",
    )
    keys = ["dataset", "setting"]
    frozen = states.where("frozen")
    length = (F.size("rep") / width).cast("int")
    # the price of a cluster's events, from its nodes
    event = frozen.select(*keys, "cid", F.posexplode("rep").alias("at", "node")).withColumn("q", F.col("at") % width)
    nodes = spark.createDataFrame([(q, i, n) for q, lost in enumerate(node_costs(dense)[0]) for i, n in enumerate(lost.tolist())], "q int, node int, lost long")
    price = event.join(F.broadcast(nodes), ["q", "node"]).join(F.broadcast(asked.select("setting", "weights")), "setting").groupBy(*keys, "cid").agg(F.sum(F.col("lost") * F.get("weights", F.col("q"))).alias("each"))
    own = F.transform("sids", lambda sid, m: F.struct(sid.alias("sid"), F.slice("kept", m.cast("int") * length + 1, length).alias("kept")))
    member = frozen.select(*keys, "cid", "rep", F.explode(own).alias("x")).select(*keys, "cid", "rep", "x.*").join(data, ["dataset", "sid"])
    high = F.lit(False)
    for omega in {p.omega for p in settings}:
        same = [i for i, p in enumerate(settings) if p.omega == omega]
        params = next(p for p in settings if p.omega == omega)
        high = F.when(F.col("setting").isin(*same), F.exists("kept", lambda i: params.is_high(F.get("ev", i)["sens"]))).otherwise(high)
    member = member.select(*keys, "cid", "rep", F.size("kept").cast("long").alias("n_kept"), high.alias("high"))
    groups = member.groupBy(*keys, "rep").agg(F.count("*").alias("size"), F.count_if("high").alias("n_high")).join(F.broadcast(asked), "setting")
    failed = groups.where("size(rep) > 0").groupBy(*keys).agg(F.count_if((F.col("size") < F.col("k")) | (F.col("n_high") > F.col("c") * F.col("size") + 1e-9)).alias("n_failed"))
    published = member.join(price, [*keys, "cid"], "left").groupBy(*keys).agg(F.count("*").alias("n_out"), F.sum("n_kept").alias("n_kept"), F.sum(F.coalesce("each", F.lit(0))).alias("cost"))
    inside = frozen.select(*keys, F.explode("sids").alias("sid")).join(data.select("dataset", "sid", F.size("ev").cast("long").alias("n")), ["dataset", "sid"]).groupBy(*keys).agg(F.sum("n").alias("n_of_out"))
    total = data.groupBy("dataset").agg(F.count("*").alias("n_sequences"), F.sum(F.size("ev")).alias("n_events"))
    kernel = states.groupBy(*keys).agg(F.count_if("frozen").alias("n_clusters"), F.sum(F.when(F.col("frozen"), F.col("units")).otherwise(0)).alias("kernel"), F.sum("alignments").alias("alignments"), F.sum("fallbacks").alias("fallbacks"), F.round(F.sum("seconds"), 3).alias("seconds"))
    every = kernel.join(F.broadcast(asked), "setting").join(F.broadcast(total), "dataset")
    for part in (published, inside, failed):
        every = every.join(part, keys, "left")
    out = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    lost = F.col("cost_") + (F.col("n_of_") - F.col("kept_")) * F.col("gone")
    every = every.withColumns({"cost_": out("cost"), "kept_": out("n_kept"), "n_of_": out("n_of_out")}).withColumn("lost", lost)
    share = lambda c: F.round(c / F.lit(float(unit)) / F.col("n_sequences"), 6)
    return every.select(
        *keys, "method", "k", "c", "omega", "n_sequences", "n_events", (F.col("n_sequences") - out("n_out")).alias("n_removed"), "n_clusters", (F.col("n_events") - F.col("kept_")).alias("n_suppressed"),
        share(F.col("lost") + (F.col("n_events") - F.col("n_of_")) * F.col("gone")).alias("loss_full"), share(F.col("lost")).alias("loss_exclude"), F.when(F.col("linkage") == "increment", F.col("lost") - F.col("kernel")).alias("unit_gap"),
        "alignments", "fallbacks", out("n_failed").alias("n_failed"), F.lit(1).alias("rounds"), "seconds",
    )


def averaged(runs: DataFrame, *by: str) -> DataFrame:
    """Means over the data sets of each setting, with the spread of the loss and the runs' faults."""
    means = [F.round(F.avg(m), 6).alias(m) for m in MEANS]
    return runs.groupBy(*by).agg(F.count("*").alias("n_datasets"), *means, F.round(F.stddev("loss_full"), 6).alias("loss_sd"), F.sum("n_failed").alias("n_failed"), F.sum(F.abs("unit_gap")).alias("unit_gap"), F.max("rounds").alias("rounds"))


def claims(spark: SparkSession, n: int = 1000, mean: int = 5, replicates: int = REPLICATES, n_qi: int = 3) -> DataFrame:
    """(dataset, sid, ev): generated data sets of one shape, a seed each."""
    out = None
    for r in range(replicates):
        each = to_sequences(W.generated(spark, n, mean, 42 + r), W.claim_spec(n_qi)).select(F.lit(str(r)).alias("dataset"), "sid", "ev")
        out = each if out is None else out.unionByName(each)
    return out


def _ship(spark: SparkSession, d: str, mean: int = 5, customers: int = 1000) -> DataFrame:
    return stage(W.cust_ship(spark, d, mean, customers), "ship")


def _settings(ks: Iterable[int], cs: Iterable[float], omegas: Iterable = (W.CLAIM_OMEGA_1,)) -> list[PrivacyParams]:
    return [PrivacyParams(k, c, o, method=m) for o in omegas for m in METHODS for k in ks for c in cs]


def both_sizes(spark: SparkSession, d: str, settings: Sequence[PrivacyParams], replicates: int = REPLICATES, large: int = 10_000) -> DataFrame:
    """Loss and time of settings over three carriers: shipped lines of 1,000 customers, ten generated data sets of
    1,000 sequences, both exact, and one generated data set of 10,000, in blocks. The settings name the
    sensitive claims; for shipped lines the sets of like rank take their place."""
    swap = {W.CLAIM_OMEGA_1: W.OMEGA_1, W.CLAIM_OMEGA_2: W.OMEGA_2}
    ship = to_sequences(_ship(spark, d), W.ship_spec(3)).select(F.lit("0").alias("dataset"), "sid", "ev")
    small = swept(claims(spark, 1000, 5, replicates), W.claim_spec(3), settings)
    lines = swept(ship, W.ship_spec(3), [replace(p, omega=swap[p.omega]) for p in settings])
    by = ("data", "method", "k", "c", "omega")
    out = averaged(lines.withColumn("data", F.lit("ship_1000_5_3")), *by).unionByName(averaged(small.withColumn("data", F.lit("claims_1000_5_3")), *by))
    if large:
        df = stage(W.generated(spark, large, 5), "claims")
        # where most sequences are highly sensitive, blocks test nearly every pair: minutes a run, so these stay with the small sets
        rows = many([(("+".join(sorted(p.omega)), df, W.claim_spec(3), p), {"strategy": "blocked"}) for p in settings if p.omega == W.CLAIM_OMEGA_1])
        runs = results(spark, rows).withColumnRenamed("setting", "omega").withColumn("data", F.lit(f"claims_{large}_5_3"))
        out = out.unionByName(averaged(runs, *by))
    return out


def loss_vs_k(spark: SparkSession, d: str, ks: Iterable[int] = KS, **how) -> DataFrame:
    """Loss and time for growing k at c = 0.7, both methods, both sizes."""
    return both_sizes(spark, d, _settings(ks, (0.7,)), **how)


def loss_vs_c(spark: SparkSession, d: str, cs: Iterable[float] = CS, **how) -> DataFrame:
    """Loss for growing c at k = 5, both methods, both sizes and both sets of highly sensitive values; the larger set with 1,000 sequences only."""
    return both_sizes(spark, d, _settings((5,), cs, (W.CLAIM_OMEGA_1, W.CLAIM_OMEGA_2)), **how)


def time_vs_k(spark: SparkSession, d: str, ks: Iterable[int] = KS, large: int = 10_000) -> DataFrame:
    """Seconds for growing k at c = 0.7, run after run: one generated data set of either size, the small one exact, the large one in blocks."""
    rows = []
    for n, how in ((1000, {"strategy": "exact"}), (large, {"strategy": "blocked"})):
        if n:
            df = stage(W.generated(spark, n, 5), "claims")
            rows += many([((f"claims_{n}_5_3", df, W.claim_spec(3), p), how) for p in _settings(ks, (0.7,))], 1)
    return results(spark, rows).select("setting", "method", "k", "n_sequences", "n_events", "seconds", "alignments", "loss_full")


def grid(spark: SparkSession, d: str, replicates: int = REPLICATES) -> DataFrame:
    """Mean lengths 3, 5, 10 and 2, 3, 4 quasi-identifiers at k = 5 and c = 0.7, means of ten generated data sets of 1,000."""
    out = None
    for mean in (3, 5, 10):
        for q in (2, 3, 4):
            runs = swept(claims(spark, 1000, mean, replicates, q), W.claim_spec(q), _settings((5,), (0.7,)))
            each = averaged(runs.withColumns({"mean_events": F.lit(mean), "n_qi": F.lit(q)}), "mean_events", "n_qi", "method")
            out = each if out is None else out.unionByName(each)
    return out


def block_ablation(spark: SparkSession, d: str, blocks: Iterable[int] = (100, 250, 500)) -> DataFrame:
    """Blocked runs against the exact one: what independence of blocks costs in loss."""
    df = _ship(spark, d)
    params = PrivacyParams(5, 0.7, W.OMEGA_1)
    rows = [one("exact", df, W.ship_spec(3), params, strategy="exact")]
    rows += [one(f"block {b}", df, W.ship_spec(3), params, strategy="blocked", block=b, most_exact=b) for b in blocks]
    return results(spark, rows)


def variants(spark: SparkSession, d: str) -> DataFrame:
    """The choices that the model leaves open, one changed at a time, both methods, over the shipped lines of 1,000 customers."""
    names = {"base": {}, "literal": {"linkage": "literal"}, "unit": {"suppress_cost": "unit"}, "unweighted": {"weighted_dp": False}, "no preference": {"prefer_confident": False}, "no omega": {"omega": None}, "all": {"omega": "all", "c": 1.0}, "weights": {"weights": (1, 3, 2)}}
    base = dict(k=5, c=0.7, omega=W.OMEGA_1)
    asked = [(f"{n}", PrivacyParams(**(base | change), method=m)) for m in METHODS for n, change in names.items()]
    data = to_sequences(_ship(spark, d), W.ship_spec(3)).select(F.lit("0").alias("dataset"), "sid", "ev")
    label = spark.createDataFrame([(i, n) for i, (n, _) in enumerate(asked)], "setting int, name string")
    runs = swept(data, W.ship_spec(3), [p for _, p in asked]).join(F.broadcast(label), "setting").drop("setting").withColumnRenamed("name", "setting")
    columns = [f.split()[0] for f in RESULT.split(", ")]
    ready = [one("premerge", _ship(spark, d), W.ship_spec(2), PrivacyParams(**base), premerge=True)]
    return runs.select(*columns).unionByName(results(spark, ready))


def scale_blocked(spark: SparkSession, d: str, k: int = 10) -> DataFrame:
    """Every order of the table as a sequence, in blocks. Protects orders, not people."""
    return results(spark, [one("order_lines", stage(W.order_lines(spark, d), "lines"), W.ship_spec(3), PrivacyParams(k, 0.7, W.OMEGA_1), strategy="blocked")])


def long_sequences(spark: SparkSession, d: str) -> DataFrame:
    return results(spark, [one("user_stream", stage(W.user_stream(spark, d), "users"), W.user_spec(), PrivacyParams(3, 1.0), strategy="blocked", block=200, most_exact=200)])


def user_day(spark: SparkSession, d: str) -> DataFrame:
    """Short sequences, one per user and day. Protects days, not people."""
    return results(spark, [one("user_day", stage(W.user_day(spark, d), "days"), W.user_spec(), PrivacyParams(5, 0.7, frozenset({"error"})), strategy="blocked")])


def conversations(spark: SparkSession, d: str) -> DataFrame:
    return results(spark, [one("conversations", stage(W.conversation_turns(spark, d), "turns"), W.turn_spec(), PrivacyParams(5, 0.9, frozenset({"true"})))])


def replicates(spark: SparkSession, d: str, ks: Iterable[int] = KS, customers: int = 1000, n: int = REPLICATES) -> DataFrame:
    """Means over ten disjoint data sets of shipped lines per k and method; n_sequences says how many customers the table gives each."""
    data = None
    for r in range(n):
        each = to_sequences(W.replicate(spark, d, r, customers=customers), W.ship_spec(3)).select(F.lit(str(r)).alias("dataset"), "sid", "ev")
        data = each if data is None else data.unionByName(each)
    return averaged(swept(data, W.ship_spec(3), [replace(p, omega=W.OMEGA_1) for p in _settings(ks, (0.7,))]), "method", "k", "c")


CLAIMS = [
    "no group fails its audit", "losses recomputed from releases equal those of the kernel", "removed sequences never lower the loss", "every setting has ten data sets of 1000 sequences",
    "aligned: loss grows with k", "positional: loss grows with k", "aligned: loss falls as c grows", "positional: loss falls as c grows", "alignment loses less at every k", "alignment loses less at every c",
]


def claimed(spark: SparkSession, d: str) -> DataFrame:
    """What the evaluation reports, checked on means over ten generated data sets: (claim, holds)."""
    ks, cs = KS, (0.5, 0.7, 0.9)
    settings = _settings(ks, (0.7,)) + _settings((5,), cs, (W.CLAIM_OMEGA_2,))
    runs = averaged(swept(claims(spark), W.claim_spec(3), settings), "method", "k", "c", "omega").collect()  # a row per setting
    loss = {(r.method, r.k, r.c, r.omega): r.loss_full for r in runs}
    few, some = "HIV", "Cancer+Depression+HIV"
    grows = {m: all(loss[m, a, 0.7, few] < loss[m, b, 0.7, few] for a, b in zip(ks, ks[1:])) for m in METHODS}
    falls = {m: loss[m, 5, 0.5, some] > loss[m, 5, 0.7, some] > loss[m, 5, 0.9, some] for m in METHODS}
    holds = (
        all(r.n_failed == 0 for r in runs), all(r.unit_gap == 0 for r in runs), all(r.loss_full >= r.loss_exclude for r in runs), all((r.n_datasets, r.n_sequences) == (REPLICATES, 1000.0) for r in runs),
        grows["aligned"], grows["positional"], falls["aligned"], falls["positional"],
        all(loss["aligned", k, 0.7, few] < loss["positional", k, 0.7, few] for k in ks), all(loss["aligned", 5, c, some] < loss["positional", 5, c, some] for c in cs),
    )
    rows = list(zip(CLAIMS, holds, strict=True))
    return spark.createDataFrame(rows, "claim string, holds boolean")
