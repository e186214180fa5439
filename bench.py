"""Headline timings as one JSON line: clustering at both published sizes, blocked runs, and the measures around them."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession


def main() -> None:
    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")

    from seqshield.model import PrivacyParams
    from seqshield.plans import experiments as X
    from seqshield.plans import queries as Q
    from seqshield.plans import relational as R
    from seqshield.plans import workloads as W
    from seqshield.sources.io import stage

    small, large = stage(W.cust_ship(spark, d), "small"), stage(W.cust_ship(spark, d, customers=10000), "large")
    seconds, notes = {}, {}

    def run(name: str, setting: str, df, params: PrivacyParams, **how) -> None:
        row = X.one(setting, df, W.ship_spec(3), params, **how)
        seconds[name], names = row[-1], [f.split(" ")[0] for f in X.RESULT.split(", ")]
        notes[name] = {n: v for n, v in zip(names, row) if n in ("n_sequences", "n_events", "n_removed", "loss_full", "loss_exclude", "alignments", "n_failed", "rounds")}

    def timed(name: str, query) -> None:
        began = time.perf_counter()
        query(spark, d).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)

    for k in (5, 50):
        for method in X.METHODS:
            run(f"{method}_small_k{k}", "small, exact", small, PrivacyParams(k, 0.7, W.OMEGA_1, method=method), strategy="exact")
            run(f"{method}_large_k{k}", "large, blocked", large, PrivacyParams(k, 0.7, W.OMEGA_1, method=method), strategy="blocked")
    # the algorithm as published at the published size, in one task; its loss stands beside that of the blocked run
    for k in (5, 50) if os.environ.get("BENCH_EXACT") else (5,):
        run(f"aligned_large_exact_k{k}", "large, exact", large, PrivacyParams(k, 0.7, W.OMEGA_1), strategy="exact")
    for name in ("seq_assemble", "full_domain_audit", "audit_raw", "attack_identity", "align_cost_pairs", "loss_dataset_full_domain"):
        timed(name, Q.queries()[name])
    for name in ("join_asof", "win_ranks", "agg_cube"):
        timed(name, R.queries()[name])
    print(json.dumps({"metric": "total seconds of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(d), "cpus": int(cpus), "runs": notes}))
    spark.stop()


if __name__ == "__main__":
    main()
