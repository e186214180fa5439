"""Releases, queries against DuckDB, and streams against batches."""

import os

import duckdb
import pytest
from pyspark.sql import functions as F

from seqshield.model import PrivacyParams
from seqshield.operators import privacy
from seqshield.operators.publish import anonymize
from seqshield.plans import queries as methods
from seqshield.plans import relational
from seqshield.plans import workloads as W
from seqshield.sources.io import stage, write_bucketed, write_partitioned

QUERIES = methods.queries() | relational.queries()
SQL = methods.oracle_sql() | relational.oracle_sql()
SLOW = {n for n in QUERIES if n.startswith("exp_")}


def shown(v):
    return "null" if v is None else repr(v) if isinstance(v, float) else str(v)


@pytest.fixture(scope="session")
def duck(data):
    con = duckdb.connect()
    con.execute("set timezone='UTC'")
    for f in os.listdir(data):
        con.execute(f"create view {f.removesuffix('.parquet')} as select * from read_parquet('{data}/{f}')")
    return con


def _field(name):
    return lambda x: x[name]


@pytest.mark.parametrize("name", sorted(set(SQL) - SLOW))
def test_query_equals_sql(name, spark, data, duck):
    df = QUERIES[name](spark, data)
    cols = sorted(df.columns)
    got = sorted(tuple(shown(r[c]) for c in cols) for r in df.collect())
    res = duck.execute(SQL[name])
    names = [c[0] for c in res.description]
    assert sorted(names) == cols
    want = sorted(tuple(shown(r[names.index(c)]) for c in cols) for r in res.fetchall())
    assert got == want


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL) - SLOW))
def test_other_queries_run(name, spark, data):
    assert len(QUERIES[name](spark, data).take(1)) == 1


@pytest.fixture(scope="session")
def ship(spark, data):
    return stage(W.cust_ship(spark, data), "ship")


@pytest.mark.parametrize("how", [{}, {"strategy": "blocked", "block": 40, "most_exact": 40}, {"premerge": True}])
@pytest.mark.parametrize("params", [PrivacyParams(5, 0.7, W.OMEGA_1), PrivacyParams(3, 0.5, W.OMEGA_2, method="positional"), PrivacyParams(4, 1.0), PrivacyParams(5, 0.7, W.OMEGA_1, weights=(1, 3, 2))])
def test_releases_hold(spark, ship, how, params):
    r = anonymize(ship, methods.SPEC3, params, **how)
    s = r.stats().first()
    assert s.n_failed == 0 and s.unit_gap == 0 and s.n_sequences == 149 and s.n_events == 791
    assert r.removed.count() == s.n_removed
    order = r.map.groupBy("sid").agg(F.sort_array(F.collect_list(F.struct("rep_pos", "orig_pos"))).alias("p")).select(F.col("p.orig_pos").alias("o")).collect()
    assert all(list(x.o) == sorted(set(x.o)) for x in order)


def test_aligned_loses_less_than_positional_and_more_with_k(spark, ship):
    loss = {(m, k): anonymize(ship, methods.SPEC3, PrivacyParams(k, 0.7, W.OMEGA_1, method=m)).stats().first().loss_full for m in ("aligned", "positional") for k in (5, 20)}
    assert loss["aligned", 5] < loss["positional", 5] and loss["aligned", 20] < loss["positional", 20]
    assert loss["aligned", 5] < loss["aligned", 20]
    assert loss["aligned", 20] == pytest.approx(12.638, abs=5e-4)


def test_values_are_checked_first(spark, ship):
    bad = ship.withColumn("qty", F.when(F.col("pos") == 0, F.lit(None)).otherwise(F.col("qty")))
    with pytest.raises(ValueError):
        anonymize(bad, methods.SPEC3, PrivacyParams(5))
    with pytest.raises(ValueError):
        anonymize(ship.drop("geo"), methods.SPEC3, PrivacyParams(5))


def test_empty_and_small_inputs(spark, ship):
    none = anonymize(ship.where("sid < 0"), methods.SPEC3, PrivacyParams(5)).stats().first()
    assert none.n_sequences == none.n_removed == none.n_clusters == 0
    few = anonymize(ship.where("sid < 3"), methods.SPEC3, PrivacyParams(5)).stats().first()
    assert few.n_removed == few.n_sequences > 0


def test_person_audit_counts_people(spark, data):
    e = W.user_day(spark, data).withColumn("all", F.lit(0))
    by_day = privacy.audit(e, ["all"], PrivacyParams(2)).agg(F.max("size")).first()[0]
    by_person = privacy.audit(e, ["all"], PrivacyParams(2), person="person").agg(F.max("size")).first()[0]
    assert by_person <= by_day


def test_release_counts_people_where_a_sequence_is_a_day(spark, data):
    df = W.user_day(spark, data)
    r = anonymize(df, W.user_spec(person=True), PrivacyParams(5, 0.7, frozenset({"error"})), strategy="blocked")
    by_day, by_person = r.audit().agg(F.sum("size")).first()[0], r.audit_people().agg(F.sum("size")).first()[0]
    s = r.stats().first()
    assert by_person < by_day and s.n_failed == 0 and s.n_people_failed >= 0
    assert anonymize(df, W.user_spec(), PrivacyParams(5), strategy="blocked").stats().first().n_people_failed is None


def test_ids_of_any_type(spark, ship):
    """Text ids in the same order give the same release; null ids are refused before anything runs."""
    named = ship.withColumn("sid", F.format_string("person %05d", "sid"))
    params = PrivacyParams(5, 0.7, W.OMEGA_1)
    a, b = anonymize(ship, methods.SPEC3, params), anonymize(named, methods.SPEC3, params)
    assert a.stats().first() == b.stats().first()
    back = b.map.join(b.individuals, "sid").select(F.substring("individual", 8, 5).cast("long").alias("sid"), "rep_pos", "orig_pos")
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, a.map.select("sid", "rep_pos", "orig_pos").collect()))
    with pytest.raises(ValueError):
        anonymize(ship.withColumn("sid", F.when(F.col("sid") > 3, F.col("sid"))), methods.SPEC3, params)


def test_premerged_groups_are_clusters(spark, ship):
    twice = ship.unionByName(ship.withColumn("sid", F.col("sid") + 1000)).unionByName(ship.withColumn("sid", F.col("sid") + 2000))
    r = anonymize(twice, methods.SPEC3, PrivacyParams(3), premerge=True)
    s, c = r.stats().first(), r.clusters.agg(F.count("*"), F.countDistinct("cid"), F.min("n"), F.sum("n")).first()
    assert tuple(c) == (149, 149, 3, 447) and (s.n_clusters, s.loss_full, s.n_failed, s.n_empty) == (149, 0.0, 0, 0)
    dealt = anonymize(twice, methods.SPEC3, PrivacyParams(3), premerge=True, block=2, most_exact=1000)
    assert dealt.stats().first().loss_full == 0.0 and dealt.audit().agg(F.min("size")).first()[0] >= 3


def test_groups_that_keep_no_event_are_counted(spark):
    rows = [(1, 0, 0, 0, "a"), (2, 0, 365, 49, "a"), (2, 1, 0, 0, "b")]
    df = spark.createDataFrame(rows, "sid long, pos int, gap int, qty int, sens string")
    s = anonymize(df, W.ship_spec(2), PrivacyParams(2)).stats().first()
    assert s.n_sequences == 2 and s.n_clusters == 1 and s.n_empty in (0, 2) and s.n_failed == 0


def test_a_sweep_equals_single_releases(spark, ship):
    from seqshield.operators.assemble import to_sequences
    from seqshield.plans import experiments as X

    settings = [PrivacyParams(5, 0.7, W.OMEGA_1), PrivacyParams(3, 0.5, W.OMEGA_2, method="positional"), PrivacyParams(4, 1.0, weights=(1, 3, 2))]
    data = to_sequences(ship, methods.SPEC3).select(F.lit("one").alias("dataset"), "sid", "ev")
    got = {r.setting: r for r in X.swept(data, methods.SPEC3, settings).collect()}
    for i, p in enumerate(settings):
        want = anonymize(ship, methods.SPEC3, p, strategy="exact").stats().first()
        for name in ("n_sequences", "n_events", "n_removed", "n_clusters", "n_suppressed", "loss_full", "loss_exclude", "unit_gap", "alignments", "fallbacks", "n_failed"):
            assert got[i][name] == want[name], name


def test_shares_of_single_values(spark, ship):
    """Told apart, sensitive values bind less: each one's share meets c, at no more loss than for all together."""
    omega, labels = frozenset({"PROMO/R", "PROMO/A", "STANDARD/R"}), ["gap_node", "qty_node", "geo_node"]
    apart, together = (anonymize(ship, methods.SPEC3, PrivacyParams(5, 0.4, omega, confidence=how)) for how in ("per_value", "any"))
    a, b = apart.stats().first(), together.stats().first()
    assert a.n_failed == b.n_failed == 0 and a.unit_gap == 0 and a.loss_full < b.loss_full
    for value in omega:
        assert privacy.verdict(privacy.audit(apart.flat, labels, PrivacyParams(5, 0.4, frozenset({value})))).first().n_failed == 0


def test_another_measure_of_loss(spark, ship):
    """A node loses its height: the kernel, and the loss worked out from the release, follow the measure."""
    by_height = lambda d, unit: d.level * unit // d.tax.height
    p = PrivacyParams(5, 0.7, W.OMEGA_1, node_loss=by_height)
    r = anonymize(ship, methods.SPEC3, p)
    s, base = r.stats().first(), anonymize(ship, methods.SPEC3, PrivacyParams(5, 0.7, W.OMEGA_1))
    assert s.n_failed == 0 and s.unit_gap == 0 and s.loss_full != base.stats().first().loss_full
    base.params = p
    base.__dict__.pop("_costs", None)
    assert s.loss_full < base.stats().first().loss_full
    with pytest.raises(Exception, match="node_loss"):
        anonymize(ship, methods.SPEC3, PrivacyParams(5, node_loss=lambda d, unit: [1])).stats().first()


def test_leftovers_of_blocks_meet_again(spark, ship):
    """No block's last cluster is removed before it has met those of the other blocks."""
    p = PrivacyParams(5, 0.35, W.OMEGA_2)
    some = anonymize(ship, methods.SPEC3, p, strategy="blocked", block=20, most_exact=5).stats().first()
    assert some.n_failed == 0 and some.unit_gap == 0 and some.n_removed < 60


def test_daily_releases_survive_a_batch_that_runs_again(spark, data, tmp_path):
    from seqshield.streaming import streams

    e = spark.read.parquet(f"{data}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    days = e.groupBy(F.col("user_id").alias("sid"), F.datediff("ts", F.lit("1970-01-01").cast("date")).cast("long").alias("day")).agg(*[F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", c))), _field(c)).alias(c) for c in ("value", "props", "event_type")], F.sort_array(F.collect_list("ts")).alias("ts"), F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id"))), lambda x: x["event_id"]).alias("event_id"))
    days = stage(days.select("sid", "day", "ts", "event_id", "value", "props", "event_type"), "days")
    low, high = days.agg(F.min("day"), F.max("day")).first()
    cut = [low, low + (high - low) // 3, low + 2 * (high - low) // 3, high + 1]
    parts = [days.where(F.col("day").between(a, b - 1)) for a, b in zip(cut, cut[1:])]

    def shown(releases):
        return sorted(map(tuple, releases.read("published", releases.PUBLISHED).collect())), sorted((r.sid, r.day, r.batch) for r in releases.read("carried", releases.CARRIED).collect())

    once, again = (streams.DailyReleases(spark, f"{tmp_path}/{n}", 3) for n in ("once", "again"))
    for number, part in enumerate(parts):
        once(part, number)
    for number in (0, 1, 1):
        again(parts[number], number)
    fresh = streams.DailyReleases(spark, f"{tmp_path}/again", 3)
    for number in (1, 2, 2):
        fresh(parts[number], number)
    assert shown(once) == shown(fresh) and shown(once)[0]
    sids = [s for s, *_ in shown(once)[0]]
    assert len(sids) == len(set(sids))


def test_sinks(spark, ship, tmp_path):
    write_partitioned(ship, f"{tmp_path}/p", "year")
    assert spark.read.parquet(f"{tmp_path}/p").where("year = 1").count() == ship.where("year = 1").count()
    spark.sql("DROP TABLE IF EXISTS bucketed_events")
    write_bucketed(ship, "bucketed_events", 4, "sid", "pos")
    assert spark.table("bucketed_events").count() == ship.count()
    spark.sql("DROP TABLE bucketed_events")


def test_published_labels(spark, ship):
    p = anonymize(ship, methods.SPEC3, PrivacyParams(5, 0.7, W.OMEGA_1)).published
    assert p.columns == ["gid", "pos", "gap", "qty", "geo", "sens"] and p.where("geo IS NULL").count() == 0


def test_several_sensitive_columns(spark, ship):
    from seqshield.model import SequenceSpec

    df = ship.withColumn("flag", F.split("sens", "/")[1]).withColumn("kind", F.split("sens", "/")[0])
    spec = SequenceSpec("sid", ("pos",), methods.SPEC3.qis, ("kind", "flag"))
    params = PrivacyParams(5, 0.9, frozenset({"kind=PROMO", "flag=A"}))
    r = anonymize(df, spec, params)
    assert r.stats().first().n_failed == 0
    for omega in ({"kind=PROMO"}, {"flag=A"}):
        each = PrivacyParams(5, 0.9, frozenset(omega))
        assert privacy.verdict(privacy.audit(r.flat, ["gap_node", "qty_node", "geo_node"], each)).first().n_failed == 0


def test_closed_days_are_built_without_python_and_strictly_after_the_hour(spark, tmp_path):
    """A day whose end the watermark only reaches stays open; one millisecond later it is closed."""
    from seqshield.streaming import streams

    def closed(last):
        rows = [(1, 7, "2024-01-01 23:00:00", "b"), (0, 7, "2024-01-01 10:00:00", "a"), (2, 8, last, "c")]
        e = spark.createDataFrame(rows, "event_id long, user_id long, ts string, event_type string").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("value", F.lit(1.0)).withColumn("props", F.lit("{}"))
        path = f"{tmp_path}/{last.replace(':', '').replace(' ', '')}"
        e.write.parquet(path)
        s = streams.closed_days(spark.readStream.schema(e.schema).parquet(path))
        assert "Pandas" not in s._jdf.queryExecution().logical().toString()
        return [(r.sid, r.day, r.event_id, r.event_type) for r in streams.drained(s)[0].collect()]

    assert closed("2024-01-02 01:00:00") == []
    assert closed("2024-01-02 01:00:00.001") == [(7, 19723, [0, 1], ["a", "b"])]


def test_a_batch_runs_the_stream_once(spark, data):
    """What a micro-batch is given is what was written, not the stream's plan again."""
    from seqshield.streaming import streams

    seen = []
    streams.drained(streams.closed_days(streams.source(spark, data)), "append", lambda df, number: seen.append((number, df.inputFiles(), df.count())))
    assert sum(n for *_, n in seen) > 0 and all(files for _, files, n in seen if n)


@pytest.mark.parametrize("name", ["claims_generated", "example_audit", "example_attack_identity", "example_attack_attribute", "lca_pairs", "loss_value"])
def test_query_reads_a_given_table(name, spark, data):
    assert QUERIES[name](spark, data).inputFiles()


def test_the_worked_example(spark):
    """Ten patients, raw and as published with k = 2 and c = 0.5: audits and what two attackers learn."""
    from seqshield.operators import adversary
    from seqshield.plans import example

    holds, told = [], []
    for rows in (example.raw(spark), example.published(spark)):
        holds += [privacy.verdict(privacy.audit(example.flat(rows), example.QIS, PrivacyParams(k, c, example.OMEGA))).first().n_failed == 0 for k, c in ((2, 0.5), (3, 0.5), (2, 0.49))]
        told += [tuple(adversary.infer(example.sequences(rows), steps, example.PARAMS).first()) for steps in (example.IDENTITY, example.ATTRIBUTE)]
    assert holds == [False, False, False, True, False, False]
    assert told == [(1, 1, 1.0), (2, 2, 1.0), (2, 1, 0.5), (4, 2, 0.5)]
