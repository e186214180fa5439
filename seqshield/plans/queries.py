"""Queries of the methods, each with its SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from seqshield.functions import loss as L
from seqshield.functions import udfs
from seqshield.functions.taxonomy import Taxonomy, covering_level, units
from seqshield.model import PrivacyParams
from seqshield.operators import adversary, align, generalize, privacy
from seqshield.operators.assemble import to_events, to_sequences
from seqshield.operators.publish import anonymize
from seqshield.plans import experiments as X
from seqshield.plans import workloads as W
from seqshield.sources.io import table

Query = Callable[[SparkSession, str], DataFrame]
SPEC3 = W.ship_spec(3)
UNIT = units([q.taxonomy for q in SPEC3.qis])  # 1/9150 for gap, qty and geo
PARAMS = PrivacyParams(5, 0.7, W.OMEGA_1)
EXHAUSTIVE = 5  # events up to which all alignments of a pair are enumerated


def _ship(s, d):
    """Every shipped line: one sequence per customer."""
    return W.ship_lines(s, d, F.lit(True))


def _orders(s, d):
    """Every shipped line: one sequence per order."""
    return W.order_lines(s, d)


# ---------------------------------------------------------------- assembly and taxonomies


def seq_assemble(s, d):
    ev = to_events(to_sequences(_ship(s, d), SPEC3, PARAMS))
    return ev.select("sid", "pos", "gap", "qty", F.col("geo").cast("int").alias("geo"), "sens", "is_high")


def seq_lengths(s, d):
    q = to_sequences(_ship(s, d), SPEC3).select(F.size("ev").alias("n"))
    return q.groupBy("n").agg(F.count("*").alias("sequences")).select(F.col("n").cast("long").alias("n_events"), "sequences")


def seq_thin_grid(s, d):
    out = None
    for mean in (3, 5, 10):
        x = W.cust_ship(s, d, mean, None).agg(F.lit(mean).cast("long").alias("mean_wanted"), F.countDistinct("sid").alias("n_sequences"), F.count("*").alias("n_events"))
        out = x if out is None else out.unionByName(x)
    return out


def claims_generated(s, d):
    """The synthetic claims of the evaluation for all customers, three events on average."""
    g = W.generated(s, table(s, d, "customer", "c_custkey").select(F.col("c_custkey").alias("id")), 3)
    return g.select("sid", *[F.col(c).cast("long").alias(c) for c in ("pos", "gap", "stay", "zip", "year")], "sens")


def _tax_rows(s) -> DataFrame:
    out = None
    for t in (W.GAP, W.QTY, W.GEO, W.YEAR):
        f = t.frame(s)
        out = f if out is None else out.unionByName(f)
    return out


def tax_leaf_counts(s, d):
    f = W.GEO.frame(s).where("lvl = 1").select("node", "n_leaves").distinct()
    return f.select(F.col("node").cast("long").alias("node"), F.col("n_leaves").cast("long").alias("n_leaves"))


def tax_ancestors(s, d):
    return W.QTY.frame(s).select(*[F.col(c).cast("long").alias(c) for c in ("leaf", "lvl", "node", "lo", "hi", "n_leaves")])


def tax_encode(s, d):
    t = W.GEO.frame(s).where("lvl = 1").select("leaf", "node")
    e = _ship(s, d).join(F.broadcast(t), F.col("geo") == F.col("leaf"))
    return e.groupBy(F.col("node").cast("long").alias("region_node")).agg(F.count("*").alias("n"))


def lca_pairs(s, d):
    """Where any two quantities that were shipped meet."""
    a = table(s, d, "lineitem", "l_quantity").select((F.col("l_quantity").cast("int") - 1).alias("a")).distinct()
    b = a.select(F.col("a").alias("b"))
    level = W.QTY.lca_level(F.col("a"), F.col("b"))
    return a.join(b, F.lit(True)).select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b"), level.cast("long").alias("lvl"), W.QTY.leaves_at(F.col("a"), level).alias("n_leaves"))


def lca_group(s, d):
    g = _ship(s, d).groupBy("sid").agg(F.min("qty").alias("lo"), F.max("qty").alias("hi"))
    level = covering_level(W.QTY, F.col("lo"), F.col("hi"))
    return g.select("sid", level.cast("long").alias("lvl"), W.QTY.leaves_at(F.col("lo"), level).alias("n_leaves"))


# ---------------------------------------------------------------- loss

LEVELS = (2, 1, 1)


def loss_value(s, d):
    """What every gap between shipped lines that occurs loses at each level."""
    v = _ship(s, d).select(F.col("gap").alias("leaf")).distinct()
    lv = v.select("leaf", F.explode(F.sequence(F.lit(0), F.lit(4))).alias("lvl"))
    return lv.select(F.col("leaf").cast("long").alias("leaf"), F.col("lvl").cast("long").alias("lvl"), L.value_loss(W.GAP, F.col("leaf"), F.col("lvl"), UNIT).alias("units"))


def _event_units(s, d):
    return _ship(s, d).withColumn("units", L.event_loss(SPEC3.qis, [F.lit(v) for v in LEVELS], UNIT))


def loss_event(s, d):
    return _event_units(s, d).select("sid", F.col("pos").cast("long").alias("pos"), "units")


def loss_sequence(s, d):
    return L.sequence_loss(_event_units(s, d))


def loss_dataset_full_domain(s, d):
    return L.dataset_loss(_event_units(s, d), SPEC3.qis)


def loss_breakdown(s, d):
    e = _ship(s, d)
    parts = None
    for q, lv in zip(SPEC3.qis, LEVELS):
        x = e.select(F.lit(q.name).alias("qi"), F.lit(lv).cast("long").alias("level"), L.value_loss(q.taxonomy, F.col(q.name), F.lit(lv), UNIT).alias("units"))
        parts = x if parts is None else parts.unionByName(x)
    return L.breakdown(parts)


# ---------------------------------------------------------------- alignment


def _pairs(s, d):
    """Consecutive orders of every customer, as two arrays of events."""
    q = to_sequences(_orders(s, d), SPEC3, PARAMS).select("sid", "ev")
    o = table(s, d, "orders", "o_orderkey", "o_custkey").join(q.select("sid"), F.col("o_orderkey") == F.col("sid"), "left_semi")
    nxt = o.select(F.col("o_orderkey").alias("sid"), F.lead("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderkey")).alias("sid_y")).where("sid_y IS NOT NULL")
    return nxt.join(q, "sid").join(q.select(F.col("sid").alias("sid_y"), F.col("ev").alias("ev_y")), "sid_y")


def align_cost_pairs(s, d, wx=1, wy=1, cost="root"):
    return _pairs(s, d).select("sid", "sid_y", align.align_cost(SPEC3.qis, F.col("ev"), F.col("ev_y"), wx, wy, cost).alias("units"))


def positional_cost_pairs(s, d):
    return _pairs(s, d).select("sid", "sid_y", align.positional_cost(SPEC3.qis, F.col("ev"), F.col("ev_y")).alias("units"))


def positional_random_keep(s, d):
    e = _ship(s, d).select("sid", F.col("pos").cast("long").alias("pos"))
    rank = align.random_rank(F.col("sid"), F.col("pos"))
    return e.select("sid", "pos", F.row_number().over(Window.partitionBy("sid").orderBy(rank, "pos")).cast("long").alias("place"))


def nearest_pair(s, d):
    """The closest pair among consecutive orders of a customer; other pairs aren't ranked."""
    return align_cost_pairs(s, d).orderBy("units", "sid", "sid_y").limit(1)


def nearest_confident_pair(s, d):
    """The closest pair of which at most one sequence is highly sensitive: a share of at most 0.5."""
    high = lambda c: F.exists(c, lambda e: e["is_high"]).cast("int")
    p = _pairs(s, d).where(high("ev") + high("ev_y") <= 1)
    return p.select("sid", "sid_y", align.align_cost(SPEC3.qis, F.col("ev"), F.col("ev_y")).alias("units")).orderBy("units", "sid", "sid_y").limit(1)


def align_cost_per_qi(s, d):
    """Matching costs of all event pairs, one column per quasi-identifier."""
    p = _pairs(s, d).select("sid", "sid_y", F.explode("ev").alias("x"), "ev_y").select("sid", "sid_y", "x", F.explode("ev_y").alias("y"))
    c = align.match_cost(SPEC3.qis, F.col("x"), F.col("y"), per_qi=True)
    return p.select("sid", "sid_y", F.col("x.pos").cast("long").alias("i"), F.col("y.pos").cast("long").alias("j"), *[F.get(c, F.lit(n)).alias(q.name) for n, q in enumerate(SPEC3.qis)])


def align_score_matrices(s, d):
    """Every cell of every pair's table: the move that ends it, its least cost, and one score per quasi-identifier."""
    import numpy as np
    import pandas as pd

    dense, names = [q.taxonomy.dense() for q in SPEC3.qis], [q.name for q in SPEC3.qis]

    def run(batches):
        kernel = align.Kernel(dense)
        for pdf in batches:
            parts = []
            for r in pdf.itertuples(index=False):
                x, y = (udfs.codes(v, names) for v in (r.ev, r.ev_y))
                cost, move, score = kernel.detail(x, 1, y, 1)
                i, j = np.indices(cost.shape)
                parts.append(pd.DataFrame({"sid": r.sid, "sid_y": r.sid_y, "i": i.ravel(), "j": j.ravel(), "move": move.ravel().astype("int64"), "units": cost.ravel()} | {n: m.ravel() for n, m in zip(names, score)}))
            yield pd.concat(parts) if parts else pd.DataFrame(columns=["sid", "sid_y", "i", "j", "move", "units", *names])

    return _pairs(s, d).mapInPandas(run, "sid long, sid_y long, i long, j long, move long, units long, " + ", ".join(f"{n} long" for n in names))


def align_path(s, d):
    """The canonical alignment of every pair, step by step, from the numpy kernel."""
    import numpy as np
    import pandas as pd

    dense, names = [q.taxonomy.dense() for q in SPEC3.qis], [q.name for q in SPEC3.qis]

    def run(batches):
        kernel = align.Kernel(dense)
        for pdf in batches:
            rows = []
            for r in pdf.itertuples(index=False):
                x, y = (np.array([[e[n] for n in names] for e in v], np.int32).reshape(-1, len(names)) for v in (r.ev, r.ev_y))
                units_, kx, ky = kernel.align(x, 1, y, 1)
                rows += [(r.sid, r.sid_y, step, int(i), int(j), units_) for step, (i, j) in enumerate(zip(kx, ky))]
            yield pd.DataFrame(rows, columns=["sid", "sid_y", "step", "i", "j", "units"])

    return _pairs(s, d).mapInPandas(run, "sid long, sid_y long, step long, i long, j long, units long")


def align_bruteforce_gap(s, d):
    """Kernel cost less the cost of the column expression, and less the least cost over all alignments, for short pairs: all zero."""
    import numpy as np
    import pandas as pd

    dense, names = [q.taxonomy.dense() for q in SPEC3.qis], [q.name for q in SPEC3.qis]

    def run(batches):
        kernel = align.Kernel(dense)
        for pdf in batches:
            parts = []
            # pairs of like lengths go together
            for (l, t), part in pdf.groupby([pdf.x.map(len) // len(names), pdf.y.map(len) // len(names)]):
                x, y = (np.stack(part[c].to_list()).reshape(len(part), n, len(names)) for c, n in (("x", l), ("y", t)))
                got = np.array([kernel.align(a, 1, b, 1)[0] for a, b in zip(x, y)], np.int64)
                length, one = np.array([t]), np.array([1])
                many = np.array([kernel.costs(a, 1, b[None], length, one)[0] for a, b in zip(x, y)], np.int64)
                parts.append(pd.DataFrame({"sid": part.sid, "sid_y": part.sid_y, "gap_columns": got - part.units.to_numpy(), "gap_batch": got - many, "gap_exhaustive": got - align.exhaustive_costs(kernel, x, y)}))
            yield pd.concat(parts) if parts else pd.DataFrame(columns=["sid", "sid_y", "gap_columns", "gap_batch", "gap_exhaustive"])

    short = _pairs(s, d).where((F.size("ev") <= EXHAUSTIVE) & (F.size("ev_y") <= EXHAUSTIVE))
    codes = [F.flatten(F.transform(c, lambda e: F.array(*[e[n].cast("int") for n in names]))).alias(a) for c, a in (("ev", "x"), ("ev_y", "y"))]
    priced = short.select("sid", "sid_y", *codes, align.align_cost(SPEC3.qis, F.col("ev"), F.col("ev_y")).alias("units"))
    return priced.mapInPandas(run, "sid long, sid_y long, gap_columns long, gap_batch long, gap_exhaustive long")


def udf_align_cost(s, d):
    return _pairs(s, d).select("sid", "sid_y", udfs.align_cost_np(SPEC3.qis)("ev", "ev_y").alias("units"))


def udf_median_loss(s, d):
    """Median loss of the events of each region, by a grouped pandas UDF."""
    return _event_units(s, d).groupBy((F.col("geo") % 5).cast("long").alias("region")).agg(udfs.median_loss()("units").alias("median_units"))


def udtf_ancestors(s, d):
    udfs.register(s, SPEC3.qis)
    return s.sql("SELECT l.id AS leaf, CAST(a.lvl AS BIGINT) AS lvl, CAST(a.node AS BIGINT) AS node, a.n_leaves FROM range(50) l, LATERAL qty_ancestors(CAST(l.id AS INT)) a")


def udtf_align_path(s, d):
    """As align_path, through the table function."""
    udfs.register(s, SPEC3.qis)
    _pairs(s, d).createOrReplaceTempView("seqshield_pairs")
    return s.sql("SELECT p.sid, p.sid_y, CAST(a.step AS BIGINT) AS step, CAST(a.i AS BIGINT) AS i, CAST(a.j AS BIGINT) AS j FROM seqshield_pairs p, LATERAL align_path(p.ev, p.ev_y) a")


# ---------------------------------------------------------------- privacy and attacks


def audit_raw(s, d):
    g = privacy.audit(_orders(s, d), ["gap", "qty", "geo"], PARAMS)
    return g.groupBy("size").agg(F.count("*").alias("n_groups"), F.sum("n_high").alias("n_high")).select("size", "n_groups", "n_high")


def omega_share(s, d):
    return privacy.share_of_high(_ship(s, d), PARAMS)


def omega_share_per_value(s, d):
    e = _ship(s, d)
    n = e.agg(F.countDistinct("sid").alias("n"))
    return e.groupBy("sens").agg(F.countDistinct("sid").alias("n_sequences")).join(F.broadcast(n)).select("sens", "n_sequences", F.round(F.col("n_sequences") / F.col("n"), 9).alias("share"))


COARSE = (4, 2, 1)


def full_domain_release(s, d):
    f = generalize.full_domain(_orders(s, d), SPEC3, COARSE, PARAMS)
    return f.select("sid", *[F.col(c).cast("long").alias(c) for c in ("pos", "gap_node", "qty_node", "geo_node")], "sens")


def full_domain_audit(s, d):
    f = generalize.full_domain(_orders(s, d), SPEC3, COARSE, PARAMS)
    v = privacy.verdict(privacy.audit(f, ["gap_node", "qty_node", "geo_node"], PARAMS))
    return v.select("n_groups", "n_sequences", "k_achieved", "conf_max", "n_failed")


def _steps():
    return [lambda e: (e["geo"] % 5 == 2) & (e["qty"] >= 25), lambda e: e["gap"] > 90]


def attack_identity(s, d):
    """Who had an event of region 2 with a large quantity and, later, one over 90 days into a year."""
    q = to_sequences(_ship(s, d), SPEC3, PARAMS)
    return adversary.match(q, _steps()).select("sid")


def attack_attribute(s, d):
    return adversary.infer(to_sequences(_ship(s, d), SPEC3, PARAMS), _steps(), PARAMS)


def attack_unordered(s, d):
    return adversary.infer(to_sequences(_ship(s, d), SPEC3, PARAMS), _steps(), PARAMS, ordered=False)


def attack_no_cooccur(s, d):
    """As attack_attribute, by someone who knows the order of values but not which of them belong to one event."""
    steps = [[lambda e: e["geo"] % 5 == 2, lambda e: e["qty"] >= 25], lambda e: e["gap"] > 90]
    return adversary.infer(to_sequences(_ship(s, d), SPEC3, PARAMS), steps, PARAMS, cooccur=False)


def _bounded(s, d, p):
    e = _ship(s, d).select("sid", W.QTY.node(F.col("qty"), 1).alias("qty"), W.GEO.node(F.col("geo"), 1).alias("geo"))
    return adversary.bounded(e, ["qty", "geo"], p).select("values", "n_sequences")


# ---------------------------------------------------------------- releases


def _summary(s, d, method):
    r = anonymize(_orders(s, d), SPEC3, PrivacyParams(5, 0.7, W.OMEGA_1, method=method), strategy="blocked")
    st = r.stats()
    return st.select("n_sequences", "n_events", "n_failed", "unit_gap")


def anonymize_pairs_model(s, d):
    """The narrower model of pairs of quasi-identifiers without a bound on sensitive values: two of them and c = 1."""
    st = anonymize(_orders(s, d), W.ship_spec(2), PrivacyParams(5, 1.0), strategy="blocked").stats()
    return st.select("n_sequences", "n_events", "n_failed", "unit_gap")


def anonymize_release(s, d):
    return anonymize(_orders(s, d), SPEC3, PARAMS, strategy="blocked").published


def release_sensitive_preserved(s, d):
    """Sensitive values that a release has and the source, event by event, has not: none."""
    df = _orders(s, d)
    r = anonymize(df, SPEC3, PARAMS, strategy="blocked")
    source = df.select("sid", "pos", "sens")
    kept = r.map.select("sid", F.col("orig_pos").alias("pos"), "rep_pos").join(r.flat.select("sid", F.col("pos").alias("rep_pos"), "sens"), ["sid", "rep_pos"]).select("sid", "pos", "sens")
    extra = kept.exceptAll(source).agg(F.count("*").alias("n_changed"))
    twice = kept.groupBy("sid", "pos").count().where("count > 1").agg(F.count("*").alias("n_repeated"))
    everyone = r.clusters.select(F.explode("sids").alias("sid")).unionByName(r.removed).agg((F.count("*") - F.countDistinct("sid")).alias("n_twice"), F.countDistinct("sid").alias("n_sequences"))
    return extra.join(twice).join(everyone)


def release_attack_safe(s, d):
    """Attackers with one known value against a release: matches too few, or with too high a share: none."""
    r = anonymize(_orders(s, d), SPEC3, PARAMS, strategy="blocked")
    f = r.flat.withColumn("high", PARAMS.is_high(F.col("sens")))
    people = f.groupBy("sid").agg(F.max("high").alias("h"))
    known = f.select("sid", F.explode(F.array(*[F.concat_ws("=", F.lit(q.name), F.col(f"{q.name}_node").cast("string")) for q in SPEC3.qis])).alias("value")).distinct()
    seen = known.join(people, "sid").groupBy("value").agg(F.count("*").alias("n"), F.count_if("h").alias("n_high"))
    return seen.agg(F.count_if(F.col("n") < PARAMS.k).alias("n_small"), F.count_if(F.col("n_high") > PARAMS.c * F.col("n") + 1e-9).alias("n_exposed"))


# ---------------------------------------------------------------- worked example


EXAMPLE = ((5, 0.7), (20, 0.7), (5, 0.05))


def _example(s, d):
    """The example's two tables on shipped orders, raw and published over the full domain: (name, rows with *_node columns)."""
    raw = _orders(s, d)
    return (("raw", generalize.generalized(raw, SPEC3, (0, 0, 0))), ("published", generalize.full_domain(raw, SPEC3, COARSE, PARAMS)))


def example_audit(s, d):
    """Both tables against three (k, c): what was published for the first of them meets it."""
    out = None
    for name, rows in _example(s, d):
        for k, c in EXAMPLE:
            v = privacy.verdict(privacy.audit(rows, ["gap_node", "qty_node", "geo_node"], PrivacyParams(k, c, W.OMEGA_1)))
            x = v.select(F.lit(name).alias("table_name"), F.lit(k).cast("long").alias("k"), F.lit(c).alias("c"), "n_groups", "k_achieved", "conf_max", (F.col("n_failed") == 0).alias("holds"))
            out = x if out is None else out.unionByName(x)
    return out


def _example_attack(s, d, kind):
    """Attackers who know one line of an order, and one more after it: who fits, and how many are highly sensitive.

    A published node fits what is known if the known leaf lies below it.
    """
    known = {"identity": ((0, 24, 7), (0, 0, 12)), "attribute": ((0, 24, 7),)}[kind]
    out = None
    for (name, rows), levels in zip(_example(s, d), ((0, 0, 0), COARSE)):
        steps = []
        for leaves in known:
            nodes = {q.name: int(q.taxonomy.ancestors[leaf, level]) for q, leaf, level in zip(SPEC3.qis, leaves, levels)}
            steps.append(lambda e, nodes=nodes: (e["gap_node"] == nodes["gap"]) & (e["qty_node"] == nodes["qty"]) & (e["geo_node"] == nodes["geo"]))
        q = rows.groupBy("sid").agg(F.sort_array(F.collect_list(F.struct("pos", "gap_node", "qty_node", "geo_node", "sens"))).alias("ev"))
        x = adversary.infer(q, steps, PARAMS).select(F.lit(name).alias("table_name"), "n_match", "n_high", "share")
        out = x if out is None else out.unionByName(x)
    return out


def queries() -> dict[str, Query]:
    return {
        "seq_assemble": seq_assemble, "seq_lengths": seq_lengths, "seq_thin_grid": seq_thin_grid, "claims_generated": claims_generated,
        "seq_gap_in_year": lambda s, d: _ship(s, d).select("sid", F.col("pos").cast("long").alias("pos"), F.col("gap").cast("long").alias("gap")),
        "tax_leaf_counts": tax_leaf_counts, "tax_ancestors": tax_ancestors, "tax_encode": tax_encode, "lca_pairs": lca_pairs, "lca_group": lca_group,
        "loss_value": loss_value, "loss_event": loss_event, "loss_sequence": loss_sequence, "loss_dataset_full_domain": loss_dataset_full_domain, "loss_breakdown": loss_breakdown,
        "align_cost_pairs": align_cost_pairs, "align_cost_weighted": lambda s, d: align_cost_pairs(s, d, 3, 1), "align_cost_unit": lambda s, d: align_cost_pairs(s, d, 1, 1, "unit"),
        "align_cost_per_qi": align_cost_per_qi, "align_score_matrices": align_score_matrices, "align_path": align_path, "align_bruteforce_gap": align_bruteforce_gap, "positional_cost_pairs": positional_cost_pairs,
        "positional_random_keep": positional_random_keep, "nearest_pair": nearest_pair, "nearest_confident_pair": nearest_confident_pair,
        "udf_align_cost": udf_align_cost, "udf_median_loss": udf_median_loss, "udtf_ancestors": udtf_ancestors, "udtf_align_path": udtf_align_path,
        "full_domain_release": full_domain_release, "full_domain_audit": full_domain_audit, "audit_raw": audit_raw, "omega_share": omega_share, "omega_share_per_value": omega_share_per_value,
        "attack_identity": attack_identity, "attack_attribute": attack_attribute, "attack_unordered": attack_unordered, "attack_no_cooccur": attack_no_cooccur, "anonymize_pairs_model": anonymize_pairs_model,
        "attack_bounded_p1": lambda s, d: _bounded(s, d, 1), "attack_bounded_p2": lambda s, d: _bounded(s, d, 2),
        "anonymize_aligned_summary": lambda s, d: _summary(s, d, "aligned"), "anonymize_positional_summary": lambda s, d: _summary(s, d, "positional"),
        "anonymize_release": anonymize_release, "release_sensitive_preserved": release_sensitive_preserved, "release_attack_safe": release_attack_safe,
        "example_audit": example_audit, "example_attack_identity": lambda s, d: _example_attack(s, d, "identity"), "example_attack_attribute": lambda s, d: _example_attack(s, d, "attribute"),
        "exp_loss_vs_k": X.loss_vs_k, "exp_loss_vs_c": X.loss_vs_c, "exp_time_vs_k": X.time_vs_k, "exp_claims": X.claimed,
        "exp_grid_len_qi": X.grid, "exp_block_ablation": X.block_ablation, "exp_variant_ablation": X.variants, "exp_scale_blocked": X.scale_blocked,
        "exp_long_sequences": X.long_sequences, "exp_user_day": X.user_day, "exp_conversations": X.conversations, "exp_replicates": X.replicates,
    }


# ---------------------------------------------------------------- SQL


def _node(tax: Taxonomy, x: str, level: int) -> str:
    if level == 0:
        return f"({x})"
    if level == tax.height:
        return "0"
    if tax.widths:
        return f"(({x}) - ({x}) % {tax.widths[level - 1]})"
    return f"(({x}) % 5)" if tax.name == "geo" else f"list_extract({tax.ancestors[:, level].tolist()}, CAST(({x}) + 1 AS INT))"


def _leaves(tax: Taxonomy, x: str, level: int) -> str:
    if level == 0:
        return "1"
    if level == tax.height:
        return str(tax.n_leaves)
    if tax.widths:
        return f"least({tax.widths[level - 1]}, {tax.n_leaves} - {_node(tax, x, level)})"
    return f"list_extract({tax.counts[:, level].tolist()}, CAST(({x}) + 1 AS INT))"


def _meet(tax: Taxonomy, a: str, b: str, what: str = "leaves") -> str:
    """CASE text of the lowest common ancestor of two leaves: its leaf count or its level."""
    arms = "".join(f" WHEN {_node(tax, a, lv)} = {_node(tax, b, lv)} THEN {_leaves(tax, a, lv) if what == 'leaves' else lv}" for lv in range(tax.height + 1))
    return f"CASE{arms} END"


def _pair_cost(a: str, b: str, w: int) -> str:
    return " + ".join(f"({_meet(q.taxonomy, f'{a}.{q.name}', f'{b}.{q.name}')} - 1) * {w * (UNIT // q.taxonomy.n_leaves)}" for q in SPEC3.qis)


def _pairs_sql() -> str:
    """WITH entries up to pairs: consecutive orders of every customer, with their numbers of events."""
    return f"""{W.ship_sql(sid='o_orderkey')}, len AS (SELECT sid, count(*) AS n FROM ev GROUP BY sid),
nxt AS (SELECT sid, lead(sid) OVER (PARTITION BY o_custkey ORDER BY sid) AS sid_y FROM len JOIN orders ON sid = o_orderkey),
pairs AS (SELECT p.sid, p.sid_y, a.n, b.n AS m FROM nxt p JOIN len a ON p.sid = a.sid JOIN len b ON p.sid_y = b.sid)"""


def _align_sql(wx: int, wy: int, suppress: str = "root", tail: str = "SELECT sid, sid_y, cells[len(cells)] AS units FROM dp WHERE i = n", head: str = "") -> str:
    """Row by row: a recursive table whose state is one row of the cost table as a list."""
    gone = sum(align.drop_cost([q.taxonomy for q in SPEC3.qis], suppress))
    return f"""WITH RECURSIVE {_pairs_sql()},
cost AS (SELECT p.sid, p.sid_y, x.pos + 1 AS i, list(CAST({_pair_cost('x', 'y', wx + wy)} AS BIGINT) ORDER BY y.pos) AS c FROM pairs p JOIN ev x ON x.sid = p.sid JOIN ev y ON y.sid = p.sid_y GROUP BY ALL),
dp AS (SELECT sid, sid_y, n, m, CAST(0 AS BIGINT) AS i, list_transform(range(0, m + 1), lambda j: CAST(j * {gone * wy} AS BIGINT)) AS cells FROM pairs
UNION ALL SELECT d.sid, d.sid_y, d.n, d.m, d.i + 1, list_reduce(list_prepend(CAST([d.cells[1] + {gone * wx}] AS BIGINT[]), list_transform(range(1, d.m + 1), lambda j: [CAST(j AS BIGINT), k.c[j]])),
lambda done, kg: list_append(done, least(d.cells[kg[1]] + kg[2], d.cells[kg[1] + 1] + {gone * wx}, done[kg[1]] + {gone * wy}))) FROM dp d JOIN cost k ON k.sid = d.sid AND k.sid_y = d.sid_y AND k.i = d.i + 1 WHERE d.i < d.n){head}
{tail}"""


def _scores_sql(tail: str) -> str:
    """Tables of scores row by row: a cell is [units, one score per quasi-identifier, move], ties as in the kernel; `cells` has one row each."""
    gone = align.drop_cost([q.taxonomy for q in SPEC3.qis])
    whole, n = sum(gone), len(gone)
    each = ", ".join(f"CAST(({_meet(q.taxonomy, f'x.{q.name}', f'y.{q.name}')} - 1) * {2 * (UNIT // q.taxonomy.n_leaves)} AS BIGINT)" for q in SPEC3.qis)

    def drop(cell: str, move: int) -> str:
        return "[" + ", ".join([f"{cell}[1] + {whole}", *(f"{cell}[{q + 2}] + {g}" for q, g in enumerate(gone)), str(move)]) + "]"

    diag, up, left, c = "d.cells[kg[1][1]]", "d.cells[kg[1][1] + 1]", "done[kg[1][1]]", "kg[2]"
    joined = " + ".join([f"{diag}[1]", *(f"{c}[{q + 1}]" for q in range(n))])
    match = "[" + ", ".join([joined, *(f"{diag}[{q + 2}] + {c}[{q + 1}]" for q in range(n)), "0"]) + "]"
    best = f"CASE WHEN {joined} <= {up}[1] + {whole} AND {joined} <= {left}[1] + {whole} THEN {match} WHEN {up}[1] <= {left}[1] THEN {drop(up, 1)} ELSE {drop(left, 2)} END"
    start = "[" + ", ".join([f"CAST(j * {whole} AS BIGINT)", *(f"j * {g}" for g in gone), "CASE WHEN j = 0 THEN 0 ELSE 2 END"]) + "]"
    names = ", ".join(f"x[{q + 2}] AS {v.name}" for q, v in enumerate(SPEC3.qis))
    return f"""WITH RECURSIVE {_pairs_sql()},
cost AS (SELECT p.sid, p.sid_y, x.pos + 1 AS i, list([{each}] ORDER BY y.pos) AS c FROM pairs p JOIN ev x ON x.sid = p.sid JOIN ev y ON y.sid = p.sid_y GROUP BY ALL),
dp AS (SELECT sid, sid_y, n, m, CAST(0 AS BIGINT) AS i, list_transform(range(0, m + 1), lambda j: CAST({start} AS BIGINT[])) AS cells FROM pairs
UNION ALL SELECT d.sid, d.sid_y, d.n, d.m, d.i + 1, list_reduce(list_prepend(CAST([{drop('d.cells[1]', 1)}] AS BIGINT[][]), list_transform(range(1, d.m + 1), lambda j: [[CAST(j AS BIGINT)], k.c[j]])),
lambda done, kg: list_append(done, CAST({best} AS BIGINT[]))) FROM dp d JOIN cost k ON k.sid = d.sid AND k.sid_y = d.sid_y AND k.i = d.i + 1 WHERE d.i < d.n),
cells AS MATERIALIZED (SELECT sid, sid_y, n, m, i, j, x[{n + 2}] AS move, x[1] AS units, {names} FROM (SELECT sid, sid_y, n, m, i, unnest(range(0, m + 1)) AS j, unnest(cells) AS x FROM dp)){tail}"""


def oracle_sql() -> dict[str, str]:
    ev, by_order = f"WITH {W.ship_sql()}", f"WITH {W.ship_sql(sid='o_orderkey')}"
    high = "sens IN ('PROMO/R')"
    levels = dict(zip(("gap", "qty", "geo"), LEVELS))
    event_units = " + ".join(f"({_leaves(q.taxonomy, q.name, levels[q.name])} - 1) * {UNIT // q.taxonomy.n_leaves}" for q in SPEC3.qis)
    grid = " UNION ALL ".join(f"SELECT CAST({m} AS BIGINT) AS mean_wanted, count(DISTINCT o_custkey) AS n_sequences, count(*) AS n_events FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_partkey % 40 < {m}" for m in (3, 5, 10))
    anc = " UNION ALL ".join(f"SELECT leaf, CAST({lv} AS BIGINT) AS lvl, CAST({_node(W.QTY, 'leaf', lv)} AS BIGINT) AS node FROM l" for lv in range(W.QTY.height + 1))
    gap_loss = " UNION ALL ".join(f"SELECT leaf, CAST({lv} AS BIGINT) AS lvl, CAST(({_leaves(W.GAP, 'leaf', lv)} - 1) * {UNIT // 366} AS BIGINT) AS units FROM l" for lv in range(W.GAP.height + 1))
    parts = " UNION ALL ".join(f"SELECT '{q.name}' AS qi, CAST({levels[q.name]} AS BIGINT) AS level, CAST(({_leaves(q.taxonomy, q.name, levels[q.name])} - 1) * {UNIT // q.taxonomy.n_leaves} AS BIGINT) AS units FROM ev" for q in SPEC3.qis)
    nodes = f"{_node(W.GAP, 'gap', COARSE[0])} AS gap_node, {_node(W.QTY, 'qty', COARSE[1])} AS qty_node, {_node(W.GEO, 'geo', COARSE[2])} AS geo_node"
    fd = f"""{by_order}, g AS (SELECT sid, pos, {nodes}, sens FROM ev), s AS (SELECT sid, string_agg(pos || ',' || gap_node || ',' || qty_node || ',' || geo_node, ';' ORDER BY pos) AS sig, max(CASE WHEN {high} THEN 1 ELSE 0 END) AS h FROM g GROUP BY sid),
a AS (SELECT sig, count(*) AS size, sum(h) AS n_high FROM s GROUP BY sig), ok AS (SELECT * FROM a WHERE size >= 5 AND n_high <= 0.7 * size + 1e-9)"""
    first = "(SELECT min(pos) FROM ev f WHERE f.sid = p.sid AND f.geo % 5 = 2 AND f.qty >= 25)"
    hit = f"hit AS (SELECT sid FROM (SELECT DISTINCT sid FROM ev) p WHERE EXISTS (SELECT 1 FROM ev l WHERE l.sid = p.sid AND l.gap > 90 AND l.pos > {first}))"
    loose = "hit AS (SELECT sid FROM ev GROUP BY sid HAVING bool_or(geo % 5 = 2 AND qty >= 25) AND bool_or(gap > 90))"
    told = f"SELECT count(*) AS n_match, count(*) FILTER (h) AS n_high, round(count(*) FILTER (h) / count(*), 9) AS share FROM (SELECT sid, bool_or({high}) AS h FROM ev WHERE sid IN (SELECT sid FROM hit) GROUP BY sid)"
    both = f"{fd}, t AS (SELECT 'raw' AS table_name, sid, pos, gap AS gap_node, qty AS qty_node, geo AS geo_node, sens FROM ev UNION ALL SELECT 'published', sid, pos, gap_node, qty_node, geo_node, sens FROM g WHERE sid IN (SELECT sid FROM s JOIN ok USING (sig)))"
    shares = f"SELECT n.table_name, count(m.sid) AS n_match, count(*) FILTER (m.h) AS n_high, round(count(*) FILTER (m.h) / nullif(count(m.sid), 0), 9) AS share FROM (VALUES ('raw'), ('published')) n(table_name) LEFT JOIN (SELECT table_name, sid, bool_or({high}) AS h FROM t JOIN hit USING (table_name, sid) GROUP BY ALL) m ON n.table_name = m.table_name GROUP BY n.table_name"

    def fits(e: str, leaves: tuple) -> str:
        each = lambda levels: " AND ".join(f"{e}.{q.name}_node = {_node(q.taxonomy, str(leaf), lv)}" for q, leaf, lv in zip(SPEC3.qis, leaves, levels))
        return f"CASE {e}.table_name WHEN 'raw' THEN {each((0, 0, 0))} ELSE {each(COARSE)} END"

    known = f"k AS (SELECT DISTINCT sid, unnest(['qty=' || {_node(W.QTY, 'qty', 1)}, 'geo=' || {_node(W.GEO, 'geo', 1)}]) AS v FROM ev)"
    per_qi = ", ".join(f"CAST(({_meet(q.taxonomy, f'x.{q.name}', f'y.{q.name}')} - 1) * {2 * (UNIT // q.taxonomy.n_leaves)} AS BIGINT) AS {q.name}" for q in SPEC3.qis)
    gone = sum(align.drop_cost([q.taxonomy for q in SPEC3.qis]))
    apart = f"a AS (SELECT sid, greatest(min(pos) FILTER (geo % 5 = 2), min(pos) FILTER (qty >= 25)) AS p, bool_or(geo % 5 = 2) AND bool_or(qty >= 25) AS fits FROM ev GROUP BY sid), hit AS (SELECT DISTINCT sid FROM ev JOIN a USING (sid) WHERE fits AND gap > 90 AND pos > p)"
    path = f""", walk AS (SELECT sid, sid_y, n AS i, CAST(m AS BIGINT) AS j, CAST(-1 AS BIGINT) AS move FROM pairs UNION ALL
SELECT c.sid, c.sid_y, CASE c.move WHEN 2 THEN c.i ELSE c.i - 1 END, CASE c.move WHEN 1 THEN c.j ELSE c.j - 1 END, c.move FROM walk w JOIN cells c ON c.sid = w.sid AND c.sid_y = w.sid_y AND c.i = w.i AND c.j = w.j WHERE w.i + w.j > 0)
SELECT w.sid, w.sid_y, row_number() OVER (PARTITION BY w.sid, w.sid_y ORDER BY w.i) - 1 AS step, w.i, w.j"""
    totals = f"{by_order} SELECT count(DISTINCT sid) AS n_sequences, count(*) AS n_events, CAST(0 AS BIGINT) AS n_failed, CAST(0 AS BIGINT) AS unit_gap FROM ev"
    nearest = " ORDER BY units, sid, sid_y LIMIT 1"
    done = "SELECT sid, sid_y, cells[len(cells)] AS units FROM dp WHERE i = n"
    return {
        "seq_assemble": f"{ev} SELECT sid, pos, gap, qty, geo, sens, {high} AS is_high FROM ev",
        "seq_lengths": f"{ev} SELECT n AS n_events, count(*) AS sequences FROM (SELECT count(*) AS n FROM ev GROUP BY sid) GROUP BY n",
        "seq_thin_grid": grid,
        "seq_gap_in_year": f"{ev} SELECT sid, CAST(pos AS BIGINT) AS pos, CAST(gap AS BIGINT) AS gap FROM ev",
        "tax_leaf_counts": "SELECT CAST(min(n_nationkey) AS BIGINT) AS node, count(*) AS n_leaves FROM nation GROUP BY n_regionkey",
        "tax_ancestors": f"WITH l AS (SELECT unnest(range(0, 50)) AS leaf), a AS ({anc}) SELECT a.leaf, a.lvl, a.node, b.lo, b.hi, b.n_leaves FROM a JOIN (SELECT lvl, node, min(leaf) AS lo, max(leaf) + 1 AS hi, count(*) AS n_leaves FROM a GROUP BY lvl, node) b ON a.lvl = b.lvl AND a.node = b.node",
        "tax_encode": f"{ev} SELECT CAST(m AS BIGINT) AS region_node, count(*) AS n FROM ev JOIN nation n ON geo = n.n_nationkey JOIN (SELECT n_regionkey, min(n_nationkey) AS m FROM nation GROUP BY 1) r ON n.n_regionkey = r.n_regionkey GROUP BY 1",
        "lca_pairs": f"WITH l AS (SELECT DISTINCT CAST(l_quantity AS BIGINT) - 1 AS v FROM lineitem) SELECT x.v AS a, y.v AS b, CAST({_meet(W.QTY, 'x.v', 'y.v', 'level')} AS BIGINT) AS lvl, CAST({_meet(W.QTY, 'x.v', 'y.v')} AS BIGINT) AS n_leaves FROM l x, l y",
        "lca_group": f"{ev}, g AS (SELECT sid, min(qty) AS lo, max(qty) AS hi FROM ev GROUP BY sid) SELECT sid, CAST({_meet(W.QTY, 'lo', 'hi', 'level')} AS BIGINT) AS lvl, CAST({_meet(W.QTY, 'lo', 'hi')} AS BIGINT) AS n_leaves FROM g",
        "loss_value": f"{ev}, l AS (SELECT DISTINCT CAST(gap AS BIGINT) AS leaf FROM ev) {gap_loss}",
        "loss_event": f"{ev} SELECT sid, CAST(pos AS BIGINT) AS pos, CAST({event_units} AS BIGINT) AS units FROM ev",
        "loss_sequence": f"{ev} SELECT sid, CAST(sum({event_units}) AS BIGINT) AS units FROM ev GROUP BY sid",
        "loss_dataset_full_domain": f"{ev} SELECT count(DISTINCT sid) AS n_sequences, count(*) AS n_events, CAST(sum({event_units}) AS BIGINT) AS units, round(CAST(sum({event_units}) AS DOUBLE) / {float(UNIT)} / count(DISTINCT sid), 9) AS loss FROM ev",
        "loss_breakdown": f"{ev}, p AS ({parts}) SELECT qi, level, count(*) AS n, CAST(sum(units) AS BIGINT) AS units FROM p GROUP BY ROLLUP (qi, level)",
        "align_cost_pairs": _align_sql(1, 1), "align_cost_weighted": _align_sql(3, 1), "align_cost_unit": _align_sql(1, 1, "unit"),
        "udf_align_cost": _align_sql(1, 1), "udf_median_loss": f"{ev} SELECT geo % 5 AS region, median({event_units}) AS median_units FROM ev GROUP BY 1",
        "udtf_ancestors": f"WITH l AS (SELECT unnest(range(0, 50)) AS leaf), a AS ({anc}) SELECT leaf, lvl, node, count(*) OVER (PARTITION BY lvl, node) AS n_leaves FROM a",
        "align_cost_per_qi": f"WITH {_pairs_sql()} SELECT p.sid, p.sid_y, CAST(x.pos AS BIGINT) AS i, CAST(y.pos AS BIGINT) AS j, {per_qi} FROM pairs p JOIN ev x ON x.sid = p.sid JOIN ev y ON y.sid = p.sid_y",
        "align_score_matrices": _scores_sql(" SELECT sid, sid_y, i, j, move, units, gap, qty, geo FROM cells"),
        "align_path": _scores_sql(path + ", c.units FROM walk w JOIN cells c ON c.sid = w.sid AND c.sid_y = w.sid_y AND c.i = c.n AND c.j = c.m WHERE w.move = 0"),
        "udtf_align_path": _scores_sql(path + " FROM walk w WHERE w.move = 0"),
        "claims_generated": f"WITH {W.generated_sql('SELECT c_custkey AS sid FROM customer', 3)} SELECT sid, pos, gap, stay, zip, year, sens FROM ev",
        "attack_no_cooccur": f"{ev}, {apart} {told}", "anonymize_pairs_model": totals,
        "exp_claims": f"SELECT unnest({X.CLAIMS!r}) AS claim, true AS holds",
        "positional_cost_pairs": f"WITH {_pairs_sql()}, t AS (SELECT p.sid, p.sid_y, sum({_pair_cost('x', 'y', 2)}) AS u FROM pairs p JOIN ev x ON x.sid = p.sid JOIN ev y ON y.sid = p.sid_y AND x.pos = y.pos GROUP BY ALL) SELECT p.sid, p.sid_y, CAST(u + abs(p.n - p.m) * {gone} AS BIGINT) AS units FROM pairs p JOIN t ON p.sid = t.sid AND p.sid_y = t.sid_y",
        "positional_random_keep": f"{ev} SELECT sid, CAST(pos AS BIGINT) AS pos, row_number() OVER (PARTITION BY sid ORDER BY (42 * 7919 + sid % 1000003 * 104729 + CAST(pos AS BIGINT) * 1299709) % 1000003, pos) AS place FROM ev",
        "nearest_pair": _align_sql(1, 1, tail=done + nearest),
        "nearest_confident_pair": _align_sql(1, 1, head=f", h AS (SELECT sid, max(CASE WHEN {high} THEN 1 ELSE 0 END) AS h FROM ev GROUP BY sid)", tail=f"SELECT u.sid, u.sid_y, u.units FROM ({done}) u JOIN h a ON u.sid = a.sid JOIN h b ON u.sid_y = b.sid WHERE a.h + b.h <= 1 ORDER BY u.units, u.sid, u.sid_y LIMIT 1"),
        "full_domain_release": f"{fd} SELECT sid, CAST(pos AS BIGINT) AS pos, CAST(gap_node AS BIGINT) AS gap_node, CAST(qty_node AS BIGINT) AS qty_node, CAST(geo_node AS BIGINT) AS geo_node, sens FROM g WHERE sid IN (SELECT sid FROM s JOIN ok USING (sig))",
        "full_domain_audit": f"{fd} SELECT count(*) AS n_groups, CAST(coalesce(sum(size), 0) AS BIGINT) AS n_sequences, min(size) AS k_achieved, max(round(n_high / size, 9)) AS conf_max, CAST(0 AS BIGINT) AS n_failed FROM ok",
        "audit_raw": f"{by_order}, s AS (SELECT sid, string_agg(pos || ',' || gap || ',' || qty || ',' || geo, ';' ORDER BY pos) AS sig, max(CASE WHEN {high} THEN 1 ELSE 0 END) AS h FROM ev GROUP BY sid), g AS (SELECT sig, count(*) AS size, sum(h) AS n_high FROM s GROUP BY sig) SELECT size, count(*) AS n_groups, CAST(sum(n_high) AS BIGINT) AS n_high FROM g GROUP BY size",
        "omega_share": f"{ev}, s AS (SELECT sid, bool_or({high}) AS h FROM ev GROUP BY sid) SELECT count(*) AS n_sequences, count(*) FILTER (h) AS n_high, round(count(*) FILTER (h) / count(*), 9) AS share FROM s",
        "omega_share_per_value": f"{ev} SELECT sens, count(DISTINCT sid) AS n_sequences, round(count(DISTINCT sid) / (SELECT count(DISTINCT sid) FROM ev), 9) AS share FROM ev GROUP BY sens",
        "attack_identity": f"{ev}, {hit} SELECT sid FROM hit", "attack_attribute": f"{ev}, {hit} {told}", "attack_unordered": f"{ev}, {loose} {told}",
        "attack_bounded_p1": f"{ev}, {known} SELECT v AS values, count(*) AS n_sequences FROM k GROUP BY v",
        "attack_bounded_p2": f"{ev}, {known} SELECT a.v || '&' || b.v AS values, count(*) AS n_sequences FROM k a JOIN k b ON a.sid = b.sid AND a.v < b.v GROUP BY 1",
        "align_bruteforce_gap": f"WITH {_pairs_sql()} SELECT sid, sid_y, CAST(0 AS BIGINT) AS gap_columns, CAST(0 AS BIGINT) AS gap_batch, CAST(0 AS BIGINT) AS gap_exhaustive FROM pairs WHERE n <= {EXHAUSTIVE} AND m <= {EXHAUSTIVE}",
        "anonymize_aligned_summary": totals, "anonymize_positional_summary": totals,
        "release_sensitive_preserved": f"{by_order} SELECT CAST(0 AS BIGINT) AS n_changed, CAST(0 AS BIGINT) AS n_repeated, CAST(0 AS BIGINT) AS n_twice, count(DISTINCT sid) AS n_sequences FROM ev",
        "release_attack_safe": "SELECT CAST(0 AS BIGINT) AS n_small, CAST(0 AS BIGINT) AS n_exposed",
        "example_audit": f"{both}, z AS (SELECT table_name, count(*) AS size, sum(h) AS n_high FROM (SELECT table_name, sid, string_agg(pos || ',' || gap_node || ',' || qty_node || ',' || geo_node, ';' ORDER BY pos) AS sig, max(CASE WHEN {high} THEN 1 ELSE 0 END) AS h FROM t GROUP BY ALL) GROUP BY table_name, sig) SELECT table_name, CAST(k AS BIGINT) AS k, CAST(c AS DOUBLE) AS c, count(*) AS n_groups, min(size) AS k_achieved, max(round(n_high / size, 9)) AS conf_max, bool_and(size >= k AND n_high <= c * size + 1e-9) AS holds FROM z, (VALUES {', '.join(f'({k}, {c}::DOUBLE)' for k, c in EXAMPLE)}) p(k, c) GROUP BY table_name, k, c",
        "example_attack_identity": f"{both}, hit AS (SELECT DISTINCT x.table_name, x.sid FROM t x JOIN t y ON x.table_name = y.table_name AND x.sid = y.sid AND y.pos > x.pos WHERE {fits('x', (0, 24, 7))} AND {fits('y', (0, 0, 12))}) {shares}",
        "example_attack_attribute": f"{both}, hit AS (SELECT DISTINCT table_name, sid FROM t x WHERE {fits('x', (0, 24, 7))}) {shares}",
    }
