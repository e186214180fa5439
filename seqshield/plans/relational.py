"""The relational surface around the methods: scans, filters, joins, aggregates, windows, sorts, sets, functions.

Each entry pairs a DataFrame with the SQL that gives the same rows.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from seqshield.sources.io import round_trip, table
from seqshield.streaming import streams

Query = Callable[[SparkSession, str], DataFrame]
_FOUND: dict[str, tuple[Query, str]] = {}


def _query(sql: str):
    def keep(f: Query) -> Query:
        _FOUND[f.__name__] = (f, sql)
        return f

    return keep


def long(c: str, name: str | None = None):
    return F.col(c).cast("long").alias(name or c)


# ---------------------------------------------------------------- sources

NATION = "SELECT n_nationkey, n_name, n_regionkey FROM nation"


@_query("SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity > 45 GROUP BY l_returnflag")
def scan_parquet(s, d):
    return table(s, d, "lineitem", "l_returnflag", "l_quantity").where("l_quantity > 45").groupBy("l_returnflag").agg(F.count("*").alias("n"))


@_query(NATION)
def scan_csv(s, d):
    return round_trip(table(s, d, "nation"), "csv")


@_query(NATION)
def scan_json(s, d):
    return round_trip(table(s, d, "nation"), "json")


@_query(NATION)
def scan_orc(s, d):
    return round_trip(table(s, d, "nation"), "orc")


@_query("SELECT n_name AS value FROM nation")
def scan_text(s, d):
    return round_trip(table(s, d, "nation").select(F.col("n_name").alias("value")), "text")


@_query("SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def scan_view_sql(s, d):
    table(s, d, "events").createOrReplaceTempView("seqshield_events")
    return s.sql("SELECT event_type, count(*) AS n FROM seqshield_events GROUP BY event_type")


# ---------------------------------------------------------------- projections and filters


@_query("SELECT o_orderkey, o_totalprice * 0.9 AS reduced, CASE WHEN o_totalprice > 200000 THEN 'large' ELSE 'small' END AS band FROM orders")
def proj_computed(s, d):
    return table(s, d, "orders").select("o_orderkey", (F.col("o_totalprice") * F.lit(0.9)).alias("reduced"), F.when(F.col("o_totalprice") > 200000, "large").otherwise("small").alias("band"))


@_query("SELECT o_orderkey FROM orders WHERE o_custkey BETWEEN 10 AND 50 AND o_orderpriority IN ('1-URGENT', '2-HIGH')")
def filter_in_between(s, d):
    return table(s, d, "orders").where(F.col("o_custkey").between(10, 50) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")).select("o_orderkey")


@_query("SELECT p_partkey FROM part WHERE p_type LIKE 'PROMO%' AND regexp_matches(p_brand, '#[1-3]')")
def filter_like(s, d):
    return table(s, d, "part").where(F.col("p_type").like("PROMO%") & F.col("p_brand").rlike("#[1-3]")).select("p_partkey")


@_query("SELECT count(*) FILTER (WHERE l.quality IS NULL) AS n_unlabelled, count(*) FILTER (WHERE (l.quality = 1) IS DISTINCT FROM true) AS n_not_good FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def filter_nulls(s, d):
    j = table(s, d, "documents", "doc_id").join(table(s, d, "labels"), "doc_id", "left")
    return j.agg(F.count_if(F.col("quality").isNull()).alias("n_unlabelled"), F.count_if(~(F.col("quality") == 1).eqNullSafe(F.lit(True))).alias("n_not_good"))


@_query("SELECT DISTINCT p_brand, p_type FROM part")
def filter_distinct(s, d):
    return table(s, d, "part").dropDuplicates(["p_brand", "p_type"]).select("p_brand", "p_type")


# ---------------------------------------------------------------- joins

_LINES = "SELECT n_regionkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY n_regionkey"


@_query(_LINES)
def join_broadcast_taxonomy(s, d):
    return table(s, d, "lineitem", "l_suppkey").join(table(s, d, "supplier", "s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey")).join(F.broadcast(table(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_regionkey").agg(F.count("*").alias("n"))


def _ordered(s, d, hint):
    return table(s, d, "lineitem", "l_orderkey", "l_quantity").join(table(s, d, "orders", "o_orderkey", "o_custkey").hint(hint), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_custkey").agg(F.sum("l_quantity").alias("qty"))


_QTY = "SELECT o_custkey, sum(l_quantity) AS qty FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey"


@_query(_QTY)
def join_shuffle_hash(s, d):
    return _ordered(s, d, "shuffle_hash")


@_query(_QTY)
def join_sort_merge(s, d):
    return _ordered(s, d, "merge")


def _outer(how):
    """Customers beside the users of the event stream: whole tables whose keys overlap in part."""
    def run(s, d):
        users = table(s, d, "events", "user_id").groupBy("user_id").agg(F.count("*").alias("events"))
        bought = table(s, d, "orders", "o_custkey").groupBy("o_custkey").agg(F.count("*").alias("orders"))
        j = bought.join(users, F.col("o_custkey") == F.col("user_id"), how)
        return j.agg(F.count("*").alias("n"), F.count("o_custkey").alias("n_left"), F.count("user_id").alias("n_right"), F.sum("orders").alias("orders"), F.sum("events").alias("events"))

    return run


for _how in ("left", "right", "full"):
    _FOUND[f"join_outer_{_how}"] = (_outer(_how), f"SELECT count(*) AS n, count(o_custkey) AS n_left, count(user_id) AS n_right, CAST(sum(orders) AS BIGINT) AS orders, CAST(sum(events) AS BIGINT) AS events FROM (SELECT o_custkey, count(*) AS orders FROM orders GROUP BY 1) {_how} JOIN (SELECT user_id, count(*) AS events FROM events GROUP BY 1) ON o_custkey = user_id")


@_query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def join_semi(s, d):
    return table(s, d, "customer", "c_custkey").join(table(s, d, "orders", "o_custkey", "o_totalprice").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@_query("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_anti(s, d):
    return table(s, d, "orders", "o_orderkey").join(table(s, d, "lineitem", "l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti")


@_query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_pairs(s, d):
    n = table(s, d, "nation", "n_nationkey", "n_regionkey")
    return n.select(F.col("n_nationkey").alias("a"), "n_regionkey").join(n.select(F.col("n_nationkey").alias("b"), "n_regionkey"), "n_regionkey").where("a < b").select("a", "b")


@_query("SELECT CAST(floor((l_quantity - 1) / 25) * 25 AS BIGINT) AS lo, count(*) AS n FROM lineitem GROUP BY 1")
def join_range_taxonomy(s, d):
    """A value in a node's range, as an equality on the leaf's ancestor instead of a comparison of all."""
    from seqshield.plans.workloads import QTY

    nodes = QTY.frame(s).where("lvl = 2").select("lo", "hi").distinct()
    binned = table(s, d, "lineitem", "l_quantity").withColumn("leaf", F.col("l_quantity").cast("int") - 1).withColumn("bin", QTY.node(F.col("leaf"), 2))
    return binned.join(F.broadcast(nodes), F.col("bin") == F.col("lo")).where("leaf >= lo AND leaf < hi").groupBy(long("lo")).agg(F.count("*").alias("n"))


@_query("SELECT sid, l_shipdate, max(od) AS last_order FROM (SELECT DISTINCT o_custkey AS sid, l_shipdate FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_custkey < 50) a LEFT JOIN (SELECT o_custkey, o_orderdate AS od FROM orders) b ON b.o_custkey = a.sid AND b.od <= a.l_shipdate GROUP BY sid, l_shipdate")
def join_asof(s, d):
    """The last order of a customer at each shipping time: one union and one window instead of a range join."""
    o = table(s, d, "orders", "o_orderkey", "o_custkey", "o_orderdate").where("o_custkey < 50")
    ships = table(s, d, "lineitem", "l_orderkey", "l_shipdate").join(o, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("sid"), F.col("l_shipdate").alias("t")).distinct()
    both = ships.select("sid", "t", F.lit(1).alias("kind"), F.lit(None).cast("timestamp").alias("od")).unionByName(o.select(F.col("o_custkey").alias("sid"), F.col("o_orderdate").alias("t"), F.lit(0).alias("kind"), F.col("o_orderdate").alias("od")))
    w = Window.partitionBy("sid").orderBy("t", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last_order", F.last("od", ignorenulls=True).over(w)).where("kind = 1").select("sid", F.col("t").alias("l_shipdate"), "last_order")


@_query("SELECT a.user_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY a.user_id")
def join_interval(s, d):
    """Pairs of one user's events within an hour, found in neighbouring hour bins only."""
    e = table(s, d, "events", "user_id", "ts").withColumn("bin", F.floor(F.unix_timestamp("ts") / 3600))
    later = e.select("user_id", F.col("ts").alias("tb"), F.explode(F.array("bin", F.col("bin") - 1)).alias("bin"))
    return e.join(later, ["user_id", "bin"]).where(F.expr("tb > ts AND tb <= ts + INTERVAL 1 HOUR")).groupBy("user_id").agg(F.count("*").alias("n"))


@_query("WITH p AS (SELECT user_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY ts) AS pos FROM events) SELECT a.event_type AS first_type, b.event_type AS next_type, count(*) AS n FROM p a JOIN p b ON a.user_id = b.user_id AND b.pos = a.pos + 1 GROUP BY 1, 2")
def join_self_next(s, d):
    p = table(s, d, "events", "user_id", "event_type", "ts").withColumn("pos", F.row_number().over(Window.partitionBy("user_id").orderBy("ts")))
    nxt = p.select("user_id", (F.col("pos") - 1).alias("pos"), F.col("event_type").alias("next_type"))
    return p.join(nxt, ["user_id", "pos"]).groupBy(F.col("event_type").alias("first_type"), "next_type").agg(F.count("*").alias("n"))


# ---------------------------------------------------------------- aggregates


@_query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(*) FILTER (WHERE l_quantity > 25) AS large, min(l_quantity) AS lo, max(l_quantity) AS hi FROM lineitem GROUP BY l_returnflag")
def agg_conditional(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.count_if(F.col("l_quantity") > 25).alias("large"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"))


@_query("SELECT user_id, arg_max(event_id, ts) AS last_event, arg_min(event_id, ts) AS first_event FROM events GROUP BY user_id")
def agg_min_max_by(s, d):
    return table(s, d, "events").groupBy("user_id").agg(F.max_by("event_id", "ts").alias("last_event"), F.min_by("event_id", "ts").alias("first_event"))


@_query("SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median FROM events GROUP BY event_type")
def agg_percentile(s, d):
    return table(s, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("median"))


@_query("SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey")
def agg_collect(s, d):
    return table(s, d, "nation").groupBy("n_regionkey").agg(F.concat_ws(",", F.sort_array(F.collect_list("n_name"))).alias("names"))


@_query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(s, d):
    return table(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
def agg_grouping_sets(s, d):
    return table(s, d, "lineitem").groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")]], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_query("SELECT user_id, count(*) FILTER (event_type = 'error') AS error, count(*) FILTER (event_type = 'click') AS click FROM events GROUP BY user_id")
def agg_pivot(s, d):
    return table(s, d, "events").groupBy("user_id").pivot("event_type", ["error", "click"]).agg(F.count(F.lit(1))).select("user_id", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("error", "click")])


@_query("SELECT event_type, round(stddev(value), 6) AS sd, round(corr(value, CAST(user_id AS DOUBLE)), 6) AS r, bool_and(value >= 0) AS fine FROM events GROUP BY event_type")
def agg_statistics(s, d):
    return table(s, d, "events").groupBy("event_type").agg(F.round(F.stddev("value"), 6).alias("sd"), F.round(F.corr("value", "user_id"), 6).alias("r"), F.bool_and(F.col("value") >= 0).alias("fine"))


@_query("SELECT n, count(*) AS customers FROM (SELECT count(*) AS n FROM orders GROUP BY o_custkey) GROUP BY n")
def agg_histogram(s, d):
    return table(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).groupBy("n").agg(F.count("*").alias("customers"))


# ---------------------------------------------------------------- windows

_BY_USER = "PARTITION BY user_id ORDER BY ts"


@_query(f"SELECT event_id, row_number() OVER w AS rn, CAST(rank() OVER w AS BIGINT) AS rk, CAST(dense_rank() OVER w AS BIGINT) AS dr, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 9) AS pr FROM events WINDOW w AS ({_BY_USER})")
def win_ranks(s, d):
    w = Window.partitionBy("user_id").orderBy("ts")
    return table(s, d, "events").select("event_id", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("quarter"), F.round(F.percent_rank().over(w), 9).alias("pr"))


@_query(f"SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after, CAST(date_diff('second', lag(date_trunc('second', ts)) OVER w, date_trunc('second', ts)) AS BIGINT) AS wait FROM events WINDOW w AS ({_BY_USER})")
def win_lag_lead(s, d):
    w = Window.partitionBy("user_id").orderBy("ts")
    return table(s, d, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"), (F.unix_timestamp("ts") - F.unix_timestamp(F.lag("ts").over(w))).alias("wait"))


@_query(f"SELECT event_id, count(*) OVER (w ROWS UNBOUNDED PRECEDING) AS so_far, max(value) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS recent, first_value(event_id) OVER w AS first_id FROM events WINDOW w AS ({_BY_USER})")
def win_frames(s, d):
    w = Window.partitionBy("user_id").orderBy("ts")
    return table(s, d, "events").select("event_id", F.count("*").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"), F.max("value").over(w.rowsBetween(-2, 0)).alias("recent"), F.first("event_id").over(w).alias("first_id"))


@_query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) RANGE BETWEEN 30 PRECEDING AND CURRENT ROW) AS last_month FROM orders")
def win_range(s, d):
    o = table(s, d, "orders").withColumn("day", F.datediff("o_orderdate", F.lit("1970-01-01").cast("date")))
    return o.select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-30, 0)).alias("last_month"))


# ---------------------------------------------------------------- sort, limit, sets


@_query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def topk_global(s, d):
    return table(s, d, "orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@_query("SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 5")
def sort_offset(s, d):
    return table(s, d, "orders", "o_orderkey").orderBy("o_orderkey").offset(5).limit(10)


@_query("SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS n FROM orders) WHERE n <= 3")
def topk_per_key(s, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(s, d, "orders").withColumn("n", F.row_number().over(w)).where("n <= 3").select("o_custkey", "o_orderkey")


def _keys(s, d):
    return table(s, d, "lineitem").select(F.col("l_suppkey").alias("k")), table(s, d, "supplier").select(F.col("s_suppkey").alias("k"))


_L, _S = "SELECT l_suppkey AS k FROM lineitem", "SELECT s_suppkey AS k FROM supplier"


@_query(f"{_L} UNION {_S}")
def set_union(s, d):
    a, b = _keys(s, d)
    return a.union(b).distinct()


@_query(f"{_L} INTERSECT {_S}")
def set_intersect(s, d):
    a, b = _keys(s, d)
    return a.intersect(b)


@_query(f"{_L} EXCEPT ALL {_S}")
def set_except_all(s, d):
    a, b = _keys(s, d)
    return a.exceptAll(b)


# ---------------------------------------------------------------- functions


@_query("SELECT n_nationkey, upper(n_name) AS up, substr(n_name, 1, 2) || '***' AS masked, CAST(length(n_name) AS BIGINT) AS n, regexp_extract(n_name, '[0-9]+') AS digits FROM nation")
def fn_string(s, d):
    return table(s, d, "nation").select("n_nationkey", F.upper("n_name").alias("up"), F.concat(F.substring("n_name", 1, 2), F.lit("***")).alias("masked"), F.length("n_name").cast("long").alias("n"), F.regexp_extract("n_name", "[0-9]+", 0).alias("digits"))


@_query("SELECT o_orderkey, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(week(o_orderdate) AS BIGINT) AS w, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS m, o_orderdate + INTERVAL 7 DAY AS later FROM orders")
def fn_date(s, d):
    return table(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.weekofyear("o_orderdate").cast("long").alias("w"), F.date_trunc("month", "o_orderdate").alias("m"), F.expr("o_orderdate + INTERVAL 7 DAYS").alias("later"))


@_query("SELECT l_orderkey, l_linenumber, l_partkey, CAST(floor(l_quantity / 5) AS BIGINT) AS band, l_partkey % 7 AS rest, greatest(l_partkey, l_suppkey) AS hi, abs(l_partkey - l_suppkey) AS apart FROM lineitem")
def fn_math(s, d):
    return table(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.floor(F.col("l_quantity") / 5).alias("band"), F.pmod("l_partkey", F.lit(7)).alias("rest"), F.greatest("l_partkey", "l_suppkey").alias("hi"), F.abs(F.col("l_partkey") - F.col("l_suppkey")).alias("apart"))


@_query("SELECT user_id, CAST(list_sum(list_transform(v, lambda x: x * 2)) AS BIGINT) AS doubled, CAST(len(list_filter(v, lambda x: x % 2 = 0)) AS BIGINT) AS even, v[1] AS first_id, CAST(len(v[1:3]) AS BIGINT) AS upto3 FROM (SELECT user_id, list(event_id ORDER BY event_id) AS v FROM events GROUP BY user_id)")
def fn_array(s, d):
    v = table(s, d, "events").groupBy("user_id").agg(F.sort_array(F.collect_list("event_id")).alias("v"))
    return v.select("user_id", F.aggregate(F.transform("v", lambda x: x * 2), F.lit(0).cast("long"), lambda a, x: a + x).alias("doubled"), F.size(F.filter("v", lambda x: x % 2 == 0)).cast("long").alias("even"), F.element_at("v", 1).alias("first_id"), F.size(F.slice("v", 1, 3)).cast("long").alias("upto3"))


@_query("SELECT n_regionkey, min(n_name) AS least, count(*) AS n FROM nation GROUP BY n_regionkey")
def fn_map(s, d):
    m = table(s, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_name", "n_nationkey"))).alias("m"))
    return m.select("n_regionkey", F.array_min(F.map_keys("m")).alias("least"), F.size(F.map_values("m")).cast("long").alias("n"))


@_query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(s, d):
    return table(s, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


# ---------------------------------------------------------------- streams, each against its batch equivalent

_DAYS = "WITH d AS (SELECT user_id AS sid, CAST(date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS BIGINT) AS day, ts, event_id, event_type FROM events)"
_OVER = "DATE '1970-01-01' + (day + 1) * INTERVAL 1 DAY < (SELECT max(ts) FROM events) - INTERVAL 1 HOUR"
_STREAM = {
    "stream_tumbling": "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "stream_dedup": "SELECT DISTINCT user_id, event_type, time_bucket(INTERVAL 1 HOUR, ts) AS start FROM events",
    "stream_enrich": "SELECT event_type, CAST(floor(hour(ts) / 6) * 6 AS BIGINT) AS node, count(*) AS n FROM events GROUP BY 1, 2",
    "stream_sequences": f"{_DAYS} SELECT sid, day, count(*) AS n_events, string_agg(event_type, ',' ORDER BY ts, event_id) AS types FROM d WHERE {_OVER} GROUP BY sid, day",
    "stream_release": f"{_DAYS} SELECT count(*) AS n_closed, CAST(0 AS BIGINT) AS n_twice, CAST(0 AS BIGINT) AS n_small, CAST(0 AS BIGINT) AS n_lost FROM (SELECT DISTINCT sid, day FROM d WHERE {_OVER})",
    "stream_watermark": "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*) AS n FROM events GROUP BY 1 HAVING time_bucket(INTERVAL 1 HOUR, min(ts)) + INTERVAL 1 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR",
    "stream_sliding": "SELECT time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR AS start, count(*) AS n FROM events, range(0, 4) r(k) GROUP BY 1",
    "stream_session": """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, fresh DESC ROWS UNBOUNDED PRECEDING) AS part FROM g)
SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, part HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR""",
    "stream_late": f"""WITH e AS (SELECT epoch_us(ts) AS us, CASE WHEN event_id % 7 = 0 THEN ts - INTERVAL 10 DAY ELSE ts END AS ts FROM events), lim AS (SELECT min(us) AS lo, max(us) AS hi FROM e),
b AS (SELECT (us - lo) * {streams.SLICES} // (hi - lo + 1) AS batch, time_bucket(INTERVAL 1 HOUR, ts) AS start, ts FROM e, lim),
m AS (SELECT batch, max(max(ts)) OVER (ORDER BY batch) - INTERVAL 1 HOUR AS mark FROM b GROUP BY batch),
l AS (SELECT b.batch, b.start, b.start + INTERVAL 1 HOUR <= m.mark AS late FROM b LEFT JOIN m ON m.batch = b.batch - 2),
c AS (SELECT start, count(*) AS n FROM l WHERE late IS NOT TRUE GROUP BY start)
SELECT CAST((SELECT sum(n) FROM c WHERE start + INTERVAL 1 HOUR <= (SELECT max(mark) FROM m)) AS BIGINT) AS n_counted, (SELECT count(*) FROM (SELECT DISTINCT batch, start FROM l WHERE late)) AS n_late""",
}
for _name, _sql in _STREAM.items():
    _FOUND[_name] = (getattr(streams, _name), _sql)


def queries() -> dict[str, Query]:
    return {name: q for name, (q, _) in _FOUND.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _FOUND.items()}
