"""The experiment datasets on the given tables, as encoded event rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from seqshield.functions.taxonomy import Taxonomy
from seqshield.model import QI, SequenceSpec
from seqshield.sources.io import table

#: Fixed values of the taxonomies; nation n belongs to region n % 5.
GAP = Taxonomy.fixed_width("gap", 0, 365, [7, 28, 84])
QTY = Taxonomy.fixed_width("qty", 1, 50, [5, 25])
GEO = Taxonomy.from_level_columns("geo", [(n, f"region {n % 5}") for n in range(25)])
YEAR = Taxonomy.from_level_columns("year", [(y, p) for y, p in ((1995, "95-96"), (1996, "95-96"), (1997, "97-98"), (1998, "97-98"), (1999, "99-01"), (2000, "99-01"), (2001, "99-01"))])
HOUR = Taxonomy.fixed_width("hour", 0, 23, [6, 12])
VALUE = Taxonomy.fixed_width("value", 0, 599, [10, 50, 200])
PROP = Taxonomy.fixed_width("prop", 0, 99, [10])
ROLE = Taxonomy.flat("role", ["assistant", "system", "user"])
LENGTH = Taxonomy.fixed_width("length", 0, 19, [5])

SHIP_QIS = (QI("gap", GAP), QI("qty", QTY), QI("geo", GEO), QI("year", YEAR))
OMEGA_1, OMEGA_2 = frozenset({"PROMO/R"}), frozenset({"PROMO/R", "PROMO/A"})
#: The total order of a customer's shipped lines; all columns together are unique.
SHIP_ORDER = ("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax")


def ship_spec(n_qi: int = 3) -> SequenceSpec:
    return SequenceSpec("sid", ("pos",), SHIP_QIS[:n_qi], "sens")


def ship_lines(spark: SparkSession, d: str, keep, sid: str = "o_custkey") -> DataFrame:
    """Line items with their customer, supplier's nation and part type; `keep` thins them before gap and pos are found.

    Only the needed columns are read, and the filters reach both scans.
    """
    line = table(spark, d, "lineitem", *SHIP_ORDER, "l_returnflag")
    order = table(spark, d, "orders", "o_orderkey", "o_custkey")
    supplier = table(spark, d, "supplier", "s_suppkey", "s_nationkey")
    part = table(spark, d, "part", "p_partkey", "p_type")
    joined = line.join(order, line.l_orderkey == order.o_orderkey).join(supplier, line.l_suppkey == supplier.s_suppkey).join(part, line.l_partkey == part.p_partkey).where(keep)
    per_year = Window.partitionBy(sid, F.year("l_shipdate"))
    ordered = Window.partitionBy(sid).orderBy(*SHIP_ORDER)
    # the window by sid comes first, so rows meet by sid once and the years of a sid lie together
    numbered = joined.select(sid, "l_shipdate", "l_quantity", "s_nationkey", "p_type", "l_returnflag", (F.row_number().over(ordered) - 1).alias("pos"))
    return numbered.select(
        F.col(sid).alias("sid"), "pos", F.datediff("l_shipdate", F.min("l_shipdate").over(per_year)).alias("gap"),
        (F.col("l_quantity").cast("int") - 1).alias("qty"), F.col("s_nationkey").alias("geo"), (F.year("l_shipdate") - 1995).alias("year"), F.concat_ws("/", "p_type", "l_returnflag").alias("sens"),
    )


def cust_ship(spark: SparkSession, d: str, mean: int = 5, customers: int | None = 1000) -> DataFrame:
    """The main carrier: one sequence per customer, of about `mean` events, thinned on the part key; customers None takes all."""
    kept = F.col("l_partkey") % 40 < mean
    return ship_lines(spark, d, kept if customers is None else kept & (F.col("o_custkey") < customers))


def replicate(spark: SparkSession, d: str, residue: int, mean: int = 5, customers: int = 1000) -> DataFrame:
    """One of ten disjoint datasets: the lowest customers of a residue class modulo 10."""
    return ship_lines(spark, d, (F.col("o_custkey") % 10 == residue) & (F.col("o_custkey") < 10 * customers) & (F.col("l_partkey") % 40 < mean))


def order_lines(spark: SparkSession, d: str) -> DataFrame:
    """One sequence per order; protects orders, not people. For scaling."""
    return ship_lines(spark, d, F.lit(True), "l_orderkey")


USER_QIS = (QI("hour", HOUR), QI("value", VALUE), QI("prop", PROP))


def _user_events(spark: SparkSession, d: str, *key) -> DataFrame:
    e = table(spark, d, "events", "user_id", "ts", "event_type", "value", "props", "event_id")
    ordered = Window.partitionBy(*key).orderBy("ts", "event_id")
    return e.select(
        *[F.col(k) if isinstance(k, str) else k for k in key], (F.row_number().over(ordered) - 1).alias("pos"), F.hour("ts").alias("hour"),
        F.least(F.lit(599), F.greatest(F.lit(0), F.floor("value"))).cast("int").alias("value"), F.get_json_object("props", "$.k").cast("int").alias("prop"), F.col("event_type").alias("sens"),
    )


def user_stream(spark: SparkSession, d: str) -> DataFrame:
    """One long sequence per user."""
    return _user_events(spark, d, "user_id").withColumnRenamed("user_id", "sid")


def user_day(spark: SparkSession, d: str) -> DataFrame:
    """One short sequence per user and day, with the user as the person it belongs to."""
    day = F.datediff("ts", F.lit("1970-01-01").cast("date")).alias("day")
    return _user_events(spark, d, "user_id", day).select((F.col("user_id") * 100000 + F.col("day")).alias("sid"), F.col("user_id").alias("person"), "pos", "hour", "value", "prop", "sens")


def user_spec(person: bool = False) -> SequenceSpec:
    return SequenceSpec("sid", ("pos",), USER_QIS, "sens", "person" if person else None)


TURN_QIS = (QI("role", ROLE), QI("length", LENGTH))


def conversation_turns(spark: SparkSession, d: str, word: str = "the") -> DataFrame:
    """One sequence per conversation; the sensitive value is whether a turn's text has a word."""
    c = table(spark, d, "conversations", "conv_id", "turn", "role", "text")
    code = F.create_map(*[F.lit(x) for i, r in enumerate(ROLE.labels) for x in (r, i)])
    has = F.array_contains(F.split(F.lower("text"), "[^a-z]+"), word)
    return c.select(F.col("conv_id").alias("sid"), F.col("turn").cast("int").alias("pos"), code[F.col("role")].alias("role"), F.least(F.lit(19), F.floor(F.length("text") / 100)).cast("int").alias("length"), has.cast("string").alias("sens"))


def turn_spec() -> SequenceSpec:
    return SequenceSpec("sid", ("pos",), TURN_QIS, "sens")


#: Fixed values of the generated claims: days since the year's first claim, days of stay, postal code, year.
STAY = Taxonomy.fixed_width("stay", 0, 60, [7, 28])
ZIP = Taxonomy.codes("zip", 56000, 56999, 5)
CLAIM_YEAR = Taxonomy.from_level_columns("year", [(2007, "07-08", "07-08"), (2008, "07-08", "07-08"), (2009, "09-10", "09-12"), (2010, "09-10", "09-12"), (2011, "11-12", "09-12"), (2012, "11-12", "09-12")])
CLAIM_QIS = (QI("gap", GAP), QI("stay", STAY), QI("zip", ZIP), QI("year", CLAIM_YEAR))
#: Diseases with their shares in thousandths, the most sensitive ones first.
DISEASES = (("HIV", 40), ("Cancer", 60), ("Depression", 100), ("Flu", 250), ("Fever", 250), ("Infection", 300))
CLAIM_OMEGA_1, CLAIM_OMEGA_2 = frozenset({"HIV"}), frozenset({"HIV", "Cancer", "Depression"})


def claim_spec(n_qi: int = 3) -> SequenceSpec:
    return SequenceSpec("sid", ("pos",), CLAIM_QIS[:n_qi], "sens")


def generated(spark: SparkSession, people: int | DataFrame, mean_events: int, seed: int = 42) -> DataFrame:
    """Synthetic claims of people, 1 to 2 * mean - 1 each: sid, pos, gap, stay, zip, year (leaf codes) and sens.

    people is a number of them or a table of their ids in a column id.

    Every value is a digest of seed, person and place, so any partition can make its rows and any seed is a
    data set of its own. Stays are mostly short; people are seen where they live or near by.
    """
    def h(*keys):
        digest = F.md5(F.concat_ws(":", F.lit(str(seed)), *[F.lit(k) if isinstance(k, str) else k.cast("string") for k in keys]))
        return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long")

    sid = F.col("id")
    e = (spark.range(people) if isinstance(people, int) else people).select(sid, F.explode(F.sequence(F.lit(0), (h(sid, "n") % (2 * mean_events - 1)).cast("int"))).alias("j"))
    j, u, more = F.col("j"), h(sid, F.col("j"), "s") % 100, h(sid, F.col("j"), "t")
    home = h(sid, "z") % 1000
    sens, at = None, 0
    for name, share in DISEASES:
        at += share
        sens = F.when(F.col("v") < at, name) if sens is None else sens.when(F.col("v") < at, name)
    drawn = e.select(
        F.col("id").alias("sid"), "j", (h(sid, j, "d") % 2190).cast("int").alias("day"), F.when(u < 60, 0).when(u < 85, 1 + more % 6).otherwise(7 + more % 54).cast("int").alias("stay"),
        F.when(h(sid, j, "v") % 10 < 7, home).otherwise(home - home % 100 + h(sid, j, "w") % 100).cast("int").alias("zip"), (h(sid, j, "c") % 1000).alias("v"),
    )
    year = F.floor(F.col("day") / 365).cast("int")
    numbered = drawn.withColumn("pos", F.row_number().over(Window.partitionBy("sid").orderBy("day", "j")) - 1).withColumn("year", year)
    return numbered.select("sid", "pos", (F.col("day") - F.min("day").over(Window.partitionBy("sid", "year"))).alias("gap"), "stay", "zip", "year", sens.alias("sens"))


def generated_sql(people: str, mean_events: int, seed: int = 42) -> str:
    """DuckDB text of generated() as WITH entries up to ev, for people that a query names as sid."""
    def h(*keys: str) -> str:
        return f"CAST('0x' || substr(md5(concat_ws(':', '{seed}', {', '.join(keys)})), 1, 8) AS BIGINT)"

    arms, at = "", 0
    for name, share in DISEASES:
        at += share
        arms += f" WHEN v < {at} THEN '{name}'"
    home = f"({h('sid', chr(39) + 'z' + chr(39))} % 1000)"
    return f"""e AS (SELECT sid, unnest(range(0, 1 + {h('sid', "'n'")} % {2 * mean_events - 1})) AS j FROM ({people})),
drawn AS (SELECT sid, j, {h('sid', 'j', "'d'")} % 2190 AS day, CASE WHEN {h('sid', 'j', "'s'")} % 100 < 60 THEN 0 WHEN {h('sid', 'j', "'s'")} % 100 < 85 THEN 1 + {h('sid', 'j', "'t'")} % 6 ELSE 7 + {h('sid', 'j', "'t'")} % 54 END AS stay,
CASE WHEN {h('sid', 'j', "'v'")} % 10 < 7 THEN {home} ELSE {home} - {home} % 100 + {h('sid', 'j', "'w'")} % 100 END AS zip, {h('sid', 'j', "'c'")} % 1000 AS v FROM e),
ev AS (SELECT sid, row_number() OVER (PARTITION BY sid ORDER BY day, j) - 1 AS pos, day - min(day) OVER (PARTITION BY sid, day // 365) AS gap, stay, zip, day // 365 AS year, CASE{arms} END AS sens FROM drawn)"""


def ship_sql(keep: str = "true", sid: str = "o_custkey") -> str:
    """DuckDB text of ship_lines() as WITH entries raw and ev."""
    order = ", ".join(SHIP_ORDER)
    return f"""raw AS (SELECT {sid} AS sid, l.*, s_nationkey, p_type FROM lineitem l JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey WHERE {keep}),
ev AS (SELECT sid, CAST(row_number() OVER (PARTITION BY sid ORDER BY {order}) - 1 AS INT) AS pos, CAST(date_diff('day', min(l_shipdate) OVER (PARTITION BY sid, year(l_shipdate)), l_shipdate) AS INT) AS gap,
CAST(l_quantity AS INT) - 1 AS qty, s_nationkey AS geo, CAST(year(l_shipdate) - 1995 AS INT) AS year, p_type || '/' || l_returnflag AS sens FROM raw)"""
