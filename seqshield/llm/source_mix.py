"""Mixing sources to target weights by Efraimidis-Spirakis sampling, in DataFrame functions alone.

Targets come from water filling: each source's share follows its weight until it reaches the most times
its size that a source may be used, and what is over goes to the others by weight. Whole epochs of a
source come first. The rest of its target is sampled: a document's key is u ** (1 / quality), u being a
uniform number from its id, and documents are taken by falling key until their words fill the budget.
The running sum is taken in two steps, over ranges of keys first and inside the one range where the
budget ends, so no task sorts a whole source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from seqshield.llm.common import row_number_once, stage, text_or_empty

#: Weights of the sources in order, share of all words to take, most uses of a source.
WEIGHTS, SHARE, MOST = (5, 2, 1), 1.5, 2
#: Key ranges of a source; the range where its budget ends holds about so small a part of its rows.
RANGES = 4096


def words(text: str = "text") -> Column:
    """The number of runs of characters other than white space."""
    plain = F.trim(F.translate(text_or_empty(text), "\t\n\x0b\x0c\r", "     "))
    return F.when(plain == "", 0).otherwise(F.size(F.split(plain, " +"))).cast("long")


def quality(text: str = "text") -> Column:
    """1 for plain text, less with each mark of `#*$%&|<>`, at least 0.25."""
    t = text_or_empty(text)
    marks = F.length(t) - F.length(F.translate(t, "#*$%&|<>", ""))
    return F.greatest(F.lit(0.25), 1.0 - marks / F.greatest(F.length(t), F.lit(1)))


def uniform(identity: Column) -> Column:
    """A number in (0, 1) from an id, the same in every run."""
    return (F.conv(F.substring(F.md5(F.coalesce(identity.cast("string"), F.lit("null"))), 1, 12), 16, 10).cast("long") + 1) / F.lit(float(2**48 + 2))


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, most: int = MOST) -> DataFrame:
    """(source, source_size, target) from (source, source_size): one row per source.

    Sorted by full / weight, the sources that reach their limit are a prefix; the level at which the
    others meet the total follows from sums over that prefix.
    """
    ordered = Window.orderBy(F.col("source").asc_nulls_last())
    cycle = F.array(*[F.lit(float(w)) for w in weights])
    s = sizes.withColumn("weight", F.element_at(cycle, (F.row_number().over(ordered) - 1) % len(weights) + 1)).withColumn("full", F.col("source_size") * F.lit(float(most)))
    everything = Window.partitionBy(F.lit(0))
    rising = Window.partitionBy(F.lit(0)).orderBy(F.col("full") / F.col("weight"), F.col("source").asc_nulls_last())
    before = rising.rowsBetween(Window.unboundedPreceding, -1)
    s = s.withColumn("level", (F.sum("source_size").over(everything) * F.lit(share) - F.coalesce(F.sum("full").over(before), F.lit(0.0))) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))))
    s = s.withColumn("free", F.col("full") >= F.col("level") * F.col("weight"))
    s = s.withColumn("line", F.first(F.when(F.col("free"), F.col("level")), ignorenulls=True).over(rising.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    return s.select("source", "source_size", F.coalesce(F.least(F.col("full"), F.col("line") * F.col("weight")), F.col("full")).alias("target"))


def sample(sized: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, most: int = MOST) -> DataFrame:
    """(..., source_size, target, uses) for rows (__row, doc_id, source, size, quality): how often the mix uses each row."""
    by_source = stage(targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, share, most), "targets")
    goal = by_source.select(F.col("source").alias("__s"), "source_size", "target", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long").alias("epochs"))
    goal = goal.withColumn("budget", F.col("target") - F.col("epochs") * F.col("source_size"))
    key = F.pow(uniform(F.col("doc_id")), 1.0 / F.col("quality"))
    keyed = sized.withColumn("key", key).withColumn("range", F.floor((1.0 - F.col("key")) * RANGES).cast("int"))
    each = keyed.groupBy("source", "range").agg(F.sum("size").alias("held"))
    run = Window.partitionBy("source").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    ranges = each.withColumn("before", F.coalesce(F.sum("held").over(run), F.lit(0)))
    ends = ranges.join(goal, ranges.source.eqNullSafe(goal["__s"])).where("before <= budget and before + held > budget").groupBy("__s").agg(F.min("range").alias("end"), F.min_by("before", "range").alias("before"))
    plan = stage(goal.join(ends.withColumnRenamed("__s", "__t"), F.col("__s").eqNullSafe(F.col("__t")), "left").drop("__t"), "plan")
    joined = keyed.join(plan, F.col("source").eqNullSafe(F.col("__s")))
    sure = joined.where(F.col("end").isNull() | (F.col("range") != F.col("end"))).withColumn("extra", F.when(F.col("end").isNull(), F.col("budget") > 0).otherwise(F.col("range") < F.col("end")))
    inside = Window.partitionBy("source").orderBy(F.desc("key"), F.col("doc_id").asc_nulls_last(), "__row")
    last = joined.where(F.col("range") == F.col("end")).withColumn("sum", F.col("before") + F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)))
    nearest = (F.col("sum") <= F.col("budget")) | ((F.col("sum") - F.col("size") < F.col("budget")) & (F.col("sum") - F.col("budget") <= F.col("budget") - F.col("sum") + F.col("size")))
    last = last.withColumn("extra", nearest).drop("sum")
    return sure.unionByName(last).withColumn("uses", F.col("epochs") + F.col("extra").cast("long"))


def _sized(docs: DataFrame, *more: Column) -> DataFrame:
    return stage(docs.select(row_number_once().alias("__row"), "doc_id", "source", words().alias("size"), quality().alias("quality"), *more), "sized")


def mix(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, size, source_size, target, taken (words, repeats counted).

    Null and empty texts have size 0; a null source is a source of its own, last in order; a null doc_id
    has one key for all; rows of equal id are ordered within their range. A source without words has
    target 0. Other columns are ignored.
    """
    return sample(_sized(docs)).select("doc_id", "size", "source_size", "target", (F.col("uses") * F.col("size")).alias("taken"))


def mixture(docs: DataFrame) -> DataFrame:
    """The mix itself: documents with all their columns, each as often as the mix uses it.

    Nulls and ties as in mix(); documents without words go, unless their source is used whole. Repeated rows
    of one id, source and text share what the mix takes of them; columns may have any name; an empty table
    gives none.
    """
    used = sample(_sized(docs, F.xxhash64(text_or_empty()).alias("text_hash"))).groupBy("doc_id", "source", "text_hash").agg(F.sum("uses").alias("uses"), F.count("*").alias("rows"))
    used = used.where("uses > 0").select(F.col("doc_id").alias("__sq_id"), F.col("source").alias("__sq_source"), F.col("text_hash").alias("__sq_text"), F.col("uses").alias("__sq_all"), F.col("rows").alias("__sq_rows"))
    full = docs.withColumn("__sq_hash", F.xxhash64(text_or_empty()))
    same = (F.col("__sq_hash") == F.col("__sq_text")) & F.col("doc_id").eqNullSafe(F.col("__sq_id")) & F.col("source").eqNullSafe(F.col("__sq_source"))
    place = F.row_number().over(Window.partitionBy("doc_id", "source", "__sq_hash").orderBy(F.lit(1)))
    own = F.floor((F.col("__sq_all") + F.col("__sq_rows") - F.col("__sq_place")) / F.col("__sq_rows")).cast("int")
    repeated = full.join(used, same).withColumn("__sq_place", place).withColumn("__sq_uses", own).where("__sq_uses > 0")
    return repeated.withColumn("__sq_copy", F.explode(F.sequence(F.lit(1), F.col("__sq_uses")))).select(*docs.columns)


ORACLE = f"""
WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS BIGINT) AS size,
greatest(0.25, 1.0::DOUBLE - (length(coalesce(text, '')) - length(translate(coalesce(text, ''), '#*$%&|<>', '')))::DOUBLE / greatest(length(coalesce(text, '')), 1)) AS quality,
(CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), 'null')), 1, 12) AS BIGINT) + 1)::DOUBLE / {float(2**48 + 2)!r}::DOUBLE AS u FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, list_extract({[float(x) for x in WEIGHTS]}::DOUBLE[], CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % {len(WEIGHTS)} + 1 AS INT)) AS weight, (source_size * {MOST})::DOUBLE AS top FROM s),
l AS (SELECT *, ((sum(source_size) OVER ())::DOUBLE * {SHARE}::DOUBLE - coalesce(sum(top) OVER b, 0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER b, 0)) AS level FROM w
WINDOW b AS (ORDER BY top / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
t AS (SELECT source, source_size, coalesce(least(top, weight * (SELECT arg_min(level, (top / weight, source IS NULL, source)) FROM l WHERE top >= level * weight)), top) AS target FROM l),
k AS (SELECT d.doc_id, d.size, t.source_size, t.target, CASE WHEN t.source_size > 0 THEN CAST(floor(t.target / t.source_size) AS BIGINT) ELSE 0 END AS epochs, pow(u, 1.0::DOUBLE / quality) AS key, d.source FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
r AS (SELECT *, target - epochs * source_size AS budget, CAST(sum(size) OVER (PARTITION BY source ORDER BY key DESC, doc_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS run FROM k)
SELECT doc_id, size, source_size, target, size * (epochs + CASE WHEN run <= budget OR (run - size < budget AND run - budget <= budget - run + size) THEN 1 ELSE 0 END) AS taken FROM r
"""
