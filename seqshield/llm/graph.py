"""Connected components of a large sparse graph by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqshield.llm.common import stage

MOST_ROUNDS = 60
#: A node with over a share 1 / HOT of the edges is joined by broadcast.
HOT = 1024


def _star(edges: DataFrame, large: bool, most: int) -> DataFrame:
    """One step over edges (a, b): every node hands its neighbours to the smallest node it knows. A node with
    over `most` neighbours, of which there are fewer than 2 * HOT, gets its smallest one by broadcast."""
    if large:
        pairs = edges.select("a", "b").unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    else:
        pairs = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    known = pairs.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"), F.count("*").alias("n"))
    least, hot = known.select("a", "m"), F.broadcast(known.where(F.col("n") > most).select("a", "m"))
    cold = pairs.join(hot.select("a"), "a", "left_anti").join(known.where(F.col("n") <= most).select("a", "m"), "a")
    joined = pairs.join(hot, "a").unionByName(cold)
    if large:
        return joined.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
    own = least.select("a", F.col("m").alias("b"))
    return joined.select(F.col("b").alias("a"), F.col("m").alias("b")).unionAll(own).where("a <> b").distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of edges (a, b), the root being the smallest node of its component.

    A round stages its edges in the shared folder after each step; the rounds end when one changes nothing. No node,
    edge or component reaches the driver, only counts and sums. Self loops are ignored.
    """
    now = stage(edges.select("a", "b").where("a <> b").distinct(), "edges")
    mark, n = None, now.count()
    for _ in range(MOST_ROUNDS):
        # a star step makes no more rows than twice the edges
        most = max(1, n // HOT)
        now = stage(_star(stage(_star(now, True, most), "large-stars"), False, most), "stars")
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b") % 1000003), F.bit_xor(F.xxhash64("a", "b"))).first()
        if seen == mark:
            break
        mark, n = seen, seen[0]
    else:
        raise RuntimeError("components have not settled")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionAll(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
