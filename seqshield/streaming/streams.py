"""Event streams: windows, late data, stateful assembly of sequences, and releases in micro-batches.

Each function replays the events table as a file stream with availableNow and returns what the stream
wrote. Results land in the folder that driver and executors share.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqshield.model import PrivacyParams
from seqshield.plans import workloads as W
from seqshield.sources.io import shared_folder, stage, table


#: Equal slices of the replayed time; a batch reads one.
SLICES = 4


def source(spark: SparkSession, d: str) -> DataFrame:
    """The events table as a stream of files: one per equal slice of its time, the earliest first."""
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    path = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    at = F.unix_micros("ts")
    low, high = e.agg(F.min(at), F.max(at)).first()
    place = F.floor((at - F.lit(low or 0)) * F.lit(SLICES) / F.lit((high or 0) - (low or 0) + 1))
    for number in range(SLICES):
        # a replay in order needs one file a slice; a live source has as many as it likes
        e.where(place == number).coalesce(1).sortWithinPartitions("ts", "event_id").write.mode("append").parquet(path)
    return spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drained(stream: DataFrame, mode: str = "append", batch: Callable[[DataFrame, int], None] | None = None) -> tuple[DataFrame, object]:
    """Run a stream over what is there and read back what it wrote; complete results keep the last batch."""
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/sink-{uuid.uuid4().hex}"

    def keep(df: DataFrame, number: int) -> None:
        # a batch that runs again overwrites what it wrote
        path = f"{base}/data/{'all' if mode == 'complete' else number}"
        df.write.mode("overwrite").parquet(path)
        if batch:
            # what was written, so the stream's own plan runs once
            batch(spark.read.schema(df.schema).parquet(path), number)

    q = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{base}/checkpoint").foreachBatch(keep).start()
    q.awaitTermination()
    if q.exception():
        raise q.exception()
    out = spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(f"{base}/data")
    return out, q


def stream_watermark(spark: SparkSession, d: str) -> DataFrame:
    """Closed hours only: an append stream whose windows end behind the watermark."""
    s = source(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    return drained(s.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n"))[0]


def stream_tumbling(spark: SparkSession, d: str) -> DataFrame:
    s = source(spark, d).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return drained(s.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n"), "complete")[0]


def stream_sliding(spark: SparkSession, d: str) -> DataFrame:
    s = source(spark, d).groupBy(F.window("ts", "1 day", "6 hours")).agg(F.count("*").alias("n"))
    return drained(s.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n"), "complete")[0]


def stream_session(spark: SparkSession, d: str) -> DataFrame:
    s = source(spark, d).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return drained(s.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n"))[0]


def stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    """A user's first event of each type and hour; hours behind the watermark leave the state."""
    keys = ["user_id", "event_type", "window"]
    s = source(spark, d).withWatermark("ts", "1 hour").select("user_id", "event_type", F.window("ts", "1 hour").alias("window")).dropDuplicates(keys)
    return drained(s.select("user_id", "event_type", F.col("window.start").cast("timestamp_ntz").alias("start")))[0]


def stream_enrich(spark: SparkSession, d: str) -> DataFrame:
    """Stream-static join with a taxonomy, then counts by node."""
    nodes = W.HOUR.frame(spark).where("lvl = 1").select("leaf", F.col("node").cast("long").alias("node"))
    s = source(spark, d).withColumn("leaf", F.hour("ts")).join(F.broadcast(nodes), "leaf").groupBy("event_type", "node").agg(F.count("*").alias("n"))
    return drained(s, "complete")[0]


def stream_late(spark: SparkSession, d: str) -> DataFrame:
    """Rows counted in closed hours while events with ids divisible by 7 arrive ten days late, and the hours per
    batch whose rows came behind the watermark, as the stream's progress reports them."""
    aged = source(spark, d).withColumn("ts", F.when(F.col("event_id") % 7 == 0, F.col("ts") - F.expr("INTERVAL 10 DAYS")).otherwise(F.col("ts")))
    s = aged.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    out, q = drained(s.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n"))
    late = sum(o["numRowsDroppedByWatermark"] for p in q.recentProgress for o in p["stateOperators"])
    return out.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_counted")).withColumn("n_late", F.lit(late).cast("long"))


HELD = ("ts", "event_id", "value", "props", "event_type")
CLOSED = "sid long, day long, ts array<timestamp>, event_id array<long>, value array<double>, props array<string>, event_type array<string>"


def closed_days(events: DataFrame) -> DataFrame:
    """A stream of (sid, day, ...): each user's events of a UTC day as one sequence, once the day is over.

    The state holds the lists of open days and is built by the JVM. A window goes once the watermark reaches
    its end, so the extra millisecond keeps a day until the hour after it has passed.
    """
    day = F.window("ts", "1 day")
    kept = events.withWatermark("ts", "1 hour 1 millisecond").groupBy("user_id", day).agg(F.sort_array(F.collect_list(F.struct(*HELD))).alias("e"))
    number = F.floor(F.unix_seconds("window.start") / 86_400).cast("long")
    return kept.select(F.col("user_id").alias("sid"), number.alias("day"), *[F.col(f"e.{c}").alias(c) for c in HELD])


def stream_sequences(spark: SparkSession, d: str) -> DataFrame:
    """Stateful assembly: the sequence of every user and closed day; the state holds open days only."""
    s = closed_days(source(spark, d))
    return drained(s.select("sid", "day", F.size("ts").cast("long").alias("n_events"), F.array_join("event_type", ",").alias("types")))[0]


class DailyReleases:
    """Micro-batch releases of closed days: each person is published at most once.

    A batch's user-days are clustered together with what the batch before could not publish. Sequences of
    people who are out already, and further days of one person, are held back for good, as two releases of
    one person could be compared; they are counted. All that a batch knows it reads from the output folder
    of earlier batches, and it writes only its own, so a batch that runs again, or a new start from the
    stream's checkpoint, gives the same releases.
    """

    PUBLISHED, CARRIED, COUNTS = "sid long, cid long, n long", CLOSED, "n_closed long, n_dropped long"

    def __init__(self, spark: SparkSession, base: str, k: int = 5):
        self.spark, self.base, self.params = spark, base, PrivacyParams(k, 0.7, frozenset({"error"}))

    def read(self, name: str, schema: str) -> DataFrame:
        """Rows of all batches so far, with their batch."""
        return self.spark.read.schema(schema + ", batch int").parquet(f"{self.base}/{name}")

    def _write(self, df: DataFrame, name: str, number: int) -> None:
        df.write.mode("overwrite").parquet(f"{self.base}/{name}/batch={number}")

    def _before(self, name: str, schema: str, number: int) -> DataFrame:
        if not number:
            return self.spark.createDataFrame([], schema + ", batch int")
        return self.read(name, schema).where(F.col("batch") < number)

    def __call__(self, df: DataFrame, number: int) -> None:
        from seqshield.operators.publish import anonymize

        fresh = stage(df, "closed")
        out = self._before("published", self.PUBLISHED, number).select("sid").distinct()
        waiting = self._before("carried", self.CARRIED, number).where(F.col("batch") == number - 1).drop("batch")
        # one day per person: the one that waits, else the earliest
        first = waiting.select("sid", "day").unionByName(fresh.select("sid", "day")).groupBy("sid").agg(F.min("day").alias("day"))
        ready = stage(waiting.unionByName(fresh).join(first, ["sid", "day"]).join(out, "sid", "left_anti"), "ready")
        event = F.explode(F.arrays_zip("ts", "event_id", "value", "props", "event_type")).alias("e")
        rows = ready.select("sid", event).select(
            "sid", "e.ts", "e.event_id", F.hour("e.ts").alias("hour"), F.least(F.lit(599), F.greatest(F.lit(0), F.floor("e.value"))).cast("int").alias("value"),
            F.get_json_object("e.props", "$.k").cast("int").alias("prop"), F.col("e.event_type").alias("sens"),
        )
        r = anonymize(rows, replace(W.user_spec(), order_by=("ts", "event_id")), self.params, strategy="blocked")
        self._write(r.clusters.select(F.explode("sids").alias("sid"), "cid", "n"), "published", number)
        self._write(ready.join(r.removed, "sid", "left_semi").select(*fresh.columns), "carried", number)
        taken = ready.join(fresh.select("sid", "day"), ["sid", "day"], "left_semi").count()
        n = fresh.count()
        self._write(self.spark.createDataFrame([(n, n - taken)], self.COUNTS), "counts", number)


def stream_release(spark: SparkSession, d: str, k: int = 5) -> DataFrame:
    """Daily releases of the whole stream, one row: user-days closed; people published twice, groups under k, and
    user-days neither published nor dropped nor waiting at the end, all of which should be none."""
    base = f"{shared_folder(spark)}/release-{uuid.uuid4().hex}"
    releases = DailyReleases(spark, base, k)
    drained(closed_days(source(spark, d)), "append", releases)
    out, counts = releases.read("published", releases.PUBLISHED), releases.read("counts", releases.COUNTS)
    carried = releases.read("carried", releases.CARRIED)
    last = carried.where(F.col("batch") == F.lit(counts.agg(F.max("batch")).first()[0])).agg(F.count("*").alias("waiting"))
    size = out.groupBy("batch", "cid").agg(F.count("*").alias("n")).agg(F.count_if(F.col("n") < k).alias("n_small"))
    shown = out.agg(F.count("*").alias("published"), (F.count("*") - F.countDistinct("sid")).alias("n_twice"))
    total = counts.agg(F.sum("n_closed").alias("n_closed"), F.sum("n_dropped").alias("dropped"))
    # four tables of one row
    return total.crossJoin(shown).crossJoin(size).crossJoin(last).select("n_closed", "n_twice", "n_small", (F.col("n_closed") - F.col("published") - F.col("dropped") - F.col("waiting")).alias("n_lost"))
