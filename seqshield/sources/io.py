"""Sources and sinks: pruned Parquet scans, other file formats, partitioned and bucketed writes."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A table of the dataset; only the named columns are read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir; a temporary one only in local mode."""
    held = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if held:
        return held.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="seqshield-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder as Parquet and read it again: cuts lineage and survives lost executors."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def round_trip(df: DataFrame, fmt: str) -> DataFrame:
    """Write df in a file format and read it with its own schema; no inference."""
    path = f"{shared_folder(df.sparkSession)}/{fmt}-{uuid.uuid4().hex}"
    options = {"header": "true"} if fmt == "csv" else {}
    df.write.options(**options).format(fmt).save(path)
    return df.sparkSession.read.schema(df.schema).options(**options).format(fmt).load(path)


def write_partitioned(df: DataFrame, path: str, *columns: str) -> None:
    """One folder per value; rows of a value meet in few files."""
    df.repartition(*columns).write.partitionBy(*columns).mode("overwrite").parquet(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, key: str, *order: str) -> None:
    """A table whose joins and groups on the key need no shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key, *order).mode("overwrite").saveAsTable(name)


def jdbc(spark: SparkSession, url: str, name: str, column: str, lower: int, upper: int, parts: int, **properties: str) -> DataFrame:
    """A database table read in parallel ranges of a column; needs the driver's jar on the class path."""
    return spark.read.jdbc(url, name, column=column, lowerBound=lower, upperBound=upper, numPartitions=parts, properties=properties)


def kafka(spark: SparkSession, servers: str, topic: str) -> DataFrame:
    """A stream of a topic; needs the Kafka package on the class path."""
    return spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).load()
