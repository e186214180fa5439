"""The worked example: ten patients, raw and as published with k = 2 and c = 0.5."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqshield.model import PrivacyParams

SCHEMA = "pid int, vid int, year string, zip string, gap string, stay string, disease string"
#: The example's raw rows.
RAW = """1 1 2009 56117 0 3 Hepatitis
2 1 2007 56103 0 2 Infection
3 1 2008 56942 0 1 Fever
3 2 2010 56942 0 30 Infection
4 1 2008 56107 0 2 Fever
4 2 2010 56107 0 35 Flu
5 1 2009 56117 0 3 Fever
6 1 2009 56103 0 3 Flu
6 2 2009 56103 10 1 Fever
6 3 2010 56230 0 2 HIV
7 1 2008 56072 0 2 Flu
8 1 2007 56361 0 30 Hepatitis
8 2 2011 56107 0 3 HIV
9 1 2007 56230 0 35 Flu
9 2 2011 56107 0 3 HIV
10 1 2009 56072 0 2 Flu
10 2 2009 56103 13 35 Fever
10 3 2010 56043 0 30 Infection"""
#: The example's published rows; gap and stay ranges count weeks.
PUBLISHED = """1 1 2009 56117 0 3 Hepatitis
2 1 [2007:2008] 56*** 0 2 Infection
3 1 [2007:2008] 56*** 0 [0:12) Fever
3 2 [2009:2012] 56*** 0 [0:12) Infection
4 1 [2007:2008] 56*** 0 [0:12) Fever
4 2 [2009:2012] 56107 0 [0:12) Flu
5 1 2009 56117 0 3 Fever
6 1 2009 56*** 0 [0:1) Flu
6 2 2009 56103 [1:2) [0:12) Fever
6 3 2010 56*** 0 [0:12) HIV
7 1 [2007:2008] 56*** 0 2 Flu
8 1 [2007:2008] 56*** 0 [0:12) Hepatitis
8 2 [2009:2012] 56107 0 [0:12) HIV
9 1 [2007:2008] 56*** 0 [0:12) Flu
9 2 [2009:2012] 56*** 0 [0:12) HIV
10 1 2009 56*** 0 [0:1) Flu
10 2 2009 56103 [1:2) [0:12) Fever
10 3 2010 56*** 0 [0:12) Infection"""

QIS = ("year", "zip", "gap", "stay")
OMEGA = frozenset({"HIV"})
PARAMS = PrivacyParams(2, 0.5, OMEGA)


def _rows(text: str) -> list[tuple]:
    cells = [line.split(" ") for line in text.splitlines()]
    return [(int(c[0]), int(c[1]), *c[2:]) for c in cells]


def raw(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(_rows(RAW), SCHEMA)


def published(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(_rows(PUBLISHED), SCHEMA)


def flat(df: DataFrame) -> DataFrame:
    return df.select(F.col("pid").alias("sid"), (F.col("vid") - 1).alias("pos"), *QIS, F.col("disease").alias("sens"))


def sequences(df: DataFrame) -> DataFrame:
    return flat(df).groupBy("sid").agg(F.sort_array(F.collect_list(F.struct("pos", *QIS, "sens"))).alias("ev"))


def _years(e) -> tuple:
    """First and last year of a value or of a range of years."""
    years = F.regexp_extract_all(e["year"], F.lit("[0-9]{4}"), F.lit(0))
    return F.get(years, F.lit(0)).cast("int"), F.element_at(years, -1).cast("int")


def in_year(year: int):
    def known(e):
        lo, hi = _years(e)
        return (lo <= year) & (hi >= year)

    return known


def at_zip(code: str):
    """A code fits itself and every prefix with stars."""
    return lambda e: F.lit(code).startswith(F.regexp_replace(e["zip"], "[*]+$", ""))


def with_stay(days: int):
    """A stay in days fits itself and every range of weeks around it."""
    def known(e):
        weeks = F.regexp_extract_all(e["stay"], F.lit("[0-9]+"), F.lit(0))
        ranged = (F.get(weeks, F.lit(0)).cast("int") * 7 <= days) & (F.element_at(weeks, -1).cast("int") * 7 > days)
        return F.when(e["stay"].startswith("["), ranged).otherwise(e["stay"] == str(days))

    return known


def both(*parts):
    def known(e):
        out = parts[0](e)
        for p in parts[1:]:
            out &= p(e)
        return out

    return known


#: What the two attackers of the example know.
IDENTITY = [in_year(2009), both(in_year(2010), at_zip("56230"))]
ATTRIBUTE = [in_year(2007), both(in_year(2011), with_stay(3))]
