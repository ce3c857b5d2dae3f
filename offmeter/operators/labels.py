"""Which taxis' sensors can be believed, labels of pieces, and the split by days."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offmeter.operators.metering import locate_period_asof


def reliability(trace: DataFrame, meter: DataFrame) -> DataFrame:
    """taxi_id, n_metered, reliability: share of a taxi's metered records that its sensor calls occupied."""
    m = locate_period_asof(trace, meter).where("metered")
    return m.groupBy("taxi_id").agg(F.count("*").alias("n_metered"), F.avg(F.col("occupied").cast("double")).alias("reliability"))


def reliable_taxis(trace: DataFrame, meter: DataFrame, least: float = 0.9) -> DataFrame:
    return reliability(trace, meter).where(F.col("reliability") > least).select("taxi_id")


def label_units(units: DataFrame, least: float = 0.5, share: str = "occupied_share") -> DataFrame:
    return units.withColumn("label", (F.col(share) >= least).cast("int"))


def split_days(rows: DataFrame, train_days: int = 13, test_days: int | None = None, column: str = "t_to", origin: str = "2024-01-01") -> DataFrame:
    """Adds part: 'train' for the first days, 'test' for the rest, or for test_days days and 'unused' beyond."""
    day = F.floor((F.unix_micros(column) - F.unix_micros(F.to_timestamp(F.lit(origin)))) / 86_400_000_000)
    rest = F.lit("test") if test_days is None else F.when(day < train_days + test_days, "test").otherwise("unused")
    return rows.withColumn("part", F.when(day < train_days, "train").otherwise(rest))
