"""Everyday operators around the methods, as small functions over DataFrames."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

STRATEGIES = {"hash": "SHUFFLE_HASH", "merge": "MERGE", "broadcast": "BROADCAST", None: None}


def project(df: DataFrame, *columns) -> DataFrame:
    return df.select(*columns)


def join(left: DataFrame, right: DataFrame, on, how: str = "inner", strategy: str | None = None) -> DataFrame:
    """A join under a physical strategy: hash, merge, broadcast, or the planner's own."""
    hint = STRATEGIES[strategy]
    return left.join(right.hint(hint) if hint else right, on, how)


def join_asof(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, value: str, tie: str) -> DataFrame:
    """The latest right row at or before each left row: union and one window by key, no pairing of rows."""
    l_ = left.select(key, F.col(left_time).alias("at__"), F.lit(1).alias("kind__"), F.lit(None).cast(right.schema[value].dataType).alias("v__"), F.struct(*left.columns).alias("row__"), F.col(tie).alias("tie__"))
    r_ = right.select(key, F.col(right_time).alias("at__"), F.lit(0).alias("kind__"), F.col(value).alias("v__"), F.lit(None).cast(l_.schema["row__"].dataType).alias("row__"), F.col(value).cast("long").alias("tie__"))
    w = Window.partitionBy(key).orderBy("at__", "kind__", "tie__").rowsBetween(Window.unboundedPreceding, 0)
    return l_.unionByName(r_).withColumn(value, F.last("v__", ignorenulls=True).over(w)).where("kind__ = 1").select("row__.*", value)


def join_overlap(left: DataFrame, right: DataFrame, keys: list[str], a: tuple[str, str], b: tuple[str, str]) -> DataFrame:
    """Pairs of closed intervals that meet, under equal keys."""
    r = right.withColumnsRenamed({k: f"{k}__" for k in keys})
    cond = [F.col(k) == F.col(f"{k}__") for k in keys] + [(F.col(a[0]) <= F.col(b[1])) & (F.col(b[0]) <= F.col(a[1]))]
    return left.join(r, cond).drop(*[f"{k}__" for k in keys])


def topk_per_group(df: DataFrame, group: list[str], order: list[Column], k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).where(F.col("rank") <= k)


def topk(df: DataFrame, order: list[Column], k: int) -> DataFrame:
    """A top-k report."""
    return df.orderBy(*order).limit(k)


def grouped(df: DataFrame, how: str, keys: list[str], *aggregates: Column, sets: list[list[str]] | None = None) -> DataFrame:
    """groupBy, rollup, cube or explicit grouping sets."""
    if how == "sets":
        return df.groupingSets([[F.col(c) for c in s] for s in sets or []], *[F.col(k) for k in keys]).agg(*aggregates)
    return {"group": df.groupBy, "rollup": df.rollup, "cube": df.cube}[how](*keys).agg(*aggregates)


def sample_by_arithmetic(df: DataFrame, key: str, percent: int) -> DataFrame:
    """The same rows on every run and engine."""
    return df.where((F.col(key) * 7919 + 104729) % 100 < percent)


def sample_by_label(df: DataFrame, label: str, fractions: dict, seed: int = 7) -> DataFrame:
    return df.sampleBy(label, fractions, seed)


def duplicate_keys(df: DataFrame, *keys: str) -> DataFrame:
    """Keys that occur more than once."""
    return df.groupBy(*keys).agg(F.count("*").alias("n")).where("n > 1")


def profile(df: DataFrame, columns: list[str]) -> DataFrame:
    """column, rows, nulls, low, high of numeric columns from one aggregate."""
    row = df.agg(F.count("*").alias("rows"), *[x for c in columns for x in (F.count_if(F.col(c).isNull()).alias(f"{c}_n"), F.min(c).cast("double").alias(f"{c}_l"), F.max(c).cast("double").alias(f"{c}_h"))])
    return row.select("rows", F.explode(F.array(*[F.struct(F.lit(c).alias("column"), F.col(f"{c}_n").alias("nulls"), F.col(f"{c}_l").alias("low"), F.col(f"{c}_h").alias("high")) for c in columns])).alias("p")).select("rows", "p.*")
