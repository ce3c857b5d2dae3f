"""Even piles of a skewed training set and random pairings of them."""

from __future__ import annotations

import random

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Least number of buckets that number a class, and the rows that one should hold.
BUCKETS, BUCKET_ROWS = 64, 250_000


def split_by_label(labelled: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(occupied, vacant)."""
    return labelled.where("label = 1"), labelled.where("label = 0")


def auto_ratio(labelled: DataFrame) -> int:
    c = labelled.agg(F.count_if(F.col("label") == 1).alias("o"), F.count_if(F.col("label") == 0).alias("v")).first()
    return max(1, round(c["v"] / c["o"])) if c["o"] else 1


def bucket_count(rows: int) -> int:
    """A power of two times BUCKETS that keeps a bucket near BUCKET_ROWS, whatever the size."""
    buckets = BUCKETS
    while buckets * BUCKET_ROWS < rows:
        buckets *= 2
    return buckets


def row_numbers(rows: DataFrame, keys: tuple[str, ...], group: str = "label", buckets: int | None = None) -> DataFrame:
    """Adds n: 0, 1, 2, ... within each group, ordered by an arithmetic bucket of the first key and then the keys.

    Counts of the (group, bucket) pairs give each bucket its offset, so no group is sorted in one task; the number of buckets
    follows the counted rows.
    """
    buckets = buckets or bucket_count(rows.count())
    b = rows.withColumn("bucket__", F.pmod(F.col(keys[0]) * 31 + F.col(keys[-1]), F.lit(buckets)))
    counts = b.groupBy(group, "bucket__").agg(F.count("*").alias("c__"))
    before = Window.partitionBy(group).orderBy("bucket__").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(group, "bucket__", F.coalesce(F.sum("c__").over(before), F.lit(0)).alias("ahead__"))
    own = F.row_number().over(Window.partitionBy(group, "bucket__").orderBy(*keys)) - 1
    return b.withColumn("own__", own).join(F.broadcast(offsets), [group, "bucket__"]).withColumn("n", F.col("ahead__") + F.col("own__")).drop("bucket__", "own__", "ahead__")


def assign_piles(labelled: DataFrame, keys: tuple[str, ...], n_p: int = 10, vacant_ratio: int | str = 19, exact: bool = True) -> DataFrame:
    """Adds pile: occupied rows go to n_p piles, vacant ones to n_p x vacant_ratio.

    exact: sizes within a class differ by at most 1.  Otherwise an arithmetic hash of the keys deals rows without a count.
    """
    ratio = auto_ratio(labelled) if vacant_ratio == "auto" else vacant_ratio
    piles = F.when(F.col("label") == 1, F.lit(n_p)).otherwise(F.lit(n_p * ratio))
    if exact:
        return row_numbers(labelled, keys).withColumn("pile", F.col("n") % piles).drop("n")
    mix = F.lit(0)
    for k in keys:
        mix = (mix * 1009 + F.col(k) * 7919 + 104729) % 1_000_003
    return labelled.withColumn("pile", mix % piles)


def group_of(pile: Column, ratio: int) -> Column:
    """The vacant group that a vacant pile is a part of: n_p groups of `ratio` piles each."""
    return F.floor(pile / F.lit(ratio))


def draw_rounds(spark: SparkSession, n_p: int = 10, vacant_ratio: int = 19, seed: int = 13, stop: str = "used", replace: bool = False) -> DataFrame:
    """round, occ_pile, vac_pile: random pairs, until each occupied pile was used ('used') or all pairs are out ('all')."""
    r = random.Random(seed)
    pairs = [(o, v) for o in range(n_p) for v in range(n_p * vacant_ratio)]
    r.shuffle(pairs)
    out, used = [], set()
    while stop == "all" and len(out) < len(pairs) or stop == "used" and len(used) < n_p:
        pair = r.choice(pairs) if replace else pairs[len(out)]
        out.append((len(out), *pair))
        used.add(pair[0])
    if stop not in ("used", "all"):
        raise ValueError("stop must be used or all")
    return spark.createDataFrame(out, "round int, occ_pile int, vac_pile int")


def expected_draws(n_p: int) -> float:
    """Expected independent draws until every occupied pile was used."""
    return n_p * sum(1 / k for k in range(1, n_p + 1))
