"""Accuracy and data measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offmeter.operators.construct import TRAJ


def confusion(units: DataFrame, detected: str = "detected", truth: str = "truth", by: tuple[str, ...] = ()) -> DataFrame:
    d, t = F.col(detected).cast("boolean"), F.col(truth).cast("boolean")
    c = units.groupBy(*by).agg(F.count_if(d & t).alias("tp"), F.count_if(d & ~t).alias("fp"), F.count_if(~d & t).alias("fn"), F.count_if(~d & ~t).alias("tn"))
    precision, recall = F.try_divide("tp", F.col("tp") + F.col("fp")), F.try_divide("tp", F.col("tp") + F.col("fn"))
    return c.withColumns({"precision": precision, "recall": recall, "f1": F.try_divide(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn"))})


def precision(units: DataFrame, detected: str = "detected", truth: str = "truth") -> DataFrame:
    return confusion(units, detected, truth).select("precision")


def truth_runs(units: DataFrame, truth: str = "truth") -> DataFrame:
    """Runs of pieces that truly carry passengers."""
    w = Window.partitionBy(*TRAJ).orderBy("unit_seq")
    island = F.sum((~F.col(truth)).cast("long")).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return units.withColumn("island", island).where(truth).groupBy(*TRAJ, "island").agg(F.min("unit_seq").alias("true_from"), F.max("unit_seq").alias("true_to")).drop("island")


def ride_recall(rides: DataFrame, runs: DataFrame) -> DataFrame:
    """Adds overlap with the best true run, recall_constructed (over the ride's pieces) and recall_truth (over the run's)."""
    hit = (F.col("true_from") <= F.col("unit_to")) & (F.col("unit_from") <= F.col("true_to"))
    keyed = runs.withColumnsRenamed({c: f"{c}__" for c in TRAJ})
    same = [F.col(c) == F.col(f"{c}__") for c in TRAJ]
    both = rides.join(keyed, [*same, hit], "left")
    overlap = F.coalesce(F.least("unit_to", "true_to") - F.greatest("unit_from", "true_from") + 1, F.lit(0))
    best = Window.partitionBy(*TRAJ, "ride_id").orderBy(F.desc("overlap"), "true_from")
    both = both.withColumn("overlap", overlap).withColumn("rank", F.row_number().over(best)).where("rank = 1")
    return both.withColumns({"recall_constructed": F.col("overlap") / F.col("n_units"), "recall_truth": F.coalesce(F.col("overlap") / (F.col("true_to") - F.col("true_from") + 1), F.lit(0.0))}).drop("rank", *[f"{c}__" for c in TRAJ])


def recall_ccdf(recalls: DataFrame, column: str = "recall_constructed", steps: int = 20, by: tuple[str, ...] = ()) -> DataFrame:
    """x, share of rides whose recall is at least x, for x = 0, 1/steps, ..., 1.  One pass; rides are not multiplied by thresholds."""
    level = F.floor(F.col(column) * steps + 1e-9).cast("int")
    counts = recalls.groupBy(*by, level.alias("level")).agg(F.count("*").alias("n"))
    lists = counts.groupBy(*by).agg(F.collect_list(F.struct("level", "n")).alias("levels"), F.sum("n").alias("total")).where("total is not null")  # at most steps + 1 entries
    grid = lists.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(steps))))
    at_least = F.aggregate(F.filter("levels", lambda p: p["level"] >= F.col("k")), F.lit(0).cast("long"), lambda a, p: a + p["n"])
    return grid.select(*by, (F.col("k") / steps).alias("x"), (at_least / F.col("total")).alias("share"))


def share_over(recalls: DataFrame, x: float = 0.75, column: str = "recall_constructed") -> DataFrame:
    return recalls.agg(F.count("*").alias("rides"), F.avg((F.col(column) > x).cast("double")).alias("share"))


def dataset_stats(located: DataFrame, meter: DataFrame) -> DataFrame:
    """Records, taxis, days, unmetered share, and the occupied share among the unmetered; located has metered."""
    a = located.agg(F.count("*").alias("records"), F.countDistinct("taxi_id").alias("taxis"), F.countDistinct(F.to_date("t")).alias("days"), F.avg((~F.col("metered")).cast("double")).alias("unmetered_share"), F.avg(F.when(~F.col("metered"), F.col("occupied").cast("double"))).alias("occupied_share"))
    return a.join(meter.agg(F.count("*").alias("meter_rows")), how="cross")  # one row each


def sensor_disbelief(located: DataFrame) -> DataFrame:
    """Taxis with metered records that their sensors call vacant."""
    t = located.where("metered").groupBy("taxi_id").agg(F.bool_or(~F.col("occupied")).alias("vacant"))
    return t.agg(F.count("*").alias("taxis"), F.count_if("vacant").alias("taxis_vacant"), F.avg(F.col("vacant").cast("double")).alias("share"))


def area_under_pr(scored: DataFrame, score: str = "likelihood", truth: str = "truth", bins: int = 1000) -> DataFrame:
    """Area under the precision-recall curve from a histogram of scores (step rule), at most `bins` rows in the window."""
    h = scored.groupBy(F.least(F.floor(F.col(score) * bins), F.lit(bins - 1)).alias("bin")).agg(F.count_if(F.col(truth)).alias("p"), F.count("*").alias("n"))
    w = Window.partitionBy(F.lit(0)).orderBy(F.desc("bin"))
    c = h.withColumns({"tp": F.sum("p").over(w), "det": F.sum("n").over(w), "all": F.sum("p").over(Window.partitionBy(F.lit(0)))})
    return c.agg(F.sum(F.col("p") / F.col("all") * F.col("tp") / F.col("det")).alias("auc_pr"))


def network_size(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """Intersections, directed road segments, and their length in km."""
    return nodes.agg(F.count("*").alias("intersections")).join(edges.agg(F.count("*").alias("segments"), F.sum("len_km").alias("km")), how="cross")  # one row each
