"""Which records does a meter cover, and what trajectories are left."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from offmeter.model import BROADCAST_ROWS


def order_meter(meter: DataFrame) -> DataFrame:
    """Meter rows numbered by start within each taxi."""
    return meter.withColumn("n", F.row_number().over(Window.partitionBy("taxi_id").orderBy("st", "et", "meter_id")))


def merge_meter_intervals(meter: DataFrame, touch: bool = True) -> DataFrame:
    """Disjoint intervals: overlapping ones (with touch also adjoining ones) become one."""
    w = Window.partitionBy("taxi_id").orderBy("st", "et", "meter_id")
    ahead = F.max("et").over(w.rowsBetween(Window.unboundedPreceding, -1))
    fresh = ahead.isNull() | (F.col("st") > ahead if touch else F.col("st") >= ahead)
    numbered = meter.withColumn("fresh", fresh.cast("long")).withColumn("period", F.sum("fresh").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy("taxi_id", "period").agg(F.min("st").alias("st"), F.max("et").alias("et"), F.count("*").alias("n_meter"))


def periods(meter: DataFrame, edges: str = "drop") -> DataFrame:
    """Metered and unmetered periods in turn; with edges='keep' also the open ones before the first and after the last."""
    m = merge_meter_intervals(meter)
    w = Window.partitionBy("taxi_id").orderBy("st")
    m = m.withColumns({"next_st": F.lead("st").over(w), "last_et": F.lag("et").over(w)})
    none = F.lit(None).cast("timestamp")
    inside = m.select("taxi_id", "period", F.lit(True).alias("metered"), F.col("st").alias("t_from"), F.col("et").alias("t_to"))
    between = m.select("taxi_id", "period", F.lit(False).alias("metered"), F.col("et").alias("t_from"), F.col("next_st").alias("t_to"))
    if edges == "keep":
        first = m.where("last_et is null").select("taxi_id", F.lit(0).cast("long").alias("period"), F.lit(False).alias("metered"), none.alias("t_from"), F.col("st").alias("t_to"))
        return inside.unionByName(between).unionByName(first)
    return inside.unionByName(between.where("t_to is not null"))


def _covers(record: str = "r", interval: str = "m", start: str = "st", end: str = "et") -> Column:
    return (F.col(f"{record}.taxi_id") == F.col(f"{interval}.taxi_id")) & F.col(f"{record}.t").between(F.col(f"{interval}.{start}"), F.col(f"{interval}.{end}"))


def metered_exists(trace: DataFrame, meter: DataFrame) -> DataFrame:
    """Records that some meter row covers (semi join)."""
    return trace.alias("r").join(meter.alias("m"), _covers(), "left_semi")


def unmetered_exists(trace: DataFrame, meter: DataFrame) -> DataFrame:
    """Records that no meter row covers (anti join)."""
    return trace.alias("r").join(meter.alias("m"), _covers(), "left_anti")


def flag_metered_exists(trace: DataFrame, meter: DataFrame) -> DataFrame:
    """The definition: adds metered."""
    yes = metered_exists(trace, meter).withColumn("metered", F.lit(True))
    return yes.unionByName(unmetered_exists(trace, meter).withColumn("metered", F.lit(False)))


def locate_period_range(trace: DataFrame, meter: DataFrame) -> DataFrame:
    """Adds metered and period by an equi join on taxi with the time range as residual."""
    m = merge_meter_intervals(meter).select("taxi_id", "period", "st", "et")
    found = trace.alias("r").join(m.alias("m"), _covers(), "left")
    return found.select("r.*", F.col("m.period").isNotNull().alias("metered"), F.col("m.period").alias("period"))


def locate_period_asof(trace: DataFrame, meter: DataFrame) -> DataFrame:
    """Adds metered, period (merged periods begun so far) and periods (of the taxi) in one exchange and one sort by taxi.

    Meter rows join the records' order at their start; a record is metered if the running largest end reaches it.
    """
    columns = [c for c in trace.columns if c != "taxi_id"]
    records = trace.select("taxi_id", F.col("t").alias("at__"), F.lit(1).alias("kind__"), F.lit(None).cast("timestamp").alias("et__"), F.struct(*columns).alias("r__"), F.col("rec_id").alias("tie__"))
    starts = meter.select("taxi_id", F.col("st").alias("at__"), F.lit(0).alias("kind__"), F.col("et").alias("et__"), F.lit(None).cast(records.schema["r__"].dataType).alias("r__"), F.col("meter_id").alias("tie__"))
    w = Window.partitionBy("taxi_id").orderBy("at__", "kind__", "tie__")
    before, so_far = w.rowsBetween(Window.unboundedPreceding, -1), w.rowsBetween(Window.unboundedPreceding, 0)
    both = records.unionByName(starts).withColumns({"ahead__": F.max("et__").over(before), "reach__": F.max("et__").over(so_far)})
    both = both.withColumn("fresh__", ((F.col("kind__") == 0) & (F.col("ahead__").isNull() | (F.col("at__") > F.col("ahead__")))).cast("long"))
    both = both.withColumns({"period": F.sum("fresh__").over(so_far), "periods": F.sum("fresh__").over(Window.partitionBy("taxi_id"))})
    metered = F.coalesce(F.col("at__") <= F.col("reach__"), F.lit(False))
    return both.where("kind__ = 1").select("taxi_id", "r__.*", metered.alias("metered"), "period", "periods")


def locate_period_days(trace: DataFrame, meter: DataFrame) -> DataFrame:
    """The same columns as the as-of form, from windows by (taxi, day): the busiest taxi's history is never in one task.

    What a day needs of the days before it is the largest meter end and the number of merged periods begun; both are carried by
    a window over one row for each day of a taxi.
    """
    columns = [c for c in trace.columns if c != "taxi_id"]
    day = lambda c: F.to_date(c)
    starts = meter.select("taxi_id", day("st").alias("day__"), "st", "et", "meter_id")
    days = starts.groupBy("taxi_id", "day__").agg(F.max("et").alias("most__")).unionByName(trace.select("taxi_id", day("t").alias("day__"), F.lit(None).cast("timestamp").alias("most__")).distinct())
    days = days.groupBy("taxi_id", "day__").agg(F.max("most__").alias("most__"))
    by_day = Window.partitionBy("taxi_id").orderBy("day__")
    carried = days.select("taxi_id", "day__", F.max("most__").over(by_day.rowsBetween(Window.unboundedPreceding, -1)).alias("carried__"))
    w = Window.partitionBy("taxi_id", "day__").orderBy("st", "et", "meter_id")
    ahead = F.greatest(F.col("carried__"), F.max("et").over(w.rowsBetween(Window.unboundedPreceding, -1)))
    begun = starts.join(carried, ["taxi_id", "day__"]).withColumn("fresh__", (ahead.isNull() | (F.col("st") > ahead)).cast("long"))
    counts = carried.join(begun.groupBy("taxi_id", "day__").agg(F.sum("fresh__").alias("n__")), ["taxi_id", "day__"], "left")
    before = F.coalesce(F.sum("n__").over(by_day.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    state = counts.select("taxi_id", "day__", "carried__", before.alias("before__"), F.coalesce(F.sum("n__").over(Window.partitionBy("taxi_id")), F.lit(0)).alias("periods"))
    records = trace.select("taxi_id", day("t").alias("day__"), F.col("t").alias("at__"), F.lit(1).alias("kind__"), F.lit(None).cast("timestamp").alias("et__"), F.struct(*columns).alias("r__"), F.col("rec_id").alias("tie__"), F.lit(0).cast("long").alias("fresh__"))
    marks = begun.select("taxi_id", "day__", F.col("st").alias("at__"), F.lit(0).alias("kind__"), F.col("et").alias("et__"), F.lit(None).cast(records.schema["r__"].dataType).alias("r__"), F.col("meter_id").alias("tie__"), "fresh__")
    so_far = Window.partitionBy("taxi_id", "day__").orderBy("at__", "kind__", "tie__").rowsBetween(Window.unboundedPreceding, 0)
    both = records.unionByName(marks).withColumns({"reach__": F.max("et__").over(so_far), "own__": F.sum("fresh__").over(so_far)}).where("kind__ = 1").join(state, ["taxi_id", "day__"])
    metered = F.coalesce(F.col("at__") <= F.greatest("reach__", "carried__"), F.lit(False))
    return both.select("taxi_id", "r__.*", metered.alias("metered"), (F.col("before__") + F.col("own__")).alias("period"), "periods")


def locate_period_bucket(trace: DataFrame, meter: DataFrame, bucket_s: int = 3600) -> DataFrame:
    """Adds metered and period by an equi join on taxi and time bucket: no taxi's history meets in one place."""
    m = merge_meter_intervals(meter)
    slot = lambda c: F.floor(F.unix_micros(c) / (bucket_s * 1_000_000))
    spread = m.withColumn("slot", F.explode(F.sequence(slot("st"), slot("et")))).select("taxi_id", "slot", "period", "st", "et")
    found = trace.withColumn("slot", slot("t")).alias("r").join(spread.alias("m"), _covers() & (F.col("r.slot") == F.col("m.slot")), "left")
    return found.select("r.*", F.col("m.period").isNotNull().alias("metered"), F.col("m.period").alias("period")).drop("slot")


def locate_period_array(trace: DataFrame, meter: DataFrame, broadcast: bool | None = None) -> DataFrame:
    """Adds metered and period from each taxi's sorted interval array (broadcast if the counted taxis allow it)."""
    m = merge_meter_intervals(meter).groupBy("taxi_id").agg(F.array_sort(F.collect_list(F.struct("st", "et", "period"))).alias("spans"))
    if broadcast is None:
        broadcast = meter.count() <= BROADCAST_ROWS
    found = trace.join(F.broadcast(m) if broadcast else m, "taxi_id", "left")
    hit = F.filter("spans", lambda s: (s["st"] <= F.col("t")) & (F.col("t") <= s["et"]))
    return found.withColumn("hit", F.coalesce(hit, F.array().cast(found.schema["spans"].dataType))).select(*trace.columns, (F.size("hit") > 0).alias("metered"), F.try_element_at("hit", F.lit(1))["period"].alias("period"))


@dataclass(frozen=True)
class Stats:
    """What the choice of a metering plan looks at."""

    meter_rows: int
    largest_share: float  # of all records, the busiest taxi's


def gather_stats(trace: DataFrame, meter: DataFrame) -> Stats:
    top = trace.groupBy("taxi_id").agg(F.count("*").alias("n")).agg(F.max("n").alias("top"), F.sum("n").alias("all")).first()
    return Stats(meter.count(), (top["top"] or 0) / max(1, top["all"] or 0))


def plan_locate(stats: Stats, hot: float = 0.05):
    """The plan for these sizes: interval arrays while they can be broadcast, windows by day when one taxi is hot, else as-of."""
    if stats.meter_rows <= BROADCAST_ROWS // 50:
        return locate_period_array
    return locate_period_days if stats.largest_share > hot else locate_period_asof


def _numbered(located: DataFrame, max_gap_s: int | None) -> DataFrame:
    """Adds traj_no and seq; located has one kind of record.

    A trajectory begins with a taxi's first record, with another period, or after a silence longer than max_gap_s; traj_no
    counts them by taxi from 1.
    """
    w = Window.partitionBy("taxi_id").orderBy("t", "rec_id")
    fresh = F.lag("period").over(w).isNull() | (F.lag("period").over(w) != F.col("period"))
    if max_gap_s is not None:
        fresh = fresh | (F.unix_micros("t") - F.unix_micros(F.lag("t").over(w)) > max_gap_s * 1_000_000)
    numbered = located.withColumn("fresh", fresh.cast("long")).withColumn("traj_no", F.sum("fresh").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.withColumn("seq", F.row_number().over(Window.partitionBy("taxi_id", "traj_no").orderBy("t", "rec_id"))).drop("fresh", "period", "periods", "metered")


def unmetered_trajectories(trace: DataFrame, meter: DataFrame, edges: str = "drop", max_gap_s: int | None = None, locate=locate_period_asof) -> DataFrame:
    """Records without a meter as (taxi_id, traj_no, seq); with edges='drop' only those between two metered periods.

    locate is any form that gives period and periods: as-of, or by days for hot taxis.
    """
    left = locate(trace, meter).where("not metered")
    if edges == "drop":
        left = left.where("period > 0 and period < periods")
    return _numbered(left, max_gap_s)


def metered_trajectories(trace: DataFrame, meter: DataFrame) -> DataFrame:
    """Records under a meter as (taxi_id, traj_no, seq)."""
    return _numbered(locate_period_asof(trace, meter).where("metered"), None)


def is_fraud_trajectory(trajectories: DataFrame) -> DataFrame:
    """Whether all records of a trajectory are unmetered and occupied (these are unmetered already)."""
    return trajectories.groupBy("taxi_id", "traj_no").agg(F.count("*").alias("n"), F.every("occupied").alias("fraud"))


def offmeter_runs(trajectories: DataFrame, min_records: int = 2) -> DataFrame:
    """Maximal runs of occupied records of each trajectory."""
    w = Window.partitionBy("taxi_id", "traj_no").orderBy("seq")
    vacant = F.sum((~F.col("occupied")).cast("long")).over(w.rowsBetween(Window.unboundedPreceding, 0))
    runs = trajectories.withColumn("island", vacant).where("occupied").groupBy("taxi_id", "traj_no", "island")
    return runs.agg(F.min("seq").alias("seq_from"), F.max("seq").alias("seq_to"), F.count("*").alias("n"), F.min("t").alias("t_from"), F.max("t").alias("t_to")).where(F.col("n") >= min_records).drop("island")


def longest_offmeter_run(trajectories: DataFrame, min_records: int = 2) -> DataFrame:
    """The longest of them, the earliest of equals."""
    w = Window.partitionBy("taxi_id", "traj_no").orderBy(F.desc("n"), "seq_from")
    return offmeter_runs(trajectories, min_records).withColumn("rank", F.row_number().over(w)).where("rank = 1").drop("rank")


def slice_trajectory(trajectories: DataFrame, s: int, d: int) -> DataFrame:
    """Records s to d of each trajectory (1-based, s < d)."""
    if not 1 <= s < d:
        raise ValueError("a sub-trajectory needs 1 <= s < d")
    return trajectories.where(F.col("seq").between(s, d))
