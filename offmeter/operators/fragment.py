"""Trajectories into legs, legs into unit segments of constant length."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offmeter.functions.geo import great_circle_km

UNIT = ("taxi_id", "traj_no", "unit_seq")


def legs(matched: DataFrame) -> DataFrame:
    """One row for each step between consecutive records, lengths in whole millimetres (sums are exact).

    Needs mlat, mlon and node; a step between neighbouring nodes runs along the road of that name.
    """
    w = Window.partitionBy("taxi_id", "traj_no").orderBy("seq")
    carried = {"t1": "t", "lat1": "mlat", "lon1": "mlon", "node1": "node", "o1": "occupied"} | ({"truth1": "truth"} if "truth" in matched.columns else {})
    out = matched.withColumns({k: F.lead(v).over(w) for k, v in carried.items()}).where("t1 is not null")
    out = out.withColumnsRenamed({"t": "t0", "mlat": "lat0", "mlon": "lon0", "node": "node0", "occupied": "o0"} | ({"truth": "truth0"} if "truth" in matched.columns else {}))
    rows, cols = F.abs(F.floor(F.col("node0") / 10) - F.floor(F.col("node1") / 10)), F.abs(F.col("node0") % 10 - F.col("node1") % 10)
    return out.withColumns({"mm": F.round(great_circle_km("lat0", "lon0", "lat1", "lon1") * 1e6).cast("long"), "edge_id": F.when(rows + cols == 1, F.col("node0") * 100 + F.col("node1"))})


def fragment(steps: DataFrame, w: float = 1.0, by: str = "distance", tail: str = "keep") -> DataFrame:
    """Adds unit_seq: steps go to the piece in which they begin.  w is in km, seconds or records; tail='drop' removes a short last piece."""
    order = Window.partitionBy("taxi_id", "traj_no").orderBy("seq")
    whole = Window.partitionBy("taxi_id", "traj_no")
    if by == "distance":
        size = round(w * 1_000_000)
        at, total = F.coalesce(F.sum("mm").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)), F.sum("mm").over(whole)
    elif by == "time":
        size = round(w * 1_000_000)
        start = F.min(F.unix_micros("t0")).over(whole)
        at, total = F.unix_micros("t0") - start, F.max(F.unix_micros("t1")).over(whole) - start
    elif by == "records":
        size = int(w)
        at, total = F.col("seq") - 1, F.count("*").over(whole)
    else:
        raise ValueError("by must be distance, time or records")
    out = steps.withColumns({"at__": at, "total__": total}).withColumn("unit_seq", F.floor(F.col("at__") / size))
    if "route" in out.columns:
        out = _entered(out)
    if tail == "drop":
        out = out.where((F.col("unit_seq") + 1) * size <= F.col("total__"))
    elif tail != "keep":
        raise ValueError("tail must be keep or drop")
    return out.drop("at__", "total__")


def _entered(steps: DataFrame) -> DataFrame:
    """Adds roads: those of a step's route that its piece wasn't on already."""
    own = F.transform("route", lambda x: x["edge_id"])
    w = Window.partitionBy(*UNIT).orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.try_element_at("own__", F.lit(-1)), ignorenulls=True).over(w)
    listed = steps.withColumn("own__", own).withColumn("last__", last)
    again = F.coalesce(F.try_element_at("own__", F.lit(1)) == F.col("last__"), F.lit(False))
    return listed.withColumn("roads", F.when(again, F.slice("own__", F.lit(2), F.size("own__"))).otherwise(F.col("own__"))).drop("own__", "last__")


def shape(pieces: DataFrame) -> DataFrame:
    """The straight lines driven, in order of (seq, pos): a step's own ends, or the road pieces of its route."""
    if "route" not in pieces.columns:
        return pieces.withColumn("pos", F.lit(0))
    return pieces.select(*UNIT, "seq", F.posexplode("route").alias("pos", "x")).select(*UNIT, "seq", "pos", "x.mm", "x.lat0", "x.lon0", "x.lat1", "x.lon1")


def units(pieces: DataFrame) -> DataFrame:
    """One row for each unit segment: ends, length, matched end points, and shares of occupied records."""
    last = lambda c: F.max_by(c, "seq")
    share = lambda p: (F.sum(F.col(f"{p}0").cast("int")) + last(F.col(f"{p}1").cast("int"))) / (F.count("*") + 1)
    extra = [share("truth").alias("truth_share")] if "truth0" in pieces.columns else []
    return pieces.groupBy(*UNIT).agg(
        F.min("t0").alias("t_from"), F.max("t1").alias("t_to"), (F.count("*") + 1).alias("n_rec"), F.sum("mm").alias("mm"),
        F.min_by("lat0", "seq").alias("lat0"), F.min_by("lon0", "seq").alias("lon0"), last("lat1").alias("lat1"), last("lon1").alias("lon1"),
        (F.sum(F.size("roads")) if "roads" in pieces.columns else F.count("edge_id")).alias("n_edges"), share("o").alias("occupied_share"), *extra,
    )


def unit_paths(pieces: DataFrame) -> DataFrame:
    """The roads of each piece in order: pos from 1."""
    if "roads" in pieces.columns:
        rows = pieces.select(*UNIT, "seq", F.posexplode("roads").alias("k", "edge_id"))
        return rows.withColumn("pos", F.row_number().over(Window.partitionBy(*UNIT).orderBy("seq", "k"))).drop("k")
    w = Window.partitionBy(*UNIT).orderBy("seq")
    return pieces.where("edge_id is not null").select(*UNIT, "seq", "edge_id").withColumn("pos", F.row_number().over(w))
