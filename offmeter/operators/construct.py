"""From detected pieces to suspected rides: confidence, extension in closed form, runs, and the loop it is checked against."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from offmeter.operators import hidden

TRAJ = ("taxi_id", "traj_no")


def confidence(fr_o="fr_o", fr_v="fr_v", likelihood="likelihood") -> Column:
    o, v, p = (F.col(x) if isinstance(x, str) else x for x in (fr_o, fr_v, likelihood))
    return (F.lit(1.0) + o - v) * p


def extend_detected(scored: DataFrame, eps: float | None = 0.5, strict: bool = False) -> DataFrame:
    """Adds occupied: detected pieces, and pieces joined to one by an unbroken row of passes (confidence at least eps).

    Pieces between two detected ones form a gap.  A piece passes from the left if no piece of its gap up to it fails, from
    the right if none from it on does; open gaps at the ends count from their detected side only.  eps=None extends nothing.
    """
    if eps is None:
        return scored.withColumn("occupied", F.col("detected"))
    passes = F.col("confidence") > eps if strict else F.col("confidence") >= eps
    w = Window.partitionBy(*TRAJ).orderBy("unit_seq")
    numbered = scored.withColumns({"gap__": F.sum(F.col("detected").cast("long")).over(w.rowsBetween(Window.unboundedPreceding, 0)), "all__": F.sum(F.col("detected").cast("long")).over(Window.partitionBy(*TRAJ)), "fail__": (~F.col("detected") & ~F.coalesce(passes, F.lit(False))).cast("long")})
    inside = Window.partitionBy(*TRAJ, "gap__").orderBy("unit_seq").rowsBetween(Window.unboundedPreceding, 0)
    back = Window.partitionBy(*TRAJ, "gap__").orderBy(F.desc("unit_seq")).rowsBetween(Window.unboundedPreceding, 0)
    # in descending order the detected piece that opens the gap comes last and does not fail
    both = numbered.withColumns({"left__": F.sum("fail__").over(inside), "right__": F.sum("fail__").over(back)})
    reached = ((F.col("gap__") > 0) & (F.col("left__") == 0)) | ((F.col("gap__") < F.col("all__")) & (F.col("right__") == 0))
    return both.withColumn("occupied", F.col("detected") | reached).drop("gap__", "all__", "fail__", "left__", "right__")


def connect_runs(extended: DataFrame, gamma: float = 1, length: str = "segments", strict: bool = False) -> DataFrame:
    """Maximal runs of occupied pieces that are long enough (pieces or km): ride_id is the rank of the run in its trajectory."""
    w = Window.partitionBy(*TRAJ).orderBy("unit_seq")
    vacant = F.sum((~F.col("occupied")).cast("long")).over(w.rowsBetween(Window.unboundedPreceding, 0))
    runs = extended.withColumn("island", vacant).where("occupied").groupBy(*TRAJ, "island")
    runs = runs.agg(F.min("unit_seq").alias("unit_from"), F.max("unit_seq").alias("unit_to"), F.count("*").alias("n_units"), F.sum("mm").alias("mm"), F.min("t_from").alias("t_from"), F.max("t_to").alias("t_to"))
    if length not in ("segments", "km"):
        raise ValueError("length must be segments or km")
    size = F.col("n_units") if length == "segments" else F.col("mm") / 1e6
    kept = runs.where(size > gamma if strict else size >= gamma)
    return kept.withColumn("ride_id", F.row_number().over(Window.partitionBy(*TRAJ).orderBy("unit_from"))).drop("island")


def construct_rides(scored: DataFrame, eps: float | None = 0.5, gamma: float = 1, length: str = "segments", strict: bool = False, longest_only: bool = False) -> DataFrame:
    rides = connect_runs(extend_detected(scored, eps, strict), gamma, length, strict)
    if longest_only:
        w = Window.partitionBy(*TRAJ).orderBy(F.desc("n_units"), "unit_from")
        rides = rides.withColumn("rank", F.row_number().over(w)).where("rank = 1").drop("rank")
    return rides


def extend_by_search(detected: list[bool], confidence_: list[float], eps: float) -> list[bool]:
    """The extension by explicit search from each detected piece, for tests: outward until a fail or another detected piece."""
    state = list(detected)
    for start in (k for k, d in enumerate(detected) if d):
        for step in (-1, 1):
            at = start + step
            while 0 <= at < len(detected) and not detected[at]:
                if not (confidence_[at] is not None and confidence_[at] >= eps):
                    break
                state[at] = True
                at += step
    return state


def construct_rides_loop(scored: DataFrame, eps: float, gamma: float = 1, rows: int = hidden.ROWS) -> DataFrame:
    """The same rides by search along each trajectory, a plain loop to check the closed form against; about `rows` pieces are read at once."""
    columns = ("unit_from", "unit_to", "n_units", "mm", "ride_id")

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in hidden.whole_trajectories(batches, rows):
            first = np.flatnonzero(hidden.changes(*[hidden.key_of(table, c) for c in TRAJ])).tolist()
            unit, detected, confidence_, mm = (table[c].to_pylist() for c in ("unit_seq", "detected", "confidence", "mm"))
            at, out = [], []
            for a, b in zip(first, [*first[1:], len(unit)]):
                state, start, n = [*extend_by_search(detected[a:b], confidence_[a:b], eps), False], None, 0
                for k, on in enumerate(state, a):
                    if on and start is None:
                        start = k
                    elif not on and start is not None:
                        if k - start >= gamma:
                            n += 1
                            at.append(start)
                            out.append((unit[start], unit[k - 1], k - start, sum(mm[start:k]), n))
                        start = None
            taken = [table[c].take(pa.array(at, pa.int64())) for c in TRAJ]
            yield from pa.table([*taken, *[pa.array([r[k] for r in out], pa.int64()) for k in range(len(columns))]], [*TRAJ, *columns]).to_batches()

    long = lambda c: F.col(c).cast("long").alias(c)
    pieces = scored.select(*map(long, (*TRAJ, "unit_seq")), "detected", "confidence", long("mm"))
    return hidden.in_order(pieces, TRAJ, ("unit_seq",)).mapInArrow(solve, ", ".join(f"{c} long" for c in (*TRAJ, *columns)))
