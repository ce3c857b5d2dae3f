"""Features of unit segments: speed, arc-chord ratio, curvature, time slots, transition and cheating frequencies."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from offmeter.functions.geo import bearing_deg, great_circle_km, turning_angle
from offmeter.model import DAY_S, FEATURES
from offmeter.operators.fragment import UNIT, shape


def driving_km(units: DataFrame) -> DataFrame:
    return units.withColumn("km", F.col("mm") / 1e6)


def average_speed() -> Column:
    """km/h; null when no time passes."""
    seconds = (F.unix_micros("t_to") - F.unix_micros("t_from")) / 1e6
    return F.when(seconds > 0, F.col("mm") / 1e6 / (seconds / 3600))


def chord_km() -> Column:
    return great_circle_km("lat0", "lon0", "lat1", "lon1")


def arc_chord(cap: float | None = None) -> Column:
    """Driven over straight distance, at least 1; null for a closed loop."""
    chord = chord_km()
    ratio = F.when(chord > 1e-9, F.greatest(F.lit(1.0), F.col("mm") / 1e6 / chord))
    return ratio if cap is None else F.least(ratio, F.lit(cap))


def curvature(pieces: DataFrame, angle: str = "turn") -> DataFrame:
    """bend of each piece: sum of (angle / length of the segment before it) squared; one segment has 0.

    Divided by the chord it is the curvature.  angle='turn' is 0 straight on, 'interior' is 180 there.
    """
    moved = shape(pieces).where("mm > 0").withColumn("bearing", bearing_deg("lat0", "lon0", "lat1", "lon1"))
    w = Window.partitionBy(*UNIT).orderBy("seq", "pos")
    turn = turning_angle(F.col("bearing"), F.lead("bearing").over(w))
    if angle == "interior":
        turn = F.lit(180.0) - turn
    elif angle != "turn":
        raise ValueError("angle must be turn or interior")
    part = F.coalesce(F.pow(F.radians(turn) / (F.col("mm") / 1e6), F.lit(2)), F.lit(0.0))
    return moved.withColumn("part", part).groupBy(*UNIT).agg(F.sum("part").alias("bend"))


def time_slot(t_from: str = "t_from", t_to: str = "t_to", delta_s: int = 1800) -> Column:
    later = F.floor(F.greatest(F.unix_micros(t_from), F.unix_micros(t_to)) / 1_000_000)
    return F.floor(F.pmod(later, F.lit(DAY_S)) / delta_s)


def flatten_by_slot(value: Column, slot: Column, slots: int) -> Column:
    """The dense vector that is zero outside its slot."""
    return F.transform(F.sequence(F.lit(0), F.lit(slots - 1)), lambda h: F.when(h == slot, value).otherwise(F.lit(0.0)))


def spatial_temporal(pieces: DataFrame, units: DataFrame, delta_s: int = 1800, angle: str = "turn") -> DataFrame:
    """Units with km, speed, arc_chord, curvature and slot."""
    return with_features(units.join(curvature(pieces, angle), list(UNIT), "left"), delta_s)


def with_features(bent: DataFrame, delta_s: int) -> DataFrame:
    """The same of units that have their bend."""
    chord = chord_km()
    both = driving_km(bent)
    return both.withColumns({"speed": average_speed(), "arc_chord": arc_chord(), "curvature": F.when(chord > 1e-9, F.coalesce("bend", F.lit(0.0)) / chord), "slot": time_slot(delta_s=delta_s)}).drop("bend")


def follower_pairs(paths: DataFrame) -> DataFrame:
    """Each road of a piece with the road that follows it there."""
    w = Window.partitionBy(*UNIT).orderBy("pos")
    return paths.withColumn("follower", F.lead("edge_id").over(w)).where("follower is not null").select(*UNIT, F.col("edge_id").alias("edge"), "follower")


def pairs_in(units: DataFrame, *keep: str) -> DataFrame:
    """keep..., edge, follower: those pairs, of units that hold their roads in order as path."""
    n = F.size("path")
    each = F.arrays_zip(F.slice("path", F.lit(1), F.greatest(n - 1, F.lit(0))).alias("edge"), F.slice("path", F.lit(2), n).alias("follower"))
    return units.select(*keep, F.explode(each).alias("p")).select(*keep, "p.edge", "p.follower")


def followers(paths: DataFrame) -> DataFrame:
    return follower_pairs(paths).select("edge", "follower").distinct()


def transition_frequency(pairs: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """edge, follower, n, fr (share among the edge's followers), for each value of the columns `by`."""
    counted = pairs.groupBy(*by, "edge", "follower").agg(F.count("*").alias("n"))
    return counted.withColumn("fr", F.col("n") / F.sum("n").over(Window.partitionBy(*by, "edge")))


def transition_frequency_by_label(pairs: DataFrame, labelled: DataFrame) -> DataFrame:
    """The same for occupied and vacant pieces apart; labelled has the unit keys and label."""
    return transition_frequency(pairs.join(labelled.select(*UNIT, "label"), list(UNIT)), ("label",))


def segment_transition(units: DataFrame, pairs: DataFrame, table: DataFrame, denominator: str = "edges") -> DataFrame:
    """Adds fr_o and fr_v: mean frequency of a piece's transitions in the occupied and the vacant table; unseen pairs count 0.

    denominator='edges' divides by the piece's roads, 'transitions' by its pairs.  The table has one row for each class and
    road pair, so it is small beside the trace and the join is left to the planner.
    """
    wide = table.groupBy("edge", "follower").agg(F.max(F.when(F.col("label") == 1, F.col("fr"))).alias("o"), F.max(F.when(F.col("label") == 0, F.col("fr"))).alias("v"))
    sums = pairs.join(wide, ["edge", "follower"], "left").groupBy(*UNIT).agg(F.sum(F.coalesce("o", F.lit(0.0))).alias("so"), F.sum(F.coalesce("v", F.lit(0.0))).alias("sv"), F.count("*").alias("pairs"))
    by = F.col("n_edges") if denominator == "edges" else F.col("pairs")
    both = units.join(sums, list(UNIT), "left")
    return both.withColumns({"fr_o": F.coalesce(F.try_divide("so", by), F.lit(0.0)), "fr_v": F.coalesce(F.try_divide("sv", by), F.lit(0.0))}).drop("so", "sv", "pairs")


def cheating_frequency(labelled: DataFrame, smoothing: float = 0.0, form: str = "ratio") -> DataFrame:
    """taxi_id, n_occupied, n_vacant, frequency: occupied over vacant pieces ('ratio') or over all ('share'); null where undefined."""
    c = labelled.groupBy("taxi_id").agg(F.count_if(F.col("label") == 1).alias("n_occupied"), F.count_if(F.col("label") == 0).alias("n_vacant"))
    over = F.col("n_vacant") + (F.col("n_occupied") if form == "share" else 0) + smoothing
    return c.withColumn("frequency", F.try_divide(F.col("n_occupied") + F.lit(smoothing), over))


def transform_features(units: DataFrame, frequency: DataFrame, default: float = 0.0, features: tuple[str, ...] = FEATURES) -> DataFrame:
    """Each spatial-temporal feature times its taxi's cheating frequency; unseen taxis take `default`."""
    both = units.join(frequency.select("taxi_id", "frequency"), "taxi_id", "left").withColumn("frequency", F.coalesce("frequency", F.lit(default)))
    return both.withColumns({f: F.col(f) * F.col("frequency") for f in features})


def scale(units: DataFrame, kind: str = "standard", features: tuple[str, ...] = FEATURES, fit_on: DataFrame | None = None) -> DataFrame:
    """Features by mean and deviation ('standard'), largest size ('maxabs') or as they are ('none'), statistics from one aggregate row."""
    if kind == "none":
        return units
    if kind == "standard":
        stats = [x for f in features for x in (F.avg(f).alias(f"{f}_a"), F.coalesce(F.stddev_pop(f), F.lit(0.0)).alias(f"{f}_b"))]
    elif kind == "maxabs":
        stats = [x for f in features for x in (F.lit(0.0).alias(f"{f}_a"), F.max(F.abs(f)).alias(f"{f}_b"))]
    else:
        raise ValueError("kind must be none, standard or maxabs")
    row = (units if fit_on is None else fit_on).agg(*stats).first()
    return units.withColumns({f: (F.col(f) - F.lit(float(row[f"{f}_a"] or 0.0))) / F.lit(float(row[f"{f}_b"] or 1.0) or 1.0) for f in features})
