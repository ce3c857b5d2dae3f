"""Distances, bearings and projections as Column expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

from offmeter.model import EARTH_KM


def great_circle_km(lat1, lon1, lat2, lon2) -> Column:
    lat1, lon1, lat2, lon2 = (F.col(x) if isinstance(x, str) else x for x in (lat1, lon1, lat2, lon2))
    a = F.pow(F.sin(F.radians(lat2 - lat1) / 2), F.lit(2)) + F.cos(F.radians(lat1)) * F.cos(F.radians(lat2)) * F.pow(F.sin(F.radians(lon2 - lon1) / 2), F.lit(2))
    return F.lit(2 * EARTH_KM) * F.asin(F.least(F.lit(1.0), F.sqrt(a)))


def bearing_deg(lat1, lon1, lat2, lon2) -> Column:
    """Direction from the first point to the second on a local plane, degrees in [0, 360)."""
    lat1, lon1, lat2, lon2 = (F.col(x) if isinstance(x, str) else x for x in (lat1, lon1, lat2, lon2))
    x, y = (lon2 - lon1) * F.cos(F.radians((lat1 + lat2) / 2)), lat2 - lat1
    turn = F.degrees(F.atan2(x, y))
    return F.when(turn < 0, turn + 360).otherwise(turn)


def turning_angle(first: Column, second: Column) -> Column:
    """Change of direction between two bearings, 0 (straight on) to 180."""
    d = F.abs(second - first)
    return F.least(d, F.lit(360.0) - d)


def project_point(lat, lon, a_lat, a_lon, b_lat, b_lon) -> tuple[Column, Column, Column]:
    """(share along a-b, lat, lon) of the nearest point of the road a-b on a local plane."""
    lat, lon, a_lat, a_lon, b_lat, b_lon = (F.col(x) if isinstance(x, str) else x for x in (lat, lon, a_lat, a_lon, b_lat, b_lon))
    scale = F.cos(F.radians(a_lat))
    dx, dy, px, py = (b_lon - a_lon) * scale, b_lat - a_lat, (lon - a_lon) * scale, lat - a_lat
    length = dx * dx + dy * dy
    share = F.when(length > 0, F.greatest(F.lit(0.0), F.least(F.lit(1.0), (px * dx + py * dy) / length))).otherwise(F.lit(0.0))
    return share, a_lat + share * (b_lat - a_lat), a_lon + share * (b_lon - a_lon)


def emission(dist_km: Column, sigma: float) -> Column:
    """Log density of a snap distance under a normal error."""
    return -F.lit(0.5) * F.pow(dist_km / F.lit(sigma), F.lit(2)) - F.lit(math.log(sigma * math.sqrt(2 * math.pi)))


def transition(route_km: Column, straight_km: Column, beta: float) -> Column:
    """Log density of the gap between route and straight distance under an exponential law."""
    return -F.abs(route_km - straight_km) / F.lit(beta) - F.lit(math.log(beta))


def logistic(z: Column) -> Column:
    return F.lit(1.0) / (F.lit(1.0) + F.exp(-z))


SQL_FUNCTIONS = {
    "great_circle_km": f"(a DOUBLE, b DOUBLE, c DOUBLE, d DOUBLE) RETURNS DOUBLE RETURN {2 * EARTH_KM} * asin(least(1.0D, sqrt(pow(sin(radians(c - a) / 2), 2) + cos(radians(a)) * cos(radians(c)) * pow(sin(radians(d - b) / 2), 2))))",
    "time_slot": "(from_us BIGINT, to_us BIGINT, delta_s INT) RETURNS BIGINT RETURN CAST(floor(pmod(floor(greatest(from_us, to_us) / 1000000), 86400) / delta_s) AS BIGINT)",
    "confidence": "(fr_o DOUBLE, fr_v DOUBLE, likelihood DOUBLE) RETURNS DOUBLE RETURN (1 + fr_o - fr_v) * likelihood",
}


def register_sql_functions(spark) -> None:
    """Temporary SQL functions of the same names and meanings."""
    for name, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
