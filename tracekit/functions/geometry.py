"""Planar geometry as column expressions over millimetre coordinates."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

EARTH_M = 6_371_008.8


def col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def distance_m(ax, ay, bx, by) -> Column:
    dx, dy = (col(bx) - col(ax)).cast("double"), (col(by) - col(ay)).cast("double")
    return F.sqrt(dx * dx + dy * dy) / 1000.0


def cross_mm2(ax, ay, bx, by, cx, cy) -> Column:
    """Twice the signed area of a triangle, exact in BIGINT."""
    ax, ay, bx, by, cx, cy = map(col, (ax, ay, bx, by, cx, cy))
    return (bx - ax) * (cy - ay) - (by - ay) * (cx - ax)


def turning_angle(ax, ay, bx, by, cx, cy) -> Column:
    """Deviation from straight on at b: 0 ahead, pi back.  0 where a leg has no length."""
    ax, ay, bx, by, cx, cy = map(col, (ax, ay, bx, by, cx, cy))
    ux, uy, vx, vy = bx - ax, by - ay, cx - bx, cy - by
    return F.abs(F.atan2((ux * vy - uy * vx).cast("double"), (ux * vx + uy * vy).cast("double")))


def to_local_xy(lat, lon, lat0, lon0) -> tuple[Column, Column]:
    """Equirectangular frame around an origin, in whole millimetres; the shorter way round the antimeridian."""
    lat, lon, lat0, lon0 = (F.lit(c) if isinstance(c, (int, float)) else col(c) for c in (lat, lon, lat0, lon0))
    turn = F.pmod(lon - lon0 + 180.0, F.lit(360.0)) - 180.0
    x = F.radians(turn) * F.cos(F.radians(lat0)) * (EARTH_M * 1000.0)
    y = F.radians(lat - lat0) * (EARTH_M * 1000.0)
    return F.round(x).cast("long"), F.round(y).cast("long")


def haversine_m(lat1, lon1, lat2, lon2) -> Column:
    lat1, lon1, lat2, lon2 = (F.radians(col(c)) for c in (lat1, lon1, lat2, lon2))
    h = F.pow(F.sin((lat2 - lat1) / 2), 2) + F.cos(lat1) * F.cos(lat2) * F.pow(F.sin((lon2 - lon1) / 2), 2)
    return 2 * EARTH_M * F.asin(F.sqrt(F.least(h, F.lit(1.0))))


def foot_point(px, py, ax, ay, bx, by) -> tuple[Column, Column]:
    """(offset along a-b in metres, distance in metres) of the point of segment a-b nearest to p."""
    px, py, ax, ay, bx, by = (col(c).cast("double") for c in (px, py, ax, ay, bx, by))
    dx, dy = bx - ax, by - ay
    size = dx * dx + dy * dy
    share = F.when(size > 0, F.greatest(F.lit(0.0), F.least(F.lit(1.0), ((px - ax) * dx + (py - ay) * dy) / size))).otherwise(0.0)
    ex, ey = px - (ax + share * dx), py - (ay + share * dy)
    return share * F.sqrt(size) / 1000.0, F.sqrt(ex * ex + ey * ey) / 1000.0


def path_wkt(points: Column) -> Column:
    """LINESTRING of an array of structs with x_mm, y_mm, in metres."""
    parts = F.transform(points, lambda p: F.concat_ws(" ", F.format_string("%.3f", p["x_mm"] / 1000.0), F.format_string("%.3f", p["y_mm"] / 1000.0)))
    return F.concat(F.lit("LINESTRING ("), F.array_join(parts, ", "), F.lit(")"))
