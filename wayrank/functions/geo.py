"""Plane geometry and projection, as column expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: WGS 84 ellipsoid and the transverse Mercator zones' scale and false easting/northing.
AXIS, FLATTENING, SCALE, EASTING, NORTHING = 6_378_137.0, 1 / 298.257223563, 0.9996, 500_000.0, 10_000_000.0


def dist2(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def dist(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    return F.sqrt(dist2(ax, ay, bx, by))


def _axis_gap(v: Column, low: Column, high: Column) -> Column:
    return F.greatest(low - v, F.lit(0.0), v - high)


def rect_mindist(x: Column, y: Column, x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    dx, dy = _axis_gap(x, x0, x1), _axis_gap(y, y0, y1)
    return F.sqrt(dx * dx + dy * dy)


def rect_maxdist(x: Column, y: Column, x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    dx, dy = F.greatest(F.abs(x - x0), F.abs(x - x1)), F.greatest(F.abs(y - y0), F.abs(y - y1))
    return F.sqrt(dx * dx + dy * dy)


def exit_fraction(cx: Column, cy: Column, ix: Column, iy: Column, ox: Column, oy: Column, r: float) -> Column:
    """Share of the way from an inner point i to an outer point o at which the circle around c is reached.

    The larger root of ``|i + s (o - i) - c| = r``; the other one is not positive.
    """
    ux, uy, vx, vy = ox - ix, oy - iy, ix - cx, iy - cy
    a, b, c = ux * ux + uy * uy, ux * vx + uy * vy, vx * vx + vy * vy - F.lit(float(r)) * float(r)
    return (F.sqrt(b * b - a * c) - b) / a


def zone_of(lon: Column) -> Column:
    return (F.floor((lon + 180.0) / 6.0) % 60 + 1).cast("int")


def utm_xy(lat: Column, lon: Column, zone: Column | int) -> tuple[Column, Column]:
    """Easting and northing in a zone: the transverse Mercator series to third order in the third flattening."""
    zone = F.lit(zone) if isinstance(zone, int) else zone
    n = FLATTENING / (2 - FLATTENING)
    radius = AXIS / (1 + n) * (1 + n**2 / 4 + n**4 / 64)
    terms = (n / 2 - 2 * n**2 / 3 + 5 * n**3 / 16, 13 * n**2 / 48 - 3 * n**3 / 5, 61 * n**3 / 240)
    ecc = 2 * math.sqrt(n) / (1 + n)
    phi = lat * F.lit(math.pi / 180)
    lam = (lon - ((zone - 1) * 6.0 - 177.0)) * F.lit(math.pi / 180)
    sin = F.sin(phi)
    conformal = F.sinh(F.atanh(sin) - F.lit(ecc) * F.atanh(F.lit(ecc) * sin))
    xi, eta = F.atan2(conformal, F.cos(lam)), F.atanh(F.sin(lam) / F.sqrt(conformal * conformal + 1.0))
    east, north = eta, xi
    for j, a in enumerate(terms, 1):
        east = east + F.lit(a) * F.cos(xi * (2.0 * j)) * F.sinh(eta * (2.0 * j))
        north = north + F.lit(a) * F.sin(xi * (2.0 * j)) * F.cosh(eta * (2.0 * j))
    south = F.when(lat < 0, F.lit(NORTHING)).otherwise(F.lit(0.0))
    return F.lit(EASTING) + east * (SCALE * radius), south + north * (SCALE * radius)


def to_utm(fixes: DataFrame, lat: str = "lat", lon: str = "lon", zone: int | None = None) -> DataFrame:
    """Fixes with x and y instead of degrees; ``zone`` forces one zone, else each row has its own (column ``zone``)."""
    z = F.lit(zone) if zone else zone_of(F.col(lon))
    x, y = utm_xy(F.col(lat), F.col(lon), z)
    return fixes.select("*", z.alias("zone"), x.alias("x"), y.alias("y")).drop(lat, lon)


def wkt_point(x: Column, y: Column) -> Column:
    return F.format_string("POINT (%.3f %.3f)", x, y)


def wkt_line(points: Column) -> Column:
    """Text of an array of structs with x and y."""
    return F.concat(F.lit("LINESTRING ("), F.array_join(F.transform(points, lambda p: F.format_string("%.3f %.3f", p["x"], p["y"])), ", "), F.lit(")"))
