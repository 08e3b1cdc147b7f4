"""Distances, cells, geohash and polygons as column expressions (no Python per row)."""

from __future__ import annotations

from math import asin, cos, degrees, radians, sin

from pyspark.sql import Column
from pyspark.sql import functions as F

EARTH_M = 6_371_000.0
DEGREE_M = 111_195.0
#: Relative widening of covers, so that rounding never loses a pair at the threshold.
SLACK = 1e-9


def haversine_m(lat1, lon1, lat2, lon2) -> Column:
    """Great-circle metres between two points in degrees."""
    lat1, lon1, lat2, lon2 = (F.radians(x) for x in (lat1, lon1, lat2, lon2))
    up, along = F.sin((lat2 - lat1) / 2), F.sin((lon2 - lon1) / 2)
    h = up * up + F.cos(lat1) * F.cos(lat2) * along * along
    return 2 * EARTH_M * F.asin(F.sqrt(F.least(F.lit(1.0), h)))


def euclidean(lat1, lon1, lat2, lon2, mode: str = "degrees") -> Column:
    """Straight-line distance: in raw degrees, or in metres on a local plane."""
    up, along = lat2 - lat1, lon2 - lon1
    if mode == "degrees":
        return F.sqrt(up * up + along * along)
    if mode != "equirect_m":
        raise ValueError(f"unknown mode {mode!r}")
    along = along * F.cos(F.radians((lat1 + lat2) / 2))
    return DEGREE_M * F.sqrt(up * up + along * along)


METRICS = {
    "haversine": haversine_m,
    "euclidean": lambda a, b, c, d: euclidean(a, b, c, d, "equirect_m"),
    "euclidean_degrees": euclidean,
}


def bearing(lat1, lon1, lat2, lon2) -> Column:
    """Initial bearing in degrees, 0 to 360, north 0."""
    p1, p2, dl = F.radians(lat1), F.radians(lat2), F.radians(lon2 - lon1)
    y = F.sin(dl) * F.cos(p2)
    x = F.cos(p1) * F.sin(p2) - F.sin(p1) * F.cos(p2) * F.cos(dl)
    turned = F.degrees(F.atan2(y, x)) + 360.0
    return turned - 360.0 * F.floor(turned / 360.0)


class Grid:
    """Rows of equal height in latitude; columns of each row about as wide as high.

    A point lies in one cell. A circle is covered by all cells that its bounding box
    touches, so a pair within the radius meets in exactly one cell.
    """

    def __init__(self, radius_m: float, factor: float = 1.0):
        self.radius_m = radius_m
        self.height = max(radius_m * factor / DEGREE_M, 1e-7)

    def _columns(self, row: Column) -> Column:
        top = F.greatest(F.abs(row * self.height - 90.0), F.abs((row + 1) * self.height - 90.0))
        wide = F.cos(F.radians(F.least(top, F.lit(90.0))))
        return F.greatest(F.lit(1), F.floor(360.0 * wide / self.height)).cast("bigint")

    def row(self, lat: Column) -> Column:
        return F.floor((lat + 90.0) / self.height).cast("bigint")

    def cell(self, lat: Column, lon: Column) -> Column:
        row = self.row(lat)
        n = self._columns(row)
        share = (lon + 180.0) / 360.0
        column = F.least(F.floor((share - F.floor(share)) * n).cast("bigint"), n - 1)
        return F.shiftleft(row, 32) + column

    def cover(self, lat: Column, lon: Column) -> Column:
        """Array of the cells that the circle of the grid's radius around a point touches."""
        reach = self.radius_m / EARTH_M
        up = degrees(reach) * (1 + SLACK)
        polar = F.abs(lat) + up >= 90.0
        half = F.degrees(F.asin(F.least(F.lit(1.0), F.lit(sin(min(reach, radians(90)))) / F.cos(F.radians(lat))))) * (1 + SLACK)
        rows = F.sequence(self.row(F.greatest(lat - up, F.lit(-90.0))), self.row(F.least(lat + up, F.lit(90.0))))

        def of_row(row: Column) -> Column:
            n = self._columns(row)
            first = F.floor((lon - half + 180.0) / 360.0 * n).cast("bigint")
            last = F.floor((lon + half + 180.0) / 360.0 * n).cast("bigint")
            whole = polar | (last - first + 1 >= n)
            low = F.when(whole, F.lit(0).cast("bigint")).otherwise(first)
            high = F.when(whole, n - 1).otherwise(last)
            return F.transform(F.sequence(low, high), lambda c: F.shiftleft(row, 32) + F.pmod(c, n))

        return F.flatten(F.transform(rows, of_row))


def cells_of_circle(lat: float, lon: float, radius_m: float, factor: float = 1.0) -> list[int]:
    """The same cover for one point in plain Python, for the table function and tests."""
    from math import floor

    height = max(radius_m * factor / DEGREE_M, 1e-7)
    reach = radius_m / EARTH_M
    up = degrees(reach) * (1 + SLACK)
    ratio = min(1.0, sin(min(reach, radians(90))) / cos(radians(lat)) if abs(lat) < 90 else 1.0)
    half = degrees(asin(ratio)) * (1 + SLACK)
    out = []
    for row in range(floor((max(lat - up, -90.0) + 90.0) / height), floor((min(lat + up, 90.0) + 90.0) / height) + 1):
        top = max(abs(row * height - 90.0), abs((row + 1) * height - 90.0))
        n = max(1, floor(360.0 * cos(radians(min(top, 90.0))) / height))
        first, last = floor((lon - half + 180.0) / 360.0 * n), floor((lon + half + 180.0) / 360.0 * n)
        if abs(lat) + up >= 90.0 or last - first + 1 >= n:
            first, last = 0, n - 1
        out += [(row << 32) + c % n for c in range(first, last + 1)]
    return out


# The alphabet of geohash strings.
GEOHASH_ALPHABET = "0123456789bcdefghjkmnpqrstuvwxyz"


def geohash(lat: Column, lon: Column, precision: int = 8) -> Column:
    """Geohash by integer arithmetic: halvings of both axes, interleaved, longitude first."""
    bits = 5 * precision
    lon_bits, lat_bits = (bits + 1) // 2, bits // 2

    def steps(value: Column, low: float, span: float, n: int) -> Column:
        at = F.floor((value - low) / span * float(1 << n)).cast("bigint")
        return F.greatest(F.lit(0), F.least(at, F.lit((1 << n) - 1)))

    x, y = steps(lon, -180.0, 360.0, lon_bits), steps(lat, -90.0, 180.0, lat_bits)
    letters = []
    for k in range(precision):
        digit = F.lit(0)
        for b in range(5):
            at = 5 * k + b
            axis, left = (x, lon_bits - 1 - at // 2) if at % 2 == 0 else (y, lat_bits - 1 - at // 2)
            digit = digit + F.shiftleft(F.shiftright(axis, left).bitwiseAND(F.lit(1)), 4 - b)
        letters.append(F.substring(F.lit(GEOHASH_ALPHABET), digit.cast("int") + 1, F.lit(1)))
    return F.concat(*letters)


def tile_id(lat: Column, lon: Column, cell_deg: float) -> Column:
    """Fixed square tile of ``cell_deg`` degrees."""
    return F.struct(F.floor((lat + 90.0) / cell_deg).cast("bigint").alias("row"), F.floor((lon + 180.0) / cell_deg).cast("bigint").alias("col"))


def point_in_polygon(x: Column, y: Column, corners: Column) -> Column:
    """Even-odd ray test; ``corners`` is an array of structs (x, y) in order."""
    ends = F.concat(F.slice(corners, 2, F.size(corners) - 1), F.slice(corners, 1, 1))

    def crosses(a: Column, b: Column) -> Column:
        spans = (a["y"] > y) != (b["y"] > y)
        return F.when(spans & (x < (b["x"] - a["x"]) * (y - a["y"]) / (b["y"] - a["y"]) + a["x"]), 1).otherwise(0)

    hits = F.aggregate(F.zip_with(corners, ends, crosses), F.lit(0), lambda s, v: s + v)
    return hits % 2 == 1
