"""Ground distance between longitudes and latitudes."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

EARTH_M = 6371008.8


def to_local(lon: Column, lat: Column, lon0: float, lat0: float) -> tuple[Column, Column]:
    """Metres east and north of an origin (equirectangular)."""
    return F.lit(EARTH_M) * F.cos(F.radians(F.lit(lat0))) * F.radians(lon - lon0), F.lit(EARTH_M) * F.radians(lat - lat0)


def to_lonlat(x_m: Column, y_m: Column, lon0: float, lat0: float) -> tuple[Column, Column]:
    """Inverse of ``to_local``."""
    return F.degrees(x_m / (F.lit(EARTH_M) * F.cos(F.radians(F.lit(lat0))))) + lon0, F.degrees(y_m / EARTH_M) + lat0


def equirect(lon1: Column, lat1: Column, lon2: Column, lat2: Column) -> Column:
    """Distance in metres on the plane of the mean latitude."""
    dx = F.radians(lon2 - lon1) * F.cos(F.radians((lat1 + lat2) / 2))
    return F.lit(EARTH_M) * F.hypot(dx, F.radians(lat2 - lat1))


def haversine(lon1: Column, lat1: Column, lon2: Column, lat2: Column) -> Column:
    """Great-circle distance in metres."""
    s1, s2 = F.sin(F.radians(lat2 - lat1) / 2), F.sin(F.radians(lon2 - lon1) / 2)
    return F.lit(2 * EARTH_M) * F.asin(F.sqrt(s1 * s1 + F.cos(F.radians(lat1)) * F.cos(F.radians(lat2)) * s2 * s2))
