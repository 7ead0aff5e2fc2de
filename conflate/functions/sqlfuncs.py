"""SQL functions for users of plain SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession

from conflate.functions.geodesy import EARTH_M

FUNCTIONS = {
    "ground_distance(lon1 double, lat1 double, lon2 double, lat2 double) returns double":
        f"2 * {EARTH_M} * asin(sqrt(pow(sin(radians(lat2 - lat1) / 2), 2) + cos(radians(lat1)) * cos(radians(lat2)) * pow(sin(radians(lon2 - lon1) / 2), 2)))",
    "bearing_deg(dx double, dy double) returns double": "pmod(degrees(atan2(dy, dx)), 360)",
    "angle_diff(a double, b double) returns double": "least(abs(a - b) % 360, 360 - abs(a - b) % 360)",
    "cell_id(x bigint, size bigint) returns bigint": "floor(x / size)",
    "cell_depth(points bigint, per_cell bigint) returns int": "cast(greatest(0, floor(log(4, points / per_cell) + 1e-9)) as int)",
}


def register(spark: SparkSession) -> list[str]:
    """Create the temporary functions; returns their names."""
    for head, body in FUNCTIONS.items():
        spark.sql(f"create or replace temporary function {head} return {body}")
    return [h.split("(")[0] for h in FUNCTIONS]
