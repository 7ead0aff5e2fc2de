"""Table functions: one row in, many out, for use from SQL."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="level int, cell bigint")
class Ancestors:
    """Cells of a deepest-level code at every level of the pyramid, top first."""

    def eval(self, code: int, depth: int, branching: int) -> Iterator[tuple[int, int]]:
        if code is not None:
            for level in range(depth + 1):
                yield level, code // branching ** (depth - level)


@udtf(returnType="px bigint, py bigint")
class LinePixels:
    """Pixels under a line from one to another, both ends included, one for each step of the longer side."""

    def eval(self, x0: int, y0: int, x1: int, y1: int) -> Iterator[tuple[int, int]]:
        n = max(abs(x1 - x0), abs(y1 - y0), 1)
        last = None
        for i in range(n + 1):
            at = (x0 + (x1 - x0) * i // n, y0 + (y1 - y0) * i // n)
            if at != last:
                yield at
            last = at


def register(spark: SparkSession) -> None:
    spark.udtf.register("ancestors", Ancestors)
    spark.udtf.register("line_pixels", LinePixels)
