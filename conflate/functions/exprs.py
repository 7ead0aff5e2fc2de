"""Column expressions of the geometry: integer wherever both engines must agree."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

SECTORS = 24
_ALL = (1 << SECTORS) - 1
# Tangents of 15, 30, 45, 60 and 75 degrees in millionths.
TANGENTS = [267949, 577350, 1000000, 1732051, 3732051]


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(x)


def sector(dx, dy) -> Column:
    """Direction of (dx, dy) as one of 24 sectors of 15 degrees, counter-clockwise from east; no trigonometry."""
    dx, dy = _c(dx), _c(dy)

    def within(x: Column, y: Column) -> Column:
        return reduce(lambda a, t: a + (y * 1000000 >= x * t).cast("int"), TANGENTS, F.lit(0))

    return (
        F.when((dx > 0) & (dy >= 0), within(dx, dy)).when((dx <= 0) & (dy > 0), within(dy, -dx) + 6)
        .when((dx < 0) & (dy <= 0), within(-dx, -dy) + 12).otherwise(within(-dy, dx) + 18)
    )


def widen(mask) -> Column:
    """A sector mask with each sector's two neighbours added."""
    m = _c(mask)
    left = F.shiftleft(m, 1).bitwiseOR(F.shiftright(m, SECTORS - 1))
    right = F.shiftright(m, 1).bitwiseOR(F.shiftleft(m.bitwiseAND(F.lit(1)), SECTORS - 1))
    return m.bitwiseOR(left).bitwiseOR(right).bitwiseAND(F.lit(_ALL))


def bearings_agree(a, b, sectors: int = 1, missing: int = 0) -> Column:
    """Every direction of either mask, but for ``missing`` of them, has one of the other within so many neighbouring sectors."""
    a, b = _c(a), _c(b)

    def alone(x: Column, y: Column) -> Column:
        for _ in range(sectors):
            y = widen(y)
        left = x.bitwiseAND(F.lit(_ALL) - y)
        return left == 0 if missing == 0 else F.bit_count(left) <= missing

    return alone(a, b) & alone(b, a)


def sector_gap(a, b) -> Column:
    """Circular distance of two sectors."""
    d = F.abs(_c(a) - _c(b))
    return F.least(d, F.lit(SECTORS) - d)


def angle_diff(a, b) -> Column:
    """Circular difference of two angles in degrees, 0 to 180."""
    d = F.abs(_c(a) - _c(b)) % 360
    return F.least(d, 360 - d)


def same_dir(dx1, dy1, dx2, dy2, tan2_milli: int = 72) -> Column:
    """Directed angle below a bound, given as the square of its tangent in thousandths (72 is about 15 degrees)."""
    dot, cross = _dot_cross(dx1, dy1, dx2, dy2)
    return (dot > 0) & (cross * cross * 1000 <= dot * dot * tan2_milli)


def same_axis(dx1, dy1, dx2, dy2, tan2_milli: int = 72) -> Column:
    """As ``same_dir``, whichever way either line points."""
    dot, cross = _dot_cross(dx1, dy1, dx2, dy2)
    return (dot != 0) & (cross * cross * 1000 <= dot * dot * tan2_milli)


def _dot_cross(dx1, dy1, dx2, dy2) -> tuple[Column, Column]:
    a, b, c, d = (_c(v).cast("double") for v in (dx1, dy1, dx2, dy2))
    return a * c + b * d, a * d - b * c


def within(dx, dy, delta: int) -> Column:
    """Euclidean distance of at most delta; the box is tested first, so squares never overflow."""
    dx, dy = _c(dx), _c(dy)
    return F.abs(dx).between(0, delta) & F.abs(dy).between(0, delta) & (dx * dx + dy * dy <= delta * delta)


def in_box(x, y, x1, y1, x2, y2) -> Column:
    """Inside the closed box of two corner points in any order."""
    return _c(x).between(F.least(_c(x1), _c(x2)), F.greatest(_c(x1), _c(x2))) & _c(y).between(F.least(_c(y1), _c(y2)), F.greatest(_c(y1), _c(y2)))


def cell(x, size: int) -> Column:
    """Number of the half-open grid cell of a coordinate, also left of zero."""
    return F.floor(_c(x) / F.lit(size))


def idiv(x, by) -> Column:
    """Whole quotient of non-negative numbers."""
    return F.floor(_c(x) / _c(by)).cast("long")


def apply_scale_shift(x, y, sx, sy, tx, ty) -> tuple[Column, Column]:
    """Axis-parallel scale and shift, to whole millimetres."""
    return F.floor(_c(sx) * _c(x) + _c(tx)).cast("long"), F.floor(_c(sy) * _c(y) + _c(ty)).cast("long")


def around(size: int = 1) -> Column:
    """Array of the (2 size + 1)^2 neighbouring offsets."""
    return F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in range(-size, size + 1) for j in range(-size, size + 1)])


def cross2(ax, ay, bx, by, px, py) -> Column:
    """Twice the signed area of a, b, p."""
    return (_c(bx) - _c(ax)) * (_c(py) - _c(ay)) - (_c(by) - _c(ay)) * (_c(px) - _c(ax))


def in_triangle(ax, ay, bx, by, cx, cy, px, py) -> Column:
    """Point in the closed triangle, whichever way it turns."""
    s = [cross2(ax, ay, bx, by, px, py), cross2(bx, by, cx, cy, px, py), cross2(cx, cy, ax, ay, px, py)]
    return (F.least(*s) >= 0) | (F.greatest(*s) <= 0)


def incircle(ax, ay, bx, by, cx, cy, px, py) -> Column:
    """Sign of p against the circle of the counter-clockwise triangle a, b, c: positive inside. Exact in decimals."""
    def rel(x, y):
        dx, dy = (_c(x) - _c(px)).cast("decimal(12,0)"), (_c(y) - _c(py)).cast("decimal(12,0)")
        return dx, dy, (dx * dx + dy * dy)
    a, b, c = rel(ax, ay), rel(bx, by), rel(cx, cy)
    d = lambda u, v: (u[0] * v[1] - v[0] * u[1])
    big = lambda x: x.cast("decimal(19,0)")
    return F.signum((big(a[2]) * big(d(b, c)) - big(b[2]) * big(d(a, c)) + big(c[2]) * big(d(a, b))).cast("double"))


def resolution_bucket(mpp_milli) -> Column:
    """Map resolution class by metres a pixel."""
    m = _c(mpp_milli)
    return F.when(m <= 2000, "<=2").when(m <= 4000, "<=4").when(m <= 7000, "<=7").otherwise(">7")
