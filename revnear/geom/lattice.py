"""Integer geometry as Column expressions; everything stays inside generated code."""

from __future__ import annotations

import math

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

INFINITE = float("inf")


def d2(ax, ay, bx, by) -> Column:
    """Squared distance."""
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def prunes(px, py, fx, fy, qx, qy) -> Column:
    """The facility is strictly closer to the point than the site is."""
    gx, gy = fx - qx, fy - qy
    return 2 * ((px - qx) * gx + (py - qy) * gy) > gx * gx + gy * gy


def prunes_box(xmin, ymin, xmax, ymax, fx, fy, qx, qy) -> Column:
    """The facility prunes each point of the box: the corner where its half-plane is shallowest is inside."""
    gx, gy = fx - qx, fy - qy
    cx = F.when(gx >= 0, xmin).otherwise(xmax) - qx
    cy = F.when(gy >= 0, ymin).otherwise(ymax) - qy
    return 2 * (cx * gx + cy * gy) > gx * gx + gy * gy


def mindist2(x, y, xmin, ymin, xmax, ymax) -> Column:
    dx = F.greatest(xmin - x, x - xmax, F.lit(0))
    dy = F.greatest(ymin - y, y - ymax, F.lit(0))
    return dx * dx + dy * dy


def maxdist2(x, y, xmin, ymin, xmax, ymax) -> Column:
    dx = F.greatest(F.abs(xmin - x), F.abs(xmax - x))
    dy = F.greatest(F.abs(ymin - y), F.abs(ymax - y))
    return dx * dx + dy * dy


def sector12(dx, dy) -> Column:
    """Which of twelve half-open 30 degree sectors, by signs and integer comparisons alone."""
    xx, yy = dx * dx, dy * dy
    first = F.when(3 * yy < xx, 0).when(yy < 3 * xx, 1).otherwise(2)  # dx > 0, dy >= 0
    turned = F.when(3 * xx < yy, 0).when(xx < 3 * yy, 1).otherwise(2)  # dx <= 0, dy > 0
    return (
        F.when((dx > 0) & (dy >= 0), first)
        .when((dx <= 0) & (dy > 0), 3 + turned)
        .when((dx < 0) & (dy <= 0), 6 + first)
        .when((dx >= 0) & (dy < 0), 9 + turned)
        .otherwise(0)
    )


def sector6(dx, dy) -> Column:
    return F.floor(sector12(dx, dy) / 2).cast("int")


def sector_t(dx, dy, t: int) -> Column:
    """Sector for any number of wedges; 6 and 12 are exact, others use the angle."""
    if t == 12:
        return sector12(dx, dy)
    if t == 6:
        return sector6(dx, dy)
    turn = F.pmod(F.degrees(F.atan2(dy, dx)) + 360, F.lit(360.0)) * t / 360
    return F.least(F.floor(turn), F.lit(t - 1)).cast("int")


def directions(t: int) -> list[tuple[float, float]]:
    return [(math.cos(2 * math.pi * s / t), math.sin(2 * math.pi * s / t)) for s in range(t + 1)]


def upper_arc(gx, gy, s: int, t: int = 12) -> Column:
    """Radius beyond which a facility at (gx, gy) from the site prunes everything in sector s; infinite if none."""
    (ax, ay), (bx, by) = directions(t)[s : s + 2]
    low = F.least(gx * ax + gy * ay, gx * bx + gy * by)
    return F.when(low > 0, (gx * gx + gy * gy) / (2 * low)).otherwise(F.lit(INFINITE))


def lower_arc(gx, gy, s: int, own, t: int = 12) -> Column:
    """Radius within which it prunes nothing in sector s. own: the facility's sector."""
    (ax, ay), (bx, by) = directions(t)[s : s + 2]
    n2, high = gx * gx + gy * gy, F.greatest(gx * ax + gy * ay, gx * bx + gy * by)
    return F.when(own == s, F.sqrt(n2) / 2).when(high > 0, n2 / (2 * high)).otherwise(F.lit(INFINITE))


def morton(x, y, bits: int = 27) -> Column:
    """Interleaved bits of two non-negative lattice coordinates."""
    out = F.lit(0).cast("long")
    for b in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(x, b).bitwiseAND(F.lit(1)).cast("long"), 2 * b))
        out = out.bitwiseOR(F.shiftleft(F.shiftright(y, b).bitwiseAND(F.lit(1)).cast("long"), 2 * b + 1))
    return out


#: The same as SQL functions that Catalyst inlines.
SQL_FUNCTIONS = {
    "d2": ("ax BIGINT, ay BIGINT, bx BIGINT, by_ BIGINT", "BIGINT", "(ax - bx) * (ax - bx) + (ay - by_) * (ay - by_)"),
    "prunes": (
        "px BIGINT, py BIGINT, fx BIGINT, fy BIGINT, qx BIGINT, qy BIGINT",
        "BOOLEAN",
        "2 * ((px - qx) * (fx - qx) + (py - qy) * (fy - qy)) > (fx - qx) * (fx - qx) + (fy - qy) * (fy - qy)",
    ),
    "penalised_cost": ("cpu_ms DOUBLE, accesses BIGINT, penalty_ms DOUBLE", "DOUBLE", "cpu_ms + accesses * penalty_ms"),
}


def register_functions(spark: SparkSession) -> None:
    for name, (arguments, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")
