"""Geometry on integer coordinates as Column expressions; they stay inside whole-stage code."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession, functions as F


def distance2(x1: Column, y1: Column, x2: Column, y2: Column) -> Column:
    """Squared Euclidean distance (exact for BIGINT coordinates up to 2**28)."""
    return (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2)


def power_weight(d2: Column, t: float) -> Column:
    """|pq|**t from the squared length; squared lengths stay integers for t = 2."""
    return d2 if t == 2 else F.pow(d2.cast("double"), F.lit(t / 2))


def cross_sign(ax: Column, ay: Column, bx: Column, by: Column, cx: Column, cy: Column) -> Column:
    """1, 0 or -1: c lies left of, on or right of a->b."""
    return F.signum(((bx - ax) * (cy - ay) - (by - ay) * (cx - ax)).cast("double")).cast("int")


def in_disk(px: Column, py: Column, qx: Column, qy: Column, rx: Column, ry: Column) -> Column:
    """r lies inside the open disk with diameter pq."""
    return (px - rx) * (qx - rx) + (py - ry) * (qy - ry) < 0


def segments_cross(ax: Column, ay: Column, bx: Column, by: Column, cx: Column, cy: Column, dx: Column, dy: Column) -> Column:
    """Proper crossing: each segment's ends lie strictly on both sides of the other."""
    return (cross_sign(ax, ay, bx, by, cx, cy) * cross_sign(ax, ay, bx, by, dx, dy) < 0) & (cross_sign(cx, cy, dx, dy, ax, ay) * cross_sign(cx, cy, dx, dy, bx, by) < 0)


def point_segment_distance(qx: Column, qy: Column, x1: Column, y1: Column, x2: Column, y2: Column) -> Column:
    dx, dy = (x2 - x1).cast("double"), (y2 - y1).cast("double")
    along = ((qx - x1) * dx + (qy - y1) * dy) / F.greatest(dx * dx + dy * dy, F.lit(1e-300))
    u = F.greatest(F.lit(0.0), F.least(F.lit(1.0), along))
    ex, ey = qx - x1 - u * dx, qy - y1 - u * dy
    return F.sqrt(ex * ex + ey * ey)


def gauss(d: Column, r: float, norm: str = "printed") -> Column:
    """Gaussian kernel at distance d with radius r; ``printed`` normalises as in one dimension, ``2d`` as a planar density."""
    u = d / F.lit(float(r))
    scale = 0.3989422804014327 / r if norm == "printed" else 0.15915494309189535 / (r * r)
    return F.lit(scale) * F.exp(-u * u / 2)


def cell(v: Column, size: float) -> Column:
    """Grid cell index along one axis."""
    return F.floor(v / F.lit(float(size)))


def _quarter(s: Column, period: int) -> tuple[Column, Column]:
    q = F.floor(s * 4 / F.lit(float(period)))
    return q, s * 4 - q * period


def diamond_x(s: Column, period: int, rad: Column) -> Column:
    """x of the point of an L1 circle of this radius at s of a period, counter-clockwise from the positive x axis."""
    q, f = _quarter(s, period)
    d = F.when(q == 0, period - f).when(q == 1, -f).when(q == 2, f - period).otherwise(f)
    return F.floor((d * rad).cast("double") / F.lit(float(period)))


def diamond_y(s: Column, period: int, rad: Column) -> Column:
    q, f = _quarter(s, period)
    d = F.when(q == 0, f).when(q == 1, period - f).when(q == 2, -f).otherwise(f - period)
    return F.floor((d * rad).cast("double") / F.lit(float(period)))


#: SQL bodies of the scalar functions: name, arguments, result, expression.
_SQL = (
    ("vr_dist2", "x1 BIGINT, y1 BIGINT, x2 BIGINT, y2 BIGINT", "BIGINT", "(x1-x2)*(x1-x2) + (y1-y2)*(y1-y2)"),
    ("vr_len", "x1 BIGINT, y1 BIGINT, x2 BIGINT, y2 BIGINT", "DOUBLE", "sqrt(CAST((x1-x2)*(x1-x2) + (y1-y2)*(y1-y2) AS DOUBLE))"),
    ("vr_pow_weight", "dx BIGINT, dy BIGINT, t DOUBLE", "DOUBLE", "pow(CAST(dx*dx + dy*dy AS DOUBLE), t/2)"),
    ("vr_orient", "ax BIGINT, ay BIGINT, bx BIGINT, by_ BIGINT, cx BIGINT, cy BIGINT", "INT", "CAST(signum((bx-ax)*(cy-ay) - (by_-ay)*(cx-ax)) AS INT)"),
    ("vr_in_diametral", "px BIGINT, py BIGINT, qx BIGINT, qy BIGINT, rx BIGINT, ry BIGINT", "BOOLEAN", "(px-rx)*(qx-rx) + (py-ry)*(qy-ry) < 0"),
    ("vr_gauss", "d DOUBLE, r DOUBLE", "DOUBLE", "0.3989422804014327 / r * exp(-d*d / (2*r*r))"),
    ("vr_cell", "v DOUBLE, size DOUBLE", "BIGINT", "CAST(floor(v / size) AS BIGINT)"),
)


def register(spark: SparkSession) -> list[str]:
    """Create the scalar functions as temporary SQL functions, which Catalyst inlines."""
    for name, args, result, body in _SQL:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {result} RETURN {body}")
    return [f[0] for f in _SQL]
