"""Column functions that Spark lacks: a portable random sequence, orientation, convex hulls and hull tests.

Coordinates are BIGINT of at most 10^9 in magnitude, so that twice an area stays below 2^63.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed values of the random sequence: a prime modulus and multipliers.
MODULUS, FIRST, OFFSET, LAST = 2147483647, 48271, 16807, 69621
CORNER = "struct<x:bigint,y:bigint,v:bigint>"


def lcg(k: Column | str, stream: int) -> Column:
    """A reproducible number in 0 .. 2^31 - 2 for the key ``k``; every ``stream`` gives another sequence."""
    k = F.col(k) if isinstance(k, str) else k
    return ((k.cast("long") + 1) * F.lit(FIRST).cast("long") % MODULUS * (2 * stream + OFFSET) % MODULUS) * LAST % MODULUS


def lcg_sql(k: str, stream: int) -> str:
    return f"((((({k}) + 1) * {FIRST}) % {MODULUS} * {2 * stream + OFFSET}) % {MODULUS} * {LAST}) % {MODULUS}"


def ccw(x1, y1, x2, y2, x3, y3) -> Column:
    """Twice the signed area of three points: positive if they turn left."""
    return (x2 - x1) * (y3 - y1) - (x3 - x1) * (y2 - y1)


def _chain(points: str) -> str:
    left = "(st[i].x - st[i - 1].x) * (p.y - st[i - 1].y) - (p.x - st[i - 1].x) * (st[i].y - st[i - 1].y) > 0"
    return f"aggregate({points}, cast(array() as array<{CORNER}>), (st, p) -> CASE WHEN size(st) < 2 THEN concat(st, array(p)) ELSE concat(slice(st, 1, 1 + size(filter(sequence(1, size(st) - 1), i -> {left}))), array(p)) END)"


def hull_of(points: str) -> Column:
    """Corners, counter-clockwise, of an array of distinct ``(x, y, v)`` in column ``points``; collinear points give two.

    The part of a chain that survives a new point is a prefix, and its length is a count of left turns, so no loop is
    needed to pop corners.
    """
    return F.expr(f"CASE WHEN size({points}) < 2 THEN {points} ELSE concat(slice(lower, 1, size(lower) - 1), slice(upper, 1, size(upper) - 1)) END".replace("lower", "__mp_lower").replace("upper", "__mp_upper"))


def with_hull(df, points: str, out: str):
    """``df`` with the hull of the array column ``points`` and its bounding box."""
    sorted_ = df.withColumn("__mp_pts", F.array_sort(points))
    chains = sorted_.withColumn("__mp_lower", F.expr(_chain("__mp_pts"))).withColumn("__mp_upper", F.expr(_chain("reverse(__mp_pts)")))
    hull = chains.withColumn(out, hull_of("__mp_pts"))
    box = {"xmin": F.array_min(F.transform("__mp_pts", lambda p: p.x)), "xmax": F.array_max(F.transform("__mp_pts", lambda p: p.x)), "ymin": F.array_min(F.transform("__mp_pts", lambda p: p.y)), "ymax": F.array_max(F.transform("__mp_pts", lambda p: p.y))}
    return hull.withColumns(box).drop("__mp_pts", "__mp_lower", "__mp_upper", points)


def in_hull(x: str, y: str, corners: str) -> Column:
    """True inside or on a counter-clockwise hull; join on the bounding box first, which also settles flat hulls."""
    turn = f"({corners}[(i + 1) % size({corners})].x - {corners}[i].x) * ({y} - {corners}[i].y) - ({x} - {corners}[i].x) * ({corners}[(i + 1) % size({corners})].y - {corners}[i].y) >= 0"
    return F.expr(f"forall(sequence(0, size({corners}) - 1), i -> {turn})")


def morton(cx: Column, cy: Column, bits: int) -> Column:
    """Interleaved cell coordinates; the code shifted by two bits is the enclosing cell one level up."""
    code = F.lit(0).cast("long")
    for b in range(bits):
        code = code + F.shiftright(cx, b) % 2 * (1 << 2 * b) + F.shiftright(cy, b) % 2 * (1 << 2 * b + 1)
    return code
