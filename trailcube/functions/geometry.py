"""Boxes, segments, grid rows and distances as column expressions; integers throughout, so every test is exact."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def overlaps(a: str = "", b: str = "q") -> Column:
    """Closed boxes a and b have a common point; columns are prefix + x0, y0, x1, y1."""
    c = F.col
    return (c(f"{a}x0") <= c(f"{b}x1")) & (c(f"{a}x1") >= c(f"{b}x0")) & (c(f"{a}y0") <= c(f"{b}y1")) & (c(f"{a}y1") >= c(f"{b}y0"))


def inside(a: str = "", b: str = "q") -> Column:
    c = F.col
    return (c(f"{a}x0") >= c(f"{b}x0")) & (c(f"{a}x1") <= c(f"{b}x1")) & (c(f"{a}y0") >= c(f"{b}y0")) & (c(f"{a}y1") <= c(f"{b}y1"))


def crosses(a: str = "", b: str = "q") -> Column:
    """Box a overlaps b and lies within b's range on one axis: a connected path that fills box a meets b."""
    c = F.col
    within_x = (c(f"{a}x0") >= c(f"{b}x0")) & (c(f"{a}x1") <= c(f"{b}x1"))
    within_y = (c(f"{a}y0") >= c(f"{b}y0")) & (c(f"{a}y1") <= c(f"{b}y1"))
    return overlaps(a, b) & (within_x | within_y)


def point_in(x: str, y: str, b: str = "q") -> Column:
    c = F.col
    return c(x).between(c(f"{b}x0"), c(f"{b}x1")) & c(y).between(c(f"{b}y0"), c(f"{b}y1"))


def segment_hits(ax: str, ay: str, bx: str, by: str, q: str = "q") -> Column:
    """The closed segment a-b meets the closed box: their boxes overlap and the corners are not all strictly on one
    side of the segment's line."""
    c = F.col
    box = (F.least(ax, bx) <= c(f"{q}x1")) & (F.greatest(ax, bx) >= c(f"{q}x0")) & (F.least(ay, by) <= c(f"{q}y1")) & (F.greatest(ay, by) >= c(f"{q}y0"))
    sides = [(c(bx) - c(ax)) * (c(f"{q}{v}") - c(ay)) - (c(by) - c(ay)) * (c(f"{q}{u}") - c(ax)) for u, v in (("x0", "y0"), ("x0", "y1"), ("x1", "y0"), ("x1", "y1"))]
    return box & (F.least(*sides) <= 0) & (F.greatest(*sides) >= 0)


def path_hits(xs: str, ys: str, q: str = "q") -> Column:
    """A path of stored points meets the closed box: one of its segments does."""
    c = F.col
    near = lambda a, b, lo, hi: (F.least(a, b) <= c(f"{q}{hi}")) & (F.greatest(a, b) >= c(f"{q}{lo}"))

    def hit(k: Column) -> Column:
        ax, ay, bx, by = (F.get(c(v), k + d) for d in (0, 1) for v in (xs, ys))
        sides = [(bx - ax) * (c(f"{q}{v}") - ay) - (by - ay) * (c(f"{q}{u}") - ax) for u, v in (("x0", "y0"), ("x0", "y1"), ("x1", "y0"), ("x1", "y1"))]
        return near(ax, bx, "x0", "x1") & near(ay, by, "y0", "y1") & (F.least(*sides) <= 0) & (F.greatest(*sides) >= 0)

    return F.exists(F.sequence(F.lit(0), F.size(c(xs)) - 2), hit)


def size_class(x0: str = "x0", y0: str = "y0", x1: str = "x1", y1: str = "y1") -> Column:
    """Class of a box by the power of two that its larger side stays below."""
    side = F.greatest(F.col(x1) - F.col(x0), F.col(y1) - F.col(y0), F.lit(1))
    return (F.floor(F.log2(side.cast("double"))) + 1).cast("int")


def z_key(x: Column, y: Column, bits: int = 16) -> Column:
    """Interleaved bits of two non-negative numbers."""
    out = F.lit(0).cast("long")
    for k in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(x, k).bitwiseAND(1), 2 * k)).bitwiseOR(F.shiftleft(F.shiftright(y, k).bitwiseAND(1), 2 * k + 1))
    return out


def haversine_km(lon0: Column, lat0: Column, lon1: Column, lat1: Column) -> Column:
    r0, r1 = F.radians(lat0), F.radians(lat1)
    h = F.pow(F.sin((r1 - r0) / 2), 2) + F.cos(r0) * F.cos(r1) * F.pow(F.sin((F.radians(lon1) - F.radians(lon0)) / 2), 2)
    return 2 * 6371.0 * F.asin(F.sqrt(h))
