"""Box algebra as column expressions, on boxes with columns t0, t1, x_lo, x_hi, y_lo, y_hi (or prefixed ones)."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def col(prefix: str, name: str) -> Column:
    return F.col(f"{prefix}{name}")


def duration(p: str = "") -> Column:
    return (col(p, "t1") - col(p, "t0")).cast("bigint")


def area(p: str = "") -> Column:
    return (col(p, "x_hi") - col(p, "x_lo")) * (col(p, "y_hi") - col(p, "y_lo"))


def volume(p: str = "") -> Column:
    return area(p) * duration(p)


def surface(p: str = "") -> Column:
    w, h, d = col(p, "x_hi") - col(p, "x_lo"), col(p, "y_hi") - col(p, "y_lo"), duration(p)
    return 2 * (w * h + w * d + h * d)


def margin(p: str = "") -> Column:
    return (col(p, "x_hi") - col(p, "x_lo")) + (col(p, "y_hi") - col(p, "y_lo")) + duration(p)


def hull(a: str, b: str) -> dict[str, Column]:
    """Columns of the hull of two prefixed boxes."""
    low, high = ("t0", "x_lo", "y_lo"), ("t1", "x_hi", "y_hi")
    return {c: F.least(col(a, c), col(b, c)) for c in low} | {c: F.greatest(col(a, c), col(b, c)) for c in high}


def hull_volume(a: str, b: str) -> Column:
    h = hull(a, b)
    return (h["x_hi"] - h["x_lo"]) * (h["y_hi"] - h["y_lo"]) * (h["t1"] - h["t0"]).cast("bigint")


def enlargement(a: str, b: str) -> Column:
    """Growth of a's volume to take b in."""
    return hull_volume(a, b) - volume(a)


def merge_increase(a: str, b: str) -> Column:
    """Volume added by replacing a and b with their hull."""
    return hull_volume(a, b) - volume(a) - volume(b)


def overlap(a: str, b: str) -> Column:
    """Volume common to two boxes."""
    sides = [F.greatest(F.lit(0), F.least(col(a, hi), col(b, hi)) - F.greatest(col(a, lo), col(b, lo))).cast("bigint") for lo, hi in (("t0", "t1"), ("x_lo", "x_hi"), ("y_lo", "y_hi"))]
    return reduce(lambda x, y: x * y, sides)


def alive_at(t: Column | int, p: str = "") -> Column:
    """t inside the half-open lifetime."""
    t = F.lit(t) if isinstance(t, int) else t
    return (col(p, "t0") <= t) & (t < col(p, "t1"))


def meets(box: str, query: str) -> Column:
    """The box meets a query's closed interval [q1, q2] and closed area."""
    time = (col(box, "t0") <= col(query, "q2")) & (col(box, "t1") > col(query, "q1"))
    space = (col(box, "x_lo") <= col(query, "qx_hi")) & (col(box, "x_hi") >= col(query, "qx_lo")) & (col(box, "y_lo") <= col(query, "qy_hi")) & (col(box, "y_hi") >= col(query, "qy_lo"))
    return time & space


def contained_in(box: str, query: str) -> Column:
    """The box lies fully inside the query: its object is an answer without a fetch of its cells."""
    time = (col(box, "t0") >= col(query, "q1")) & (col(box, "t1") - 1 <= col(query, "q2"))
    space = (col(box, "x_lo") >= col(query, "qx_lo")) & (col(box, "x_hi") <= col(query, "qx_hi")) & (col(box, "y_lo") >= col(query, "qy_lo")) & (col(box, "y_hi") <= col(query, "qy_hi"))
    return time & space


def _gap(lo: Column, hi: Column, v: Column) -> Column:
    return F.greatest(lo - v, v - hi, F.lit(0))


def min_distance2(x: Column, y: Column, p: str = "") -> Column:
    dx, dy = _gap(col(p, "x_lo"), col(p, "x_hi"), x), _gap(col(p, "y_lo"), col(p, "y_hi"), y)
    return (dx * dx + dy * dy).cast("bigint")


def max_distance2(x: Column, y: Column, p: str = "") -> Column:
    dx = F.greatest(F.abs(x - col(p, "x_lo")), F.abs(x - col(p, "x_hi")))
    dy = F.greatest(F.abs(y - col(p, "y_lo")), F.abs(y - col(p, "y_hi")))
    return (dx * dx + dy * dy).cast("bigint")


def volume_nd(lo: str = "lo", hi: str = "hi") -> Column:
    """Volume of a d-dimensional box, times its duration (decimal: sides multiply beyond 64 bits)."""
    sides = F.zip_with(hi, lo, lambda h, low: (h - low).cast("decimal(20,0)"))
    return F.aggregate(sides, F.lit(1).cast("decimal(38,0)"), lambda a, s: (a * s).cast("decimal(38,0)")) * duration()


def z_key(x: Column, y: Column, bits: int = 7) -> Column:
    """Interleaved bits of two tile numbers: a Z-order key."""
    key = F.lit(0).cast("bigint")
    for b in range(bits):
        key = key.bitwiseOR(F.shiftleft(F.shiftright(x.cast("bigint"), b).bitwiseAND(F.lit(1)), 2 * b)).bitwiseOR(F.shiftleft(F.shiftright(y.cast("bigint"), b).bitwiseAND(F.lit(1)), 2 * b + 1))
    return key


def box_struct() -> Column:
    return F.struct("t0", "t1", "x_lo", "x_hi", "y_lo", "y_hi")
