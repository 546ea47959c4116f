"""Distances, boxes and grid cells as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def distance(ax: Column | str, ay: Column | str, bx: Column | str, by: Column | str) -> Column:
    dx, dy = _col(ax) - _col(bx), _col(ay) - _col(by)
    return F.sqrt(dx * dx + dy * dy)


def within(ax: Column | str, ay: Column | str, bx: Column | str, by: Column | str, r: Column | float) -> Column:
    """Closed disk, with the bounding box beside the exact distance: a Parquet scan can use the box."""
    r = r if isinstance(r, Column) else F.lit(float(r))
    ax, ay, bx, by = map(_col, (ax, ay, bx, by))
    return ax.between(bx - r, bx + r) & ay.between(by - r, by + r) & (distance(ax, ay, bx, by) <= r)


def loose(bound: Column) -> Column:
    """A pruning bound with its slack."""
    return bound + 1e-9 * (1 + F.abs(bound))


def cell(x: Column | str, y: Column | str, size: Column | float) -> Column:
    """A hash of the square cell of side ``size``: places far out or cells that are tiny have one too."""
    return F.xxhash64(F.floor(_col(y) / size).cast("long"), F.floor(_col(x) / size).cast("long"))


def cells_of_disk(x: Column | str, y: Column | str, r: Column, size: Column | float) -> Column:
    """Array of the cells that a disk's bounding box touches."""
    x, y = _col(x), _col(y)
    low = lambda v: F.floor((v - r) / size).cast("long")
    high = lambda v: F.floor((v + r) / size).cast("long")
    return F.array_distinct(F.flatten(F.transform(F.sequence(low(y), high(y)), lambda row: F.transform(F.sequence(low(x), high(x)), lambda column: F.xxhash64(row, column)))))


def morton(x: Column | str, y: Column | str, bits: int, low: float, high: float) -> Column:
    """Z-order number of a point on a grid of 2^bits by 2^bits over [low, high)."""
    scale = (1 << bits) / (high - low)
    place = lambda v: F.least(F.greatest(F.floor((_col(v) - low) * scale).cast("long"), F.lit(0)), F.lit((1 << bits) - 1))
    px, py = place(x), place(y)
    out = F.lit(0).cast("long")
    for b in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(px, b).bitwiseAND(F.lit(1)), 2 * b)).bitwiseOR(F.shiftleft(F.shiftright(py, b).bitwiseAND(F.lit(1)), 2 * b + 1))
    return out
