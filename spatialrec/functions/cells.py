"""Pyramid cells as 64-bit ids in built-in integer arithmetic.

The plane has 1024 x 1024 units. A cell id is a sentinel bit followed by the Morton code
of its level: the root is 1, the parent of c is c >> 2, children are 4c .. 4c + 3.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 10  # fixed value: bits of a coordinate


def _col(x) -> Column:
    return x if isinstance(x, Column) else F.col(x)


def _spread(v: Column) -> Column:
    """Bits of v moved to the even places."""
    v = v.cast("long")
    for shift, mask in ((8, 0x00FF00FF), (4, 0x0F0F0F0F), (2, 0x33333333), (1, 0x55555555)):
        v = v.bitwiseOR(F.shiftleft(v, shift)).bitwiseAND(F.lit(mask))
    return v


def morton(x, y) -> Column:
    return _spread(_col(x)).bitwiseOR(F.shiftleft(_spread(_col(y)), 1))


def cell_id(x, y, level: int) -> Column:
    """Cell of a point at a level; 4**level equal cells."""
    return F.lit(1 << (2 * level)).cast("long").bitwiseOR(F.shiftright(morton(x, y), 2 * (BITS - level)))


def parent(cid) -> Column:
    return F.shiftright(_col(cid), 2)


def children(cid) -> Column:
    return F.transform(F.sequence(F.lit(0), F.lit(3)), lambda i: _col(cid) * 4 + i)


def quad(cid) -> Column:
    """The four cells that share a parent with cid."""
    return children(parent(cid))


def level_of(cid) -> Column:
    """(bit length - 1) / 2; exact as ids are below 2**53."""
    return F.floor(F.log2(_col(cid).cast("double")) / 2).cast("int")


def ancestors(cid, leaf_level: int, top: int = 0) -> Column:
    """The cell and its ancestors up to level top, from a leaf of a known level."""
    return F.array(*[F.shiftright(_col(cid), 2 * s) for s in range(leaf_level - top + 1)])


def common_cell(a, b, leaf_level: int) -> Column:
    """Lowest common ancestor of two leaves of one level."""
    a, b = _col(a), _col(b)
    out = F.shiftright(a, 2 * leaf_level)
    for s in range(leaf_level, -1, -1):
        out = F.when(F.shiftright(a, 2 * s) == F.shiftright(b, 2 * s), F.shiftright(a, 2 * s)).otherwise(out)
    return out


def _squeeze(v: Column) -> Column:
    v = v.bitwiseAND(F.lit(0x55555555))
    for shift, mask in ((1, 0x33333333), (2, 0x0F0F0F0F), (4, 0x00FF00FF), (8, 0x0000FFFF)):
        v = v.bitwiseOR(F.shiftright(v, shift)).bitwiseAND(F.lit(mask))
    return v


def cell_bounds(cid, level: int) -> tuple[Column, Column, Column]:
    """(lowest x, lowest y, side) of a cell of a known level."""
    code = _col(cid) - (1 << (2 * level))
    side = 1 << (BITS - level)
    return _squeeze(code) * side, _squeeze(F.shiftright(code, 1)) * side, F.lit(side).cast("long")


def equi_depth(places, level: int, x: str = "ux", y: str = "uy", accuracy: int = 1_000_000):
    """places with (cx, cy) of 4**level cells of about equal counts: the alternative that follows the data.

    Columns are cut at the quantiles of x, and each column at its own quantiles of y. Such cells cover only the
    data that they were cut from and move when it grows, which is why the pyramid has cells of equal size.
    """
    parts = [i / 2**level for i in range(1, 2**level)]
    cut = lambda c: F.percentile_approx(c, parts, accuracy)
    place = lambda edges, c: F.size(F.filter(edges, lambda v: v < F.col(c)))
    columns = places.crossJoin(F.broadcast(places.agg(cut(x).alias("_x")))).withColumn("cx", place("_x", x)).drop("_x")  # one row of edges
    rows = columns.groupBy("cx").agg(cut(y).alias("_y"))
    return columns.join(F.broadcast(rows), "cx").withColumn("cy", place("_y", y)).drop("_y")  # one row for each column
