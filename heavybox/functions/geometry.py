"""Column expressions of grids and boxes. Coordinates are BIGINT, boxes closed, cells half-open (low, high]."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Shifts of the four grids, in units of the box's sides.
GRIDS = {0: (0, 0), 1: (1, 0), 2: (1, 1), 3: (0, 1)}
U48 = 1 << 48


def col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def ceil_div(c: Column | str, pitch: int) -> Column:
    """The smallest integer that is c / pitch or more, for negative c as well."""
    c, p = col(c), F.lit(pitch).cast("bigint")
    rest = F.pmod(c, p)
    return F.call_function("div", c - rest, p) + (rest > 0).cast("bigint")


def floor_half(c: Column) -> Column:
    return F.shiftright(c.cast("bigint"), 1)


def tile_id(c: Column | str, side: int) -> Column:
    """Tiles have the box's sides; a cell of any of the four grids is a 2 x 2 block of them."""
    return ceil_div(c, side)


def cell_of_tile(tile: Column | str, shift: int) -> Column:
    """Of a tile, its cell's number in a grid whose seed is shifted by ``shift`` tiles."""
    return floor_half(col(tile) - shift + 1)


def cell_id(c: Column | str, seed: int, pitch: int) -> Column:
    return ceil_div(col(c) - seed, pitch)


def in_box(x: Column | str, y: Column | str, x0: Column, y0: Column, a: int, b: int) -> Column:
    return col(x).between(x0, x0 + a) & col(y).between(y0, y0 + b)


def u48(*parts: Column | str | int) -> Column:
    """48 uniform bits that depend on the parts only, in Spark as in any SQL with md5."""
    text = F.concat_ws("|", *(F.lit(str(p)) if isinstance(p, int) else col(p).cast("string") for p in parts))
    return F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("bigint")


def scaled_draw(u: Column, total: Column) -> Column:
    """floor(u * total / 2^48) without overflow: u is split into 24-bit halves."""
    t = total.cast("decimal(19,0)")
    product = (u.cast("decimal(16,0)") * t).cast("decimal(38,0)")
    return F.floor(product / F.lit(U48).cast("decimal(16,0)")).cast("bigint")
