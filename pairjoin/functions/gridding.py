"""Cells, ring levels and rectangles of grids whose origin is the data's minimum."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairjoin.functions.geometry import min_d2_to_rect

FAR = 1 << 62


@dataclass(frozen=True)
class Grid:
    """Square cells of one side; cell ids are never negative, so halving them always merges neighbours."""

    x0: int
    y0: int
    side: int
    per_axis: int

    @classmethod
    def over(cls, extent: tuple[int, int, int, int], per_axis: int) -> Grid:
        """``per_axis`` cells along the wider axis of ``(xlo, ylo, xhi, yhi)``."""
        width = max(extent[2] - extent[0], extent[3] - extent[1]) + 1
        return cls(extent[0], extent[1], -(-width // per_axis), per_axis)

    @classmethod
    def with_side(cls, extent: tuple[int, int, int, int], side: int) -> Grid:
        width = max(extent[2] - extent[0], extent[3] - extent[1]) + 1
        return cls(extent[0], extent[1], max(1, side), -(-width // max(1, side)))

    def coarser(self) -> Grid:
        return Grid(self.x0, self.y0, self.side * 2, -(-self.per_axis // 2))


def cell_of(v: Column, origin: int, side: int) -> Column:
    return F.floor((v - F.lit(origin)) / F.lit(side)).cast("long")


def with_cells(df: DataFrame, grid: Grid, x: str = "x", y: str = "y") -> DataFrame:
    return df.withColumns({"cx": cell_of(F.col(x), grid.x0, grid.side), "cy": cell_of(F.col(y), grid.y0, grid.side)})


def ring_level(dcx: Column, dcy: Column) -> Column:
    """The ring around a cell that another cell lies in."""
    return F.greatest(F.abs(dcx), F.abs(dcy))


def border_gap(x: Column, y: Column, cx: Column, cy: Column, grid: Grid) -> Column:
    """Distance from a point to the border of its own cell: what any point outside is away at least."""
    gx, gy = x - F.lit(grid.x0) - cx * grid.side, y - F.lit(grid.y0) - cy * grid.side
    return F.least(gx + 1, F.lit(grid.side) - gx, gy + 1, F.lit(grid.side) - gy)


def neighbours(cx: Column, cy: Column, reach: int = 1, own: bool = True) -> Column:
    """Array of the cells (nx, ny) at most ``reach`` rings away."""
    cells = [F.struct((cx + i).alias("nx"), (cy + j).alias("ny")) for j in range(-reach, reach + 1) for i in range(-reach, reach + 1) if own or i or j]
    return F.array(*cells)


def morton(cx: Column, cy: Column, bits: int = 16) -> Column:
    """Interleaved cell number: a layout key that keeps near cells in near files."""
    out = F.lit(0).cast("long")
    for k in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(cx.cast("long"), k).bitwiseAND(1), 2 * k)).bitwiseOR(F.shiftleft(F.shiftright(cy.cast("long"), k).bitwiseAND(1), 2 * k + 1))
    return out


def rectangles(df: DataFrame, keys: list[str]) -> DataFrame:
    """Bounding rectangle of the points of each key."""
    box = F.struct(F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi"))
    return df.groupBy(*keys).agg(box.alias("rect"))


def least_d2(x: Column, y: Column, rects: Column) -> Column:
    """Least squared distance to any rectangle of an array; ``FAR`` if there is none."""
    each = F.transform(rects, lambda r: min_d2_to_rect(x, y, r["xlo"], r["ylo"], r["xhi"], r["yhi"]))
    return F.coalesce(F.array_min(each), F.lit(FAR).cast("long"))
