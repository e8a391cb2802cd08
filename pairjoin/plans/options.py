"""Options of the joins, one frozen record."""

from __future__ import annotations

from dataclasses import dataclass, replace

CELLS = {"ring": 128, "cells": 16, "stripes": 16, "hybrid": 32}


@dataclass(frozen=True)
class JoinOptions:
    cells_per_axis: int | None = None  # None: 128 for ring, 16 for cells and stripes, 32 for hybrid
    omega: float = 0.9
    switch: str = "ratio"  # or "yield"
    growth: str = "linear"  # (i - 1/2) cell sides; or "geometric": doubling
    bound: str = "tight"  # or "basic"
    border: str = "cell"  # or "stripe"
    refine: bool = True
    x_prune: bool = True  # a plane scan ends where the x-gap alone is too far
    axis: str = "auto"
    query_side: str = "auto"
    k: int = 16
    tail_rows: int = 200_000  # survivors of both sides that one task may finish
    tile_rows: int = 200_000  # points of both sides that a tile may hold; fuller ones are split, and a last one is left to rings
    max_rounds: int = 200

    def cells(self, method: str) -> int:
        return self.cells_per_axis or CELLS[method]

    def but(self, **changes) -> JoinOptions:
        return replace(self, **changes)
