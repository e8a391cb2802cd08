"""User-defined functions: vectorised scalar and aggregate forms, and a table function for independent tiles."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, Row

from pairjoin.plans import kernels


@F.pandas_udf(DoubleType())
def root_distance(d2: pd.Series) -> pd.Series:
    """Square root corrected by one step so that its square is nearest to the integer."""
    root = np.sqrt(d2.to_numpy(np.float64))
    for near in (np.nextafter(root, 0), np.nextafter(root, np.inf)):
        root = np.where(np.abs(near * near - d2) < np.abs(root * root - d2), near, root)
    return pd.Series(np.round(root, 6))


@F.pandas_udf(DoubleType())
def mean_distance(d2: pd.Series) -> float:
    """Grouped aggregate: average matched distance."""
    return float(np.sqrt(d2.to_numpy(np.float64)).mean()) if len(d2) else 0.0


def register(spark: SparkSession) -> None:
    """``root_distance``, ``mean_distance`` and the table function ``exclusive_pairs_local`` for SQL."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="tile long, a_id long, b_id long, d2 long")
    class ExclusivePairsLocal:
        """TABLE(tile, side, id, x, y) PARTITION BY tile: the assignment inside each tile; side 0 is A."""

        def __init__(self):
            self.tile, self.rows = None, ([], [])

        def eval(self, row: Row):
            self.tile = row["tile"]
            self.rows[row["side"]].append((row["id"], row["x"], row["y"]))

        def terminate(self):
            if all(self.rows):
                a, b = (kernels.Side.of(*zip(*r, strict=True)) for r in self.rows)
                for i, j, d2, _, _ in kernels.assign(a, b):
                    yield self.tile, int(a.ids[i]), int(b.ids[j]), int(d2)

    spark.udf.register("root_distance", root_distance)
    spark.udf.register("mean_distance", mean_distance)
    spark.udtf.register("exclusive_pairs_local", ExclusivePairsLocal)
