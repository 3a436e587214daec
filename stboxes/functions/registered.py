"""Functions for SQL: box algebra as native SQL functions, a table function for segments, a d-dimensional hull aggregate."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

_BOX = "t0 INT, t1 INT, x_lo BIGINT, x_hi BIGINT, y_lo BIGINT, y_hi BIGINT"
SQL_FUNCTIONS = {
    "box_volume": (_BOX, "BIGINT", "(x_hi - x_lo) * (y_hi - y_lo) * (t1 - t0)"),
    "box_surface": (_BOX, "BIGINT", "2 * ((x_hi - x_lo) * (y_hi - y_lo) + (x_hi - x_lo) * (t1 - t0) + (y_hi - y_lo) * (t1 - t0))"),
    "box_margin": (_BOX, "BIGINT", "(x_hi - x_lo) + (y_hi - y_lo) + (t1 - t0)"),
    "box_alive_at": ("t0 INT, t1 INT, t INT", "BOOLEAN", "t0 <= t AND t < t1"),
    "box_meets": (f"{_BOX}, q1 INT, q2 INT, qx_lo BIGINT, qx_hi BIGINT, qy_lo BIGINT, qy_hi BIGINT", "BOOLEAN", "t0 <= q2 AND t1 > q1 AND x_lo <= qx_hi AND x_hi >= qx_lo AND y_lo <= qy_hi AND y_hi >= qy_lo"),
    "tile_key": ("x BIGINT, y BIGINT, size BIGINT", "BIGINT", "(x div size) * 1000000 + y div size"),
}


def register(spark: SparkSession) -> None:
    """Temporary SQL functions; they are expanded into the plan, so filters still reach the scan."""
    for name, (arguments, result, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {result} RETURN {body}")
    spark.udtf.register("cells_of", cells_of_segment)


@udtf(returnType="t0: int, t1: int, x_lo: bigint, x_hi: bigint, y_lo: bigint, y_hi: bigint")
class cells_of_segment:  # noqa: N801
    """Cells of one linear function given by its ends: SELECT * FROM cells_of(t0, t1, x0, x1, y0, y1)."""

    def eval(self, t0: int, t1: int, x0: int, x1: int, y0: int, y1: int):
        n = t1 - t0
        for u in range(n):
            xs = [x0 * n + (x1 - x0) * v for v in (u, u + 1)]
            ys = [y0 * n + (y1 - y0) * v for v in (u, u + 1)]
            yield t0 + u, t0 + u + 1, min(xs) // n, -(-max(xs) // n), min(ys) // n, -(-max(ys) // n)


def hull_nd():
    """A grouped aggregate: the hull of d-dimensional points, lows then highs, as one array."""

    @F.pandas_udf("array<bigint>")
    def hull(points: pd.Series) -> list:
        lows = [min(c) for c in zip(*points, strict=True)]
        return lows + [max(c) for c in zip(*points, strict=True)]

    return hull
