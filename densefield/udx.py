"""SQL surface: scalar SQL functions, a table function that lists a rectangle's cells, one that sweeps a cell's objects, and views of the carriers."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.types import ArrayType, DoubleType

from .operators.coverage import dense_pieces

_FUNCTIONS = {
    "eta_low": "(l BIGINT, cell BIGINT) RETURNS BIGINT RETURN l div (2 * cell)",
    "eta_high": "(l BIGINT, cell BIGINT) RETURNS BIGINT RETURN (l + 2 * cell - 1) div (2 * cell)",
    "cell_floor": "(x BIGINT, cell BIGINT) RETURNS BIGINT RETURN (x - pmod(x, cell)) div cell",
    "least_count": "(rel BIGINT, n BIGINT, l BIGINT, edge BIGINT) RETURNS BIGINT RETURN CAST(ceil(CAST(rel AS DECIMAL(10,0)) * n * l * l / (CAST(edge AS DECIMAL(20,0)) * edge)) AS BIGINT)",
}


@udtf(returnType="bi long, bj long")
class RectCells:
    """``rect_cells(x_lo, x_hi, y_lo, y_hi, cell)``: the cells a rectangle meets."""

    def eval(self, x_lo: int, x_hi: int, y_lo: int, y_hi: int, cell: int) -> Iterator[tuple[int, int]]:
        for i in range(y_lo // cell, (y_hi - 1) // cell + 1):
            for j in range(x_lo // cell, (x_hi - 1) // cell + 1):
                yield i, j


@udtf(returnType="ci int, cj int, x_lo long, x_hi long, y_lo long, y_hi long")
class SweepCells:
    """``dense_pieces(TABLE(fetched) PARTITION BY (ci, cj), least, cell)``: the dense rectangles of each partition's cell, from the clipped squares of its objects."""

    def __init__(self) -> None:
        self.rows: list[tuple[int, int, int, int, int]] = []
        self.key: tuple[int, int, int, int] | None = None

    def eval(self, row: Row, least: int, cell: int) -> None:
        self.key = (row["ci"], row["cj"], least, cell)
        self.rows.append((row["xa"], row["xb"], row["ya"], row["yb"], row["w"]))

    def terminate(self) -> Iterator[tuple]:
        if self.key:
            ci, cj, least, cell = self.key
            cols = [np.array(c, np.int64) for c in zip(*self.rows)]
            for r in zip(*(v.tolist() for v in dense_pieces(*cols, (cj * cell, (cj + 1) * cell, ci * cell, (ci + 1) * cell), least))):
                yield ci, cj, *r


@F.pandas_udf(ArrayType(DoubleType()))
def cheb_coef_agg(fx: pd.Series, fy: pd.Series) -> list:
    """Sum of outer products of axis factors, lower triangle by total degree: a grouped-aggregate variant of the coefficient sums."""
    a = sum(np.outer(x, y) for x, y in zip(fx, fy))
    k = len(a) - 1
    return [float(a[i][j]) for i in range(k + 1) for j in range(k + 1 - i)]


def register(spark: SparkSession) -> None:
    """Defines the functions in this session."""
    for name, body in _FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    spark.udtf.register("rect_cells", RectCells)
    spark.udtf.register("sweep_cells", SweepCells)
