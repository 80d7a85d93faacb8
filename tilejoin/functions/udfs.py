"""Functions that Spark has no expression for: an aggregate over all sizes, a table function; in pandas and Python."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def gini(column: str) -> Column:
    """How uneven sizes are: 0 if all are equal, near 1 if one has all. A pandas aggregate over a table of chunks."""

    @F.pandas_udf("double")
    def of(sizes: pd.Series) -> float:
        ordered = sizes.sort_values().to_numpy(dtype=float)
        n, total = len(ordered), ordered.sum()
        if n == 0 or total == 0:
            return 0.0
        weights = 2 * pd.Series(range(1, n + 1)).to_numpy() - n - 1
        return float((weights * ordered).sum() / (n * total))

    return of(column)


def row_major_rank(schema) -> Column:
    """The place of a cell among all coordinates of its chunk, empty ones too: arithmetic only."""
    out = F.lit(0).cast("bigint")
    for d in schema.dims:
        out = out * d.step + F.pmod(F.col(d.name) - d.lo, F.lit(d.step))
    return out


def expand_box():
    """The table function expand_box(i_lo, i_hi, j_lo, j_hi): all coordinates of a box."""

    @F.udtf(returnType="i bigint, j bigint")
    class ExpandBox:
        def eval(self, i_lo: int, i_hi: int, j_lo: int, j_hi: int):
            for i in range(i_lo, i_hi + 1):
                for j in range(j_lo, j_hi + 1):
                    yield i, j

    return ExpandBox
