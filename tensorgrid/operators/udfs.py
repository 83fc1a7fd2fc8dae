"""User-defined surfaces: vector sums, the shape trace as a table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType

from ..functions.stem import stem_en
from .shape import grid_trace


@pandas_udf(ArrayType(DoubleType()))
def vector_sum(rows: pd.Series) -> list[float]:
    """Element-wise sum of the arrays of a group."""
    return np.sum(np.stack(rows.to_list()), axis=0).tolist()


@udtf(returnType="step int, prime int, mode int, shape string")
class ShapeTrace:
    """Steps of the grid shape for comma-separated mode lengths."""

    def eval(self, dims: str, p: int):
        for s in grid_trace(tuple(int(d) for d in dims.split(",")), p):
            yield s.step, s.prime, s.mode, "x".join(map(str, s.shape))


def register(spark) -> None:
    """Make the functions known to SQL: ``stem_en``, ``vector_sum`` and the table function ``grid_trace``."""
    spark.udf.register("stem_en", stem_en)
    spark.udf.register("vector_sum", vector_sum)
    spark.udtf.register("grid_trace", ShapeTrace)
