"""Sparse tensors, factors and weighted rank-one models as DataFrames."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def index_names(modes: int) -> list[str]:
    return [f"i{n}" for n in range(modes)]


def factor_names(rank: int) -> list[str]:
    return [f"f{k}" for k in range(rank)]


def coo_schema(modes: int) -> T.StructType:
    return T.StructType([*(T.StructField(c, T.LongType()) for c in index_names(modes)), T.StructField("val", T.DoubleType())])


def factor_schema(rank: int) -> T.StructType:
    return T.StructType([T.StructField("idx", T.LongType()), *(T.StructField(c, T.DoubleType()) for c in factor_names(rank))])


@dataclass
class SparseTensor:
    """Nonzeros ``i0 .. i{m-1}, val``, unique on the coordinates, and the mode lengths."""

    df: DataFrame
    dims: tuple[int, ...]
    dictionaries: list[DataFrame] = field(default_factory=list)
    histograms: dict = field(default_factory=dict, repr=False, compare=False)
    locks: dict = field(default_factory=dict, repr=False, compare=False)

    @property
    def modes(self) -> int:
        return len(self.dims)

    @property
    def names(self) -> list[str]:
        return index_names(self.modes)

    def merged(self, rule: str = "sum") -> "SparseTensor":
        """One value per coordinate; null coordinates and zeros go, NaN is refused."""
        rows = self.df.dropna(subset=self.names)
        if not rows.filter(F.isnan("val")).isEmpty():
            raise ValueError("a tensor value is NaN")
        value = {"sum": F.sum, "count": F.count, "max": F.max, "avg": F.avg}[rule]("val").cast("double").alias("val")
        return SparseTensor(rows.groupBy(*self.names).agg(value).filter("val <> 0"), self.dims, self.dictionaries)

    def filter_mode(self, mode: int, condition) -> "SparseTensor":
        return SparseTensor(self.df.filter(condition(F.col(f"i{mode}"))), self.dims, self.dictionaries)

    def map_values(self, change) -> "SparseTensor":
        return SparseTensor(self.df.withColumn("val", change(F.col("val"))).filter("val <> 0"), self.dims, self.dictionaries)

    def select_modes(self, modes: list[int]) -> "SparseTensor":
        """Reorder or drop modes; dropping sums over them."""
        rows = self.df.select(*[F.col(f"i{n}").alias(f"i{k}") for k, n in enumerate(modes)], "val")
        keep = index_names(len(modes))
        return SparseTensor(rows.groupBy(*keep).agg(F.sum("val").alias("val")), tuple(self.dims[n] for n in modes))

    def split(self, fraction: float, seed: int = 0) -> tuple["SparseTensor", "SparseTensor"]:
        """Held-in and held-out nonzeros by a hash of the coordinates, the same in every run."""
        mark = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), *self.names)), 1, 8), 16, 10).cast("long")
        out = mark < int(fraction * (1 << 32))
        return SparseTensor(self.df.filter(~out), self.dims), SparseTensor(self.df.filter(out), self.dims)


@dataclass
class KruskalModel:
    """``weights`` and one wide factor (idx, f0 ..) per mode, with the trace of the fit and the seconds before its first iteration."""

    weights: np.ndarray
    factors: list[DataFrame]
    trace: list[dict]
    prepared: float = 0.0

    @property
    def rank(self) -> int:
        return len(self.weights)

    def long(self) -> DataFrame:
        """(mode, idx, comp, val) of all factors."""
        parts = []
        for n, a in enumerate(self.factors):
            wide = a.unpivot("idx", factor_names(self.rank), "name", "val")
            parts.append(wide.select(F.lit(n).alias("mode"), "idx", F.substring("name", 2, 9).cast("int").alias("comp"), "val"))
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out
