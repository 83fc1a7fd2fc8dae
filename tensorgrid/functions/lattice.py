"""Deterministic dyadic factors: every entry is a small multiple of a power of two, so sums are exact."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed values of the integer hash; all products stay below 2**63.
ROW, ROW_STEP, MODE_STEP, COMP_STEP, WRAP = 7919, 104729, 15485863, 32452843, 1048576


def entry(mode: int, idx: Column, comp: int, bits: int = 10) -> Column:
    """(1 + hash mod 2**bits) / 2**bits of a row and component."""
    h = (idx.cast("long") % WRAP) * F.lit(ROW + ROW_STEP * comp).cast("long") + F.lit(MODE_STEP * mode + COMP_STEP * comp).cast("long")
    return ((h % (1 << bits)) + 1).cast("double") / float(1 << bits)


def entry_np(mode: int, idx: np.ndarray, comp: int, bits: int = 10) -> np.ndarray:
    h = (idx % WRAP) * (ROW + ROW_STEP * comp) + MODE_STEP * mode + COMP_STEP * comp
    return (h % (1 << bits) + 1) / float(1 << bits)


def factor(spark: SparkSession, mode: int, length: int, rank: int, bits: int = 10) -> DataFrame:
    """The lattice factor of a mode in wide form."""
    return spark.range(length).select(F.col("id").alias("idx"), *[entry(mode, F.col("id"), k, bits).alias(f"f{k}") for k in range(rank)])


def gauss_factor(spark: SparkSession, length: int, rank: int, seed: int) -> DataFrame:
    """Normal entries; row and seed alone decide a value's partition-free part."""
    u = lambda k, s: (F.pmod(F.xxhash64("id", F.lit(seed), F.lit(k), F.lit(s)), F.lit(1 << 40)) + 1).cast("double") / float(1 << 40)
    return spark.range(length).select(F.col("id").alias("idx"), *[(F.sqrt(-2 * F.log(u(k, 0))) * F.cos(2 * np.pi * u(k, 1))).alias(f"f{k}") for k in range(rank)])
