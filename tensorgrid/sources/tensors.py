"""The experiment tensors, built from the given tables; columns k0 .. k{m-1}, val."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import table


def _month(c: str) -> Column:
    return F.trunc(F.to_date(c), "month")


def _tokens(text: str) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit("([a-z]+)"), F.lit(1))


def _named(rows: DataFrame, keys: list[Column], value: Column) -> DataFrame:
    names = [f"k{n}" for n in range(len(keys))]
    return rows.groupBy(*[k.alias(c) for k, c in zip(keys, names, strict=True)]).agg(value.cast("double").alias("val"))


def _sales(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return table(spark, sf_dir, "lineitem").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def longmode(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem")
    return _named(rows, [F.col("l_orderkey"), F.col("l_suppkey"), _month("l_shipdate")], F.sum("l_quantity"))


def purchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _named(_sales(spark, sf_dir), [F.col("o_custkey"), F.col("l_partkey"), _month("l_shipdate")], F.sum("l_quantity"))


def purchase4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _named(_sales(spark, sf_dir), [F.col("o_custkey"), F.col("l_partkey"), F.col("l_suppkey"), _month("l_shipdate")], F.sum("l_quantity"))


def purchase5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _named(_sales(spark, sf_dir), [F.col("o_custkey"), F.col("l_partkey"), F.col("l_suppkey"), _month("l_shipdate"), F.col("l_returnflag")], F.sum("l_quantity"))


def tag(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _named(_sales(spark, sf_dir), [F.col("o_custkey"), F.col("l_suppkey"), F.col("l_partkey")], F.count(F.lit(1)))


def brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type")
    rows = _sales(spark, sf_dir).join(part, F.col("l_partkey") == F.col("p_partkey"))
    return _named(rows, [F.col("o_custkey"), F.col("p_brand"), F.col("p_type")], F.sum("l_quantity"))


def trigram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Word, next word and next but one; the three shifted arrays are zipped, so no window is needed."""
    words = table(spark, sf_dir, "documents").filter("lang = 'en'").select(_tokens("text").alias("w")).filter(F.size("w") >= 3)
    n = F.size("w") - 2
    three = F.explode(F.arrays_zip(F.slice("w", F.lit(1), n).alias("a"), F.slice("w", F.lit(2), n).alias("b"), F.slice("w", F.lit(3), n).alias("c"))).alias("t")
    return _named(words.select(three), [F.col("t.a"), F.col("t.b"), F.col("t.c")], F.count(F.lit(1)))


def review(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "documents").filter("lang = 'en'").select("source", "doc_id", F.explode(_tokens("text")).alias("word"))
    return _named(rows, [F.col("source"), F.col("doc_id"), F.col("word")], F.count(F.lit(1)))


def dialog(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", F.explode(_tokens("text")).alias("word"))
    return _named(rows, [F.col("conv_id"), F.col("turn"), F.col("word")], F.count(F.lit(1)))


def activity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _named(table(spark, sf_dir, "events"), [F.col("user_id"), F.col("event_type"), F.to_date("ts")], F.count(F.lit(1)))


def jsonkey(spark: SparkSession, sf_dir: str) -> DataFrame:
    key = F.from_json("props", "k int")["k"]
    return _named(table(spark, sf_dir, "events"), [F.col("user_id"), key, F.date_trunc("hour", "ts").cast("timestamp_ntz")], F.count(F.lit(1)))


def embedding(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("dim", "x"))
    return rows.select(F.col("vec_id").alias("k0"), F.col("dim").alias("k1"), F.col("x").cast("double").alias("val")).filter("val <> 0")


#: Multiplier, step and prime of each mode of the uniform tensors.
UNIFORM = ((1664525, 1013904223, 2147483629), (22695477, 12345, 2147483587), (69069, 362437, 2147483579))


def uniform(spark: SparkSession, nnz: int, dims: tuple[int, ...]) -> DataFrame:
    """Coordinates from an integer hash of the row number, reduced before it is multiplied; equal ones are merged and counted."""
    low, high = F.col("id") % 1048576, F.shiftright("id", 20)
    keys = [((low * a + high * a + b) % p) % d for (a, b, p), d in zip(UNIFORM, dims, strict=True)]
    return _named(spark.range(nnz), keys, F.count(F.lit(1)))


def _base(spark: SparkSession, sf_dir: str) -> tuple[int, int]:
    n = table(spark, sf_dir, "lineitem").count()
    return n, max(4, n // 30)


def ucube(spark: SparkSession, sf_dir: str) -> DataFrame:
    n, d = _base(spark, sf_dir)
    return uniform(spark, n, (d, d, d))


def ulong(spark: SparkSession, sf_dir: str) -> DataFrame:
    n, d = _base(spark, sf_dir)
    return uniform(spark, n, (d * 5 // 2, d // 4, d // 4))


TENSORS: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (longmode, purchase, tag, trigram, review, dialog, brand, purchase4, purchase5, activity, jsonkey, embedding, ucube, ulong)}


def planted(spark: SparkSession, dims: tuple[int, ...], rank: int) -> DataFrame:
    """All entries of an exact low-rank tensor with unit weights and lattice factors (small dims only)."""
    from ..functions.lattice import entry

    total = 1
    for d in dims:
        total *= d
    if total > 1_000_000:
        raise ValueError("a planted tensor is dense; at most a million entries")
    rows, left = spark.range(total), F.col("id")
    keys = []
    for d in reversed(dims):
        keys.insert(0, left % d)
        left = F.floor(left / d).cast("long")
    value = F.lit(0.0)
    for k in range(rank):
        part = F.lit(1.0)
        for n, c in enumerate(keys):
            part = part * entry(n, c, k)
        value = value + part
    return rows.select(*[c.alias(f"k{n}") for n, c in enumerate(keys)], value.alias("val"))
