"""What a fitted model is used for: components, labels, neighbours, recommendations, joins in time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import KruskalModel, SparseTensor


def components(spark, model: KruskalModel) -> DataFrame:
    """(comp, lambda) by falling weight."""
    return spark.createDataFrame([(k, float(w)) for k, w in enumerate(model.weights)], "comp int, lambda double").orderBy(F.desc("lambda"))


def top_labels(long_factors: DataFrame, k: int) -> DataFrame:
    """The ``k`` heaviest rows of each mode and component; ties go to the smaller row."""
    place = F.row_number().over(Window.partitionBy("mode", "comp").orderBy(F.desc(F.abs("val")), "idx"))
    return long_factors.withColumn("place", place).filter(F.col("place") <= k)


#: Parts that the searched side of each component is dealt into; asked rows are sent to all of them.
PARTS = 16


def _dealt(asked: DataFrame, searched: DataFrame, parts: int) -> DataFrame:
    """Asked and searched rows that share a component, in ``parts`` tasks a component, so that no task is as large as a mode."""
    sent = asked.withColumn("_part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    return sent.join(searched.withColumn("_part", F.pmod(F.xxhash64(searched.columns[0]), F.lit(parts)).cast("int")), ["comp", "_part"]).drop("_part")


def nearest_rows(long_factor: DataFrame, k: int | None, queries: DataFrame, parts: int = PARTS) -> DataFrame:
    """For each asked row (idx) its ``k`` nearest by cosine, over components they share; all others where ``k`` is None."""
    norms = long_factor.groupBy("idx").agg(F.sqrt(F.sum(F.col("val") * F.col("val"))).alias("len"))
    unit = long_factor.join(norms, "idx").select("idx", "comp", (F.col("val") / F.col("len")).alias("u"))
    asked = unit.join(queries, "idx", "left_semi").select(F.col("idx").alias("q"), "comp", F.col("u").alias("w"))
    near = _dealt(asked, unit, parts).filter("q <> idx").groupBy("q", "idx").agg(F.sum(F.col("u") * F.col("w")).alias("cosine"))
    if k is None:
        return near
    place = F.row_number().over(Window.partitionBy("q").orderBy(F.desc("cosine"), "idx"))
    return near.withColumn("place", place).filter(F.col("place") <= k)


def recommend(user_factor: DataFrame, item_factor: DataFrame, seen: DataFrame, users: DataFrame, k: int, parts: int = PARTS) -> DataFrame:
    """Best unseen items of each asked user by the inner product of long factors (idx, comp, val)."""
    u = user_factor.join(users, "idx", "left_semi").select(F.col("idx").alias("user"), "comp", F.col("val").alias("u"))
    v = item_factor.select(F.col("idx").alias("item"), "comp", F.col("val").alias("v"))
    score = _dealt(u, v, parts).groupBy("user", "item").agg(F.sum(F.col("u") * F.col("v")).alias("score"))
    fresh = score.join(seen, ["user", "item"], "left_anti")
    place = F.row_number().over(Window.partitionBy("user").orderBy(F.desc("score"), "item"))
    return fresh.withColumn("place", place).filter(F.col("place") <= k)


def tensor_add(a: SparseTensor, b: SparseTensor) -> DataFrame:
    """Sum of two tensors by a full outer join."""
    left = a.df.withColumnRenamed("val", "va")
    return left.join(b.df.withColumnRenamed("val", "vb"), a.names, "full_outer").select(*a.names, (F.coalesce("va", F.lit(0.0)) + F.coalesce("vb", F.lit(0.0))).alias("val")).filter("val <> 0")


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str) -> DataFrame:
    """Each left row with the last right value of its key not after its time.

    Both sides flow through one window, so no pairs are made.
    """
    both = left.select(key, time, F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"), F.lit(None).cast(right.schema[value].dataType).alias("_v")).unionByName(right.select(key, time, F.lit(0).alias("_side"), F.lit(None).cast(left.select(F.struct(*left.columns).alias("x")).schema["x"].dataType).alias("_row"), F.col(value).alias("_v")))
    last = F.last("_v", ignorenulls=True).over(Window.partitionBy(key).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn(value, last).filter("_side = 1").select("_row.*", value)


def interval_pairs(left: DataFrame, right: DataFrame, left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs whose times differ by at most ``seconds``: equal or neighbouring time buckets are joined, then checked."""
    bucket = lambda c: F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / seconds).cast("long")
    wide = right.withColumn("_b", F.explode(F.sequence(bucket(right_time) - 1, bucket(right_time) + 1)))
    apart = F.abs(F.unix_micros(F.col(left_time).cast("timestamp")) - F.unix_micros(F.col(right_time).cast("timestamp")))
    return left.withColumn("_b", bucket(left_time)).join(wide, "_b").filter(apart <= seconds * 1_000_000).drop("_b")
