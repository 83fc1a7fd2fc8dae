"""Readers and writers: coordinate text, CSV and JSON triplets, factors, layouts."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import KruskalModel, SparseTensor, coo_schema, index_names
from ..operators.layouts import Layout, ModeSplit


def read_coordinates(spark: SparkSession, path: str, modes: int, base: int = 1) -> SparseTensor:
    """Lines ``i j k v``; ``base`` is the smallest index in the file."""
    part = F.split(F.trim("value"), r"\s+")
    rows = spark.read.text(path).filter("trim(value) <> '' and value not like '#%'")
    df = rows.select(*[(part[n].cast("long") - base).alias(c) for n, c in enumerate(index_names(modes))], part[modes].cast("double").alias("val"))
    top = df.agg(*[F.max(c) for c in index_names(modes)]).first()
    return SparseTensor(df, tuple((x if x is not None else -1) + 1 for x in top))


def write_coordinates(tensor: SparseTensor, path: str, base: int = 1) -> None:
    tensor.df.select(F.concat_ws(" ", *[F.col(c) + base for c in tensor.names], "val").alias("value")).write.text(path)


def read_triplets(spark: SparkSession, path: str, modes: int, form: str = "csv") -> DataFrame:
    return spark.read.format(form).schema(coo_schema(modes)).load(path)


def write_model(model: KruskalModel, path: str) -> None:
    """Long factors partitioned by mode; weights and trace as JSON text."""
    model.long().write.partitionBy("mode").parquet(f"{path}/factors")
    spark = model.factors[0].sparkSession
    spark.createDataFrame([(json.dumps({"weights": model.weights.tolist(), "trace": model.trace}),)], "value string").coalesce(1).write.text(f"{path}/about")


def read_model(spark: SparkSession, path: str) -> KruskalModel:
    import numpy as np

    about = json.loads(spark.read.text(f"{path}/about").first().value)
    rank = len(about["weights"])
    rows = spark.read.parquet(f"{path}/factors")
    modes = rows.agg(F.max("mode")).first()[0] + 1
    factors = [rows.filter(F.col("mode") == n).groupBy("idx").agg(*[F.max(F.when(F.col("comp") == k, F.col("val"))).alias(f"f{k}") for k in range(rank)]) for n in range(modes)]
    return KruskalModel(np.array(about["weights"]), factors, about["trace"])


def write_cells(cells: DataFrame, path: str) -> None:
    """A layout's nonzeros, one folder a cell, so that a later read prunes."""
    cells.write.partitionBy("cell").parquet(path)


def write_cells_bucketed(cells: DataFrame, name: str, buckets: int) -> None:
    """A table bucketed by cell: joins on the cell need no exchange."""
    cells.write.bucketBy(buckets, "cell").sortBy("cell").mode("overwrite").saveAsTable(name)


def write_layout(layout: Layout, path: str) -> None:
    """A layout with all that placing it again needs: nonzeros by cell (one copy a view), owners, and what it is."""
    if layout.kind == "slab":
        for n, view in layout.views.items():
            write_cells(view, f"{path}/view={n}")
    else:
        write_cells(layout.cells, f"{path}/view=0")
    layout.owners.write.parquet(f"{path}/owners")
    about = {"kind": layout.kind, "p": layout.p, "dims": list(layout.tensor.dims), "shape": list(layout.shape), "storage": layout.storage, "borders": [s.borders for s in layout.splits], "edges": [[int(e) for e in s.edges] for s in layout.splits]}
    spark = layout.owners.sparkSession
    spark.createDataFrame([(json.dumps(about),)], "value string").coalesce(1).write.text(f"{path}/about")


def read_layout(spark: SparkSession, path: str) -> Layout:
    """A written layout; chunk borders and edges come back without the positions of single slices."""
    about = json.loads(spark.read.text(f"{path}/about").first().value)
    dims = tuple(about["dims"])
    names = index_names(len(dims))
    views = {n: spark.read.parquet(f"{path}/view={n}").select(*names, "val", F.col("cell").cast("int").alias("cell")) for n in (range(len(dims)) if about["kind"] == "slab" else (0,))}
    tensor = SparseTensor(views[0].drop("cell"), dims)
    splits = [ModeSplit(None, e, b, []) for e, b in zip(about["edges"], about["borders"], strict=True)]
    return Layout(about["kind"], about["p"], tensor, views[0], spark.read.parquet(f"{path}/owners"), tuple(about["shape"]), splits, views if about["kind"] == "slab" else {}, about["storage"])


def run_noop(df: DataFrame) -> None:
    """Compute everything, keep nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()
