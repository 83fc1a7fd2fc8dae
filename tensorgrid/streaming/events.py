"""Streams over the ``events`` table; event time is cast to a zoned timestamp before any watermark."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import KruskalModel, SparseTensor, coo_schema, index_names
from ..operators.als import fit_als
from ..operators.algebra import reconstruct
from ..operators.indexing import rank_by
from ..session import discard, materialise, shared_dir, table


def event_stream(spark: SparkSession, sf_dir: str, delay: str | None = "1 hour", files_a_batch: int = 1) -> DataFrame:
    """The events, file by file; without a delay no watermark is set, so no row is late."""
    schema = table(spark, sf_dir, "events").schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch).parquet(f"{sf_dir}/events.parque*")  # a pattern, so that one file will do as well as a folder
    rows = rows.withColumn("ts", F.col("ts").cast("timestamp"))
    return rows.withWatermark("ts", delay) if delay else rows


def tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    """User x type x window: count and sum of values."""
    return events.groupBy(F.window("ts", width).alias("w"), "user_id", "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("begin"), "user_id", "event_type", "n", "total")


def sliding(events: DataFrame, width: str = "1 day", slide: str = "6 hours") -> DataFrame:
    return events.groupBy(F.window("ts", width, slide).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("begin"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("begin"), "user_id", "n")


def deduplicated(events: DataFrame) -> DataFrame:
    """Bounded state: late rows go, and copies further apart than the delay stay."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def distinct_rows(events: DataFrame, *names: str) -> DataFrame:
    """All distinct rows of the named columns in whatever order files come; the state holds one key for each, and ``events`` has no watermark."""
    return events.select(*names).dropDuplicates()


def score(events: DataFrame, model: KruskalModel, dictionaries: list[DataFrame]) -> DataFrame:
    """Stream-static join: the model's value at each event's coordinates (user, type, day)."""
    keys = [F.col("user_id"), F.col("event_type"), F.to_date("ts")]
    rows = events.select("event_id", *[k.alias(f"k{n}") for n, k in enumerate(keys)])
    for n, words in enumerate(dictionaries):
        rows = rows.join(words.withColumnsRenamed({"key": f"k{n}", "idx": f"i{n}"}), f"k{n}")
    return reconstruct(rows.select("event_id", *[f"i{n}" for n in range(len(keys))]), model.factors, model.weights)


def run_to_table(rows: DataFrame, mode: str = "append") -> DataFrame:
    """Process all that is there, then read the result; a complete result is rewritten each batch."""
    spark = rows.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    writer = rows.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True)
    if mode == "complete":
        query = writer.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(f"{base}/out")).start()
    else:
        query = writer.format("parquet").option("path", f"{base}/out").start()
    query.awaitTermination()
    return spark.read.schema(rows.schema).parquet(f"{base}/out")


def new_keys(known: DataFrame, batch: DataFrame) -> DataFrame:
    """(key, idx) of the batch's unseen keys, numbered after the known ones in key order; null keys have no number."""
    fresh = batch.select("key").dropna().distinct().join(known.select("key"), "key", "left_anti")
    top = known.agg(F.coalesce(F.max("idx"), F.lit(-1))).first()[0]
    return rank_by(fresh, "key", "at").select("key", (F.col("at") + top + 1).alias("idx"))


def extend_dictionary(known: DataFrame, batch: DataFrame) -> DataFrame:
    """The known keys and the batch's unseen ones."""
    return known.unionByName(new_keys(known, batch))


def _before(spark: SparkSession, path: str, schema: T.StructType, batch: int) -> DataFrame:
    """What batches before ``batch`` wrote in their folders ``batch=..``."""
    if batch == 0:
        return spark.createDataFrame([], schema)
    parted = T.StructType([*schema.fields, T.StructField("batch", T.LongType())])
    return spark.read.schema(parted).parquet(path).filter(F.col("batch") < batch).drop("batch")


def _each_batch(rows: DataFrame, work) -> int:
    """Run ``work(spark, rows, number)`` on all batches that are there; their number."""
    base = f"{shared_dir(rows.sparkSession)}/stream-{uuid.uuid4().hex}"
    done = [0]

    def one(batch: DataFrame, number: int) -> None:
        work(batch.sparkSession, batch, number)
        done[0] = number + 1

    rows.writeStream.option("checkpointLocation", base).trigger(availableNow=True).foreachBatch(one).start().awaitTermination()
    return done[0]


def number_stream(keys: DataFrame) -> DataFrame:
    """(key, idx) of all keys of a stream: batch by batch the unseen ones are numbered after the known ones.

    A batch writes only its new keys, in a folder of its own that a repeated batch
    overwrites, so no number is given twice.  No numbers are left out; which key has
    which depends on the order of files.  Every call has folders and a checkpoint of its own and starts anew.
    """
    spark = keys.sparkSession
    schema = T.StructType([T.StructField("key", keys.schema["key"].dataType), T.StructField("idx", T.LongType())])
    path = f"{shared_dir(spark)}/keys-{uuid.uuid4().hex}"
    done = _each_batch(keys.select("key"), lambda s, rows, b: new_keys(_before(s, path, schema, b), rows).write.mode("overwrite").parquet(f"{path}/batch={b}"))
    return _before(spark, path, schema, done)


def follow(coo: DataFrame, rank: int, iterations: int = 1) -> tuple[SparseTensor, KruskalModel | None]:
    """The tensor and the model of a stream of labelled nonzeros (k0 .., val), kept up batch by batch.

    A batch numbers its unseen labels, is appended to the tensor (equal coordinates
    are summed) and refreshes the model from the last one.  All it writes is in
    folders of its number, which a repeated batch overwrites.  Rows with a null label go;
    while there are no nonzeros there is no model.  Every call starts anew; the last
    model is known to the driver that runs the stream, so a new driver begins again.
    """
    spark = coo.sparkSession
    names = [c for c in coo.columns if c != "val"]
    path = f"{shared_dir(spark)}/follow-{uuid.uuid4().hex}"
    words = [T.StructType([T.StructField("key", coo.schema[k].dataType), T.StructField("idx", T.LongType())]) for k in names]
    latest: list = [None, None]

    def upto(s: SparkSession, b: int) -> SparseTensor:
        known = [_before(s, f"{path}/mode{n}", w, b) for n, w in enumerate(words)]
        dims = tuple(k.agg(F.coalesce(F.max("idx"), F.lit(-1))).first()[0] + 1 for k in known)
        return SparseTensor(_before(s, f"{path}/cells", coo_schema(len(names)), b), dims, known).merged("sum")

    def work(s: SparkSession, batch: DataFrame, b: int) -> None:
        batch = materialise(batch.dropna(subset=names), "batch")
        rows = batch
        for n, (k, w) in enumerate(zip(names, words, strict=True)):
            new_keys(_before(s, f"{path}/mode{n}", w, b), batch.select(F.col(k).alias("key"))).write.mode("overwrite").parquet(f"{path}/mode{n}/batch={b}")
            rows = rows.join(_before(s, f"{path}/mode{n}", w, b + 1).withColumnsRenamed({"key": k, "idx": f"i{n}"}), k)
        rows.select(*index_names(len(names)), F.col("val").cast("double").alias("val")).write.mode("overwrite").parquet(f"{path}/cells/batch={b}")
        discard(batch)
        tensor = upto(s, b + 1)
        if tensor.df.isEmpty():
            return
        model = fit_als(tensor, rank, iterations) if latest[1] is None else refresh(tensor, latest[1], iterations)
        latest[:] = [tensor, model]

    done = _each_batch(coo, work)
    return upto(spark, done), latest[1]


def refresh(tensor: SparseTensor, model: KruskalModel, iterations: int = 1) -> KruskalModel:
    """Warm start: rows that the old model lacks begin at zero plus a small lattice value."""
    from ..functions.lattice import factor

    spark, start = tensor.df.sparkSession, []
    for n, (old, length) in enumerate(zip(model.factors, tensor.dims, strict=True)):
        new = factor(spark, n, length, model.rank)
        names = [f"f{k}" for k in range(model.rank)]
        start.append(new.join(old.select("idx", *[F.col(c).alias(f"_{c}") for c in names]), "idx", "left").select("idx", *[F.coalesce(f"_{c}", F.col(c) * 0.01).alias(c) for c in names]))
    return fit_als(tensor, model.rank, iterations, start=start)
