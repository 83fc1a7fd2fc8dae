"""Load balance, volume, bounds, memory, work and time."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.layouts import Layout


def load_imbalance(layout: Layout) -> DataFrame:
    """Most nonzeros of a cell over the mean of all cells, empty ones too; one row a view of a slab layout."""
    spark = layout.tensor.df.sparkSession
    views = layout.views if layout.kind == "slab" else {None: layout.cells}
    out = None
    for mode, cells in views.items():
        loads = spark.range(layout.p).select(F.col("id").cast("int").alias("cell")).join(cells.groupBy("cell").agg(F.count(F.lit(1)).alias("n")), "cell", "left").select(F.coalesce("n", F.lit(0)).alias("n"))
        one = loads.agg(F.max("n").alias("max_nnz"), F.avg("n").alias("mean_nnz")).select(F.lit(layout.kind).alias("layout"), F.lit(layout.p).alias("p"), F.lit(mode).cast("int").alias("mode"), "max_nnz", "mean_nnz", (F.col("max_nnz") / F.col("mean_nnz")).alias("imbalance"))
        out = one if out is None else out.unionByName(one)
    return out


def chunk_imbalance(layout: Layout) -> float:
    """The worst imbalance of a slab layout's views: a view's cells are its mode's chunks, whose nonzeros its prefix sums have."""
    return max(max(n for *_, n in s.loads) * layout.p / sum(n for *_, n in s.loads) for s in layout.splits)


def comm_rows(layout: Layout, rule: str = "union") -> DataFrame:
    """(cell, mode, n_out, n_in): rows a cell needs but does not own, and rows it owns that others need.

    For slabs ``per_view`` counts a row once in each view that needs it.
    """
    needs = layout.per_view_needs() if layout.kind == "slab" and rule == "per_view" else layout.row_needs()
    met = needs.join(layout.owners.select("mode", "idx", "owner"), ["mode", "idx"]).filter("cell <> owner")
    pairs = met.groupBy("mode", "cell", "owner").agg(F.count(F.lit(1)).alias("n"))  # at most a row a mode and pair of cells
    ends = F.explode(F.array(F.struct(F.col("cell").alias("cell"), F.col("n").alias("o"), F.lit(0).cast("long").alias("i")), F.struct(F.col("owner").alias("cell"), F.lit(0).cast("long").alias("o"), F.col("n").alias("i")))).alias("x")
    return pairs.select("mode", ends).groupBy("x.cell", "mode").agg(F.sum("x.o").alias("n_out"), F.sum("x.i").alias("n_in"))


def message_pattern(layout: Layout) -> DataFrame:
    """(mode, owner, cell, rows): a row's owner and each other cell that needs it exchange it once a fold and once an expansion."""
    met = layout.row_needs().join(layout.owners.select("mode", "idx", F.col("owner").cast("int").alias("owner")), ["mode", "idx"]).filter("cell <> owner")
    return met.groupBy("mode", "owner", "cell").agg(F.count(F.lit(1)).alias("rows"))


def comm_volume(layout: Layout, rule: str = "union") -> DataFrame:
    """Rows sent and received by each cell in an iteration (cell, rows); all cells appear.

    Grid and scatter rows move twice (partial and update), slab rows once.
    """
    spark = layout.tensor.df.sparkSession
    times = 1 if layout.kind == "slab" else 2
    moved = comm_rows(layout, rule).groupBy("cell").agg((times * F.sum(F.col("n_out") + F.col("n_in"))).alias("rows"))
    return spark.range(layout.p).select(F.col("id").cast("int").alias("cell")).join(moved, "cell", "left").select("cell", F.coalesce("rows", F.lit(0)).cast("long").alias("rows"))


def comm_summary(layout: Layout, rule: str = "union") -> DataFrame:
    return comm_volume(layout, rule).agg(F.max("rows").alias("max_rows"), F.avg("rows").alias("mean_rows")).select(F.lit(layout.kind).alias("layout"), F.lit(layout.p).alias("p"), "max_rows", "mean_rows")


def comm_model_grid(length: int, rank: int, p: int, modes: int) -> float:
    """Worst-case words of one exchange of a grid."""
    return length * rank / p * (p ** ((modes - 1) / modes) - 1)


def comm_model_slab(length: int, rank: int, p: int) -> float:
    return length * rank / p * (p - 1)


def comm_bound(dims: tuple[int, ...], p: int) -> float:
    """Rows of full replication."""
    return 2 * sum(dims) - sum(dims) / p


def to_words(rows: float, rank: int) -> float:
    return rows * rank


def volume_reduction(grid: float, slab: float) -> float:
    return 100 * (1 - grid / slab)


def coo_bytes(nnz: int, modes: int) -> int:
    return nnz * 8 * (modes + 1)


def factor_rows(layout: Layout) -> DataFrame:
    """Rows that each cell stores by the layout's storage rule (cell, rows)."""
    spark = layout.tensor.df.sparkSession
    if layout.kind == "slab" and layout.storage == "all":
        return spark.range(layout.p).select(F.col("id").cast("int").alias("cell"), F.lit(sum(layout.tensor.dims)).cast("long").alias("rows"))
    held = layout.row_needs().unionByName(layout.owners.select("mode", "idx", F.col("owner").alias("cell"))).distinct()
    return held.groupBy("cell").agg(F.count(F.lit(1)).alias("rows"))


def factor_bytes(layout: Layout, rank: int, budget: int | None = None) -> DataFrame:
    """Bytes of factor rows a cell, and whether they and its nonzeros fit the budget (``mem`` where not)."""
    own = factor_rows(layout).withColumn("bytes", F.col("rows") * rank * 8)
    copies = list(layout.views.values()) if layout.kind == "slab" else [layout.cells]  # a slab holds the tensor once a mode
    held = copies[0].select("cell")
    for copy in copies[1:]:
        held = held.unionByName(copy.select("cell"))
    loads = held.groupBy("cell").agg((F.count(F.lit(1)) * 8 * (layout.tensor.modes + 1)).alias("tensor_bytes"))
    out = own.join(loads, "cell", "left").withColumn("tensor_bytes", F.coalesce("tensor_bytes", F.lit(0)))
    return out.withColumn("outcome", F.when(F.col("bytes") + F.col("tensor_bytes") > (budget or 1 << 62), "mem").otherwise("ok"))


def flop_model(dims: tuple[int, ...], nnz: int, rank: int, p: int) -> dict[str, float]:
    return {"mttkrp": rank * nnz / p, "factorise": rank**3, "solve": dims[0] * rank**2 / p, "residual_direct": (len(dims) + 1) * rank * nnz, "residual_reuse": 2 * dims[-1] * rank}


def timed(action, times: int = 1) -> float:
    """Mean seconds of an action."""
    began = time.perf_counter()
    for _ in range(times):
        action()
    return (time.perf_counter() - began) / times


def speedup(times: dict[int, float]) -> dict[int, float]:
    base = times[min(times)]
    return {p: base / t for p, t in sorted(times.items())}


def plan_report(df: DataFrame) -> dict[str, int]:
    """Numbers of exchanges, joins by kind, and Python nodes in the physical plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    kinds = ("Exchange", "BroadcastExchange", "SortMergeJoin", "ShuffledHashJoin", "BroadcastHashJoin", "CartesianProduct", "BroadcastNestedLoopJoin", "InPandas", "InArrow", "ArrowEvalPython")
    words = text.replace("(", " ").replace("[", " ").split()
    return {k: sum(w.endswith(k) if k in ("InPandas", "InArrow") else w == k for w in words) for k in kinds}


def counters(spark: SparkSession, action) -> dict[str, int]:
    """What Spark's status store counts for the stages that an action runs; other actions must not run meanwhile."""
    scala = spark.sparkContext._jsc.sc()
    gateway = spark.sparkContext._gateway

    def stages() -> list:
        scala.listenerBus().waitUntilEmpty()
        found = scala.statusStore().stageList(gateway.jvm.java.util.ArrayList(), False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
        return [found.apply(k) for k in range(found.size())]

    last = max((s.stageId() for s in stages()), default=-1)
    action()
    ran = [s for s in stages() if s.stageId() > last]
    names = {"read_rows": "inputRecords", "shuffle_rows": "shuffleWriteRecords", "shuffle_bytes": "shuffleWriteBytes", "spilled_bytes": "diskBytesSpilled", "tasks": "numCompleteTasks"}
    return {k: sum(int(getattr(s, v)()) for s in ran) for k, v in names.items()}


def rows_of(spark: SparkSession, found: dict[str, float]) -> DataFrame:
    return spark.createDataFrame([(k, float(v)) for k, v in found.items()], "measure string, value double")


def per_cell_bound(p: int, modes: int) -> float:
    return math.pow(p, (modes - 1) / modes)
