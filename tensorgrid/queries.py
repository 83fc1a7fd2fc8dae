"""Queries of the tensor engine: name -> (spark, sf_dir) -> DataFrame."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import experiments
from .functions import lattice
from .functions.stem import stemmed
from .model import SparseTensor, factor_names
from .operators import algebra, als, balance, indexing, kernels, layouts, ownership, shape, udfs, usage
from .operators.placement import Placed, place
from .plans import measures
from .session import materialise, table
from .sources.tensors import TENSORS, planted
from .streaming import events

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
#: Chunks of the layouts that SQL checks, and their number.
SHAPE, P = (2, 4, 1), 8
#: Dimensions of the published tensors.
PAPER_DIMS = {"film": (480_000, 18_000, 2_000), "tag": (532_000, 17_000_000, 3_000_000), "triple": (3_000_000, 2_000_000, 25_000_000), "review": (5_000_000, 18_000_000, 2_000_000), "ucube": (20_000_000,) * 3, "ulong": (50_000_000, 5_000_000, 5_000_000)}
_encoded: dict[tuple[str, str, str], SparseTensor] = {}


def query(f: Query) -> Query:
    QUERIES[f.__name__] = f
    return f


def encoded(spark: SparkSession, sf_dir: str, name: str = "purchase") -> SparseTensor:
    """A tensor with numbered modes, built once in an application."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _encoded:
        found = indexing.encode_modes(TENSORS[name](spark, sf_dir))
        found.df = materialise(found.df, "encoded")
        _encoded[key] = found
    return _encoded[key]


def _lattice(spark: SparkSession, t: SparseTensor, rank: int, bits: int = 10) -> list[DataFrame]:
    return als.init_factors(t, rank, bits=bits) if bits != 10 else als.init_factors(t, rank)


for _name, _build in TENSORS.items():
    QUERIES[f"coo_{_name}"] = _build


# -- dictionaries and preparation


@query
def mode_dictionary(spark, sf_dir):
    t = encoded(spark, sf_dir)
    parts = [d.select(F.lit(n).alias("mode"), F.col("key").cast("string").alias("label"), "idx") for n, d in enumerate(t.dictionaries)]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query
def encoded_coo(spark, sf_dir):
    return encoded(spark, sf_dir).df


def _per_mode(name: str, make) -> None:
    for n in range(3):
        QUERIES[f"{name}_m{n}"] = lambda spark, sf_dir, n=n: make(spark, sf_dir, n)


_per_mode("slice_counts", lambda spark, sf_dir, n: indexing.slice_counts(encoded(spark, sf_dir), n))
_per_mode("unfold", lambda spark, sf_dir, n: indexing.unfold(encoded(spark, sf_dir), n))
_per_mode("mttkrp_join", lambda spark, sf_dir, n: kernels.mttkrp_join(encoded(spark, sf_dir), _lattice(spark, encoded(spark, sf_dir), 4), n))


@query
def refold_round_trip(spark, sf_dir):
    t = encoded(spark, sf_dir)
    return indexing.refold(indexing.unfold(t, 1), 1, t.dims).df


@query
def fiber_counts(spark, sf_dir):
    return indexing.fibers(encoded(spark, sf_dir), 2)


@query
def slice_select(spark, sf_dir):
    return indexing.slice_at(encoded(spark, sf_dir), 2, 3)


@query
def compact_modes(spark, sf_dir):
    t = encoded(spark, sf_dir, "tag").filter_mode(0, lambda c: c % 3 == 0)
    return indexing.compact(t).df


@query
def kcore_once(spark, sf_dir):
    """Users, items and words with five nonzeros or more, counted once."""
    return indexing.min_count_filter(TENSORS["review"](spark, sf_dir), ["k0", "k1", "k2"], 5)


@query
def kcore_fixpoint(spark, sf_dir):
    return indexing.min_count_filter(TENSORS["review"](spark, sf_dir), ["k0", "k1", "k2"], 5, fixpoint=True)


@query
def permute_positions(spark, sf_dir):
    return indexing.permute(encoded(spark, sf_dir), 1).select("idx", "pos")


@query
def relabel_rows(spark, sf_dir):
    return indexing.relabel(_grid(spark, sf_dir, "min").owners.select("mode", "idx", "owner"))


@query
def stemmed_review(spark, sf_dir):
    return stemmed(TENSORS["review"](spark, sf_dir), "k2")


@query
def prepared_review(spark, sf_dir):
    """As the published tensor was made: words stemmed, then users, items and words of fewer than five nonzeros dropped until none is left."""
    return indexing.min_count_filter(materialise(stemmed(TENSORS["review"](spark, sf_dir), "k2"), "stemmed"), ["k0", "k1", "k2"], 5, fixpoint=True)


# -- algebra


@query
def norm_sq(spark, sf_dir):
    return encoded(spark, sf_dir).df.agg(F.sum(F.col("val") * F.col("val")).alias("norm_sq"))


@query
def hadamard(spark, sf_dir):
    return algebra.hadamard(lattice.factor(spark, 0, 500, 3), lattice.factor(spark, 1, 500, 3))


@query
def khatri_rao_small(spark, sf_dir):
    return algebra.khatri_rao(lattice.factor(spark, 0, 40, 3), lattice.factor(spark, 1, 30, 3), 30)


@query
def gram(spark, sf_dir):
    t = encoded(spark, sf_dir)
    parts = [algebra.gram_rows(a).select(F.lit(n).alias("mode"), "r", "c", "val") for n, a in enumerate(_lattice(spark, t, 4))]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query
def gram_blocks(spark, sf_dir):
    """The Arrow block form, beyond the rank of plain sums."""
    return algebra.gram_rows(lattice.factor(spark, 0, encoded(spark, sf_dir).dims[0], 16))


@query
def normal_matrix(spark, sf_dir):
    """Hadamard of the Grams of modes 1 and 2, as rows."""
    g = [algebra.gram_rows(a) for a in _lattice(spark, encoded(spark, sf_dir), 4)[1:]]
    return g[0].join(g[1].withColumnRenamed("val", "other"), ["r", "c"]).select("r", "c", (F.col("val") * F.col("other")).alias("val"))


@query
def mttkrp_broadcast(spark, sf_dir):
    t = encoded(spark, sf_dir)
    return kernels.mttkrp_join(t, _lattice(spark, t, 4), 0, broadcast=True)


@query
def mttkrp_merge(spark, sf_dir):
    t = encoded(spark, sf_dir)
    return kernels.mttkrp_join(t, _lattice(spark, t, 4), 0, hint="merge")


@query
def mttkrp_cell(spark, sf_dir):
    """In cells that stay in place, folded by the owners of rows."""
    return kernels.mttkrp_cell(_placed(spark, sf_dir), _lattice(spark, encoded(spark, sf_dir), 4), 0).drop("owner")


@query
def mttkrp_fiber(spark, sf_dir):
    return kernels.mttkrp_fiber(_placed(spark, sf_dir), _lattice(spark, encoded(spark, sf_dir), 4), 0).drop("owner")


@query
def mttkrp_slab(spark, sf_dir):
    """A slab's view of the mode: no fold."""
    return kernels.mttkrp_cell(_placed(spark, sf_dir, "slab"), _lattice(spark, encoded(spark, sf_dir), 4), 1).drop("owner")


@query
def mttkrp_replica(spark, sf_dir):
    """Slabs with every factor sent whole to every cell."""
    return kernels.mttkrp_fiber(_placed(spark, sf_dir, "replica"), _lattice(spark, encoded(spark, sf_dir), 4), 2).drop("owner")


@query
def mttkrp_4mode(spark, sf_dir):
    t = encoded(spark, sf_dir, "purchase4")
    return kernels.mttkrp_join(t, _lattice(spark, t, 2, 7), 0)


@query
def mttkrp_explicit(spark, sf_dir):
    t = encoded(spark, sf_dir, "activity")
    return kernels.mttkrp_explicit(t, _lattice(spark, t, 3), 0)


@query
def mttkrp_componentwise(spark, sf_dir):
    t = encoded(spark, sf_dir, "activity")
    return kernels.mttkrp_componentwise(t, _long(spark, t, 3), 0)


def _long(spark, t: SparseTensor, rank: int) -> DataFrame:
    parts = [a.unpivot("idx", factor_names(rank), "name", "val").select(F.lit(n).alias("mode"), "idx", F.substring("name", 2, 3).cast("int").alias("comp"), "val") for n, a in enumerate(_lattice(spark, t, rank))]
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


@query
def factor_unpivot(spark, sf_dir):
    return _long(spark, encoded(spark, sf_dir, "activity"), 3)


@query
def inner_direct(spark, sf_dir):
    t = encoded(spark, sf_dir)
    est = algebra.reconstruct(t.df, _lattice(spark, t, 4, 7), np.ones(4))
    return est.agg(F.sum(F.col("val") * F.col("est")).alias("inner_xz"))


@query
def inner_reuse(spark, sf_dir):
    """Same number from the last mode's product."""
    t = encoded(spark, sf_dir)
    factors = _lattice(spark, t, 4, 7)
    both = algebra.hadamard(kernels.mttkrp_join(t, factors, 2), factors[2])
    return both.agg(F.sum(F.col("f0") + F.col("f1") + F.col("f2") + F.col("f3")).alias("inner_xz"))


@query
def model_norm_sq(spark, sf_dir):
    grams = [algebra.gram(a) for a in _lattice(spark, encoded(spark, sf_dir), 4)]
    return spark.createDataFrame([(round(algebra.model_norm_sq(np.ones(4), grams), 2),)], "norm_z_sq double")


@query
def residual_init(spark, sf_dir):
    t = encoded(spark, sf_dir)
    factors = _lattice(spark, t, 4)
    grams = [algebra.gram(a) for a in factors]
    res = algebra.residual(algebra.norm_sq(t), algebra.model_norm_sq(np.ones(4), grams), algebra.inner_direct(t, factors, np.ones(4)))
    return spark.createDataFrame([(round(res, 3),)], "residual double")


@query
def reconstruct_entries(spark, sf_dir):
    t = encoded(spark, sf_dir)
    return algebra.reconstruct(t.df.select("i0", "i1", "i2"), _lattice(spark, t, 4), np.ones(4))


@query
def normalize_columns(spark, sf_dir):
    scaled, _ = algebra.normalize(lattice.factor(spark, 0, encoded(spark, sf_dir).dims[0], 4))
    return scaled.select("idx", *[F.round(c, 8).alias(c) for c in factor_names(4)])


# -- fitting


def _als(name: str, tensor: str, rank: int, iterations: int) -> None:
    def run(spark, sf_dir):
        model = als.fit_als(encoded(spark, sf_dir, tensor), rank, iterations)
        rows = model.long().select("mode", "idx", "comp", (F.round("val", 5) + 0.0).alias("val"))  # no negative zero
        return rows.unionByName(spark.createDataFrame([(-1, 0, k, round(float(w), 3)) for k, w in enumerate(model.weights)], "mode int, idx long, comp int, val double"))

    QUERIES[name] = run


_als("als_rank1_iter1", "brand", 1, 1)
_als("als_rank1_iter3", "brand", 1, 3)
_als("als_rank2_iter2", "brand", 2, 2)


@query
def als_rank16_fit(spark, sf_dir):
    return als.trace_rows(spark, als.fit_als(encoded(spark, sf_dir), 16, 3, update="onepass"))


@query
def als_4mode_fit(spark, sf_dir):
    return als.trace_rows(spark, als.fit_als(encoded(spark, sf_dir, "purchase4"), 3, 2))


@query
def als_planted_recovery(spark, sf_dir):
    """Exact low-rank data: the fit goes to one."""
    t = indexing.encode_modes(planted(spark, (20, 15, 10), 3))
    return als.trace_rows(spark, als.fit_als(t, 3, 12, start="gauss"))


@query
def als_layouts_agree(spark, sf_dir):
    """One iteration under every layout and kernel: the fit is the same."""
    t = encoded(spark, sf_dir, "brand")
    grid, slab, random = layouts.grid_layout(t, 4, owners="min"), layouts.slab_layout(t, 4), layouts.scatter_layout(t, 4)
    runs = {"join": (None, "join"), "grid-cell": (grid, "cell"), "grid-fiber": (grid, "fiber"), "slab-cell": (slab, "cell"), "scatter-fiber": (random, "fiber"), "replica": (layouts.slab_layout(t, 4, storage="all"), "cell")}
    return spark.createDataFrame([(k, round(als.fit_als(t, 2, 1, layout=lay, kernel=kern).trace[-1]["fit"], 9)) for k, (lay, kern) in runs.items()], "layout string, fit double")


# -- shapes and edges


@query
def grid_shape_trace(spark, sf_dir):
    dims = ",".join(str(d) for d in encoded(spark, sf_dir).dims)
    return udfs.ShapeTrace(F.lit(dims), F.lit(16))


@query
def grid_shape_paper_dims(spark, sf_dir):
    rows = [(k, p, "x".join(map(str, shape.grid_shape(d, p)))) for k, d in PAPER_DIMS.items() for p in (16, 128)]
    return spark.createDataFrame(rows, "tensor string, p int, shape string")


def _edges(method: str):
    def run(spark, sf_dir):
        split = layouts.split_mode(encoded(spark, sf_dir), 0, 6, method=method)
        return spark.createDataFrame(split.loads, "chunk int, lo long, hi long, cnt long")

    return run


QUERIES |= {"chunk_edges_greedy": _edges("greedy"), "chunk_edges_remaining": _edges("remaining"), "chunk_edges_cumulative": _edges("cumulative"), "chunk_edges_optimal": _edges("optimal"), "chunk_edges_uniform": _edges("uniform")}


# -- layouts

_layouts: dict[tuple, layouts.Layout | Placed] = {}


def _grid(spark, sf_dir, owners: str) -> layouts.Layout:
    key = (spark.sparkContext.applicationId, sf_dir, "grid", owners)
    if key not in _layouts:
        _layouts[key] = layouts.grid_layout(encoded(spark, sf_dir), P, fixed=SHAPE, owners=owners)
    return _layouts[key]


def _slab(spark, sf_dir) -> layouts.Layout:
    key = (spark.sparkContext.applicationId, sf_dir, "slab")
    if key not in _layouts:
        _layouts[key] = layouts.slab_layout(encoded(spark, sf_dir), 4)
    return _layouts[key]


def _placed(spark, sf_dir, kind: str = "grid") -> Placed:
    key = (spark.sparkContext.applicationId, sf_dir, "placed", kind)
    if key not in _layouts:
        t = encoded(spark, sf_dir)
        _layouts[key] = place(_grid(spark, sf_dir, "greedy") if kind == "grid" else layouts.slab_layout(t, 4, storage="all" if kind == "replica" else "needed"))
    return _layouts[key]


@query
def message_pattern(spark, sf_dir):
    """Rows that each owner exchanges with each other cell in a mode's fold and again in its expansion."""
    return measures.message_pattern(_grid(spark, sf_dir, "min"))


@query
def grid_cells(spark, sf_dir):
    return _grid(spark, sf_dir, "min").cells


@query
def slab_cells(spark, sf_dir):
    return _slab(spark, sf_dir).views[0]


@query
def scatter_random_cells(spark, sf_dir):
    return layouts.scatter_layout(encoded(spark, sf_dir), P, owners=None).cells


@query
def scatter_greedy_cells(spark, sf_dir):
    return layouts.scatter_layout(encoded(spark, sf_dir, "activity"), P, "greedy", owners=None).cells


@query
def row_needs(spark, sf_dir):
    return _grid(spark, sf_dir, "min").row_needs()


@query
def row_connectivity(spark, sf_dir):
    return layouts.row_connectivity(_grid(spark, sf_dir, "min").row_needs())


for _rule in ("min", "hash", "block", "greedy"):
    QUERIES[f"owners_{_rule}"] = lambda spark, sf_dir, r=_rule: _grid(spark, sf_dir, r).owners.select("mode", "idx", F.col("owner").cast("int").alias("owner"))


# -- measures


@query
def load_imbalance_grid(spark, sf_dir):
    return measures.load_imbalance(_grid(spark, sf_dir, "min")).drop("mode")


@query
def load_imbalance_slab(spark, sf_dir):
    return measures.load_imbalance(_slab(spark, sf_dir))


@query
def load_imbalance_scatter(spark, sf_dir):
    return measures.load_imbalance(layouts.scatter_layout(encoded(spark, sf_dir), P, owners=None)).drop("mode")


@query
def comm_volume_grid(spark, sf_dir):
    return measures.comm_volume(_grid(spark, sf_dir, "min"))


@query
def comm_volume_grid_greedy(spark, sf_dir):
    return measures.comm_volume(_grid(spark, sf_dir, "greedy"))


@query
def comm_volume_slab_union(spark, sf_dir):
    return measures.comm_volume(_slab(spark, sf_dir), "union")


@query
def comm_volume_slab_view(spark, sf_dir):
    return measures.comm_volume(_slab(spark, sf_dir), "per_view")


@query
def comm_volume_scatter(spark, sf_dir):
    return measures.comm_volume(layouts.scatter_layout(encoded(spark, sf_dir), P))


@query
def comm_bound(spark, sf_dir):
    dims = encoded(spark, sf_dir).dims
    return spark.createDataFrame([(p, measures.comm_bound(dims, p)) for p in (1, 8, 16, 64)], "p int, bound double")


def _model(f) -> Query:
    def run(spark, sf_dir):
        rows = [(k, n, p, round(f(d, 16, p), 1)) for k, dims in PAPER_DIMS.items() for n, d in enumerate(dims) for p in (16, 64, 128)]
        return spark.createDataFrame(rows, "tensor string, mode int, p int, words double")

    return run


QUERIES |= {"comm_model_eq4": _model(lambda d, r, p: measures.comm_model_grid(d, r, p, 3)), "comm_model_eq5": _model(measures.comm_model_slab)}


@query
def storage_bytes(spark, sf_dir):
    t = encoded(spark, sf_dir)
    return spark.createDataFrame([(measures.coo_bytes(t.df.count(), t.modes),)], "bytes long")


@query
def factor_memory(spark, sf_dir):
    return measures.factor_bytes(_grid(spark, sf_dir, "min"), 16).select("cell", "rows", "bytes", "tensor_bytes", "outcome")


@query
def flop_model(spark, sf_dir):
    t = encoded(spark, sf_dir)
    return measures.rows_of(spark, measures.flop_model(t.dims, t.df.count(), 16, 8))


@query
def volume_reduction(spark, sf_dir):
    """Per cent saved by the grid against the slab of as many cells, mean rows."""
    t = encoded(spark, sf_dir)
    mean = lambda lay: measures.comm_summary(lay).first().mean_rows
    return spark.createDataFrame([(round(measures.volume_reduction(mean(layouts.grid_layout(t, P, owners="min")), mean(layouts.slab_layout(t, P))), 6),)], "per_cent double")


# -- use of models and relational operators around them


@query
def top_labels(spark, sf_dir):
    return usage.top_labels(_long(spark, encoded(spark, sf_dir, "activity"), 3), 3)


@query
def nearest_rows(spark, sf_dir):
    """All neighbours of every row whose number is divisible by 50."""
    f = _long(spark, encoded(spark, sf_dir, "activity"), 3).filter("mode = 0").select("idx", "comp", "val")
    near = usage.nearest_rows(f, None, f.filter("idx % 50 = 0").select("idx").distinct())
    return near.select("q", "idx", F.round("cosine", 6).alias("cosine"))


@query
def recommend_topk(spark, sf_dir):
    """The three best unseen items of every user."""
    t = encoded(spark, sf_dir, "brand")
    f = _long(spark, t, 3)
    part = lambda n: f.filter(F.col("mode") == n).select("idx", "comp", "val")
    seen = t.df.select(F.col("i0").alias("user"), F.col("i1").alias("item")).distinct()
    return usage.recommend(part(0), part(1), seen, part(0).select("idx").distinct(), 3).select("user", "item", "score", "place")


@query
def heldout_anti_join(spark, sf_dir):
    t = encoded(spark, sf_dir)
    kept, _ = t.split(0.2, 3)
    return t.df.join(kept.df, t.names, "left_anti")


@query
def holdout_split(spark, sf_dir):
    return encoded(spark, sf_dir).split(0.2, 3)[1].df


@query
def marginals_cube(spark, sf_dir):
    return TENSORS["brand"](spark, sf_dir).cube("k1", "k2").agg(F.sum("val").alias("total"), F.count(F.lit(1)).alias("n"))


@query
def marginals_rollup(spark, sf_dir):
    return TENSORS["brand"](spark, sf_dir).rollup("k1", "k2").agg(F.sum("val").alias("total"))


@query
def grouping_sets(spark, sf_dir):
    TENSORS["brand"](spark, sf_dir).createOrReplaceTempView("brand_coo")
    return spark.sql("SELECT k1, k2, sum(val) AS total, CAST(grouping(k1) AS INT) AS g1 FROM brand_coo GROUP BY GROUPING SETS ((k1), (k2), ())")


def _parts(spark, sf_dir) -> tuple[SparseTensor, SparseTensor]:
    t = encoded(spark, sf_dir, "brand")
    return t.filter_mode(0, lambda c: c % 2 == 0), t.filter_mode(0, lambda c: c % 3 == 0)


@query
def tensor_add(spark, sf_dir):
    return usage.tensor_add(*_parts(spark, sf_dir))


@query
def support_intersect(spark, sf_dir):
    a, b = _parts(spark, sf_dir)
    return a.df.select(*a.names).intersect(b.df.select(*b.names))


@query
def support_except(spark, sf_dir):
    a, b = _parts(spark, sf_dir)
    return a.df.select(*a.names).exceptAll(b.df.select(*b.names))


@query
def asof_factor(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "value", "event_type")
    return usage.asof_join(e.filter("event_type <> 'purchase'").select("event_id", "user_id", "ts"), e.filter("event_type = 'purchase'").select("user_id", "ts", F.col("value").alias("last_value")), "user_id", "ts", "last_value")


@query
def interval_pairs(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    a = e.filter("event_type = 'error'").select(F.col("event_id").alias("a_id"), F.col("ts").alias("a_ts"))
    b = e.filter("event_type = 'purchase'").select(F.col("event_id").alias("b_id"), F.col("ts").alias("b_ts"))
    return usage.interval_pairs(a, b, "a_ts", "b_ts", 300).select("a_id", "b_id")


@query
def approx_distinct_rows(spark, sf_dir):
    t = encoded(spark, sf_dir)
    return t.df.agg(*[F.approx_count_distinct(c, 0.02).alias(f"{c}_about") for c in t.names], *[F.count_distinct(c).alias(f"{c}_exact") for c in t.names])


@query
def slice_percentiles(spark, sf_dir):
    counts = indexing.slice_counts(encoded(spark, sf_dir), 0)
    return counts.agg(*[F.percentile("cnt", F.lit(q)).alias(f"p{int(q * 100)}") for q in (0.25, 0.5, 0.75, 0.99)])


@query
def slice_percentiles_approx(spark, sf_dir):
    counts = indexing.slice_counts(encoded(spark, sf_dir), 0)
    return counts.agg(*[F.percentile_approx("cnt", q, 100_000).cast("long").alias(f"p{int(q * 100)}") for q in (0.25, 0.5, 0.75, 0.99)])


@query
def sql_grid_trace(spark, sf_dir):
    """The shape trace as a table function of SQL."""
    udfs.register(spark)
    dims = ",".join(str(d) for d in encoded(spark, sf_dir).dims)
    return spark.sql(f"SELECT * FROM grid_trace('{dims}', 16)")


@query
def sql_stem(spark, sf_dir):
    """The stemmer from SQL."""
    udfs.register(spark)
    return spark.sql("SELECT word, stem_en(word) AS stem FROM VALUES ('caresses'), ('relational'), ('hopping'), ('sky'), ('happily') AS t(word)")


@query
def pivot_view(spark, sf_dir):
    rows = TENSORS["brand"](spark, sf_dir)
    types = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
    return rows.groupBy("k1").pivot("k2", types).agg(F.sum("val"))


@query
def topk_slices(spark, sf_dir):
    return indexing.slice_counts(encoded(spark, sf_dir), 1).orderBy(F.desc("cnt"), "idx").limit(20)


@query
def tfidf_values(spark, sf_dir):
    rows = TENSORS["review"](spark, sf_dir)
    docs = rows.select("k1").distinct().count()
    df = rows.groupBy("k2").agg(F.count_distinct("k1").alias("df"))
    return rows.join(df, "k2").select("k1", "k2", F.round(F.col("val") * F.log(F.lit(float(docs)) / F.col("df")), 6).alias("tfidf"))


@query
def delta_fit_lag(spark, sf_dir):
    trace = als.trace_rows(spark, als.fit_als(encoded(spark, sf_dir, "brand"), 1, 3))
    rows = trace.withColumn("delta", F.col("fit") - F.lag("fit").over(Window.orderBy("iter")))
    return rows.select("iter", F.round("fit", 6).alias("fit"), F.round("delta", 6).alias("delta"))


@query
def moving_activity(spark, sf_dir):
    rows = TENSORS["activity"](spark, sf_dir).groupBy("k2").agg(F.sum("val").alias("n"))
    w = Window.orderBy(F.unix_date("k2")).rangeBetween(-6, 0)
    return rows.select("k2", "n", F.sum("n").over(w).alias("week"))


@query
def url_host_tensor(spark, sf_dir):
    rows = table(spark, sf_dir, "pages").select(F.regexp_extract("url", r"^https?://([^/]+)", 1).alias("host"), F.regexp_extract("url", r"^https?://[^/]+/([a-z]+)/", 1).alias("lang"))
    return rows.groupBy("host", "lang").agg(F.count(F.lit(1)).alias("n"))


@query
def calendar_modes(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem")
    return rows.groupBy(F.year("l_shipdate").alias("y"), F.month("l_shipdate").alias("m"), F.weekday("l_shipdate").alias("d")).agg(F.sum("l_quantity").alias("total"))


@query
def array_row_product(spark, sf_dir):
    """Rows as arrays: element-wise product and its sum."""
    a = lattice.factor(spark, 0, 300, 3).select("idx", F.array("f0", "f1", "f2").alias("x"))
    b = lattice.factor(spark, 1, 300, 3).select("idx", F.array("f0", "f1", "f2").alias("y"))
    both = F.zip_with("x", "y", lambda p, q: p * q)
    return a.join(b, "idx").select("idx", F.aggregate(both, F.lit(0.0), lambda s, v: s + v).alias("total"))


@query
def vector_sum_udaf(spark, sf_dir):
    rows = lattice.factor(spark, 0, 600, 3).select((F.col("idx") % 7).alias("g"), F.array("f0", "f1", "f2").alias("x"))
    total = rows.groupBy("g").agg(udfs.vector_sum("x").alias("s"))
    return total.select("g", *[F.element_at("s", k + 1).alias(f"s{k}") for k in range(3)])


@query
def sql_mttkrp(spark, sf_dir):
    t = encoded(spark, sf_dir, "activity")
    t.df.createOrReplaceTempView("x")
    _long(spark, t, 3).createOrReplaceTempView("factor_long")
    return spark.sql("SELECT x.i0 AS idx, b.comp, sum(x.val * b.val * c.val) AS val FROM x JOIN factor_long b ON b.mode = 1 AND b.idx = x.i1 JOIN factor_long c ON c.mode = 2 AND c.idx = x.i2 AND c.comp = b.comp GROUP BY x.i0, b.comp")


@query
def sql_subquery_support(spark, sf_dir):
    encoded(spark, sf_dir, "activity").df.createOrReplaceTempView("x")
    return spark.sql("SELECT i0, i1, i2, val FROM x a WHERE EXISTS (SELECT 1 FROM x b WHERE b.i0 = a.i0 AND b.val >= 4) AND a.val > (SELECT avg(val) FROM x)")


# -- streams


def _rounded(rows: DataFrame) -> DataFrame:
    return rows.withColumn("begin", F.col("begin").cast("timestamp_ntz"))


@query
def stream_tumbling(spark, sf_dir):
    return _rounded(events.run_to_table(events.tumbling(events.event_stream(spark, sf_dir)), "complete")).withColumn("total", F.round("total", 2))


@query
def stream_sliding(spark, sf_dir):
    return _rounded(events.run_to_table(events.sliding(events.event_stream(spark, sf_dir)), "complete"))


@query
def stream_session(spark, sf_dir):
    return _rounded(events.run_to_table(events.sessions(events.event_stream(spark, sf_dir)), "complete"))


@query
def stream_dedup(spark, sf_dir):
    return events.run_to_table(events.distinct_rows(events.event_stream(spark, sf_dir, delay=None), "event_id", "user_id"))


@query
def stream_dictionary(spark, sf_dir):
    """Users numbered by the running stream; the summary does not depend on files or their order."""
    keys = events.event_stream(spark, sf_dir, delay=None).select(F.col("user_id").alias("key"))
    return events.number_stream(keys).agg(F.count(F.lit(1)).alias("n"), F.countDistinct("key").alias("keys"), F.countDistinct("idx").alias("numbers"), F.min("idx").alias("first"), F.max("idx").alias("last"), F.sum("key").alias("key_sum"))


@query
def stream_refresh(spark, sf_dir):
    """User x type counts kept up by the running stream, with a model of rank 2: the tensor's size and norm, and whether the last fit is one."""
    rows = events.event_stream(spark, sf_dir, delay=None).select(F.col("user_id").alias("k0"), F.col("event_type").alias("k1"), F.lit(1.0).alias("val"))
    t, model = events.follow(rows, 2)
    fit = model.trace[-1]["fit"] if model else 0.0
    return t.df.agg(F.count(F.lit(1)).alias("nnz"), F.sum(F.col("val") * F.col("val")).alias("norm_sq")).select("nnz", F.lit(t.dims[0]).cast("long").alias("users"), F.lit(t.dims[1]).cast("long").alias("types"), "norm_sq", F.lit(bool(0 < fit <= 1)).alias("fitted"))


QUERIES |= experiments.queries(encoded)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases on a grid of four cells, two iterations at rank 4 in the cells: trace of the fit."""
    t = encoded(spark, sf_dir)
    grid = layouts.grid_layout(t, 4, owners="greedy")
    return als.trace_rows(spark, als.fit_als(t, 4, 2, layout=grid, kernel="cell"))


__all__ = ["QUERIES", "flagship", "encoded", "balance", "ownership"]
