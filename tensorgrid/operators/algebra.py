"""Products, norms, Grams, solves: wide factors stay in generated code, F x F matrices on the driver."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import SparseTensor, factor_names, factor_schema

#: Up to this rank a Gram is one row of plain sums; beyond, blocks are multiplied in Arrow batches.
PLAIN_GRAM = 12
#: Up to this rank rows are mapped by plain expressions.
PLAIN_MAP = 4


def rank_of(factor: DataFrame) -> int:
    return sum(c not in ("idx", "owner", "cell") for c in factor.columns)


def _marks(rows: DataFrame) -> list[str]:
    """What identifies a row: its index, and its owner or cell where it has one."""
    return [c for c in ("owner", "cell", "idx") if c in rows.columns]


def hadamard(a: DataFrame, b: DataFrame) -> DataFrame:
    names = factor_names(rank_of(a))
    other = b.select("idx", *[F.col(c).alias(f"_{c}") for c in names])
    return a.join(other, "idx").select("idx", *[(F.col(c) * F.col(f"_{c}")).alias(c) for c in names])


def khatri_rao(a: DataFrame, b: DataFrame, rows_b: int, most: int = 1_000_000) -> DataFrame:
    """Column-wise Kronecker product; refuses to explode beyond ``most`` rows."""
    if a.count() * rows_b > most:
        raise ValueError(f"the product has more than {most} rows")
    names = factor_names(rank_of(a))
    other = b.select(F.col("idx").alias("_idx"), *[F.col(c).alias(f"_{c}") for c in names])
    return a.crossJoin(other).select((F.col("idx") * rows_b + F.col("_idx")).alias("idx"), *[(F.col(c) * F.col(f"_{c}")).alias(c) for c in names])


def norm_sq(tensor: SparseTensor) -> float:
    return float(tensor.df.agg(F.sum(F.col("val") * F.col("val"))).first()[0] or 0.0)


def gram_rows(factor: DataFrame) -> DataFrame:
    """(r, c, val) of the factor's Gram, the upper triangle mirrored."""
    rank = rank_of(factor)
    if rank <= PLAIN_GRAM:
        pairs = [(r, c) for r in range(rank) for c in range(r, rank)]
        one = factor.agg(*[F.sum(F.col(f"f{r}") * F.col(f"f{c}")).alias(f"g{r}_{c}") for r, c in pairs])
        cells = F.array(*[F.struct(F.lit(r).alias("r"), F.lit(c).alias("c"), F.coalesce(F.col(f"g{min(r, c)}_{max(r, c)}"), F.lit(0.0)).alias("val")) for r in range(rank) for c in range(rank)])
        return one.select(F.explode(cells).alias("x")).select("x.*")
    names = factor_names(rank)

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((rank, rank))
        for batch in batches:
            x = np.column_stack([batch.column(k).to_numpy() for k in range(rank)])
            total += x.T @ x
        r, c = np.divmod(np.arange(rank * rank), rank)
        yield pa.RecordBatch.from_arrays([pa.array(r, pa.int32()), pa.array(c, pa.int32()), pa.array(total.ravel())], names=["r", "c", "val"])

    return factor.select(*names).mapInArrow(blocks, "r int, c int, val double").groupBy("r", "c").agg(F.sum("val").alias("val"))


def gram(factor: DataFrame) -> np.ndarray:
    rank = rank_of(factor)
    out = np.zeros((rank, rank))
    for r in gram_rows(factor).collect():  # F x F cells
        out[r.r, r.c] = r.val
    return out


def normal_matrix(grams: list[np.ndarray], mode: int) -> np.ndarray:
    out = np.ones_like(grams[0])
    for n, g in enumerate(grams):
        if n != mode:
            out = out * g
    return out


def cholesky(m: np.ndarray, on_singular: str = "ridge") -> np.ndarray | None:
    """The lower factor; a singular matrix gets a ridge, no factor at all (``pinv``), or an error."""
    try:
        if np.linalg.cond(m) > 1e14:
            raise np.linalg.LinAlgError("singular")
        return np.linalg.cholesky(m)
    except np.linalg.LinAlgError:
        if on_singular == "error":
            raise
        if on_singular == "pinv":
            return None
        return np.linalg.cholesky(m + max(1e-10 * np.trace(m) / len(m), 1e-300) * np.eye(len(m)))


def substitute(low: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Solutions of ``low low' x = right`` for the rows of ``right``, by forward and back substitution."""
    x = np.array(right, dtype=float)
    for j in range(len(low)):
        x[:, j] = (x[:, j] - x[:, :j] @ low[j, :j]) / low[j, j]
    for j in reversed(range(len(low))):
        x[:, j] = (x[:, j] - x[:, j + 1 :] @ low[j + 1 :, j]) / low[j, j]
    return x


def inverse(m: np.ndarray, on_singular: str = "ridge") -> np.ndarray:
    """The symmetric map from right sides to solutions: substitution applied to the F unit rows."""
    low = cholesky(m, on_singular)
    if low is None:
        return np.linalg.pinv(m, hermitian=True)
    found = substitute(low, np.eye(len(m)))
    return (found + found.T) / 2


def reciprocals(weights: np.ndarray) -> np.ndarray:
    return np.divide(1, weights, out=np.zeros(len(weights)), where=weights > 0)


def _in_batches(rows: DataFrame, width: int, change) -> DataFrame:
    """Matrices of rows through ``change`` in Arrow batches; marks stay."""
    marks, names = _marks(rows), factor_names(rank_of(rows))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            y = change(np.column_stack([batch.column(c).to_numpy() for c in names]))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in marks), *(pa.array(np.ascontiguousarray(y[:, k])) for k in range(width))], names=[*marks, *factor_names(width)])

    kept = [rows.schema[c] for c in marks]
    return rows.select(*marks, *names).mapInArrow(run, T.StructType([*kept, *factor_schema(width).fields[1:]]))


def apply_map(rows: DataFrame, w: np.ndarray) -> DataFrame:
    """Each row times ``w``: narrow, no exchange.

    Beyond a small rank in Arrow batches: as expressions the matrix would be new
    generated code, compiled anew, in every update.
    """
    rank = rank_of(rows)
    if rank > PLAIN_MAP:
        return _in_batches(rows, w.shape[1], lambda x: x @ w)
    terms = lambda k: sum((F.col(f"f{j}") * float(w[j, k]) for j in range(1, rank)), F.col("f0") * float(w[0, k]))
    return rows.select(*_marks(rows), *[terms(k).alias(f"f{k}") for k in range(w.shape[1])])


def solve_rows(rows: DataFrame, m: np.ndarray, on_singular: str = "ridge") -> DataFrame:
    """Each row of right sides replaced by its solution, by substitution with the Cholesky factor."""
    low = cholesky(m, on_singular)
    if low is None:
        return apply_map(rows, np.linalg.pinv(m, hermitian=True))
    return _in_batches(rows, len(low), lambda x: substitute(low, x))


def column_norms(factor: DataFrame, norm: str = "l2") -> np.ndarray:
    names = factor_names(rank_of(factor))
    one = factor.agg(*[(F.sqrt(F.sum(F.col(c) * F.col(c))) if norm == "l2" else F.max(F.abs(F.col(c)))).alias(c) for c in names]).first()
    return np.array([float(one[c] or 0.0) for c in names])


def normalize(factor: DataFrame, norm: str = "l2") -> tuple[DataFrame, np.ndarray]:
    """Columns of length one and their norms; a zero column stays zero."""
    lengths = column_norms(factor, norm)
    return factor.select(*_marks(factor), *[(F.col(c) / float(x) if x else F.lit(0.0)).alias(c) for c, x in zip(factor_names(rank_of(factor)), lengths, strict=True)]), lengths


def model_norm_sq(weights: np.ndarray, grams: list[np.ndarray]) -> float:
    return float(weights @ normal_matrix(grams, -1) @ weights)


def inner_direct(tensor: SparseTensor, factors: list[DataFrame], weights: np.ndarray) -> float:
    return float(reconstruct(tensor.df, factors, weights).agg(F.sum(F.col("val") * F.col("est"))).first()[0] or 0.0)


def inner_reuse(hat: DataFrame, factor: DataFrame, weights: np.ndarray) -> float:
    """From the last mode's cached product: rows of both, weighted, summed."""
    both = hadamard(hat, factor)
    total = sum((F.col(f"f{k}") * float(w) for k, w in enumerate(weights)), F.lit(0.0))
    return float(both.agg(F.sum(total)).first()[0] or 0.0)


def residual(norm_x: float, norm_z: float, inner: float) -> float:
    return float(np.sqrt(max(0.0, norm_x + norm_z - 2 * inner)))


def reconstruct(coords: DataFrame, factors: list[DataFrame], weights: np.ndarray) -> DataFrame:
    """Adds ``est``: the model's value at each coordinate (0 for rows that a factor lacks)."""
    rank, rows = len(weights), coords
    for n, a in enumerate(factors):
        rows = rows.join(a.select(F.col("idx").alias(f"i{n}"), *[F.col(c).alias(f"_{n}{c}") for c in factor_names(rank)]), f"i{n}", "left")
    est = F.lit(0.0)
    for k, w in enumerate(weights):
        part = F.lit(float(w))
        for n in range(len(factors)):
            part = part * F.coalesce(F.col(f"_{n}f{k}"), F.lit(0.0))
        est = est + part
    return rows.select(*coords.columns, est.alias("est"))


def reconstruct_dense(factors: list[DataFrame], weights: np.ndarray, most: int = 1_000_000) -> DataFrame:
    """All entries (tests only)."""
    total = 1
    for a in factors:
        total *= a.count()
    if total > most:
        raise ValueError(f"the model has more than {most} entries")
    rows = factors[0].select(F.col("idx").alias("i0"))
    for n, a in enumerate(factors[1:], 1):
        rows = rows.crossJoin(a.select(F.col("idx").alias(f"i{n}")))
    return reconstruct(rows, factors, weights)
