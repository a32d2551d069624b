"""Column stacking and tensor products, dense and relational; for baselines and tests only."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetwalk.params import MAX_CELLS, BudgetExceeded


def stack_columns(mat: np.ndarray) -> np.ndarray:
    """The columns of a p by q matrix on top of one another."""
    return np.asarray(mat).ravel(order="F")


def unstack_columns(vec: np.ndarray, rows: int) -> np.ndarray:
    return np.asarray(vec).reshape(rows, -1, order="F")


def tensor(a: np.ndarray, b: np.ndarray, max_cells: float = MAX_CELLS) -> np.ndarray:
    cells = float(a.size) * float(b.size)
    if cells > max_cells:
        raise BudgetExceeded("a tensor product", cells, max_cells)
    return np.kron(a, b)


def stack_columns_rows(mat: DataFrame, rows: int) -> DataFrame:
    """(at, val) of a matrix given as (i, j, val)."""
    return mat.select((F.col("j") * rows + F.col("i")).alias("at"), "val")


def tensor_rows(a: DataFrame, b: DataFrame, b_rows: int, b_cols: int, max_cells: float = MAX_CELLS) -> DataFrame:
    """The tensor product of two small matrices as (i, j, val); refused beyond max_cells."""
    cells = float(a.count()) * float(b.count())
    if cells > max_cells:
        raise BudgetExceeded("a tensor product", cells, max_cells)
    right = b.select(F.col("i").alias("k"), F.col("j").alias("l"), F.col("val").alias("w"))
    return a.crossJoin(right).select((F.col("i") * b_rows + F.col("k")).alias("i"), (F.col("j") * b_cols + F.col("l")).alias("j"), (F.col("val") * F.col("w")).alias("val"))
