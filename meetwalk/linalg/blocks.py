"""Thin matrices: a row a node, columns x0, x1, ... A missing row is a row of zeros.

A pass over the graph is a join of arcs with a thin block and a sum of each column. Arcs lie by
the join key, so only the thin block and the partial sums move.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.graph.model import Transitions
from meetwalk.params import BLOCK_COLUMNS


def names(width: int, start: int = 0) -> list[str]:
    return [f"x{i}" for i in range(start, start + width)]


def width_of(vecs: DataFrame) -> int:
    return len([c for c in vecs.columns if c.startswith("x") and c[1:].isdigit()])


def _pass(arcs: DataFrame, vecs: DataFrame, columns: list[str], key: str, out: str, salt: int) -> DataFrame:
    """Sums over arcs of p times the row at the arc's end. With salt, a hub's row is copied to that
    many places and its arcs are dealt among them, where adaptive splitting is not enough."""
    rows = vecs.select(F.col("node").alias(key), *columns)
    on = [key]
    if salt > 1:
        arcs = arcs.withColumn("_s", F.pmod(F.xxhash64(out), F.lit(salt)).cast("int"))
        rows = rows.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
        on = [key, "_s"]
    sums = [F.sum(F.col("p") * F.col(c)).alias(c) for c in columns]
    return arcs.join(rows, on).groupBy(F.col(out).alias("node")).agg(*sums)


def spmm(t: Transitions, vecs: DataFrame, transpose: bool = False, block: int = BLOCK_COLUMNS, salt: int = 1) -> DataFrame:
    """M vecs, or M' vecs: M[x, y] is the weight of x among y's in-links. Wide matrices go in blocks
    of columns that stay within generated code."""
    arcs, key, out = (t.by_src, "src", "dst") if transpose else (t.by_dst, "dst", "src")
    width = width_of(vecs)
    parts = [_pass(arcs, vecs, names(min(block, width - s), s), key, out, salt) for s in range(0, width, block)]
    result = parts[0]
    for p in parts[1:]:
        result = result.join(p, "node", "full")
    return result.na.fill(0.0) if len(parts) > 1 else result


def as_numpy(batch: pa.RecordBatch, columns: list[str]) -> np.ndarray:
    return np.column_stack([batch.column(batch.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in columns]) if columns else np.zeros((batch.num_rows, 0))


def times_small(vecs: DataFrame, small: np.ndarray) -> DataFrame:
    """vecs times a small matrix. Few products stay in generated code; more go through Arrow."""
    r, k = small.shape
    if r * k <= 64:
        sums = [sum((F.col(f"x{i}") * float(small[i, j]) for i in range(1, r)), F.col("x0") * float(small[0, j])).alias(f"x{j}") for j in range(k)]
        return vecs.select("node", *sums)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = as_numpy(b, names(r)) @ small
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(out[:, j]) for j in range(k)]], ["node", *names(k)])

    return vecs.select("node", *names(r)).mapInArrow(run, "node long, " + ", ".join(f"{c} double" for c in names(k)))


def _partial_products(rows: DataFrame, left: list[str], right: list[str]) -> np.ndarray:
    """left' right over all rows: a product a partition, sums of those, and r^2 numbers for the driver."""
    a, b = len(left), len(right)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((a, b))
        for batch in batches:
            total += as_numpy(batch, left).T @ as_numpy(batch, right)
        i, j = np.divmod(np.arange(a * b), b)
        yield pa.RecordBatch.from_arrays([pa.array(i.astype(np.int32)), pa.array(j.astype(np.int32)), pa.array(total.ravel())], ["i", "j", "val"])

    columns = list(dict.fromkeys([*left, *right]))
    out = np.zeros((a, b))
    for r in rows.select(*columns).mapInArrow(run, "i int, j int, val double").groupBy("i", "j").agg(F.sum("val").alias("val")).collect():
        out[r["i"], r["j"]] = r["val"]
    return out


def gram(vecs: DataFrame) -> np.ndarray:
    c = names(width_of(vecs))
    return _partial_products(vecs, c, c)


def cross_gram(a: DataFrame, b: DataFrame) -> np.ndarray:
    """a' b, over the nodes that both have."""
    wa, wb = width_of(a), width_of(b)
    both = a.join(b.select("node", *[F.col(f"x{i}").alias(f"y{i}") for i in range(wb)]), "node")
    return _partial_products(both, names(wa), [f"y{i}" for i in range(wb)])


def gram_and_cross(y: DataFrame, b: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """(y'y, y'b) in one job."""
    w = width_of(y)
    both = y.join(b.select("node", *[F.col(f"x{i}").alias(f"y{i}") for i in range(w)]), "node", "left").na.fill(0.0)
    out = _partial_products(both, names(w), [*names(w), *[f"y{i}" for i in range(w)]])
    return out[:, :w], out[:, w:]


def from_numpy(spark: SparkSession, ids: np.ndarray, mat: np.ndarray) -> DataFrame:
    """A thin matrix that the driver holds, as a DataFrame: for results of the small solver."""
    columns = names(mat.shape[1])
    return spark.createDataFrame(pa.table([pa.array(ids), *[pa.array(mat[:, j]) for j in range(mat.shape[1])]], ["node", *columns]), "node long, " + ", ".join(f"{c} double" for c in columns))


def concat_columns(a: DataFrame, b: DataFrame) -> DataFrame:
    wa, wb = width_of(a), width_of(b)
    moved = b.select("node", *[F.col(f"x{i}").alias(f"x{wa + i}") for i in range(wb)])
    return a.join(moved, "node", "full").na.fill(0.0)


def vec_sum(rows: DataFrame, key: str, column: str) -> DataFrame:
    """Element-wise sums of array columns of any length, exploded and collected by place."""
    e = rows.select(key, F.posexplode(column).alias("at", "v")).groupBy(key, "at").agg(F.sum("v").alias("v"))
    return e.groupBy(key).agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "v"))), lambda s: s["v"]).alias(column))
