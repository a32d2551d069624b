"""Helpers that the training-data operators share."""

from __future__ import annotations

import gc
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.session import checkpoint_folder, durable  # noqa: F401

#: ASCII white space: space and U+0009 to U+000D.
SPACE = r"[\x20\x09-\x0D]"
SPACE_CHARS = " \t\n\x0b\x0c\r"
#: A side is broadcast only when a count has shown that it holds at most this many narrow rows.
BROADCAST_ROWS = 200_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def let_go(spark: SparkSession) -> None:
    """Frees shuffle files of finished jobs that nothing can reach any more. Spark removes them when
    the driver's collector finds them; a job of several large shuffles need not wait for that."""
    gc.collect()
    spark.sparkContext._jvm.java.lang.System.gc()


def short_batches(df: DataFrame, rows: int = 1000) -> DataFrame:
    """df, of whole texts, for a Python function: lowers this session's number of rows that go to
    Python at once, if it is larger, so that a task holds a thousand texts and not ten thousand."""
    conf, name = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(name)) <= rows:
        conf.set(name, str(rows))
    return df


def packed(docs: DataFrame, *needed: str) -> DataFrame:
    """docs as one struct, column row, beside copies of the columns that an operator needs: names
    that it uses inside then cannot clash with any other column. select("row.*") gives docs back."""
    return docs.select(F.struct("*").alias("row"), *[docs[c].alias(c) for c in needed])


def text_of(docs: DataFrame, column: str = "text") -> Column:
    return F.coalesce(docs[column], F.lit(""))


def ascii_lower(column: Column) -> Column:
    upper = "".join(map(chr, range(65, 91)))
    return F.translate(column, upper, upper.lower())


def column_rows(batches: Iterator[pa.RecordBatch], step: int = 256) -> Iterator[tuple[list, ...]]:
    """Small runs of rows as Python lists, one a column: an Arrow batch may hold many long texts."""
    for batch in batches:
        for start in range(0, batch.num_rows, step):
            yield tuple(c.to_pylist() for c in batch.slice(start, step).columns)


def bounded_hint(df: DataFrame, n_rows: int) -> DataFrame:
    """Marks df for broadcasting if its counted rows are few; else Spark shuffles both sides."""
    return F.broadcast(df) if n_rows <= BROADCAST_ROWS else df


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder name beside the checkpoints, where every executor and the driver can write."""
    return f"{checkpoint_folder(spark)}/{name}-{uuid.uuid4().hex}"


def by_group(df: DataFrame, key: str, of: Callable[[list[pa.Array]], tuple | None], schema: str) -> DataFrame:
    """of(columns) for each group of rows with one key, as a stream over sorted partitions: one
    call costs far less than a grouped pandas function's, so many small groups are no burden.
    Groups must be bounded by the caller. of returns Arrow arrays or numpy arrays, or None."""
    names = [f.split()[0] for f in schema.split(", ")]
    at = df.columns.index(key)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def groups(t: pa.Table, bounds: np.ndarray) -> Iterator[pa.RecordBatch]:
            columns = [c.chunk(0) if c.num_chunks == 1 else pa.concat_arrays(c.chunks) for c in t.columns]
            outs = []
            for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                if (out := of([c.slice(s, e - s) for c in columns])) is not None and len(out[0]):
                    outs.append(out)
            if outs:
                yield pa.RecordBatch.from_arrays([pa.concat_arrays([o if isinstance(o, pa.Array) else pa.array(o) for o in column]) for column in zip(*outs, strict=True)], names)

        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch)
            keys = batch.column(at).to_numpy(zero_copy_only=False)
            if keys[0] == keys[-1] and held[0].column(at)[0].as_py() == keys[0]:
                continue  # still the same group
            t = pa.Table.from_batches(held)
            k = t.column(at).to_numpy()
            bounds = np.concatenate(([0], np.flatnonzero(np.diff(k)) + 1))
            yield from groups(t, bounds)  # all but the last, which may go on
            held = t.slice(int(bounds[-1])).to_batches()
        if held:
            t = pa.Table.from_batches(held)
            k = t.column(at).to_numpy()
            yield from groups(t, np.concatenate(([0], np.flatnonzero(np.diff(k)) + 1, [len(k)])))

    return df.repartition(key).sortWithinPartitions(key).mapInArrow(run, schema)
