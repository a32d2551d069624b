"""Near-deduplication of embeddings by random-hyperplane sign hashing.

Vectors with the same label and the same signs against the hyperplanes of some table share a
bucket, which is a hash of all these; labels and widths are compared again inside it. Within a bucket exact cosines are computed, and links between buckets' members become
connected components. Inside each component all cosines are then computed block by block, so that
the links of a vector are counted in full even where no table had brought the two together.
Equal vectors are one node throughout, so copies cost nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.llm.common import bounded_hint, by_group, durable, table
from meetwalk.llm.components import components

THRESHOLD = 0.93
TABLES = 24
#: The bits nearest to their hyperplanes, each of which is also looked up flipped.
FLIPS = 2
#: Members of a bucket or component that one task compares; larger ones are cut into pairs of blocks.
BLOCK = 2048
SEED = 11


def sign_bits(n: int) -> int:
    """Signs in a table's code: buckets of unlinked vectors stay small as n grows."""
    return min(24, max(10, int(np.ceil(np.log2(max(n, 2)))) + 3))


def _nodes(rows: DataFrame) -> DataFrame:
    """(node, label, vec, copies): distinct usable vectors of a label; node is the least vec_id."""
    v = F.col("embedding")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    usable = rows.filter(F.col("label").isNotNull() & v.isNotNull() & F.coalesce(finite, F.lit(False)) & F.exists(v, lambda x: x != 0))
    return usable.groupBy("label", F.col("embedding").alias("vec")).agg(F.min("vec_id").alias("node"), F.count("*").alias("copies"))


def _buckets(nodes: DataFrame, bits: int) -> DataFrame:
    """(bucket, node): a row for each table, and for each flipped look-up. A bucket is a hash of
    label, width, table and signs; what a clash of hashes brings together is told apart later."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            labels = batch.column(1).to_numpy(zero_copy_only=False)
            by_width: dict[int, list[int]] = {}
            vectors = batch.column(2).to_pylist()
            for i, v in enumerate(vectors):
                by_width.setdefault(len(v), []).append(i)
            for width, at in by_width.items():
                x = np.array([vectors[i] for i in at], np.float64)
                planes = np.random.default_rng([SEED, width]).standard_normal((width, TABLES * bits))
                side = (x @ planes).reshape(len(at), TABLES, bits)
                code = ((side > 0) << np.arange(bits)).sum(axis=2)
                near = np.argsort(np.abs(side), axis=2)[:, :, :FLIPS]
                codes = np.concatenate([code[:, :, None], code[:, :, None] ^ (1 << near)], axis=2)
                place = (np.arange(TABLES)[None, :, None] << 24 | codes).astype(np.uint64)
                bucket = _mixed(place ^ _mixed(labels[at].view(np.uint64) ^ _mixed(np.uint64(width)))[:, None, None])
                yield pa.RecordBatch.from_arrays([pa.array(bucket.ravel().view(np.int64)), pa.array(np.repeat(ids[at], TABLES * (1 + FLIPS)))], ["bucket", "node"])

    return nodes.select("node", F.xxhash64("label"), "vec").mapInArrow(run, "bucket long, node long")


def _mixed(x: np.ndarray) -> np.ndarray:
    """A mixing function on unsigned longs, one to one."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9) + np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _in_blocks(rows: DataFrame, key: str, sizes: DataFrame, n_sizes: int) -> DataFrame:
    """rows with group, a number for each pair of blocks of a key: a key with up to BLOCK rows is
    one block; with k blocks each row goes to the k pairs that its own block is in. Also first and
    second, the blocks of the pair, and own."""
    rows = rows.join(bounded_hint(sizes.withColumnRenamed("count", "_count"), n_sizes), key)
    rows = rows.withColumn("_k", F.ceil(F.col("_count") / BLOCK).cast("int")).drop("_count")
    rows = rows.withColumn("own", F.expr("cast(pmod(xxhash64(node), _k) as int)")).withColumn("_o", F.explode(F.expr("sequence(0, _k - 1)")))
    rows = rows.withColumn("first", F.least("own", "_o")).withColumn("second", F.greatest("own", "_o"))
    return rows.withColumn("group", F.xxhash64(key, "first", "second")).drop("_k", "_o")


def _matrix(vec: pa.Array) -> np.ndarray:
    """Unit rows in double precision; all vectors of a group have one width."""
    x = vec.flatten().to_numpy(zero_copy_only=False).reshape(len(vec), -1)
    return x / np.sqrt((x * x).sum(axis=1))[:, None]


def _kinds(labels: pa.Array, vec: pa.Array) -> Iterator[np.ndarray]:
    """Places of the rows of each label and width."""
    width = pc.list_value_length(vec).to_numpy(zero_copy_only=False)
    code = pc.dictionary_encode(labels).indices.to_numpy(zero_copy_only=False)
    if (code == code[0]).all() and (width == width[0]).all():
        yield np.arange(len(code))
        return
    _, kind = np.unique(np.stack((code, width), axis=1), axis=0, return_inverse=True)
    for k in range(int(kind.max()) + 1):
        yield np.flatnonzero(kind.ravel() == k)


def links(nodes: DataFrame, threshold: float = THRESHOLD, n: int | None = None) -> DataFrame:
    """Edges (a, b) among nodes, enough to connect what the tables find linked. Only buckets with
    several members get their vectors, and of buckets with the same members only one does."""
    entries = durable(_buckets(nodes, sign_bits(nodes.count() if n is None else n)))
    shared = entries.groupBy("bucket").agg(F.count("*").alias("count"), F.sum(F.xxhash64("node").cast("decimal(38,0)")).alias("who")).filter("count > 1")
    shared = durable(shared.groupBy("who", "count").agg(F.min("bucket").alias("bucket")).select("bucket", "count"))
    rows = _in_blocks(entries, "bucket", shared, shared.count())
    rows = rows.select("group", "node").join(nodes.select("node", "label", "vec"), "node").select("group", "node", "label", "vec")

    def forest(columns: list[pa.Array]) -> tuple | None:
        """Edges of spanning forests over the links among rows of one label and width, by
        breadth-first search."""
        a, b = [], []
        for kind in _kinds(columns[2], columns[3]):
            if len(kind) < 2:
                continue
            ids = columns[1].to_numpy()[kind]
            x, left = _matrix(columns[3].take(pa.array(kind))), np.unique(ids, return_index=True)[1]
            while len(left):
                front, left = left[:1], left[1:]
                while len(front) and len(left):
                    near = x[left] @ x[front].T >= threshold
                    hit = near.any(axis=1)
                    a.append(ids[front[near[hit].argmax(axis=1)]])
                    b.append(ids[left[hit]])
                    front, left = left[hit], left[~hit]
        return (np.concatenate(a), np.concatenate(b)) if a else None

    return by_group(rows, "group", forest, "a long, b long")


def count_links(members: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(node, links): how many vectors, copies counted, are linked with each node by exact cosine
    among the members (root, node, vec, copies) of its component, its own copies not counted."""
    sizes = durable(members.groupBy("root").count().filter("count > 1"))
    rows = _in_blocks(members, "root", sizes, sizes.count())

    def count(columns: list[pa.Array]) -> tuple:
        ids, copies, own, first, second = (columns[i].to_numpy() for i in (1, 3, 4, 5, 6))
        near = (x := _matrix(columns[2])) @ x.T >= threshold
        np.fill_diagonal(near, False)
        if first[0] != second[0]:  # pairs within one block are counted where the block meets itself
            near &= own[:, None] != own[None, :]
        return ids, near @ copies

    found = by_group(rows.select("group", "node", "vec", "copies", "own", "first", "second"), "group", count, "node long, links long")
    return found.groupBy("node").agg(F.sum("links").alias("links"))


def near_duplicates(rows: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """One row per row of rows (vec_id, embedding, label): vec_id, n_links, component_id, kept.

    Vectors are compared only when labels are equal and not null. Vectors that are null, zero, or
    hold a null or a value that is not finite link with nothing and stay. Rows that repeat a
    vector are linked with each other. vec_id is a key; rows without one are left alone."""
    rows = rows.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", "label")
    nodes = durable(_nodes(rows.filter("vec_id is not null")).withColumn("vec", F.col("vec").cast("array<double>")))
    roots = components(links(nodes, threshold))
    placed = nodes.join(roots, nodes["node"] == roots["id"], "left").withColumn("root", F.coalesce("root", "node")).drop("id")
    placed = durable(placed)
    counted = durable(count_links(placed.select("root", "node", "vec", "copies"), threshold))
    solved = durable(placed.select("label", "node", "root", "copies", F.col("vec").cast(rows.schema["embedding"].dataType).alias("vec")).join(counted, "node", "left").withColumn("n_links", F.coalesce("links", F.lit(0)) + F.col("copies") - 1).drop("links"))
    own = solved.select(F.col("label").alias("_label"), F.col("vec").alias("_vec"), "n_links", "root", "copies")
    out = rows.join(own, (rows["label"] == own["_label"]) & (rows["embedding"] == own["_vec"]), "left")
    component = F.coalesce("root", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (component == F.col("vec_id")).alias("kept"))


def op6_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


OP6_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL
), l AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND list_cosine_similarity(a.e, b.e) >= 0.93
), r AS (SELECT vec_id AS id, vec_id AS root FROM embeddings UNION SELECT l.b, r.root FROM r JOIN l ON r.id = l.a)
SELECT e.vec_id, (SELECT count(*) FROM l WHERE l.a = e.vec_id) AS n_links, c.component_id, c.component_id = e.vec_id AS kept
FROM embeddings e JOIN (SELECT id, min(root) AS component_id FROM r GROUP BY id) c ON c.id = e.vec_id
"""
