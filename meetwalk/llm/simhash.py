"""SimHash near-deduplication by multi-index hashing.

Fingerprints are cut into segments. If two differ in few bits, they differ in fewer still in some
segment, so each fingerprint looks up a small Hamming ball around each of its segments among the
table entries of that segment; complete distances are then verified, and the links become
connected components. Equal fingerprints are one node from the start, so copies cost nothing.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.llm.common import bounded_hint, column_rows, durable, packed, short_batches, table
from meetwalk.llm.components import components

BITS = 64
SHINGLE = 4
SEED = 42
MAX_BITS = 4
#: Members of a bucket that one task compares; larger buckets are cut into pairs of blocks.
BLOCK = 4096
#: Buckets up to this size are compared by shifts over the sorted rows, larger ones one by one.
SMALL = 128
SHINGLES_AT_ONCE = 1 << 16


def fingerprint(text: str | None) -> int:
    """Majority bits of the hashes of all 4-word shingles, repeats included; no word: zero."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) < SHINGLE:
        return xxhash.xxh64_intdigest(joined, SEED)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    n = len(words) - SHINGLE + 1
    digest = xxhash.xxh64_intdigest
    votes = np.zeros(BITS, np.int64)
    for at in range(0, n, SHINGLES_AT_ONCE):
        stop = min(n, at + SHINGLES_AT_ONCE)
        spans = zip(starts[at:stop].tolist(), ends[at + SHINGLE - 1 : stop + SHINGLE - 1].tolist(), strict=True)
        hashes = np.fromiter([digest(joined[s:e], SEED) for s, e in spans], np.uint64, stop - at)
        votes += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(votes * 2 > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fp) with the 64 bits as a signed long, for every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, texts in column_rows(batches):
            fps = np.array([fingerprint(t) for t in texts], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(fps)], ["doc_id", "fp"])

    return short_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, fp long")


def plan_segments(n: int, max_bits: int = MAX_BITS) -> list[tuple[int, int, int]]:
    """(shift, width, radius) of each segment for n fingerprints: the number of segments with the
    fewest rows to deal and candidates to compare. With m segments a pair within max_bits differs
    by at most max_bits // m bits in one of the first max_bits % m + 1, or by one bit less in one
    of the others; a radius below zero needs no look-up."""
    best: tuple[float, list[tuple[int, int, int]]] = (math.inf, [])
    for m in range(2, max_bits + 1):
        base, extra = divmod(max_bits, m)
        cuts = [BITS * i // m for i in range(m + 1)]
        parts = [(cuts[i], cuts[i + 1] - cuts[i], base if i <= extra else base - 1) for i in range(m)]
        parts = [p for p in parts if p[2] >= 0]
        balls = [sum(math.comb(w, k) for k in range(r + 1)) for _, w, r in parts]
        cost = sum(b + 2 for b in balls) + 0.05 * sum(b * n / 2.0**w for b, (_, w, _) in zip(balls, parts, strict=True))
        if cost < best[0]:
            best = (cost, parts)
    return best[1]


def _entries(fps: DataFrame, parts: list[tuple[int, int, int]]) -> DataFrame:
    """Rows (part, key, fp): the table entry of each segment, and its look-ups. Of two values that
    differ in some bits, only the one whose highest differing bit is 0 looks the other up."""
    rows = []
    for i, (shift, width, radius) in enumerate(parts):
        flips = [bits for k in range(radius + 1) for bits in itertools.combinations(range(width), k)]
        masks, tops = [sum(1 << b for b in bits) for bits in flips], [1 << max(bits) if bits else 0 for bits in flips]
        ball = F.arrays_zip(F.lit(masks).cast("array<long>").alias("mask"), F.lit(tops).cast("array<long>").alias("top"))
        part = fps.select("fp", F.expr(f"shiftrightunsigned(fp, {shift}) & {(1 << width) - 1}L").alias("value"), F.explode(ball).alias("flip"))
        part = part.select("fp", "value", "flip.mask", "flip.top")
        rows.append(part.filter(F.col("value").bitwiseAND(F.col("top")) == 0).select(F.lit(i).alias("part"), F.col("value").bitwiseXOR(F.col("mask")).alias("key"), "fp"))
    out = rows[0]
    for r in rows[1:]:
        out = out.union(r)
    return out


def _forest(values: np.ndarray, max_bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges of a spanning forest over all links among values, by breadth-first search: every
    value is compared with all that are not reached yet, and no list of pairs is made."""
    left = values.copy()
    a, b = [], []
    while len(left):
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            x = queue.pop()
            near = np.bitwise_count(left ^ x) <= max_bits
            if near.any():
                hit = left[near]
                left = left[~near]
                queue.extend(hit)
                a.append(np.full(len(hit), x, np.uint64))
                b.append(hit)
    empty = np.empty(0, np.uint64)
    return (np.concatenate(a), np.concatenate(b)) if a else (empty, empty)


def _bucket_links(groups: np.ndarray, values: np.ndarray, max_bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Links within runs of equal group numbers; groups is sorted, values are unique in a group."""
    cuts = np.flatnonzero(np.diff(groups)) + 1
    starts, ends = np.concatenate(([0], cuts)), np.concatenate((cuts, [len(groups)]))
    sizes = ends - starts
    size_of = np.repeat(sizes, sizes)
    out_a, out_b = [], []
    at = np.flatnonzero((size_of > 1) & (size_of <= SMALL))
    for d in range(1, SMALL):
        at = at[at + d < len(groups)]
        at = at[groups[at] == groups[at + d]]
        if not len(at):
            break
        hit = at[np.bitwise_count(values[at] ^ values[at + d]) <= max_bits]
        out_a.append(values[hit])
        out_b.append(values[hit + d])
    for k in np.flatnonzero(sizes > SMALL):
        a, b = _forest(np.unique(values[starts[k] : ends[k]]), max_bits)
        out_a.append(a)
        out_b.append(b)
    empty = np.empty(0, np.uint64)
    a, b = (np.concatenate(out_a), np.concatenate(out_b)) if out_a else (empty, empty)
    differ = a != b
    return a[differ], b[differ]


def links(fps: DataFrame, max_bits: int = MAX_BITS, n: int | None = None) -> DataFrame:
    """Edges (a, b) among distinct fingerprints within max_bits, enough to connect all that are
    linked (not every pair of a dense bucket). fps: one column fp, distinct values."""
    n = fps.count() if n is None else n
    entries = _entries(fps, plan_segments(max(n, 1), max_bits))
    hot = durable(entries.groupBy("part", "key").count().filter(F.col("count") > BLOCK))
    n_hot = hot.count()
    none = F.lit(0).alias("block")
    if n_hot:
        # A hot bucket of k blocks becomes k * (k + 1) / 2 tasks' work: each row goes to all pairs with its own block.
        marked = entries.join(bounded_hint(hot, n_hot), ["part", "key"], "left").withColumn("_k", F.ceil(F.coalesce("count", F.lit(0)) / BLOCK).cast("int"))
        cold = marked.filter("_k = 0").select("part", "key", none, "fp")
        own = marked.filter("_k > 0").withColumn("_own", F.expr("cast(pmod(xxhash64(fp), _k) as int)")).withColumn("_o", F.explode(F.expr("sequence(0, _k - 1)")))
        entries = cold.union(own.select("part", "key", (F.least("_own", "_o") * F.col("_k") + F.greatest("_own", "_o") + 1).alias("block"), "fp"))
    else:
        entries = entries.select("part", "key", none, "fp")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held_g, held_v = np.empty(0, np.int64), np.empty(0, np.uint64)

        def out(g: np.ndarray, v: np.ndarray) -> pa.RecordBatch:
            a, b = _bucket_links(g, v, max_bits)
            return pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], ["a", "b"])

        for batch in batches:
            g = np.concatenate((held_g, batch.column(0).to_numpy(zero_copy_only=False)))
            v = np.concatenate((held_v, batch.column(1).to_numpy(zero_copy_only=False).view(np.uint64)))
            if not len(g):
                continue
            cut = int(np.searchsorted(g, g[-1]))  # the last bucket may go on in the next batch
            if cut:
                yield out(g[:cut], v[:cut])
            held_g, held_v = g[cut:].copy(), v[cut:].copy()
        if len(held_g):
            yield out(held_g, held_v)

    # One long stands for (part, key, block); a clash only adds comparisons, for every link is verified.
    keyed = entries.select(F.xxhash64("part", "key", "block").alias("bucket"), "fp")
    return keyed.repartition(F.col("bucket")).sortWithinPartitions("bucket").mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """One row per row of docs: doc_id, fingerprint, component_id, group_size.

    A null or blank text has fingerprint zero and is linked like any other. component_id is the
    smallest doc_id reachable over links of at most max_bits differing bits; rows without doc_id
    take part but never give the id (a component of such rows only has a null one)."""
    rows = durable(fingerprints(docs))
    nodes = durable(rows.groupBy("fp").agg(F.min("doc_id").alias("first_id"), F.count("*").alias("copies")))
    roots = durable(components(links(nodes.select("fp"), max_bits, nodes.count())).select(F.col("id").alias("fp"), "root"))
    placed = nodes.join(roots, "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    # Both are written out: each join then deals both sides anew, and hot fingerprints can be split.
    placed = durable(placed)
    ids = durable(placed.groupBy("root").agg(F.min("first_id").alias("component_id"), F.sum("copies").alias("group_size")))
    of_fp = durable(placed.select("fp", "root").join(ids, "root").select("fp", "component_id", "group_size"))
    return rows.join(of_fp, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", "group_size")


def drop_near_duplicates(docs: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """docs with the smallest doc_id of each component; same columns. Rows without doc_id cannot
    be told apart by id and stay; rows that repeat a doc_id go or stay together."""
    gone = near_duplicates(docs, max_bits).filter("doc_id != component_id").select(F.col("doc_id").alias("_gone")).distinct()
    gone = durable(gone)
    return packed(docs, "doc_id").join(bounded_hint(gone, gone.count()), F.col("doc_id") == F.col("_gone"), "left_anti").select("row.*")


def op10_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))
