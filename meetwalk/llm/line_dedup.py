"""Line deduplication that can be undone.

An exact reference table says which documents hold which line keys; counts come from it. Keys that
are held by several documents are also in cuckoo filters, one a shard of the keys, which support
insertion and deletion: adding or deleting documents changes only the keys concerned. Keys of lines
go to where the filter of their shard is and are looked up there; only those that may be shared go
on to the exact table. No filter leaves its shard, whatever their number. A filter that fills up is
built anew, larger, from the exact table, and so are all, in more shards, once the shards hold
several times what they were made for: insertions cost the same however large the table has grown.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.llm.common import SPACE_CHARS, ascii_lower, bounded_hint, column_rows, durable, short_batches, table, text_of

MIN_LENGTH = 10
KEY_BYTES = 16
#: Keys that a shard is made for, and how many times that it may hold before shards are split.
KEYS_PER_SHARD = 100_000
SPLIT = 4
#: Rows of a shard that one task looks up; the filter of a shard with more goes to several tasks.
ROWS_PER_TASK = 2_000_000
#: A filter is built anew rather than filled beyond this share of its slots.
LOAD = 0.9
SLOTS = 4
NO_ID = (1 << 63) - 1


def line_key(line: bytes) -> bytes | None:
    """The key of a line: stripped of ASCII space at both ends, A-Z lower-cased, digested; None if
    it has fewer than MIN_LENGTH code points."""
    line = line.strip(SPACE_CHARS.encode()).lower()
    if len(line.decode("utf-8", "surrogatepass")) < MIN_LENGTH:
        return None
    return hashlib.sha256(line).digest()[:KEY_BYTES]


def _bare(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(SPACE_CHARS)))


def _digest(bare: Column) -> Column:
    return F.unhex(F.substring(F.sha2(bare, 256), 1, 2 * KEY_BYTES))


def _key(line: Column) -> Column:
    """line_key by JVM functions."""
    bare = _bare(line)
    return F.when(F.length(bare) >= MIN_LENGTH, _digest(bare))


def _keys(text: Column) -> Column:
    """Distinct keys of a text's lines."""
    bare = F.transform(F.split(text, "\n", -1), _bare)
    return F.array_distinct(F.transform(F.filter(bare, lambda s: F.length(s) >= MIN_LENGTH), _digest))


def references(docs: DataFrame) -> DataFrame:
    """The exact reference table: (key, doc), one row for each key and row of docs that holds it.
    A missing doc_id counts as one document that comes after all others."""
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("doc"), F.explode(_keys(text_of(docs))).alias("key")).select("key", "doc")


def reference_counts(refs: DataFrame) -> DataFrame:
    """(key, holders, first): how many rows hold a key, and the smallest document; only keys that
    at least two documents hold. Partial sums come first, so a frequent key is no burden."""
    return refs.groupBy("key").agg(F.count("*").alias("holders"), F.min("doc").alias("first"), F.max("doc").alias("last")).filter("first < last").drop("last")


class CuckooFilter:
    """Buckets of SLOTS 16-bit fingerprints; a key has two buckets, either of which tells the other.
    What finds no room after long displacement goes to an exact stash, so nothing is ever lost."""

    def __init__(self, capacity: int = 0, raw: bytes | None = None):
        if raw is None:
            n = 1 << max(2, int(np.ceil(np.log2(max(1, capacity) / (SLOTS * 0.8)))))
            self.table, self.stash = np.zeros((n, SLOTS), np.uint16), Counter()
        else:
            n, extra = (int(x) for x in np.frombuffer(raw, np.int64, 2))
            self.table = np.frombuffer(raw, np.uint16, n * SLOTS, 16).reshape(n, SLOTS).copy()
            self.stash = Counter(np.frombuffer(raw, np.int64, extra, 16 + n * SLOTS * 2).tolist())
        self.mask = len(self.table) - 1

    def tobytes(self) -> bytes:
        stash = np.array(sorted(self.stash.elements()), np.int64)
        return np.array([len(self.table), len(stash)], np.int64).tobytes() + self.table.tobytes() + stash.tobytes()

    @property
    def slots(self) -> int:
        return self.table.size

    @staticmethod
    def words(keys: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(bucket hash, fingerprint) of keys; their first bytes choose the shard and are not used here."""
        pairs = np.frombuffer(b"".join(keys), np.uint64).reshape(-1, 2)[:, 1] if keys else np.empty(0, np.uint64)
        return (pairs >> np.uint64(16)).astype(np.int64), (pairs & np.uint64(0xFFFF)).astype(np.int64) | 1

    def _other(self, bucket, fp):
        return bucket ^ ((fp * 0x5BD1E995) & self.mask)

    def _fill(self, buckets: np.ndarray, fps: np.ndarray) -> np.ndarray:
        """Puts fingerprints into free slots of their buckets; tells which found none."""
        order = np.argsort(buckets, kind="stable")
        heads, first, count = np.unique(buckets[order], return_index=True, return_counts=True)
        rank = np.arange(len(order)) - np.repeat(first, count)
        taken = self.table[heads] != 0
        free = np.argsort(taken, axis=1, kind="stable")  # places of free slots come first
        of = np.repeat(np.arange(len(heads)), count)
        fits = rank < (SLOTS - taken.sum(axis=1))[of]
        self.table[buckets[order][fits], free[of[fits], rank[fits]]] = fps[order][fits]
        out = np.ones(len(buckets), bool)
        out[order[fits]] = False
        return out

    def insert(self, keys: list[bytes]) -> None:
        hashes, fps = self.words(keys)
        buckets = hashes & self.mask
        for _ in range(2):  # one bucket, then the other
            if not len(fps):
                return
            left = self._fill(buckets, fps)
            buckets, fps = self._other(buckets[left], fps[left]), fps[left]
        rng = np.random.default_rng(len(keys))
        kicks = rng.integers(0, SLOTS, 4096).tolist()
        k = 0
        for b, f in zip(buckets.tolist(), fps.tolist(), strict=True):
            for _ in range(500):
                row = self.table[b].tolist()
                if 0 in row:
                    self.table[b, row.index(0)] = f
                    break
                k = (k + 1) & 4095
                s = kicks[k]
                f, self.table[b, s] = row[s], f
                b = self._other(b, f)
            else:
                self.stash[min(b, self._other(b, f)) << 16 | f] += 1

    def delete(self, keys: list[bytes]) -> None:
        """Keys must have been inserted. The stash is looked at first."""
        hashes, fps = self.words(keys)
        for b, f in zip((hashes & self.mask).tolist(), fps.tolist(), strict=True):
            other = self._other(b, f)
            token = min(b, other) << 16 | f
            if self.stash.get(token, 0):
                self.stash[token] -= 1
                continue
            for at in (b, other):
                row = self.table[at].tolist()
                if f in row:
                    self.table[at, row.index(f)] = 0
                    break

    def contains(self, keys: list[bytes]) -> np.ndarray:
        hashes, fps = self.words(keys)
        b = hashes & self.mask
        o = self._other(b, fps)
        hit = (self.table[b] == fps[:, None]).any(axis=1) | (self.table[o] == fps[:, None]).any(axis=1)
        extra = list(self.stash.elements())
        return hit | np.isin(np.minimum(b, o) << 16 | fps, extra) if extra else hit


def _shard(shards: int) -> Column:
    return F.expr(f"cast(pmod(conv(hex(substring(key, 1, 4)), 16, 10), {shards}) as int)")


_FILTERS = "shard int, filter binary, slots long, used long"


def build_filters(shared: DataFrame, shards: int) -> DataFrame:
    """(shard, filter, slots, used): a cuckoo filter for each shard of the shared keys. Keys are
    digests, so shards are even, about KEYS_PER_SHARD keys each."""

    def build(part: pd.DataFrame) -> pd.DataFrame:
        f = CuckooFilter(len(part))
        f.insert(list(part["key"]))
        return pd.DataFrame({"shard": [int(part["shard"].iloc[0])], "filter": [f.tobytes()], "slots": [f.slots], "used": [len(part)]})

    return shared.select(_shard(shards).alias("shard"), "key").groupBy("shard").applyInPandas(build, _FILTERS)


@dataclass
class LineIndex:
    """refs: the exact reference table. shared: its keys with several documents. filters: their cuckoo filters."""

    refs: DataFrame
    shared: DataFrame
    filters: DataFrame
    shards: int
    n_shared: int

    @staticmethod
    def build(docs: DataFrame) -> LineIndex:
        return LineIndex.of(durable(references(docs)))

    @staticmethod
    def of(refs: DataFrame, shared: DataFrame | None = None) -> LineIndex:
        shared = durable(reference_counts(refs)) if shared is None else shared
        n = shared.count()
        shards = max(1, -(-n // KEYS_PER_SHARD))
        return LineIndex(refs, shared, durable(build_filters(shared, shards)), shards, n)

    def _moved(self, refs: DataFrame, changed: DataFrame) -> LineIndex:
        """The index over refs, where only the keys in changed may have other counts."""
        keys = durable(changed.select("key").distinct())
        fresh = durable(reference_counts(refs.join(keys, "key", "left_semi")))
        old = self.shared.join(keys, "key", "left_semi").select("key")
        shared = durable(self.shared.join(keys, "key", "left_anti").unionByName(fresh))
        n = shared.count()
        if n > SPLIT * KEYS_PER_SHARD * self.shards:
            return LineIndex.of(refs, shared)  # more shards: as often as the table has grown SPLIT times
        come = fresh.select("key").join(old, "key", "left_anti").withColumn("sign", F.lit(1))
        gone = old.join(fresh, "key", "left_anti").withColumn("sign", F.lit(-1))
        changes = durable(come.union(gone).withColumn("shard", _shard(self.shards)))
        # Shards whose filters would be too full, or which have none yet, are built from the exact table.
        sums = changes.groupBy("shard").agg(F.sum("sign").alias("more"))
        room = sums.join(self.filters.drop("filter"), "shard", "left")
        full = durable(room.filter(F.col("slots").isNull() | (F.col("used") + F.col("more") > LOAD * F.col("slots"))).select("shard"))
        n_full = full.count()
        grown = build_filters(shared.withColumn("shard", _shard(self.shards)).join(bounded_hint(full, n_full), "shard", "left_semi"), self.shards)
        held = self.filters.join(bounded_hint(full, n_full), "shard", "left_anti")
        moves = changes.join(bounded_hint(full, n_full), "shard", "left_anti")

        def update(held: pd.DataFrame, moves: pd.DataFrame) -> pd.DataFrame:
            if not len(moves) or not len(held):
                return held[["shard", "filter", "slots", "used"]]
            f = CuckooFilter(raw=held["filter"].iloc[0])
            f.delete(list(moves.loc[moves["sign"] < 0, "key"]))
            f.insert(list(moves.loc[moves["sign"] > 0, "key"]))
            return pd.DataFrame({"shard": [int(held["shard"].iloc[0])], "filter": [f.tobytes()], "slots": [f.slots], "used": [int(held["used"].iloc[0]) + int(moves["sign"].sum())]})

        filters = durable(held.groupBy("shard").cogroup(moves.groupBy("shard")).applyInPandas(update, _FILTERS).unionByName(grown))
        return LineIndex(refs, shared, filters, self.shards, n)

    def insert(self, docs: DataFrame) -> LineIndex:
        new = durable(references(docs))
        return self._moved(durable(self.refs.union(new)), new)

    def delete(self, doc_ids: DataFrame) -> LineIndex:
        """Without the documents in doc_ids (column doc_id): their lines count no longer."""
        ids = doc_ids.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("doc")).distinct()
        gone = durable(self.refs.join(ids, "doc", "left_semi").select("key", "doc"))
        return self._moved(durable(self.refs.join(ids, "doc", "left_anti").select("key", "doc")), gone)

    def _maybe_shared(self, refs: DataFrame) -> DataFrame:
        """refs (key, doc) that the filters do not rule out. Keys go to the task that has the filter
        of their shard; of a shard with very many rows (a frequent line's) several tasks have it."""
        rows = refs.withColumn("shard", _shard(self.shards))
        wide = durable(rows.groupBy("shard").count().filter(F.col("count") > ROWS_PER_TASK).select("shard", F.ceil(F.col("count") / ROWS_PER_TASK).cast("int").alias("tasks")))
        wide_here = bounded_hint(wide, self.shards)
        tasks = F.coalesce("tasks", F.lit(1))
        rows = rows.join(wide_here, "shard", "left").select("shard", F.pmod(F.xxhash64("doc"), tasks).cast("int").alias("task"), F.lit(None).cast("binary").alias("filter"), "key", "doc")
        sent = self.filters.select("shard", "filter").join(wide_here, "shard", "left")
        sent = sent.select("shard", F.explode(F.sequence(F.lit(0), tasks - 1)).alias("task"), "filter", F.lit(None).cast("binary").alias("key"), F.lit(None).cast("long").alias("doc"))
        laid = rows.unionByName(sent).repartition("shard", "task").sortWithinPartitions("shard", "task", F.col("filter").isNull())

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            at, here = (-1, -1), None
            for batch in batches:
                shard, task = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
                cuts = np.flatnonzero((shard[1:] != shard[:-1]) | (task[1:] != task[:-1])) + 1
                for s, e in zip([0, *cuts.tolist()], [*cuts.tolist(), batch.num_rows], strict=True):
                    if s == e:
                        continue
                    if (name := (int(shard[s]), int(task[s]))) != at:
                        at, here = name, None
                        if batch.column(2)[s].is_valid:  # a shard's filter comes before its rows
                            here, s = CuckooFilter(raw=batch.column(2)[s].as_py()), s + 1
                    if here is not None and s < e:
                        part = batch.slice(s, e - s)
                        hit = here.contains(part.column(3).to_pylist())
                        yield pa.RecordBatch.from_arrays([c.filter(pa.array(hit)) for c in part.columns[3:]], ["key", "doc"])

        return laid.mapInArrow(run, "key binary, doc long")

    def apply(self, docs: DataFrame) -> DataFrame:
        """doc_id, text (what stays), n_lines, n_dropped: of docs that are in the index, every line
        with a shared key goes, except in the smallest document that holds it. A null or empty text
        is one empty line. Rows that repeat a doc_id are one document in several parts, and so are
        all rows without one, which come after all others. Other columns are not read."""
        drops = self._maybe_shared(references(docs)).join(self.shared, "key").filter("doc > first")
        drops = drops.groupBy("doc").agg(F.collect_set("key").alias("drop"))
        rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"), F.coalesce(docs["doc_id"].cast("long"), F.lit(NO_ID)).alias("_doc"))
        rows = rows.join(drops, rows["_doc"] == drops["doc"], "left").select("doc_id", "text", "drop")

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for ids, texts, drops in column_rows(batches):
                kept, sizes, lost = [], [], []
                for text, drop in zip(texts, drops, strict=True):
                    n = text.count("\n") + 1
                    if drop:
                        gone = set(drop)
                        stay = [line for line in text.encode("utf-8", "surrogatepass").split(b"\n") if line_key(line) not in gone]
                        text = b"\n".join(stay).decode("utf-8", "surrogatepass")
                    kept.append(text)
                    sizes.append(n)
                    lost.append(n - len(stay) if drop else 0)
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(kept, pa.string()), pa.array(sizes, pa.int64()), pa.array(lost, pa.int64())], ["doc_id", "text", "n_lines", "n_dropped"])

        return short_batches(rows).mapInArrow(cut, "doc_id long, text string, n_lines long, n_dropped long")


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return LineIndex.build(docs).apply(docs).select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


OP3_SQL = r"""
WITH l AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS n FROM documents
), k AS (
  SELECT *, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l
), c AS (SELECT key, min(doc_id) AS first FROM k WHERE length(key) >= 10 GROUP BY key HAVING count(DISTINCT doc_id) > 1)
SELECT k.doc_id, count(*) AS n_lines, count(*) FILTER (c.first IS NOT NULL AND c.first <> k.doc_id) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY n) FILTER (c.first IS NULL OR c.first = k.doc_id), '')) AS kept_sha256
FROM k LEFT JOIN c ON k.key = c.key GROUP BY k.doc_id
"""
