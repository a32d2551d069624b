"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree.

Documents of a source fall into blocks by hash, and a permutation orders the blocks. A target is
met by whole passes over a source's blocks, then by blocks of one more pass up to the block that
does not fit whole: of it and of the blocks behind it documents are taken until the target is met
as nearly as they allow. The drawn blocks of all sources are dealt to output
shards by a tree: a node splits its shards in halves, and a multivariate-hypergeometric draw says
how many of each source's blocks go left, so every shard gets a fair random part, no block is
drawn twice in a pass, and quotas add up exactly. Each shard finds its own quotas by walking down
from the root with seeds named after the nodes, so no task needs another's draws. Inside a shard
rows are shuffled locally.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meetwalk.llm.common import SPACE, bounded_hint, durable, packed, table

#: Documents in a block on average; more once there would be over MAX_DRAWS blocks to draw.
BLOCK_DOCS = 64
MAX_DRAWS = 400_000_000
#: Drawn blocks in an output shard on average; more once there would be over MAX_SHARDS shards.
SHARD_BLOCKS = 64
MAX_SHARDS = 100_000
WEIGHTS = (5, 2, 1)
MAX_REPEATS = 3
#: Blocks whose words are summed together before the sums are added up along a source.
RUN = 1024


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit("[^" + SPACE[1:-1] + "]+")), F.lit(0)).cast("long")


def targets(sizes: list[int], weights: list[float], max_repeats: int = MAX_REPEATS) -> list[float]:
    """Shares of sum(sizes) by weight, none above max_repeats times its size; what a source cannot
    take is shared by weight among the rest until all fit."""
    size, weight = np.array(sizes, np.float64), np.array(weights, np.float64)
    out, active, left = np.zeros(len(size)), np.ones(len(size), bool), float(size.sum())
    while active.any():
        share = left / weight[active].sum() * weight
        over = active & (share > max_repeats * size)
        if not over.any():
            out[active] = share[active]
            break
        out[over] = max_repeats * size[over]
        left -= float(out[over].sum())
        active &= ~over
    return out.tolist()


@dataclass
class Source:
    name: str | None
    number: int
    n_docs: int
    size: int
    target: float
    n_blocks: int
    step: int
    offset: int
    passes: int
    rest: int


def plan_sources(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, seed: int = 42) -> list[Source]:
    """Sources in code-point order, null last, with their targets and block permutations. The
    driver holds a row a source, whatever their documents. docs has source and size."""
    rows = docs.groupBy("source").agg(F.count("*").alias("n"), F.sum("size").alias("size")).collect()
    rows.sort(key=lambda r: (r["source"] is None, r["source"] or ""))
    aims = targets([r["size"] for r in rows], [weights[i % len(weights)] for i in range(len(rows))])
    block_docs = max(BLOCK_DOCS, math.ceil(MAX_REPEATS * sum(r["n"] for r in rows) / MAX_DRAWS))
    out = []
    for i, (r, aim) in enumerate(zip(rows, aims, strict=True)):
        n = max(1, math.ceil(r["n"] / block_docs))
        rng = np.random.default_rng([seed, i])
        step = next(s for s in (int(rng.integers(1, n + 1)) for _ in iter(int, 1)) if math.gcd(s, n) == 1)
        passes = min(MAX_REPEATS, int(aim // r["size"])) if r["size"] else 0
        out.append(Source(r["source"], i, r["n"], r["size"], aim, n, step, int(rng.integers(0, n)), passes, round(aim) - passes * r["size"] if r["size"] else 0))
    return out


def _place(rows: DataFrame, sources: list[Source]) -> DataFrame:
    """rows (source, _h and others) plus _n, the number of the source, and _at, the place of the
    row's block in the source's permutation, and the source's size and target."""
    plan = rows.sparkSession.createDataFrame(
        [(s.name, s.number, s.n_blocks, s.step, s.offset, s.size, s.target) for s in sources],
        "_source string, _n int, _blocks long, _step long, _offset long, source_size long, target double",
    )
    placed = rows.join(bounded_hint(plan, len(sources)), rows["source"].eqNullSafe(plan["_source"]))
    at = F.expr("pmod(pmod(_h, _blocks) * _step + _offset, _blocks)")
    return placed.withColumn("_at", at).drop("_source", "_blocks", "_step", "_offset")


def _running(blocks: DataFrame) -> DataFrame:
    """blocks (_n, _at, words) with start, the words before each along its source. Sums go by
    runs of RUN places first, so that no task adds up a whole source block by block."""
    runs = blocks.withColumn("_run", F.floor(F.col("_at") / RUN))
    before = Window.partitionBy("_n").orderBy("_run").rowsBetween(Window.unboundedPreceding, -1)
    sums = runs.groupBy("_n", "_run").agg(F.sum("words").alias("w")).select("_n", "_run", F.coalesce(F.sum("w").over(before), F.lit(0)).alias("base"))
    within = Window.partitionBy("_n", "_run").orderBy("_at").rowsBetween(Window.unboundedPreceding, -1)
    return runs.join(sums, ["_n", "_run"]).withColumn("start", F.col("base") + F.coalesce(F.sum("words").over(within), F.lit(0))).select("_n", "_at", "words", "start")


def leaf_quotas(shard: int, shards: int, quotas: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """(first, count) by source: the drawn blocks that a shard gets, found from the root down."""
    total = int(quotas.sum())
    edge = lambda k: total * k // shards
    low, high, first, here = 0, shards, np.zeros(len(quotas), np.int64), quotas.copy()
    while high - low > 1:
        mid = (low + high) // 2
        draw = np.random.default_rng([seed, low, high])
        left = draw.multivariate_hypergeometric(here, edge(mid) - edge(low), method="marginals")
        if shard < mid:
            here, high = left, mid
        else:
            first, here, low = first + left, here - left, mid
    return first, here


@dataclass
class Mix:
    """draws: a row for each wholly drawn block and pass (_n, _at, pass, shard). picks: the rows
    that were taken of the blocks where a source's target falls (_n, _at, _h, shard)."""

    draws: DataFrame
    n_draws: int
    picks: DataFrame
    n_picks: int
    shards: int
    sources: list[Source]


def pick(members: pd.DataFrame) -> pd.DataFrame:
    """Which rows of a source meet what is left of its target (room): block by block the largest
    first, as long as they fit; at last one that does not fit, if the sum comes nearer with it."""
    members = members.sort_values(["_at", "size", "_h"], ascending=[True, False, True])
    left, took, other = int(members["room"].iloc[0]), [], []
    for i, size in enumerate(members["size"].tolist()):
        if size <= left and left:
            took.append(i)
            left -= size
        elif left:
            other.append((size, i))
    over = min(((abs(size - left), i) for size, i in other if size), default=(left, -1))
    if over[0] < left:
        took.append(over[1])
    return members.iloc[took][["_n", "_at", "_h", "shard"]]


def plan_mix(rows: DataFrame, weights: tuple[float, ...] = WEIGHTS, seed: int = 42) -> Mix:
    """rows: source, size and _h, a hash that names the row. Rows of equal _h are taken together."""
    spark = rows.sparkSession
    sources = plan_sources(rows, weights, seed)
    placed = _place(rows, sources).select("_n", "_at", "_h", "size")
    plan = bounded_hint(spark.createDataFrame([(s.number, s.n_blocks, s.passes, s.rest) for s in sources], "_n int, _blocks long, passes int, rest long"), len(sources))
    blocks = _running(placed.groupBy("_n", "_at").agg(F.sum("size").alias("words"))).join(plan, "_n")
    blocks = blocks.withColumn("whole", F.col("start") + F.col("words") <= F.col("rest"))
    blocks = durable(blocks.withColumn("part", (F.col("start") < F.col("rest")) & ~F.col("whole")).select("_n", "_at", "start", "words", "rest", "whole", "part"))

    quotas = np.array([s.n_blocks * s.passes for s in sources] or [0], np.int64)
    for r in blocks.filter("whole or part").groupBy("_n").count().collect():
        quotas[r["_n"]] += r["count"]
    shards = min(MAX_SHARDS, max(1, math.ceil(int(quotas.sum()) / SHARD_BLOCKS)))

    def leaves(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for shard in batch["id"]:
                first, count = leaf_quotas(int(shard), shards, quotas, seed)
                has = np.flatnonzero(count)
                yield pd.DataFrame({"shard": np.full(len(has), shard, np.int64), "_n": has.astype(np.int32), "first": first[has], "count": count[has]})

    dealt = spark.range(shards, numPartitions=max(1, min(shards // 8, 256))).mapInPandas(leaves, "shard long, _n int, first long, count long")
    dealt = dealt.withColumn("draw", F.explode(F.expr("sequence(first, first + count - 1)"))).join(plan, "_n")
    dealt = dealt.select("_n", "shard", "passes", F.floor(F.col("draw") / F.col("_blocks")).cast("int").alias("pass"), (F.col("draw") % F.col("_blocks")).alias("_slot"))
    # In a whole pass the slot is the place (no document may have fallen there: such a draw is
    # empty); the last pass takes its blocks in order of place, so there a slot is a rank.
    full = dealt.filter("pass < passes").select("_n", F.col("_slot").alias("_at"), "pass", "shard").join(blocks.select("_n", "_at"), ["_n", "_at"], "left_semi")
    last = dealt.filter("pass >= passes").join(_slots(blocks), ["_n", "_slot"]).select("_n", "_at", "pass", "shard", "part", "room")
    draws = durable(full.withColumn("part", F.lit(False)).withColumn("room", F.lit(0).cast("long")).unionByName(last))

    # Where a target falls: the block that does not fit whole, and as many words again behind it,
    # which is more than the documents of that block can leave open.
    ends = blocks.filter("part").select("_n", F.col("_at").alias("_from"), (F.col("start") + 2 * F.col("words")).alias("_until"))
    shard_of = draws.filter("part").select("_n", "room", "shard")
    near = blocks.join(bounded_hint(ends.join(bounded_hint(shard_of, len(sources)), "_n"), len(sources)), "_n")  # a row a source
    near = durable(near.filter("_at >= _from and start < _until").select("_n", "_at", "room", "shard"))
    members = placed.join(bounded_hint(near, near.count()), ["_n", "_at"]).groupBy("_n", "_at", "room", "shard", "_h").agg(F.sum("size").alias("size"))
    picks = durable(members.groupBy("_n").applyInPandas(pick, "_n int, _at long, _h long, shard long"))
    whole = draws.filter("not part").select("_n", "_at", "pass", "shard")
    return Mix(whole, whole.count(), picks, picks.count(), shards, sources)


def _slots(blocks: DataFrame) -> DataFrame:
    """Blocks of the last pass numbered along their source: whole ones, then the partly taken one."""
    runs = blocks.filter("whole or part").withColumn("_run", F.floor(F.col("_at") / RUN))
    before = Window.partitionBy("_n").orderBy("_run").rowsBetween(Window.unboundedPreceding, -1)
    base = runs.groupBy("_n", "_run").count().select("_n", "_run", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("base"))
    within = Window.partitionBy("_n", "_run").orderBy("_at")
    slot = (F.col("base") + F.row_number().over(within) - 1).cast("long")
    return runs.join(base, ["_n", "_run"]).select("_n", "_at", "part", (F.col("rest") - F.col("start")).alias("room"), slot.alias("_slot"))


def _name(docs: DataFrame, seed: int) -> Column:
    return F.xxhash64(docs["doc_id"], docs["text"], F.lit(seed))


def taken(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, seed: int = 42) -> DataFrame:
    """One row per row of docs: doc_id, size, source_size, target, taken, copies.

    Sizes are word counts (null text: 0). taken is size times the number of draws, at most
    MAX_REPEATS times the size. Draws depend on doc_id and text alone, so reruns agree; rows that
    repeat both (null ids too) are drawn together. A null source is a source of its own. Only whole
    documents are taken: a source's sum misses its target by at most half its shortest document
    that was not taken. An empty table gives an empty result; other columns are not read."""
    rows = durable(docs.select(docs["doc_id"], docs["source"], _name(docs, seed).alias("_h"), word_count(docs["text"]).alias("size")))
    mix = plan_mix(rows, weights, seed)
    copies = mix.draws.groupBy("_n", "_at").count()
    out = _place(rows, mix.sources).join(bounded_hint(copies, mix.n_draws), ["_n", "_at"], "left")
    picked = mix.picks.select("_n", "_at", "_h", F.lit(1).alias("picked"))
    out = out.join(bounded_hint(picked, mix.n_picks), ["_n", "_at", "_h"], "left")
    times = F.coalesce("count", F.lit(0)) + F.coalesce("picked", F.lit(0))
    return out.select("doc_id", "size", "source_size", "target", (F.col("size") * times).cast("long").alias("taken"), times.cast("long").alias("copies"))


def mixed(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, seed: int = 42, shard_column: str | None = "mix_shard") -> DataFrame:
    """The mix itself: rows of docs with all their columns as they were, each as often as taken()
    draws it, dealt to shards and shuffled inside each. The shard's number is one more column; None
    leaves it out, and where docs has a column of that name, docs' own stays and it is left out.
    Each partition holds whole shards, and a shard is a bounded number of documents."""
    rows = durable(docs.select(docs["source"], _name(docs, seed).alias("_h"), word_count(docs["text"]).alias("size")))
    mix = plan_mix(rows, weights, seed)
    at = mix.draws.groupBy("_n", "_at").agg(F.collect_list(F.struct("pass", "shard")).alias("_draws"))  # at most MAX_REPEATS of them
    keyed = packed(docs, "doc_id", "text", "source")
    keyed = keyed.select("row", "source", _name(keyed, seed).alias("_h"))
    out = _place(keyed, mix.sources).join(bounded_hint(at, mix.n_draws), ["_n", "_at"], "left")
    picks = mix.picks.select("_n", "_at", "_h", F.array(F.struct(F.lit(MAX_REPEATS).alias("pass"), "shard")).alias("_picked"))
    out = out.join(bounded_hint(picks, mix.n_picks), ["_n", "_at", "_h"], "left")
    none = F.expr("cast(array() as array<struct<pass: int, shard: bigint>>)")
    out = out.withColumn("_draw", F.explode(F.concat(F.coalesce("_draws", none), F.coalesce("_picked", none))))
    out = out.select("row", F.col("_draw.shard").alias("shard"), F.xxhash64("_h", "_draw.pass", F.lit(seed + 1)).alias("_order"))
    out = out.repartitionById(mix.shards, F.col("shard").cast("int")).sortWithinPartitions("shard", "_order")
    known = {c.lower() for c in docs.columns}
    return out.select("row.*", *([F.col("shard").alias(shard_column)] if shard_column and shard_column.lower() not in known else []))


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return taken(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
