"""Exact deduplication with a heavy-hitter split.

Texts are equal when identical after each run of ASCII white space became one space. Digests that
a Misra-Gries summary finds frequent are counted exactly, and the few that prove to be frequent
are resolved on the map side against a broadcast table; all others take an ordinary shuffle, by
aggregates that combine before it and a join that Spark can split. DataFrame functions only.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.llm.common import SPACE, bounded_hint, durable, packed, table, text_of

#: Digests are dealt to this many summaries by their first byte, so that no single task merges them all.
SUMMARIES = 256
#: Winners and counters of each summary. At most SUMMARIES * WINNERS rows are ever broadcast.
WINNERS, COUNTERS = 8, 64


def normalised(docs: DataFrame):
    return F.regexp_replace(text_of(docs), SPACE + "+", " ")


@dataclass
class HeavySplit:
    """The digest table (rid, doc_id, digest) and the verified frequent digests."""

    rows: DataFrame
    heavy: DataFrame
    n_heavy: int


def split(docs: DataFrame, min_count: int = 64, share: float = 1e-4) -> HeavySplit:
    """Finds the digests that hold at least max(min_count, share * rows) rows."""
    digest = F.unhex(F.sha2(normalised(docs), 256))
    rows = durable(docs.select("doc_id", digest.alias("digest")).withColumn("rid", F.monotonically_increasing_id()))
    summaries = (
        rows.groupBy(F.expr(f"pmod(xxhash64(digest), {SUMMARIES})").alias("part"))
        .agg(F.expr(f"approx_top_k(hex(digest), {WINNERS}, {COUNTERS})").alias("top"))
        .select(F.explode("top").alias("t"))
        .select(F.unhex("t.item").alias("digest"))
    )
    least = max(min_count, int(share * rows.count()))
    # Verified: an exact count over the candidates, which are few by construction.
    heavy = durable(
        rows.join(F.broadcast(durable(summaries)), "digest")
        .groupBy("digest")
        .agg(F.min(_order()).alias("win"), F.count("*").alias("group_size"))
        .filter(F.col("group_size") >= least)
    )
    return HeavySplit(rows, heavy, heavy.count())


def _order():
    """Smallest doc_id first, no id last, then the row number."""
    return F.struct(F.col("doc_id").isNull().alias("no_id"), F.col("doc_id").alias("doc_id"), F.col("rid").alias("rid"))


def exact_duplicates(docs: DataFrame) -> DataFrame:
    """One row per row of docs: doc_id, keep_id, group_size, kept, text_sha256.

    A null text counts as empty. Of equal texts the smallest doc_id stays; a row without doc_id
    stays only if no equal row has one; of rows that repeat the winning doc_id exactly one is
    kept. Other columns are not read, so their names and nulls do not matter.
    """
    found = split(docs)
    heavy = F.broadcast(found.heavy)  # at most SUMMARIES * WINNERS rows
    in_heavy = found.rows.join(heavy, "digest")
    rest = found.rows.join(F.broadcast(found.heavy.select("digest")), "digest", "left_anti")
    # Written out, so that the join deals both sides anew and a digest with many rows can be split.
    groups = durable(rest.groupBy("digest").agg(F.min(_order()).alias("win"), F.count("*").alias("group_size")).filter("group_size > 1"))
    rest = rest.join(groups, "digest", "left").withColumn("win", F.coalesce("win", _order())).withColumn("group_size", F.coalesce("group_size", F.lit(1).cast("long")))
    return in_heavy.unionByName(rest.select(in_heavy.columns)).select(
        "doc_id",
        F.col("win.doc_id").alias("keep_id"),
        "group_size",
        (F.col("rid") == F.col("win.rid")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def drop_exact_duplicates(docs: DataFrame) -> DataFrame:
    """docs without the copies; all columns as they were. Rows that repeat both doc_id and text
    count as copies: one of them stays. Texts are held against the dropped ids, which are broadcast
    if a count shows that they are few; else both are shuffled."""
    marks = durable(exact_duplicates(docs))
    gone = marks.filter(~F.col("kept"))
    own = F.col("doc_id").eqNullSafe(F.col("keep_id"))
    others = durable(gone.filter(~own).select(F.col("doc_id").alias("_gone"), F.unhex("text_sha256").alias("_of")).distinct())
    keyed = packed(docs, "doc_id", "text")
    keyed = keyed.select("row", "doc_id", F.unhex(F.sha2(normalised(keyed), 256)).alias("digest"))
    kept = keyed.join(bounded_hint(others, others.count()), F.col("doc_id").eqNullSafe(F.col("_gone")) & (F.col("digest") == F.col("_of")), "left_anti")
    if not gone.filter(own).isEmpty():
        kept = kept.dropDuplicates(["doc_id", "digest"])
    return kept.select("row.*")


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))


OP2_SQL = r"""
WITH d AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents)
SELECT doc_id, min(doc_id) OVER (PARTITION BY text_sha256) AS keep_id,
       count(*) OVER (PARTITION BY text_sha256) AS group_size,
       doc_id = min(doc_id) OVER (PARTITION BY text_sha256) AS kept, text_sha256
FROM d
"""
