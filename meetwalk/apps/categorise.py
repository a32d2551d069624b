"""Categorisation from labelled seeds: relevance to a seed set, and how well it ranks held-out labels."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetwalk.graph.stats import held_out
from meetwalk.methods.subspace import SubspaceIndex, relevance


def categorise(idx: SubspaceIndex, seeds: DataFrame, agg: str = "sum") -> DataFrame:
    """(node, score, rank) of nodes that are no seeds, by relevance to the seeds (column node)."""
    scores = relevance(idx, seeds.select(F.col("node").alias("query")), agg)
    return scores.join(seeds.select("node"), "node", "left_anti")


def held_out_precision(idx: SubspaceIndex, labelled: DataFrame, k: int = 20, tenths: int = 5) -> DataFrame:
    """(label, hits, asked, share): of the k most relevant held-out nodes for each label, how many
    carry it. labelled: (node, label)."""
    marked = held_out(labelled, tenths).filter("label is not null")
    parts = None
    labels = sorted(r["label"] for r in marked.select("label").distinct().limit(1000).collect())  # labels are classes, few
    for label in labels:
        seeds = marked.filter((F.col("label") == label) & ~F.col("held_out")).select("node")
        if seeds.isEmpty():
            continue
        found = categorise(idx, seeds).join(marked.filter("held_out"), "node").withColumn("asked", F.lit(label))
        parts = found if parts is None else parts.unionByName(found)
    best = Window.partitionBy("asked").orderBy(F.desc("score"), "node")
    ranked = parts.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k)
    return ranked.groupBy(F.col("asked").alias("label")).agg(F.sum((F.col("label") == F.col("asked")).cast("int")).alias("hits"), F.count("*").alias("asked")).withColumn("share", F.col("hits") / F.col("asked"))
