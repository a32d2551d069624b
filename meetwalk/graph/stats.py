"""Neighbour lists, sizes, degrees and samples of queries."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetwalk.graph.model import WalkGraph


def adjacency_lists(arcs: DataFrame, direction: str = "in") -> DataFrame:
    """(node, nbrs): sorted neighbour lists."""
    node, nbr = ("dst", "src") if direction == "in" else ("src", "dst")
    return arcs.groupBy(F.col(node).alias("node")).agg(F.sort_array(F.collect_set(nbr)).alias("nbrs"))


def graph_summary(g: WalkGraph) -> DataFrame:
    """n, m, m / n."""
    m = g.arcs.agg(F.count("*").alias("m"))
    return g.nodes.agg(F.count("*").alias("n")).crossJoin(m).select("n", "m", F.round(F.try_divide("m", "n"), 6).alias("m_per_n"))  # one row each


def degrees(g: WalkGraph) -> DataFrame:
    """(node, indeg, outdeg) of all nodes, zeros included."""
    ins = g.arcs.groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("indeg"))
    outs = g.arcs.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("outdeg"))
    return g.nodes.join(ins, "node", "left").join(outs, "node", "left").na.fill(0, ["indeg", "outdeg"])


def degree_profile(g: WalkGraph) -> DataFrame:
    """(kind, degree, nodes): how many nodes have each degree, with totals, by grouping sets."""
    d = degrees(g)
    long = d.select(F.lit("in").alias("kind"), F.col("indeg").alias("degree")).union(d.select(F.lit("out"), "outdeg"))
    return long.rollup("kind", "degree").agg(F.count("*").alias("nodes"))


def dangling(g: WalkGraph, side: str = "in") -> DataFrame:
    """Nodes without in-links (zero columns), or without out-links."""
    ends = g.arcs.select(F.col("dst" if side == "in" else "src").alias("node"))
    return g.nodes.join(ends, "node", "left_anti")


def common_in_neighbours(arcs: DataFrame, a: int, b: int) -> DataFrame:
    into = lambda x: arcs.filter(F.col("dst") == x).select(F.col("src").alias("node"))
    return into(a).intersect(into(b))


def sample_queries(nodes: DataFrame, k: int) -> DataFrame:
    """The first k nodes in the order of a portable hash: (query)."""
    order = F.pmod(F.col("node") * 48271, F.lit(2147483647))
    return nodes.orderBy(order, "node").limit(k).select(F.col("node").alias("query"))


def held_out(nodes: DataFrame, tenths: int = 2) -> DataFrame:
    """nodes with held_out, a repeatable split by hash."""
    return nodes.withColumn("held_out", F.pmod(F.col("node") * 48271, F.lit(10)) < tenths)


def approximate_sizes(arcs: DataFrame) -> DataFrame:
    """Distinct ends by sketch, in one pass and without a shuffle of ids."""
    return arcs.agg(F.approx_count_distinct("src").alias("sources"), F.approx_count_distinct("dst").alias("targets"), F.count("*").alias("arcs"))


def degree_quantiles(g: WalkGraph) -> DataFrame:
    return degrees(g).agg(F.percentile_approx("indeg", [0.5, 0.9, 0.99]).alias("indeg_q"), F.max("indeg").alias("indeg_max"))
