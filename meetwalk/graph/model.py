"""A graph as two DataFrames, and the transitions of the backward walk."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetwalk.session import durable
from meetwalk.sources.schemas import ARCS, require_columns


@dataclass(frozen=True)
class WalkGraph:
    """arcs (src, dst, weight), each pair once; nodes (node), all of them."""

    arcs: DataFrame
    nodes: DataFrame

    @staticmethod
    def of(arcs: DataFrame, nodes: DataFrame | None = None, drop_loops: bool = False, symmetrise: bool = False, sum_weights: bool = False) -> WalkGraph:
        """Null ends go, repeated arcs count once (or add their weights), loops stay unless dropped;
        without nodes, the ends of arcs are the nodes."""
        if "weight" not in arcs.columns:
            arcs = arcs.withColumn("weight", F.lit(1.0))
        arcs = require_columns(arcs, ARCS).na.drop(subset=["src", "dst"])
        if drop_loops:
            arcs = arcs.filter("src != dst")
        if symmetrise:
            arcs = arcs.unionByName(arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))
        arcs = arcs.groupBy("src", "dst").agg((F.sum if sum_weights else F.max)("weight").alias("weight"))
        if nodes is None:
            nodes = arcs.select(F.col("src").alias("node")).union(arcs.select("dst")).distinct()
        return WalkGraph(arcs, nodes.select(F.col("node").cast("long").alias("node")).distinct())

    def durable(self) -> WalkGraph:
        return WalkGraph(durable(self.arcs), durable(self.nodes))

    @property
    def n(self) -> int:
        return self.nodes.count()


def normalise(arcs: DataFrame) -> DataFrame:
    """(src, dst, p): weights over their sum into dst; nodes without in-links have no column. The
    sums are aggregated before the join, so a hub's arcs need not meet in one task."""
    into = arcs.groupBy("dst").agg(F.sum("weight").alias("total"))
    return arcs.join(into, "dst").select("src", "dst", (F.col("weight") / F.col("total")).alias("p"))


def normalise_by_window(arcs: DataFrame) -> DataFrame:
    """The same by a window: one shuffle less where in-degrees are bounded."""
    total = F.sum("weight").over(Window.partitionBy("dst"))
    return arcs.select("src", "dst", (F.col("weight") / total).alias("p"))


@dataclass(frozen=True)
class Transitions:
    """Transitions laid out for products: by dst for M, by src for its transpose. Both are kept, so
    passes move thin vectors and partial sums but no arcs."""

    by_dst: DataFrame
    by_src: DataFrame
    nodes: DataFrame
    #: What was worked out from them once.
    kept: dict = field(default_factory=dict, compare=False, repr=False)

    @staticmethod
    def of(g: WalkGraph) -> Transitions:
        by_dst = normalise(g.arcs).repartition("dst").persist()  # lies so after the join: no shuffle, and no copy on disk
        return Transitions(by_dst, by_dst.repartition("src").persist(), durable(g.nodes))

    def release(self) -> None:
        self.kept.clear()
        self.by_dst.unpersist()
        self.by_src.unpersist()
