"""Answers to a stream of queries, and keeping the index fresh."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from meetwalk.graph.model import WalkGraph, normalise
from meetwalk.methods.subspace import SubspaceIndex, build_index, load_index, save_index, top_k
from meetwalk.params import WalkParams
from meetwalk.session import durable


def answer_stream(queries: DataFrame, idx: SubspaceIndex, k: int, sink: str, checkpoint: str) -> StreamingQuery:
    """Top-k answers of each batch of queries, appended to a Parquet folder by batch number, so that
    a batch that is run again replaces its own answers. Unknown queries are left out."""

    def answer(batch: DataFrame, number: int) -> None:
        known = batch.select("query").distinct().join(idx.factor.select(F.col("node").alias("query")), "query", "left_semi")
        if not known.isEmpty():
            top_k(idx, known, k).write.mode("overwrite").parquet(f"{sink}/batch={number}")

    return queries.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


@dataclass
class IndexKeeper:
    """Versions of an index in numbered folders. Arcs that come are added to the graph; the index is
    built anew when the share of nodes whose in-links changed since the last build exceeds limit.
    Between builds, answers come from the last version: its staleness is changed_share."""

    spark: SparkSession
    graph: WalkGraph
    folder: str
    params: WalkParams = field(default_factory=WalkParams)
    limit: float = 0.05
    version: int = -1
    changed_share: float = 1.0
    _built: DataFrame | None = None

    def refresh(self, added: DataFrame | None = None) -> bool:
        """True if a new version was built."""
        if added is not None:
            self.graph = WalkGraph.of(self.graph.arcs.unionByName(added.select("src", "dst", F.lit(1.0).alias("weight")))).durable()
        now = normalise(self.graph.arcs)
        if self._built is not None:
            moved = now.exceptAll(self._built).unionAll(self._built.exceptAll(now)).select("dst").distinct().count()
            self.changed_share = moved / max(1, now.select("dst").distinct().count())
        if self._built is not None and self.changed_share <= self.limit:
            return False
        self.version += 1
        save_index(build_index(self.graph, self.params), f"{self.folder}/v{self.version}")
        self._built, self.changed_share = durable(now), 0.0
        return True

    def index(self) -> SubspaceIndex:
        return load_index(self.spark, f"{self.folder}/v{self.version}")
