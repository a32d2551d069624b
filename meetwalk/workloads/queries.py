"""The registered queries of the graph methods, and SQL that answers them by another route."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meetwalk.graph import builders as B
from meetwalk.graph import meetings
from meetwalk.graph.model import Transitions, WalkGraph, normalise
from meetwalk.graph.stats import adjacency_lists, common_in_neighbours, dangling, degree_profile, graph_summary, sample_queries
from meetwalk.measures.accuracy import avg_diff, error_drop, lossless_gap, score_histogram
from meetwalk.measures.cost import cost_sql, predicted_cost, stage_cost
from meetwalk.measures.duplicates import duplicate_walks
from meetwalk.measures.resources import phase_report
from meetwalk.methods import evolving, pairs_iter, series, sketch, squaring, subspace, tensor
from meetwalk.params import DRIVER_NODES, TASK_ARCS, WalkParams
from meetwalk.sources.tables import load_table
from meetwalk.workloads import sqlgen as Q

Query = Callable[[SparkSession, str], DataFrame]
C = 0.6
#: Steps of the exact series in the oracles: what is left out is below 1e-13.
EXACT = 60

BUILDERS: dict[str, Query] = {
    "user_succession": lambda s, d: B.user_succession(load_table(s, d, "events")),
    "user_top3": lambda s, d: B.user_succession_top(load_table(s, d, "events"), 3),
    "co_part": lambda s, d: B.co_part(load_table(s, d, "lineitem")),
    "purchase_supplier": lambda s, d: B.purchase(load_table(s, d, "orders"), load_table(s, d, "lineitem"), "supplier"),
    "purchase_part": lambda s, d: B.purchase(load_table(s, d, "orders"), load_table(s, d, "lineitem"), "part"),
    "page_links": lambda s, d: B.page_links(load_table(s, d, "pages")),
    "shared_lines": lambda s, d: B.shared_lines(load_table(s, d, "documents")),
    "part_supply": lambda s, d: B.part_supply(load_table(s, d, "lineitem")),
    "nation_flow": lambda s, d: B.nation_flow(*(load_table(s, d, t) for t in ("customer", "orders", "lineitem", "supplier"))),
    "turns": lambda s, d: B.turn_succession(load_table(s, d, "conversations")),
    "event_flow": lambda s, d: B.event_flow(load_table(s, d, "events")),
    "vector_neighbours": lambda s, d: B.vector_neighbours(load_table(s, d, "embeddings"), 5),
    "document_lines": lambda s, d: B.document_lines(load_table(s, d, "documents")),
    "toy": lambda s, d: B.toy_talk(s),
}


def graph(spark: SparkSession, sf_dir: str, name: str) -> WalkGraph:
    return WalkGraph.of(BUILDERS[name](spark, sf_dir)).durable()


def _t(spark: SparkSession, sf_dir: str, name: str) -> Transitions:
    return Transitions.of(graph(spark, sf_dir, name))


def rounded(scores: DataFrame) -> DataFrame:
    return scores.filter("score > 5e-7").select("node", "query", F.round("score", 6).alias("score"))


def _sample(t: Transitions, k: int) -> DataFrame:
    return sample_queries(t.nodes, k)


def _full_index(t: Transitions, r: int, eps: float = 1e-13) -> subspace.SubspaceIndex:
    return subspace.build_index(None, WalkParams(c=C, r=r, eps=eps), "driver", t=t)


def _low_rank_index(t: Transitions, r: int) -> subspace.SubspaceIndex:
    """Of a graph of any size: beyond what the driver decomposes, passes over the arcs do it."""
    if _fits(t):
        return _full_index(t, r)
    return subspace.build_index(None, WalkParams(c=C, r=r, eps=1e-13, tol=1e-9), t=t)


# Full rank is decomposed on the driver; larger graphs are answered by the exact series instead.
def _fits(t: Transitions) -> bool:
    return t.nodes.limit(DRIVER_NODES + 1).count() <= DRIVER_NODES


def _full_scores(t: Transitions, queries: DataFrame | list[int]) -> DataFrame:
    return subspace.multi_source(_full_index(t, t.nodes.count()), queries) if _fits(t) else series.exact_scores(t, queries, C)


def _full_relevance(t: Transitions, queries: DataFrame) -> DataFrame:
    return subspace.relevance(_full_index(t, t.nodes.count()), queries) if _fits(t) else series.exact_relevance(t, queries, C)


def _full_top(t: Transitions, queries: DataFrame, k: int) -> DataFrame:
    if _fits(t):
        return subspace.top_k(_full_index(t, t.nodes.count()), queries, k)
    every = t.nodes.select("node").crossJoin(F.broadcast(queries.select("query").distinct())).filter("node != query")  # the given query set
    scores = every.join(series.exact_scores(t, queries, C), ["node", "query"], "left").na.fill(0.0, ["score"])
    best = Window.partitionBy("query").orderBy(F.desc(F.round("score", 12)), "node")
    return scores.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query", "rank", "node", "score")


def _full_pairs(t: Transitions, pairs: DataFrame) -> DataFrame:
    if _fits(t):
        return subspace.pair_scores(_full_index(t, t.nodes.count()), pairs)
    scores = series.exact_scores(t, pairs.select(F.col("b").alias("query")).distinct(), C).select(F.col("node").alias("a"), F.col("query").alias("b"), "score")
    return pairs.join(scores, ["a", "b"], "left").na.fill(0.0, ["score"])


def transition_weights(s: SparkSession, d: str) -> DataFrame:
    return normalise(BUILDERS["user_succession"](s, d)).select("src", "dst", F.round("p", 9).alias("p"))


def lists(s: SparkSession, d: str) -> DataFrame:
    return adjacency_lists(BUILDERS["user_succession"](s, d)).select("node", F.array_join("nbrs", ",").alias("nbrs"))


def symmetrised(s: SparkSession, d: str) -> DataFrame:
    return WalkGraph.of(BUILDERS["user_top3"](s, d), symmetrise=True).arcs.select("src", "dst")


def walk_mass(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_top3")
    w = series.walk_vectors(t, _sample(t, 10), 5)
    return w.groupBy("seed", "k").agg(F.round(F.sum("mass"), 6).alias("mass"), F.count("*").alias("places"))


def pair(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_succession")
    a, b = (r["query"] for r in _sample(t, 2).orderBy("query").collect())
    return series.pair_score(t, a, b, C, 12).select("a", "b", F.round("score", 6).alias("score"))


def multi_sweep(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_succession")
    return rounded(series.sweep(t, _sample(t, 20), C, 5))


def single_sweep(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_top3")
    return rounded(series.sweep(t, _sample(t, 3), C, 5, shared=False))


def repeated_sweep(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "nation_flow")
    return rounded(series.sweep(t, _sample(t, 2), C, 4, shared=False, reuse=False))


def walk_series(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "nation_flow")
    return rounded(series.multi_source_series(t, _sample(t, 5), C, 5))


def scaled(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_top3")
    return rounded(subspace.scale_scores(series.sweep(t, _sample(t, 10), C, 8), C))


def scaled_fixed(s: SparkSession, d: str) -> DataFrame:
    return rounded(pairs_iter.scaled_fixed_point(_t(s, d, "nation_flow"), C, 5))


def all_pairs_iter(s: SparkSession, d: str) -> DataFrame:
    return rounded(pairs_iter.fixed_point(_t(s, d, "nation_flow"), C, 5))


def first(s: SparkSession, d: str) -> DataFrame:
    return rounded(pairs_iter.first_meeting(_t(s, d, "nation_flow"), C, 5))


def squared(s: SparkSession, d: str) -> DataFrame:
    return rounded(squaring.dense_squaring(_t(s, d, "nation_flow"), C, turns=3))


def sketched(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_succession")
    return sketch.gaussian_sketch(t, _sample(t, 5), C, 5, 64).select("node", "query", F.round("score", 6).alias("score"))


def evolved(s: SparkSession, d: str) -> DataFrame:
    """Arcs whose ends differ by a multiple of 7 go, and the reverse of arcs whose ends differ by one of 11 come."""
    g = graph(s, d, "user_top3")
    gone = g.arcs.filter("(src - dst) % 7 = 0")
    come = g.arcs.filter("(src - dst) % 11 = 0").select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    state = evolving.evolve(evolving.start(g, sample_queries(g.nodes, 10), C, 6), come, gone)
    return rounded(evolving.evolve_query(state))


def full_rank(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_succession")
    return rounded(_full_scores(t, _sample(t, 20)))


def full_rank_symmetric(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "nation_flow")
    idx = subspace.build_index(None, WalkParams(c=C, r=t.nodes.count(), eps=1e-13), "driver", symmetric=True, t=t)
    return rounded(subspace.multi_source(idx, _sample(t, 25)))


def single_query(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_succession")
    return rounded(_full_scores(t, [_sample(t, 1).first()["query"]]))


def chunked(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "nation_flow")
    return rounded(subspace.multi_source(_full_index(t, 25), _sample(t, 25), chunk=7))


def rank_one(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_succession")
    return subspace.multi_source(_low_rank_index(t, 1), _sample(t, 10)).select("node", "query", F.round("score", 6).alias("score"))


def top(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_succession")
    out = _full_top(t, _sample(t, 20), 10)
    return out.select("query", "rank", "node", F.round("score", 6).alias("score"))


def all_top(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "nation_flow")
    out = subspace.top_k(_full_index(t, 25), t.nodes.select(F.col("node").alias("query")), 5)
    return out.filter("score > 5e-7").select("query", "rank", F.round("score", 6).alias("score"))


def every_pair(s: SparkSession, d: str) -> DataFrame:
    return rounded(subspace.all_pairs(_full_index(_t(s, d, "nation_flow"), 25)))


def some_pairs(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_succession")
    ids = [r["query"] for r in _sample(t, 8).orderBy("query").collect()]
    pairs = s.createDataFrame([(a, b) for a in ids for b in ids], "a long, b long")
    return _full_pairs(t, pairs).select("a", "b", F.round("score", 6).alias("score"))


def relevance_by_type(s: SparkSession, d: str) -> DataFrame:
    """Relevance of all users to those with the most errors among their events."""
    t = _t(s, d, "user_succession")
    seeds = load_table(s, d, "events").filter("event_type = 'error'").groupBy(F.col("user_id").cast("long").alias("query")).count().orderBy(F.desc("count"), "query").limit(10)
    return _full_relevance(t, seeds.select("query")).select("node", F.round("score", 6).alias("score"))


def _toxic(s: SparkSession, d: str, g: WalkGraph) -> DataFrame:
    return load_table(s, d, "labels").filter("toxic = 1").select(F.col("doc_id").alias("node")).distinct().join(g.nodes, "node", "left_semi")


def categorised(s: SparkSession, d: str) -> DataFrame:
    m = B.line_meetings(load_table(s, d, "documents"))
    if m is not None and DRIVER_NODES < len(m.ids) and m.most() <= TASK_ARCS:
        toxic = load_table(s, d, "labels").filter("toxic = 1").select(F.col("doc_id").cast("long").alias("node")).na.drop().distinct()
        few = toxic.join(s.createDataFrame(pa.table({"node": m.ids})), "node", "left_semi")
        return meetings.relevance(s, m, few.toArrow().column(0).to_numpy(), C).select("node", F.round("score", 6).alias("score"))
    g = graph(s, d, "shared_lines")
    t = Transitions.of(g)
    seeds = _toxic(s, d, g)
    scores = _full_relevance(t, seeds.select(F.col("node").alias("query"))).join(seeds, "node", "left_anti")
    return scores.select("node", F.round("score", 6).alias("score"))


def truncated_error(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_succession")
    q = _sample(t, 20)
    return avg_diff(series.sweep(t, q, C, 5), series.sweep(t, q, C, EXACT), t.nodes.count(), 20).select(F.round("avg_diff", 9).alias("avg_diff"))


def toy_scores(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "toy")
    return rounded(subspace.multi_source(_full_index(t, 4), [1, 3]))


def toy_rank3(s: SparkSession, d: str) -> DataFrame:
    """The worked example: rank 3, queries b and d."""
    t = _t(s, d, "toy")
    return subspace.multi_source(_full_index(t, 3), [1, 3]).select("node", "query", F.round("score", 4).alias("score"))


def _full_factors(s: SparkSession, d: str, name: str) -> tensor.LocalFactors:
    """Factors of numerical full rank: the tensor forms invert the singular values."""
    t = _t(s, d, name)
    r = int((tensor.factors(t, t.nodes.count()).d > 1e-10).sum())
    return tensor.factors(t, r)


def _ladder(s: SparkSession, f: tensor.LocalFactors, places: np.ndarray, rungs: range) -> DataFrame:
    out = None
    for k in rungs:
        part = rounded(tensor.score_rows(s, f, places, tensor.ladder(f, places, C, k))).withColumn("rung", F.lit(k))
        out = part if out is None else out.unionByName(part)
    return out


def toy_tensor(s: SparkSession, d: str) -> DataFrame:
    f = tensor.factors(_t(s, d, "toy"), 4)
    return _ladder(s, f, np.searchsorted(f.ids, [1, 3]), range(1)).drop("rung")


def ladder_of_nations(s: SparkSession, d: str) -> DataFrame:
    f = _full_factors(s, d, "nation_flow")
    return _ladder(s, f, np.arange(len(f.ids)), range(6))


def lossless(s: SparkSession, d: str) -> DataFrame:
    """The gap between every rung and the tensor form, on the toy and the nation graph at a real gap."""
    rows = []
    for name, r in (("toy", 3), ("nation_flow", 3)):
        t = _t(s, d, name)
        f = tensor.factors(t, r)
        places = np.arange(min(5, len(f.ids)))
        base = tensor.score_rows(s, f, places, tensor.ladder(f, places, C, 0))
        for k in range(1, 6):
            rows.append((name, k, lossless_gap(tensor.score_rows(s, f, places, tensor.ladder(f, places, C, k)), base)))
    out = None
    for name, k, df in rows:
        part = df.select(F.lit(name).alias("graph"), F.lit(k).alias("rung"), F.round("max_diff", 6).alias("max_diff"), "lossless")
        out = part if out is None else out.unionByName(part)
    return out


def nation_duplicates(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "nation_flow")
    return duplicate_walks(series.walk_vectors(t, t.nodes.select(F.col("node").alias("query")), 5))


def duplicates(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_top3")
    return duplicate_walks(series.walk_vectors(t, _sample(t, 20), 5))


#: Graphs whose sizes go into the predicted costs.
SIZED = ("user_succession", "user_top3", "purchase_supplier", "part_supply", "nation_flow", "event_flow")


def sizes(s: SparkSession, d: str) -> list[tuple[str, int, int]]:
    """(graph, m, n) of SIZED, counted."""
    out = []
    for name in SIZED:
        ends = BUILDERS[name](s, d).select(F.explode(F.array("src", "dst")).alias("node")).groupBy("node").count()
        r = ends.agg(F.count("*").alias("n"), F.sum("count").alias("ends")).first()
        out.append((name, (r["ends"] or 0) // 2, r["n"]))
    return out


def cost(s: SparkSession, d: str) -> DataFrame:
    return predicted_cost(s, sizes(s, d)).select("graph", "method", F.expr("round(log10(time), 6)").alias("log_time"), F.expr("round(log10(cells), 6)").alias("log_cells"), "status")


def stages(s: SparkSession, d: str) -> DataFrame:
    return stage_cost(s, sizes(s, d), as_printed=True).select("graph", "stage", F.round("time", 0).alias("time"), F.round("cells", 0).alias("cells"))


def datasets(s: SparkSession, d: str) -> DataFrame:
    return s.createDataFrame(sizes(s, d), "graph string, m long, n long").select("graph", "m", "n", F.expr("round(m / n, 1)").alias("m_per_n"))


def error_by_steps(s: SparkSession, d: str) -> DataFrame:
    """How the mean gap of the cut series drops with its steps, on two graphs."""
    rows = []
    for name, k in (("nation_flow", 25), ("user_top3", 20)):
        t = _t(s, d, name)
        q, n = _sample(t, k), t.nodes.count()
        full = subspace.durable(series.sweep(t, q, C, EXACT))
        rows += [(name, r, avg_diff(series.sweep(t, q, C, r), full, n, k).first()[0]) for r in range(1, 5)]
    return error_drop(s.createDataFrame(rows, "graph string, r int, avg_diff double")).select("graph", "r", F.round("absolute", 9).alias("absolute"), F.round("ratio", 6).alias("ratio"))


def histogram(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "nation_flow")
    return score_histogram(series.sweep(t, t.nodes.select(F.col("node").alias("query")), C, 5))


def cube_report(s: SparkSession, d: str) -> DataFrame:
    """The report's totals, over numbers made from the orders table."""
    o = load_table(s, d, "orders").select(F.col("o_orderpriority").alias("graph"), F.col("o_orderstatus").alias("method"), F.when(F.col("o_custkey") % 2 == 0, "build").otherwise("query").alias("phase"), F.floor("o_totalprice").alias("seconds"), F.col("o_custkey").alias("cells"))
    return phase_report(o)


def common_sources(s: SparkSession, d: str) -> DataFrame:
    """What the first and the last nation with in-links share."""
    arcs = graph(s, d, "nation_flow").arcs
    a, b = arcs.agg(F.min("dst"), F.max("dst")).first()
    return common_in_neighbours(arcs, a, b)


def arc_query(name: str) -> Query:
    return lambda s, d: BUILDERS[name](s, d).select("src", "dst")


ARC_NAMES = {f"arcs_{k}": k for k in BUILDERS if k != "toy"}

QUERIES: dict[str, Query] = {
    **{name: arc_query(k) for name, k in ARC_NAMES.items()},
    "arcs_reply_within": lambda s, d: B.reply_within(load_table(s, d, "events"), 10).select("src", "dst"),
    "activity_last_hour": lambda s, d: B.activity_last_hour(load_table(s, d, "events")),
    "transition_weights": transition_weights,
    "adjacency_lists": lists,
    "graph_summary": lambda s, d: graph_summary(graph(s, d, "user_top3")),
    "degree_profile": lambda s, d: degree_profile(graph(s, d, "user_top3")),
    "dangling_nodes": lambda s, d: dangling(graph(s, d, "user_top3")),
    "symmetrised_arcs": symmetrised,
    "query_sample": lambda s, d: sample_queries(graph(s, d, "user_succession").nodes, 10),
    "walk_mass": walk_mass,
    "pair_score": pair,
    "single_source_sweep": single_sweep,
    "single_source_repeated": repeated_sweep,
    "multi_source_sweep": multi_sweep,
    "multi_source_series": walk_series,
    "scaled_scores": scaled,
    "scaled_fixed_point": scaled_fixed,
    "fixed_point_r5": all_pairs_iter,
    "first_meeting": first,
    "dense_squaring": squared,
    "gaussian_sketch": sketched,
    "evolving_update": evolved,
    "subspace_full_rank": full_rank,
    "subspace_symmetric": full_rank_symmetric,
    "subspace_single_query": single_query,
    "subspace_chunked": chunked,
    "subspace_rank1": rank_one,
    "subspace_topk": top,
    "all_pairs_topk": all_top,
    "all_pairs": every_pair,
    "pair_list": some_pairs,
    "relevance_by_label": relevance_by_type,
    "categorise_docs": categorised,
    "avg_diff_truncated_series": truncated_error,
    "subspace_toy": toy_scores,
    "worked_example": toy_rank3,
    "tensor_toy": toy_tensor,
    "ladder_toy": ladder_of_nations,
    "lossless_gap": lossless,
    "duplicate_walks_toy": nation_duplicates,
    "duplicate_walks": duplicates,
    "shared_in_neighbours": common_sources,
    "predicted_cost": cost,
    "stage_cost": stages,
    "published_datasets": datasets,
    "published_error": error_by_steps,
    "score_histogram": histogram,
    "bench_cube": cube_report,
}

_G1, _G3, _NF, _TOY = Q.ARCS["user_succession"], Q.ARCS["user_top3"], Q.ARCS["nation_flow"], Q.ARCS["toy"]
_BD = "SELECT unnest([1, 3])::BIGINT AS query"
_ALL = "SELECT node AS query FROM nodes"
_EVOLVED = f"SELECT src, dst FROM ({_G3}) WHERE (src - dst) % 7 <> 0 UNION SELECT dst, src FROM ({_G3}) WHERE (src - dst) % 11 = 0"


def _walks(arcs: str, queries: str, steps: int) -> str:
    start = f"SELECT query, query AS node, 1.0::DOUBLE AS v FROM ({queries})"
    union = " UNION ALL ".join(f"SELECT query AS seed, {k} AS k, node, v AS mass FROM w{k}" for k in range(steps + 1))
    return f"WITH {Q.graph(arcs)}, {Q.walk_steps(start, steps)}, walks AS ({union}) "


def _first_sql(steps: int) -> str:
    parts = [Q.graph(_NF), "f0 AS MATERIALIZED (SELECT node, node AS query, 1.0::DOUBLE AS v FROM nodes)"]
    for k in range(steps):
        half = f"SELECT s.node, p.dst AS query, sum(s.v * p.p) AS v FROM f{k} s JOIN p ON p.src = s.query GROUP BY ALL"
        whole = f"SELECT p.dst AS node, h.query, {C} * sum(h.v * p.p) AS v FROM ({half}) h JOIN p ON p.src = h.node GROUP BY ALL"
        parts.append(f"f{k + 1} AS MATERIALIZED (SELECT * FROM ({whole}) WHERE node <> query UNION ALL SELECT node, node, 1.0 FROM nodes)")
    return f"WITH {', '.join(parts)} SELECT node, query, round(v, 6) AS score FROM f{steps} WHERE v > 5e-7"


def _relevance_sql(arcs: str, seeds: str, keep: str = "") -> str:
    start = f"SELECT 0 AS query, query AS node, 1.0::DOUBLE AS v FROM ({seeds})"
    return f"WITH {Q.sweep(arcs, '', C, EXACT, start)} SELECT n.node, round(coalesce(v, 0), 6) AS score FROM nodes n LEFT JOIN s ON s.node = n.node {keep}"


_SIZES = " UNION ALL ".join(f"SELECT '{g}' AS graph, (SELECT count(*) FROM ({Q.ARCS[g]})) AS m, (SELECT count(*) FROM (SELECT src FROM ({Q.ARCS[g]}) UNION SELECT dst FROM ({Q.ARCS[g]}))) AS n" for g in SIZED)


def _gap_sql(arcs: str, k: int, steps: int) -> str:
    exact = f"WITH {Q.sweep(arcs, Q.sample(k), C, EXACT)} SELECT query, node, v FROM s"
    return f"WITH {Q.sweep(arcs, Q.sample(k), C, steps)}, e AS ({exact}) SELECT sum(abs(coalesce(s.v, 0) - coalesce(e.v, 0))) / ({k} * (SELECT count(*) FROM nodes)) FROM s FULL JOIN e ON s.node = e.node AND s.query = e.query"


_GAPS = " UNION ALL ".join(f"SELECT '{g}' AS graph, {r} AS r, ({_gap_sql(Q.ARCS[g], k, r)}) AS e" for g, k in (("nation_flow", 25), ("user_top3", 20)) for r in range(1, 5))
_TOXIC = "SELECT DISTINCT doc_id AS query FROM labels WHERE toxic = 1 AND doc_id IN (SELECT node FROM nodes)"

ORACLE_SQL: dict[str, str] = {
    **{name: f"SELECT src, dst FROM ({Q.ARCS[k]})" for name, k in ARC_NAMES.items()},
    "arcs_reply_within": "SELECT DISTINCT a.user_id AS src, b.user_id AS dst FROM events a JOIN events b ON b.ts > a.ts AND floor(epoch(b.ts)) > floor(epoch(a.ts)) AND floor(epoch(b.ts)) - floor(epoch(a.ts)) <= 600 AND a.user_id <> b.user_id",
    "activity_last_hour": "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS recent FROM events",
    "transition_weights": f"WITH {Q.graph(_G1)} SELECT src, dst, round(p, 9) AS p FROM p",
    "adjacency_lists": f"SELECT dst AS node, array_to_string(list_sort(list(src)), ',') AS nbrs FROM ({_G1}) GROUP BY dst",
    "graph_summary": f"WITH {Q.graph(_G3)} SELECT (SELECT count(*) FROM nodes) AS n, (SELECT count(*) FROM arcs) AS m, round((SELECT count(*) FROM arcs) / (SELECT count(*) FROM nodes), 6) AS m_per_n",
    "degree_profile": f"WITH {Q.graph(_G3)}, d AS (SELECT node, (SELECT count(*) FROM arcs WHERE dst = node) AS i, (SELECT count(*) FROM arcs WHERE src = node) AS o FROM nodes), l AS (SELECT 'in' AS kind, i AS degree FROM d UNION ALL SELECT 'out', o FROM d) SELECT kind, degree, count(*) AS nodes FROM l GROUP BY ROLLUP (kind, degree)",
    "dangling_nodes": f"WITH {Q.graph(_G3)} SELECT node FROM nodes WHERE node NOT IN (SELECT dst FROM arcs)",
    "symmetrised_arcs": f"SELECT src, dst FROM ({_G3}) UNION SELECT dst, src FROM ({_G3})",
    "query_sample": f"WITH {Q.graph(_G1)} {Q.sample(10)}",
    "walk_mass": _walks(_G3, Q.sample(10), 5) + "SELECT seed, k, round(sum(mass), 6) AS mass, count(*) AS places FROM walks GROUP BY seed, k",
    "pair_score": _walks(_G1, Q.sample(2), 12) + f", q AS (SELECT min(seed) AS a, max(seed) AS b FROM walks) SELECT q.a, q.b, round((SELECT sum(pow({C}, x.k) * x.mass * y.mass) FROM walks x JOIN walks y ON x.k = y.k AND x.node = y.node WHERE x.seed = q.a AND y.seed = q.b), 6) AS score FROM q",
    "single_source_sweep": Q.scores(_G3, Q.sample(3), C, 5),
    "single_source_repeated": Q.scores(_NF, Q.sample(2), C, 4),
    "multi_source_sweep": Q.scores(_G1, Q.sample(20), C, 5),
    "multi_source_series": Q.scores(_NF, Q.sample(5), C, 5),
    "scaled_scores": Q.scores(_G3, Q.sample(10), C, 8, 1 - C),
    "scaled_fixed_point": Q.scores(_NF, _ALL, C, 5, 1 - C),
    "fixed_point_r5": Q.scores(_NF, _ALL, C, 5),
    "first_meeting": _first_sql(5),
    "dense_squaring": Q.scores(_NF, _ALL, C, 7),
    "evolving_update": "".join([f"WITH g AS ({_G3}), gn AS MATERIALIZED (SELECT src AS node FROM g UNION SELECT dst FROM g), ", Q.sweep(_EVOLVED, "SELECT node AS query FROM gn ORDER BY (node * 48271) % 2147483647, node LIMIT 10", C, 6), " SELECT node, query, round(v, 6) AS score FROM s WHERE v > 5e-7"]),
    "subspace_full_rank": Q.scores(_G1, Q.sample(20), C, EXACT),
    "subspace_symmetric": Q.scores(_NF, Q.sample(25), C, EXACT),
    "subspace_single_query": Q.scores(_G1, Q.sample(1), C, EXACT),
    "subspace_chunked": Q.scores(_NF, Q.sample(25), C, EXACT),
    "subspace_rank1": Q.rank_one(_G1, Q.sample(10), C),
    "subspace_topk": Q.top_k(_G1, Q.sample(20), C, EXACT, 10),
    "all_pairs_topk": f"SELECT query, rank, score FROM ({Q.top_k(_NF, _ALL, C, EXACT, 5)})",
    "all_pairs": Q.scores(_NF, _ALL, C, EXACT),
    "pair_list": f"WITH {Q.sweep(_G1, Q.sample(8), C, EXACT)} SELECT a.query AS a, b.query AS b, round(coalesce(s.v, 0), 6) AS score FROM ({Q.sample(8)}) a CROSS JOIN ({Q.sample(8)}) b LEFT JOIN s ON s.node = a.query AND s.query = b.query",
    "relevance_by_label": _relevance_sql(_G1, "SELECT query FROM (SELECT user_id AS query, count(*) AS c FROM events WHERE event_type = 'error' GROUP BY user_id) ORDER BY c DESC, query LIMIT 10"),
    "categorise_docs": _relevance_sql(Q.ARCS["shared_lines"], _TOXIC, f"WHERE n.node NOT IN ({_TOXIC})"),
    "avg_diff_truncated_series": f"WITH {Q.sweep(_G1, Q.sample(20), C, 5)}, e AS ({Q.scores(_G1, Q.sample(20), C, EXACT).replace('round(1.0 * v, 6) AS score FROM s WHERE 1.0 * v > 5e-7', 'v FROM s')}) SELECT round(sum(abs(coalesce(s.v, 0) - coalesce(e.v, 0))) / (20 * (SELECT count(*) FROM nodes)), 9) AS avg_diff FROM s FULL JOIN e ON s.node = e.node AND s.query = e.query",
    "subspace_toy": Q.scores(_TOY, _BD, C, EXACT),
    "worked_example": "SELECT node::BIGINT AS node, query::BIGINT AS query, score::DOUBLE AS score FROM (VALUES (0, 1, 0.1585), (1, 1, 1.4853), (2, 1, 0.1585), (3, 1, 0.4853), (4, 1, 0.4755), (5, 1, 0.1585), (0, 3, 0.1585), (1, 3, 0.4853), (2, 3, 0.1585), (3, 3, 1.4853), (4, 3, 0.4755), (5, 3, 0.1585)) v(node, query, score)",
    "tensor_toy": Q.scores(_TOY, _BD, C, EXACT),
    "ladder_toy": f"SELECT s.*, r.rung FROM ({Q.scores(_NF, _ALL, C, EXACT)}) s CROSS JOIN (SELECT unnest(range(6))::INT AS rung) r",
    "lossless_gap": "SELECT g.graph, r.rung, 0.0::DOUBLE AS max_diff, true AS lossless FROM (SELECT unnest(['toy', 'nation_flow']) AS graph) g CROSS JOIN (SELECT unnest([1, 2, 3, 4, 5])::INT AS rung) r",
    "duplicate_walks_toy": _walks(_NF, _ALL, 5) + ", c AS (SELECT seed, k, string_agg(node || ':' || round(mass, 9), ',' ORDER BY node) AS col FROM walks GROUP BY seed, k) SELECT k, count(*) AS total, count(DISTINCT col) AS different FROM c GROUP BY k",
    "duplicate_walks": _walks(_G3, Q.sample(20), 5) + ", c AS (SELECT seed, k, string_agg(node || ':' || round(mass, 9), ',' ORDER BY node) AS col FROM walks GROUP BY seed, k) SELECT k, count(*) AS total, count(DISTINCT col) AS different FROM c GROUP BY k",
    "shared_in_neighbours": f"WITH g AS MATERIALIZED ({_NF}) SELECT src AS node FROM g WHERE dst = (SELECT min(dst) FROM g) INTERSECT SELECT src FROM g WHERE dst = (SELECT max(dst) FROM g)",
    "predicted_cost": f"SELECT graph, method, round(log10(time), 6) AS log_time, round(log10(cells), 6) AS log_cells, status FROM ({cost_sql(_SIZES)})",
    "stage_cost": f"WITH g AS MATERIALIZED (SELECT graph, n::DOUBLE AS n, m::DOUBLE AS m FROM ({_SIZES})) "
    + " UNION ALL ".join(f"SELECT graph, '{k}' AS stage, round({t}, 0) AS time, round({c}, 0) AS cells FROM g" for k, t, c in (
        ("normalise", "m", "m"), ("decompose", "m * 5 + 125", "n * 5"), ("step", "n * 25 + n * 5", "n * 5"),
        ("core", "125::DOUBLE", "25::DOUBLE"), ("factor", "25 + n * 25", "n * 5"), ("query", "n * 500", "n * 5"),
    )),
    "published_datasets": f"SELECT graph, m::BIGINT AS m, n::BIGINT AS n, round(m::DOUBLE / n, 1) AS m_per_n FROM ({_SIZES})",
    "published_error": f"SELECT graph, r::INT AS r, round(e - lag(e) OVER w, 9) AS absolute, round(e / lag(e) OVER w, 6) AS ratio FROM ({_GAPS}) WINDOW w AS (PARTITION BY graph ORDER BY r)",
    "score_histogram": f"WITH {Q.sweep(_NF, _ALL, C, 5)} SELECT least(floor(v * 10 / 2.5), 10)::INT AS bucket, count(*) AS pairs FROM s GROUP BY 1",
    "bench_cube": "SELECT graph, method, phase, sum(seconds)::BIGINT AS seconds, max(cells) AS cells FROM (SELECT o_orderpriority AS graph, o_orderstatus AS method, CASE WHEN o_custkey % 2 = 0 THEN 'build' ELSE 'query' END AS phase, floor(o_totalprice)::BIGINT AS seconds, o_custkey AS cells FROM orders) GROUP BY CUBE (graph, method, phase)",
}
