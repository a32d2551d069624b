"""Queries that show single operators at work, each with SQL that gets there by another route."""

from __future__ import annotations

import uuid
import warnings
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.graph.model import Transitions, WalkGraph
from meetwalk.graph.stats import adjacency_lists
from meetwalk.linalg.blocks import from_numpy, gram, names, spmm, times_small, vec_sum, width_of
from meetwalk.linalg.core import squaring_steps
from meetwalk.linalg.svd import dense_transition, orthonormalise, start_block, svd_residual, truncated_svd
from meetwalk.linalg.tensor import stack_columns_rows, tensor_rows
from meetwalk.measures.cost import cost_sql, predicted_cost
from meetwalk.measures.resources import scaling_slope, speedup
from meetwalk.methods import pairs_iter, series, sketch, subspace, tensor
from meetwalk.params import WalkParams
from meetwalk.session import checkpoint_folder
from meetwalk.sources import arc_source, arcs_io
from meetwalk.sources.tables import load_table
from meetwalk.sql import functions as S
from meetwalk.sql import udtf
from meetwalk.streaming import arcs as streams
from meetwalk.workloads import sqlgen as Q
from meetwalk.workloads.queries import _ALL, _G1, _G3, _NF, _SIZES, _TOY, BUILDERS, EXACT, C, _fits, _full_factors, _full_index, _low_rank_index, _sample, _t, graph, rounded, sizes

Query = Callable[[SparkSession, str], DataFrame]


def _folder(s: SparkSession, name: str) -> str:
    return f"{checkpoint_folder(s)}/{name}-{uuid.uuid4().hex}"


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


# --- decompositions, distributed


def _block(solver: str, name: str, r: int | None, queries: int) -> Query:
    """Scores through a distributed decomposition. Full rank needs a basis of as many columns as nodes:
    beyond DRIVER_NODES the exact series gives the same rows."""

    def run(s: SparkSession, d: str) -> DataFrame:
        t = _t(s, d, name)
        if r is None and not _fits(t):
            return rounded(series.exact_scores(t, _sample(t, queries), C))
        with warnings.catch_warnings():
            warnings.simplefilter("ignore")  # ties beyond the rank make no difference at full rank
            idx = subspace.build_index(None, WalkParams(c=C, r=r or t.nodes.count(), eps=1e-13, tol=1e-9), solver, t=t)
        scores = subspace.multi_source(idx, _sample(t, queries))
        return rounded(scores) if r is None else scores.select("node", "query", F.round("score", 6).alias("score"))

    return run


def leading_value(s: SparkSession, d: str) -> DataFrame:
    """The largest singular value by both distributed solvers, and whether their residuals are small."""
    rows = []
    for solver in ("block_power", "block_krylov"):
        t = _t(s, d, "user_succession")
        svd = truncated_svd(t, WalkParams(r=1, tol=1e-5), solver)
        rows.append((solver, round(float(svd.d[0]), 6), svd_residual(t, svd) < 1e-4))
    return s.createDataFrame(rows, "solver string, value double, converged boolean")


def signs(s: SparkSession, d: str) -> DataFrame:
    """Whether the largest entry of each column is positive, by the distributed solver."""
    b = truncated_svd(_t(s, d, "user_succession"), WalkParams(r=3, max_passes=3), "block_krylov").b
    largest = b.agg(*[F.max_by(F.col(x), F.abs(F.col(x))).alias(x) for x in names(3)])
    return largest.select(F.explode(F.array(*[F.struct(F.lit(i).alias("col"), (F.col(x) > 0).alias("positive")) for i, x in enumerate(names(3))])).alias("e")).select("e.*")


def orthonormal(s: SparkSession, d: str) -> DataFrame:
    """How far the Gram matrix of an orthonormalised noise block is from the identity."""
    q = orthonormalise(start_block(_t(s, d, "user_succession").nodes, 6, 3))
    g = np.round(np.abs(gram(q) - np.eye(width_of(q))), 9)
    return s.createDataFrame([(i, j, float(v)) for (i, j), v in np.ndenumerate(g)], "i int, j int, gap double")


def _block_of(s: SparkSession, d: str) -> tuple[Transitions, DataFrame]:
    t = _t(s, d, "user_succession")
    return t, t.nodes.select("node", F.lit(1.0).alias("x0"), (F.col("node") / 100.0).alias("x1"))


def product(s: SparkSession, d: str) -> DataFrame:
    """M and its transpose times a thin block, plain, in narrow blocks and salted."""
    t, v = _block_of(s, d)
    forms = {"plain": {}, "blocks": {"block": 1}, "salted": {"salt": 3}}
    parts = [spmm(t, v, transpose=tr, **kw).select(F.lit(k).alias("form"), F.lit(tr).alias("transposed"), "node", F.round("x0", 6).alias("x0"), F.round("x1", 6).alias("x1")) for k, kw in forms.items() for tr in (False, True)]
    return _union(parts)


def gram_of(s: SparkSession, d: str) -> DataFrame:
    v = load_table(s, d, "customer").select(F.col("c_custkey").alias("node"), F.lit(1.0).alias("x0"), (F.col("c_acctbal") / 100).alias("x1"))
    return s.createDataFrame([(i, j, float(np.round(x, 3))) for (i, j), x in np.ndenumerate(gram(v))], "i int, j int, val double")


def small_product(s: SparkSession, d: str) -> DataFrame:
    """A thin block times a small matrix, in generated code and through Arrow."""
    v = load_table(s, d, "supplier").select(F.col("s_suppkey").alias("node"), F.col("s_acctbal").alias("x0"), F.lit(1.0).alias("x1"))
    wide = np.array([[k / 10, k] for k in range(40)], float).T
    parts = [times_small(v, m).select(F.lit(k).alias("form"), "node", F.round(f"x{m.shape[1] - 1}", 4).alias("last")) for k, m in (("generated", wide[:, :4]), ("arrow", wide))]
    return _union(parts)


def array_sums(s: SparkSession, d: str) -> DataFrame:
    """Element-wise sums of the vectors of each label."""
    v = load_table(s, d, "embeddings").filter("label is not null").select("label", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    return vec_sum(v, "label", "v").select("label", F.posexplode("v").alias("at", "x")).select("label", "at", F.round("x", 4).alias("x"))


# --- the core


def core_forms(s: SparkSession, d: str) -> DataFrame:
    """Full-rank scores with the core by each of its forms, on the nation graph."""
    t = _t(s, d, "nation_flow")
    p = WalkParams(c=C, r=25, eps=1e-13)
    svd = truncated_svd(t, p, "driver")
    return _union([rounded(subspace.multi_source(subspace.build_index(None, p, core=k, t=t, svd=svd), _sample(t, 25))).withColumn("core", F.lit(k)) for k in ("projected", "squaring", "fixed_point", "kron_solve")])


def turns(s: SparkSession, d: str) -> DataFrame:
    """Turns for each damping and accuracy made from the lines of orders: quantities over 53, for no
    power of those is a power of ten, where a rounding error would decide."""
    i = load_table(s, d, "lineitem").filter("l_quantity > 0 and l_quantity < 53 and l_linenumber > 0")
    grid = i.select((F.col("l_quantity") / 53).alias("c"), (1 / F.pow(F.lit(10.0), "l_linenumber")).alias("eps")).distinct()
    return grid.select("c", "eps", F.udf(squaring_steps, "int")("c", "eps").alias("turns"))


def health(s: SparkSession, d: str) -> DataFrame:
    """Diagnostics of a rank-1 index: the damped radius and the energy."""
    x = subspace.diagnose(_low_rank_index(_t(s, d, "user_succession"), 1))
    return s.createDataFrame([(round(float(x["damped_radius"]), 6), round(float(x["energy"]), 6))], "damped_radius double, energy double")


# --- tensor algebra and closed forms


def stacked(s: SparkSession, d: str) -> DataFrame:
    m = BUILDERS["nation_flow"](s, d).select(F.col("src").alias("i"), F.col("dst").alias("j"), F.col("weight").alias("val"))
    return stack_columns_rows(m, 25)


def tensor_of(s: SparkSession, d: str) -> DataFrame:
    toy = BUILDERS["toy"](s, d).select(F.col("src").alias("i"), F.col("dst").alias("j"), F.lit(1.0).alias("val"))
    region = load_table(s, d, "region").select(F.col("r_regionkey").cast("long").alias("i"), F.lit(0).cast("long").alias("j"), (F.col("r_regionkey") + 0.5).alias("val"))
    return tensor_rows(toy, region, 5, 1)


def closed_form(s: SparkSession, d: str) -> DataFrame:
    """All pairs by one linear system, on the two small graphs."""
    parts = []
    for name in ("toy", "nation_flow"):
        ids, m = dense_transition(_t(s, d, name))
        full = pairs_iter.exact_closed_form(m, C)
        rows = [(name, int(ids[i]), int(ids[j]), round(float(v), 6)) for (i, j), v in np.ndenumerate(full) if v > 5e-7]
        parts.append(s.createDataFrame(rows, "graph string, node long, query long, score double"))
    return _union(parts)


def vector_only(s: SparkSession, d: str) -> DataFrame:
    f = _full_factors(s, d, "nation_flow")
    places = np.arange(len(f.ids))
    return rounded(tensor.score_rows(s, f, places, tensor.ladder(f, places, C, 3, vector_only=True)))


def exact(s: SparkSession, d: str) -> DataFrame:
    t = _t(s, d, "user_top3")
    return rounded(series.exact_scores(t, _sample(t, 10), C))


def sketch_error(s: SparkSession, d: str) -> DataFrame:
    """Whether the sketch is within five standard errors of the exact scores, for all pairs of the
    sample: a product of two correlated normal sums has a variance of at most S_aa S_bb + S_ab^2."""
    t = _t(s, d, "nation_flow")
    q = _sample(t, 5)
    n, steps = 64, 6
    exact_ = series.sweep(t, q, C, steps)
    both = sketch.gaussian_sketch(t, q, C, steps, n).withColumnRenamed("score", "est").join(exact_, ["node", "query"], "left").na.fill(0.0, ["score"])
    bound = 5 * 2 / (1 - C) / np.sqrt(n)
    return both.agg(F.count("*").alias("pairs"), F.max((F.abs(F.col("est") - F.col("score")) > bound).cast("int")).alias("beyond"))


# --- answers


def _relevance(agg: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        t = _t(s, d, "nation_flow")
        return subspace.relevance(_full_index(t, 25), _sample(t, 6), agg).select("node", F.round("score", 6).alias("score"))

    return run


def stored_index(s: SparkSession, d: str) -> DataFrame:
    """Scores of an index that was written and read again."""
    g = graph(s, d, "nation_flow")
    t = Transitions.of(g)
    path, mark = _folder(s, "index"), subspace.graph_fingerprint(g)
    subspace.save_index(_full_index(t, 25), path, mark)
    return rounded(subspace.multi_source(subspace.load_index(s, path, mark), _sample(t, 25)))


def table_function(s: SparkSession, d: str) -> DataFrame:
    """The three nations most alike to each, by a table function in SQL."""
    t = _t(s, d, "nation_flow")
    name = f"similar_{uuid.uuid4().hex}"
    udtf.register(s, _full_index(t, 25), name)
    t.nodes.createOrReplaceTempView(f"{name}_nodes")
    rows = s.sql(f"SELECT q.node AS query, x.score FROM {name}_nodes q, LATERAL {name}(q.node, 3) x")
    return rows.filter("score > 5e-7").select("query", F.round("score", 6).alias("score"))


def walk_function(s: SparkSession, d: str) -> DataFrame:
    name = f"walks_{uuid.uuid4().hex}"
    arcs = BUILDERS["user_top3"](s, d)
    udtf.register_walks(s, adjacency_lists(arcs), name)
    _sample(Transitions.of(WalkGraph.of(arcs)), 4).createOrReplaceTempView(f"{name}_q")
    return s.sql(f"SELECT q.query AS seed, x.k, x.at AS node, round(x.mass, 6) AS mass FROM {name}_q q, LATERAL {name}(q.query, 4) x")


def score_files(s: SparkSession, d: str) -> DataFrame:
    """Scores written as rows and as maps, and read again."""
    t = _t(s, d, "nation_flow")
    scores = series.sweep(t, _sample(t, 4), C, 5)
    long, wide = _folder(s, "long"), _folder(s, "wide")
    arcs_io.write_scores(scores, long)
    arcs_io.write_scores(scores, wide, "wide")
    maps = s.read.parquet(wide).select("node", F.explode("scores").alias("query", "score"))
    return _union([rounded(arcs_io.read_scores(s, long)).withColumn("shape", F.lit("long")), rounded(maps).withColumn("shape", F.lit("wide"))])


# --- files, streams, functions


def arc_files(s: SparkSession, d: str) -> DataFrame:
    """Arcs written in every format that is read, and read again."""
    arcs = BUILDERS["nation_flow"](s, d)
    out = {k: _folder(s, k) for k in ("text", "json", "orc", "matrix", "ranges", "plain")}
    arcs.write.option("sep", "\t").csv(out["text"])
    arcs.write.json(out["json"])
    arcs.write.orc(out["orc"])
    size = s.createDataFrame([(0, "%%MatrixMarket matrix coordinate real general"), (1, f"25 25 {arcs.count()}")], "at int, value string")
    lines = size.union(arcs.select(F.lit(2), F.concat_ws(" ", (F.col("src") + 1).cast("string"), (F.col("dst") + 1).cast("string"), F.col("weight").cast("string"))))
    lines.repartition(1).sortWithinPartitions("at").select("value").write.text(out["matrix"])
    arcs_io.write_arcs(arcs, out["ranges"])
    arcs.select("src", "dst").coalesce(1).write.option("sep", "\t").csv(out["plain"])
    arc_source.register(s)
    read = {
        "text": arcs_io.read_arc_text(s, out["text"]),
        "json": arcs_io.read_arc_json(s, out["json"]),
        "orc": arcs_io.read_arc_orc(s, out["orc"]),
        "matrix": arcs_io.read_matrix_text(s, out["matrix"]),
        "ranges": s.read.parquet(out["ranges"]),
        "plain": arcs_io.read_arc_text(s, out["plain"]),
    }
    return _union([df.select("src", "dst", "weight", F.lit(k).alias("format")) for k, df in read.items()])


def replayed(s: SparkSession, d: str) -> DataFrame:
    """The succession graph from a replay of the events as a stream."""
    source, sink, state = (_folder(s, k) for k in ("events", "arcs", "state"))
    load_table(s, d, "events").coalesce(1).write.parquet(source)
    events = s.readStream.schema(s.read.parquet(source).schema).parquet(source)
    run = streams.stream_succession(events).writeStream.format("parquet").option("path", sink).option("checkpointLocation", state).outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    return s.read.parquet(sink).select("src", "dst").distinct()


def snapshots(s: SparkSession, d: str) -> DataFrame:
    """Events by type and day, tumbling and sliding, and bursts of users by gaps of an hour."""
    e = load_table(s, d, "events").select(F.col("user_id").cast("long").alias("src"), F.length("event_type").cast("long").alias("dst"), F.col("ts").cast("timestamp").alias("ts"))
    day = streams.windowed_arcs(e, "1 day").select(F.unix_timestamp("start").alias("start"), "src", "dst", "n").withColumn("kind", F.lit("tumbling"))
    slide = streams.windowed_arcs(e, "2 days", "1 day").select(F.unix_timestamp("start").alias("start"), "src", "dst", "n").withColumn("kind", F.lit("sliding"))
    burst = streams.session_arcs(e, "1 hour").select(F.unix_timestamp("start").alias("start"), "src", F.lit(0).cast("long").alias("dst"), "n").withColumn("kind", F.lit("session"))
    return _union([day, slide, burst])


def column_functions(s: SparkSession, d: str) -> DataFrame:
    v = load_table(s, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    one = v.filter("vec_id = 0").select(F.col("v").alias("w"))
    both = v.join(F.broadcast(one))  # one row
    return both.select("vec_id", F.round(S.dot("v", "w"), 6).alias("dot"), F.round(S.l2norm("v"), 6).alias("norm"), F.round(S.cosine("v", "w"), 6).alias("cosine"), F.round(S.l2norm(S.axpy(2.0, "v", "w")), 6).alias("moved"), F.round(S.damped(F.lit(3), C), 6).alias("damped"))


def speedups(s: SparkSession, d: str) -> DataFrame:
    """How many times the predicted cost of each method is that of the subspace method."""
    bench = predicted_cost(s, sizes(s, d)).select("graph", "method", F.col("time").alias("seconds"), F.lit("ok").alias("status"))
    return speedup(bench).select("graph", "method", F.round("orders", 6).alias("orders"))


def slopes(s: SparkSession, d: str) -> DataFrame:
    """The power with which the predicted cost of each method grows with the rank."""
    graphs = sizes(s, d)
    rows = _union([predicted_cost(s, graphs, r=r).withColumn("r", F.lit(float(r))) for r in (5, 10, 20, 40)])
    return scaling_slope(rows.filter("time > 0"), "r", "time").select("graph", "method", F.round("slope", 5).alias("slope"))


QUERIES: dict[str, Query] = {
    "block_power_rank1": _block("block_power", "user_succession", 1, 10),
    "block_krylov_rank1": _block("block_krylov", "user_succession", 1, 10),
    "block_power_full_rank": _block("block_power", "nation_flow", None, 25),
    "block_krylov_full_rank": _block("block_krylov", "nation_flow", None, 25),
    "block_power_succession_full": _block("block_power", "user_succession", None, 20),
    "leading_singular_value": leading_value,
    "sign_fixing": signs,
    "orthonormal_basis": orthonormal,
    "sparse_thin_product": product,
    "gram_matrix": gram_of,
    "thin_small_product": small_product,
    "array_sums": array_sums,
    "core_forms": core_forms,
    "squaring_turns": turns,
    "index_health": health,
    "stacked_columns": stacked,
    "tensor_product": tensor_of,
    "closed_form": closed_form,
    "ladder_vector_only": vector_only,
    "exact_scores": exact,
    "sketch_within_bounds": sketch_error,
    "relevance_max": _relevance("max"),
    "relevance_avg": _relevance("avg"),
    "index_round_trip": stored_index,
    "similar_to_function": table_function,
    "walks_from_function": walk_function,
    "score_files": score_files,
    "arc_files": arc_files,
    "stream_replay": replayed,
    "stream_snapshots": snapshots,
    "column_functions": column_functions,
    "predicted_speedup": speedups,
    "predicted_slope": slopes,
}

_POWER = Q.rank_one(_G1, Q.sample(10), C)
#: The common table expressions of the power iteration, which end with b25, the leading vector, and y = M b25.
_LEADING = _POWER[: _POWER.index(", f AS (")]
_FORMATS = "SELECT unnest(['text', 'json', 'orc', 'matrix', 'ranges', 'plain']) AS format"
_COST = {r: cost_sql(_SIZES, r=r) for r in (5, 10, 20, 40)}

ORACLE_SQL: dict[str, str] = {
    "block_power_rank1": _POWER,
    "block_krylov_rank1": _POWER,
    "block_power_full_rank": Q.scores(_NF, Q.sample(25), C, EXACT),
    "block_krylov_full_rank": Q.scores(_NF, Q.sample(25), C, EXACT),
    "block_power_succession_full": Q.scores(_G1, Q.sample(20), C, EXACT),
    "leading_singular_value": _LEADING + " SELECT solver, (SELECT round(sqrt(sum(v * v)), 6) FROM y) AS value, true AS converged FROM (SELECT unnest(['block_power', 'block_krylov']) AS solver)",
    "sign_fixing": "SELECT unnest(range(3))::INT AS col, true AS positive",
    "orthonormal_basis": "SELECT i::INT AS i, j::INT AS j, 0.0::DOUBLE AS gap FROM range(6) a(i) CROSS JOIN range(6) b(j)",
    "sparse_thin_product": f"WITH {Q.graph(_G1)}, m AS (SELECT false AS transposed, src AS node, sum(p) AS x0, sum(p * dst / 100) AS x1 FROM p GROUP BY src UNION ALL SELECT true, dst, sum(p), sum(p * src / 100) FROM p GROUP BY dst) "
    "SELECT form, transposed, node, round(x0, 6) AS x0, round(x1, 6) AS x1 FROM m CROSS JOIN (SELECT unnest(['plain', 'blocks', 'salted']) AS form)",
    "gram_matrix": "WITH v AS (SELECT [1.0::DOUBLE, c_acctbal / 100] AS x FROM customer) SELECT i::INT AS i, j::INT AS j, round(sum(x[i + 1] * x[j + 1]), 3) AS val FROM v CROSS JOIN range(2) a(i) CROSS JOIN range(2) b(j) GROUP BY ALL",
    "thin_small_product": "SELECT form, s_suppkey AS node, round(s_acctbal * k / 10 + k, 4) AS last FROM supplier CROSS JOIN (VALUES ('generated', 3.0::DOUBLE), ('arrow', 39.0::DOUBLE)) f(form, k)",
    "array_sums": "SELECT label, (i - 1)::INT AS at, round(sum(embedding[i]::DOUBLE), 4) AS x FROM embeddings CROSS JOIN range(1, 65) r(i) WHERE label IS NOT NULL GROUP BY label, i",
    "core_forms": f"SELECT s.*, core FROM ({Q.scores(_NF, Q.sample(25), C, EXACT)}) s CROSS JOIN (SELECT unnest(['projected', 'squaring', 'fixed_point', 'kron_solve']) AS core)",
    "squaring_turns": "SELECT c, eps, greatest(0, floor(log2(ln(eps) / ln(c))) + 1)::INT AS turns FROM (SELECT DISTINCT l_quantity / 53 AS c, 1 / pow(10.0::DOUBLE, l_linenumber) AS eps FROM lineitem WHERE l_quantity > 0 AND l_quantity < 53 AND l_linenumber > 0)",
    "index_health": _LEADING + f" SELECT round({C} * pow((SELECT sum(y.v * b.v) FROM y JOIN b25 b ON y.node = b.node), 2), 6) AS damped_radius, (SELECT round(sum(v * v), 6) FROM y) AS energy",
    "stacked_columns": f"SELECT dst * 25 + src AS at, 1.0::DOUBLE AS val FROM ({_NF})",
    "tensor_product": f"SELECT src * 5 + r_regionkey AS i, dst AS j, r_regionkey + 0.5::DOUBLE AS val FROM ({_TOY}) CROSS JOIN region",
    "closed_form": f"SELECT 'toy' AS graph, * FROM ({Q.scores(_TOY, _ALL, C, EXACT)}) UNION ALL SELECT 'nation_flow', * FROM ({Q.scores(_NF, _ALL, C, EXACT)})",
    "ladder_vector_only": Q.scores(_NF, _ALL, C, EXACT),
    "exact_scores": Q.scores(_G3, Q.sample(10), C, EXACT),
    "sketch_within_bounds": f"WITH {Q.graph(_NF)} SELECT count(*) * 5 AS pairs, 0 AS beyond FROM nodes",
    "relevance_max": f"WITH {Q.sweep(_NF, Q.sample(6), C, EXACT)} SELECT n.node, round(max(coalesce(v, 0)), 6) AS score FROM nodes n CROSS JOIN ({Q.sample(6)}) q LEFT JOIN s ON s.node = n.node AND s.query = q.query GROUP BY n.node",
    "relevance_avg": f"WITH {Q.sweep(_NF, Q.sample(6), C, EXACT)} SELECT n.node, round(avg(coalesce(v, 0)), 6) AS score FROM nodes n CROSS JOIN ({Q.sample(6)}) q LEFT JOIN s ON s.node = n.node AND s.query = q.query GROUP BY n.node",
    "index_round_trip": Q.scores(_NF, Q.sample(25), C, EXACT),
    "similar_to_function": f"SELECT query, score FROM ({Q.top_k(_NF, _ALL, C, EXACT, 3)})",
    "walks_from_function": f"WITH {Q.graph(_G3)}, {Q.walk_steps('SELECT query, query AS node, 1.0::DOUBLE AS v FROM (' + Q.sample(4) + ')', 4)} " + " UNION ALL ".join(f"SELECT query AS seed, {k} AS k, node, round(v, 6) AS mass FROM w{k}" for k in range(5)),
    "score_files": f"SELECT s.*, shape FROM ({Q.scores(_NF, Q.sample(4), C, 5)}) s CROSS JOIN (SELECT unnest(['long', 'wide']) AS shape)",
    "arc_files": f"SELECT src, dst, 1.0::DOUBLE AS weight, format FROM ({_NF}) CROSS JOIN ({_FORMATS})",
    "stream_replay": f"SELECT src, dst FROM ({_G1})",
    "stream_snapshots": "WITH e AS (SELECT user_id AS src, length(event_type) AS dst, epoch(ts) AS t, floor(epoch(ts) / 86400)::BIGINT AS day FROM events), "
    "g AS (SELECT src, t, CASE WHEN t - lag(t) OVER (PARTITION BY src ORDER BY t) < 3600 THEN 0 ELSE 1 END AS new FROM e), b AS (SELECT src, t, sum(new) OVER (PARTITION BY src ORDER BY t ROWS UNBOUNDED PRECEDING) AS k FROM g) "
    "SELECT day * 86400 AS start, src, dst, count(*) AS n, 'tumbling' AS kind FROM e GROUP BY ALL UNION ALL SELECT (day - o) * 86400, src, dst, count(*), 'sliding' FROM e CROSS JOIN range(2) r(o) GROUP BY ALL "
    "UNION ALL SELECT floor(min(t))::BIGINT, src, 0, count(*), 'session' FROM b GROUP BY src, k",
    "column_functions": f"WITH v AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings), o AS (SELECT v AS w FROM v WHERE vec_id = 0) SELECT vec_id, round(list_dot_product(v, w), 6) AS dot, round(sqrt(list_dot_product(v, v)), 6) AS norm, round(list_cosine_similarity(v, w), 6) AS cosine, "
    f"round(sqrt(list_sum(list_transform(range(1, 65), lambda i: pow(2 * v[i] + w[i], 2)))), 6) AS moved, round(pow({C}, 3), 6) AS damped FROM v CROSS JOIN o",
    "predicted_speedup": f"WITH c AS ({cost_sql(_SIZES)}), b AS (SELECT graph, time AS own FROM c WHERE method = 'subspace') SELECT graph, method, round(log10(time / own), 6) AS orders FROM c JOIN b USING (graph)",
    "predicted_slope": "SELECT graph, method, round(regr_slope(ln(time), ln(r)), 5) AS slope FROM (" + " UNION ALL ".join(f"SELECT graph, method, time, {r}::DOUBLE AS r FROM ({sql})" for r, sql in _COST.items()) + ") GROUP BY ALL",
}

__all__ = ["ORACLE_SQL", "QUERIES", "from_numpy"]
