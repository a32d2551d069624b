"""Predicted time and memory of each method, as formulas over n, m, r, |Q| and eps."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.params import MAX_CELLS

#: Sizes of the six published graphs: fixed values.
PUBLISHED = [
    ("FB", 88_234, 4_039),
    ("P2P", 54_705, 22_687),
    ("YT", 5_975_248, 1_134_890),
    ("WT", 5_021_410, 2_394_385),
    ("TW", 1_468_365_182, 41_625_230),
    ("WB", 1_019_903_190, 118_142_155),
]

#: Published mean differences by graph and rank: fixed values.
PUBLISHED_ERRORS = [
    ("FB", 25, 3.3895e-3), ("FB", 50, 2.7407e-3), ("FB", 100, 2.0370e-3), ("FB", 200, 1.2072e-3),
    ("P2P", 25, 1.3330e-4), ("P2P", 50, 1.3250e-4), ("P2P", 100, 1.3060e-4), ("P2P", 200, 1.2870e-4),
]

#: Time and cells of a method; t stands for log(1/eps). Written in SQL that Spark and DuckDB share.
FORMULAS = {
    "subspace": ("r * (m + n * (r + q))", "r * n"),
    "tensor": ("pow(r, 4) * pow(n, 2) + pow(r, 4) * n * q", "pow(r, 2) * pow(n, 2)"),
    "iteration": ("pow(n, 2) * ln(1 / eps) * q", "pow(n, 2)"),
    "squaring": ("pow(n, 3) * greatest(log2(ln(1 / eps)), 0)", "pow(n, 2)"),
    "sketch": ("pow(n, 2) * ln(n) / pow(eps, 2) * ln(1 / eps)", "pow(n, 2)"),
    "evolving": ("pow(n, 2) + ln(1 / eps) * n * (m - n) * q", "pow(n, 2)"),
}

#: Stages of the subspace method. The second formula of time adds what the printed one leaves out:
#: turns of the core, passes of the decomposition, and the cells of the answer.
STAGES = {
    "normalise": ("m", "m", "m", "m"),
    "decompose": ("m * r + pow(r, 3)", "6 * (m * (r + 10) + n * pow(r + 10, 2))", "n * r", "n * (r + 10)"),
    "step": ("n * pow(r, 2) + n * r", "n * pow(r, 2) + n * r", "n * r", "n * r"),
    "core": ("pow(r, 3)", "4 * pow(r, 3) * (floor(log2(ln(eps) / ln(c))) + 2)", "pow(r, 2)", "pow(r, 2)"),
    "factor": ("pow(r, 2) + n * pow(r, 2)", "pow(r, 2) + n * pow(r, 2)", "n * r", "n * r"),
    "query": ("n * r * q", "n * r * q", "n * r", "n * r + n * q"),
}


def _sizes(spark: SparkSession, graphs: list[tuple], r: int, q: int, eps: float, c: float) -> DataFrame:
    rows = [(g, float(n), float(m), float(r), float(q), eps, c) for g, m, n in graphs]
    return spark.createDataFrame(rows, "graph string, n double, m double, r double, q double, eps double, c double")


def predicted_cost(spark: SparkSession, graphs: list[tuple] = PUBLISHED, r: int = 5, q: int = 100, eps: float = 1e-5, c: float = 0.6) -> DataFrame:
    """(graph, method, time, cells, status): graphs are (name, m, n). A method whose cells exceed the
    budget is over_budget."""
    base = _sizes(spark, graphs, r, q, eps, c)
    parts = [base.select("graph", F.lit(k).alias("method"), F.expr(t).alias("time"), F.expr(s).alias("cells")) for k, (t, s) in FORMULAS.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.withColumn("status", F.when(F.col("cells") <= F.lit(float(32 * 10**9)), "ok").otherwise("over_budget"))


def stage_cost(spark: SparkSession, graphs: list[tuple] = PUBLISHED, r: int = 5, q: int = 100, eps: float = 1e-5, c: float = 0.6, as_printed: bool = True) -> DataFrame:
    """(graph, stage, time, cells) of the subspace method's stages."""
    base = _sizes(spark, graphs, r, q, eps, c)
    parts = [base.select("graph", F.lit(k).alias("stage"), F.expr(f[0 if as_printed else 1]).alias("time"), F.expr(f[2 if as_printed else 3]).alias("cells")) for k, f in STAGES.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def cost_sql(sizes: str, r: int = 5, q: int = 100, eps: float = 1e-5) -> str:
    """The same in SQL, over a query that gives (graph, n, m)."""
    union = " UNION ALL ".join(f"SELECT graph, '{k}' AS method, {t} AS time, {s} AS cells FROM g" for k, (t, s) in FORMULAS.items())
    return f"WITH g AS MATERIALIZED (SELECT graph, n::DOUBLE n, m::DOUBLE m, {float(r)}::DOUBLE r, {float(q)}::DOUBLE q, {eps!r}::DOUBLE eps FROM ({sizes})) SELECT *, CASE WHEN cells <= 32e9 THEN 'ok' ELSE 'over_budget' END AS status FROM ({union})"


def fits(cells: float, limit: float = MAX_CELLS) -> bool:
    return cells <= limit
