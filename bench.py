"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join(p for p in (HERE, os.environ.get("PYTHONPATH", "")) if p)

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from meetwalk.graph.model import Transitions  # noqa: E402
from meetwalk.graph.stats import sample_queries  # noqa: E402
from meetwalk.methods import series, subspace  # noqa: E402
from meetwalk.params import WalkParams  # noqa: E402
from meetwalk.workloads.queries import BUILDERS, graph  # noqa: E402

N_QUERIES, R = 100, 5


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", str(os.cpu_count()))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    took: dict[str, float] = {}
    residuals: dict[str, float] = {}

    def timed(name, run):
        began = time.monotonic()
        out = run()
        took[name] = round(time.monotonic() - began, 3)
        return out

    total = lambda df: df.agg(F.sum("score")).first()[0]
    # Warm-up on the toy graph: code generation and workers, not data.
    toy = Transitions.of(graph(spark, sf_dir, "toy"))
    total(subspace.multi_source(subspace.build_index(None, WalkParams(r=3), t=toy), [1, 3]))
    for name in ("user_succession", "user_top3", "purchase_supplier", "page_links"):
        g = timed(f"{name}_graph", lambda n=name: graph(spark, sf_dir, n))
        t = Transitions.of(g)
        q = sample_queries(t.nodes, N_QUERIES)
        p = WalkParams(r=R)
        idx = timed(f"{name}_subspace_build", lambda: subspace.build_index(None, WalkParams(r=R, max_passes=3), t=t))
        residuals[name] = float(f"{idx.diagnostics['residual']:.3g}")  # 0: decomposed exactly on the driver; else three passes, not run to convergence
        timed(f"{name}_subspace_query", lambda: total(subspace.multi_source(idx, q)))
        timed(f"{name}_subspace_topk", lambda: subspace.top_k(idx, q, 10).count())
        if name in ("user_succession", "user_top3"):
            timed(f"{name}_sweep_shared", lambda: total(series.sweep(t, q, p.c, R)))
            few = sample_queries(t.nodes, 3)
            timed(f"{name}_sweep_each_3_queries", lambda: total(series.sweep(t, few, p.c, R, shared=False)))
        t.release()
    for name in ("co_part", "purchase_part", "shared_lines", "vector_neighbours"):
        timed(f"arcs_{name}", lambda n=name: BUILDERS[n](spark, sf_dir).count())
    headline = sum(v for k, v in took.items() if "_subspace_" in k)
    print(json.dumps({"metric": "subspace_build_and_query_total", "value": round(headline, 3), "unit": "sec", "queries": took, "residuals": residuals, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))
    spark.stop()


if __name__ == "__main__":
    main()
