"""Files, SQL functions, streams and the driver contract."""

import datetime

import pytest
from pyspark.sql import functions as F

from meetwalk.apps.categorise import held_out_precision
from meetwalk.graph import builders as B
from meetwalk.graph.model import WalkGraph
from meetwalk.graph.stats import adjacency_lists
from meetwalk.methods.subspace import build_index, multi_source, top_k
from meetwalk.params import WalkParams
from meetwalk.sources import arc_source, arcs_io
from meetwalk.sources.schemas import ARCS, require_columns
from meetwalk.sources.tables import load_table
from meetwalk.sql import functions as S
from meetwalk.sql import udtf
from meetwalk.streaming import answers, arcs


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def idx(spark):
    return build_index(WalkGraph.of(B.toy_talk(spark)), WalkParams(r=3))


def test_arc_files(spark, tmp_path):
    (tmp_path / "a.tsv").write_text("# comment\n1\t2\n2\t3\t0.5\n")
    (tmp_path / "m.mtx").write_text("%%MatrixMarket matrix coordinate\n% more\n3 3 2\n1 2 1.0\n2 3\n")
    (tmp_path / "a.json").write_text('{"src": 1, "dst": 2}\n{"src": null, "dst": 3}\n')
    assert rows(arcs_io.read_arc_text(spark, str(tmp_path / "a.tsv"))) == [(1, 2, 1.0), (2, 3, 0.5)]
    assert rows(arcs_io.read_matrix_text(spark, str(tmp_path / "m.mtx"))) == [(0, 1, 1.0), (1, 2, 1.0)]
    assert rows(arcs_io.read_arc_json(spark, str(tmp_path / "a.json"))) == [(1, 2, 1.0)]
    toy = B.toy_talk(spark)
    toy.write.orc(str(tmp_path / "o"))
    assert rows(arcs_io.read_arc_orc(spark, str(tmp_path / "o"))) == rows(toy)
    arcs_io.write_arcs(toy, str(tmp_path / "p"))
    assert rows(spark.read.parquet(str(tmp_path / "p"))) == rows(toy)
    arc_source.register(spark)
    assert rows(spark.read.format("arc_text").load(str(tmp_path / "a.tsv"))) == [(1, 2, 1.0), (2, 3, 0.5)]
    with pytest.raises(ValueError, match="weight"):
        require_columns(toy.drop("weight"), ARCS)


def test_bucketed_arcs_are_not_moved(spark, tmp_path):
    arcs_io.write_arcs(B.toy_talk(spark), "toy_arcs", buckets=4)
    try:
        t = spark.table("toy_arcs")
        plan = t.groupBy("dst").agg(F.sum("weight"))._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan
    finally:
        spark.sql("DROP TABLE toy_arcs")


def test_score_files(spark, idx, tmp_path):
    s = multi_source(idx, [1, 3])
    arcs_io.write_scores(s, str(tmp_path / "long"))
    assert rows(arcs_io.read_scores(spark, str(tmp_path / "long"))) == rows(s)
    arcs_io.write_scores(s, str(tmp_path / "wide"), "wide")
    wide = spark.read.parquet(str(tmp_path / "wide")).filter("node = 1").first()["scores"]
    assert set(wide) == {1, 3}


def test_column_helpers(spark):
    df = spark.createDataFrame([([3.0, 4.0], [4.0, 3.0], 2)], "a array<double>, b array<double>, k int")
    got = df.select(S.dot("a", "b"), S.l2norm("a"), S.cosine("a", "b"), S.axpy(2.0, "a", "b"), S.damped("k", 0.5)).first()
    assert tuple(got) == (24.0, 5.0, 0.96, [10.0, 11.0], 0.25)


def test_sql_surface(spark, idx):
    udtf.register(spark, idx)
    want = [(r["node"], round(r["score"], 9)) for r in top_k(idx, [1], 3).orderBy("rank").collect()]
    got = spark.sql("SELECT s.node, s.score FROM (SELECT id FROM range(6) WHERE id = 1) u, LATERAL similar_to(u.id, 3) s").collect()
    assert [(r["node"], round(r["score"], 9)) for r in got] == want
    plan = spark.sql("SELECT s.node FROM (SELECT id FROM range(6) WHERE id = 1) u, LATERAL similar_to(u.id, 3) s")._jdf.queryExecution().optimizedPlan().toString()
    lines = plan.splitlines()
    at = lambda word: next((i for i, x in enumerate(lines) if word in x), None)
    assert at("similar_to") is not None and at("Filter (id") > at("similar_to"), plan  # the filter stays below the table function
    udtf.register_walks(spark, adjacency_lists(B.toy_talk(spark)))
    w = spark.sql("SELECT k, sum(mass) AS m FROM walks_from(1, 3) GROUP BY k ORDER BY k").collect()
    # of a, c and e only e has in-links with mass left: half of it reaches c, and so on
    assert [r["k"] for r in w] == [0, 1, 2, 3] and w[0]["m"] == pytest.approx(1) and all(r["m"] <= 1 + 1e-9 for r in w)
    udtf.register_scores(idx, [1, 3], 2, "alike")
    assert spark.sql("SELECT count(*) FROM alike").first()[0] == 4


def test_recursive_sql_walk(spark):
    B.toy_talk(spark).createOrReplaceTempView("toy")
    got = spark.sql("WITH RECURSIVE r(node, k) AS (SELECT 1L, 0 UNION ALL SELECT toy.src, k + 1 FROM r JOIN toy ON toy.dst = r.node WHERE k < 2) SELECT k, count(DISTINCT node) AS n FROM r GROUP BY k ORDER BY k").collect()
    assert [(r["k"], r["n"]) for r in got] == [(0, 1), (1, 3), (2, 3)]


def _stream(spark, df, folder):
    df.coalesce(1).write.parquet(str(folder))
    return spark.readStream.schema(df.schema).parquet(str(folder))


def _drain(df, spark, name, tmp_path, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(180)
    return spark.table(name)


def test_replay_equals_the_batch_builder(spark, sf, tmp_path):
    e = load_table(spark, sf, "events")
    got = _drain(arcs.stream_succession(_stream(spark, e, tmp_path / "e")), spark, "succ", tmp_path)
    assert rows(got.select("src", "dst").distinct()) == rows(B.user_succession(e).select("src", "dst"))


def _at(minutes):
    return datetime.datetime(2024, 1, 1) + datetime.timedelta(minutes=minutes)


def test_windows_and_late_arcs(spark, tmp_path):
    schema = "src long, dst long, ts timestamp"
    early = spark.createDataFrame([(1, 2, _at(0)), (1, 2, _at(1)), (1, 3, _at(12)), (2, 3, _at(300))], schema)
    late = spark.createDataFrame([(9, 9, _at(2)), (5, 6, _at(301))], schema)
    early.coalesce(1).write.parquet(str(tmp_path / "in"))
    late.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    batch = rows(arcs.windowed_arcs(early, "10 minutes").select("src", "dst", "n"))
    assert (1, 2, 2) in batch
    assert arcs.windowed_arcs(early, "10 minutes", "5 minutes").count() > len(batch)
    assert rows(arcs.session_arcs(early, "5 minutes").select("src", "n")) == [(1, 1), (1, 2), (2, 1)]
    one = _stream(spark, early.unionByName(early), tmp_path / "twice").withWatermark("ts", "1 hour")
    assert _drain(arcs.dedup_arcs(one).select("src", "dst"), spark, "dd", tmp_path).count() == 3


def test_late_events_are_dropped(spark, tmp_path):
    schema = "src long, dst long, ts timestamp"
    folder = tmp_path / "late"
    folder.mkdir()
    source = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(folder))
    out = arcs.windowed_arcs(arcs.with_event_time(source, late="10 minutes"), "10 minutes")
    check = str(tmp_path / "ck")
    for part in ([(1, 2, _at(0)), (2, 3, _at(300))], [(9, 9, _at(2)), (5, 6, _at(400))], [(5, 7, _at(500))]):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(str(folder))
        out.writeStream.format("parquet").outputMode("append").option("path", str(tmp_path / "out")).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination(120)
    got = rows(spark.read.parquet(str(tmp_path / "out")).select("src", "dst"))
    assert (1, 2) in got and (9, 9) not in got


def test_hot_queries(spark, tmp_path):
    a = arcs.with_event_time(_stream(spark, spark.createDataFrame([(1, 2, _at(0)), (3, 2, _at(50))], "src long, dst long, ts timestamp"), tmp_path / "a"))
    q = arcs.with_event_time(_stream(spark, spark.createDataFrame([(2, _at(5))], "query long, ts timestamp"), tmp_path / "q"))
    assert rows(_drain(arcs.hot_queries(a, q).select("query", "src"), spark, "hot", tmp_path)) == [(2, 1)]


def test_answers_and_refresh(spark, idx, tmp_path):
    q = _stream(spark, spark.createDataFrame([(1,), (3,), (77,)], "query long"), tmp_path / "q")
    answers.answer_stream(q, idx, 2, str(tmp_path / "ans"), str(tmp_path / "ck")).awaitTermination(120)
    assert spark.read.parquet(str(tmp_path / "ans")).count() == 4
    keeper = answers.IndexKeeper(spark, WalkGraph.of(B.toy_talk(spark)), str(tmp_path / "v"), WalkParams(r=3), limit=0.5)
    assert keeper.refresh() and keeper.version == 0
    assert not keeper.refresh(spark.createDataFrame([(2, 0)], "src long, dst long")) and keeper.changed_share > 0
    assert keeper.refresh(spark.createDataFrame([(1, 5), (2, 3), (3, 1), (1, 4)], "src long, dst long")) and keeper.version == 1
    assert multi_source(keeper.index(), [1]).count() == 6


def test_observed_counts(spark):
    df = B.toy_talk(spark).withColumn("ts", F.lit(_at(0)))
    assert arcs.counted(df).count() == 11


def test_categorisation(spark):
    g = WalkGraph.of(B.user_succession(load_table(spark, "/root/testdata/sf0.01", "events")))
    labelled = g.nodes.select("node", F.when(F.col("node") % 2 == 0, "even").otherwise("odd").alias("label"))
    out = held_out_precision(build_index(g, WalkParams(r=20)), labelled, 10).collect()
    assert {r["label"] for r in out} == {"even", "odd"} and all(0 <= r["share"] <= 1 for r in out)


def test_entry_and_registry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    qs, sql = e.queries(), e.oracle_sql()
    assert set(sql) <= set(qs) and len(qs) > 60


QUICK = ["arcs_user_top3", "arcs_nation_flow", "multi_source_sweep", "fixed_point_r5", "first_meeting", "subspace_rank1", "subspace_topk", "ladder_toy", "predicted_cost", "duplicate_walks_toy"]


@pytest.mark.parametrize("name", QUICK)
def test_queries_match_sql(spark, sf, name):
    import glob
    import os

    import duckdb

    import __spark_entry__ as e

    con = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    a, b = e.queries()[name](spark, sf).toPandas(), con.execute(e.oracle_sql()[name]).df()
    assert sorted(a.columns) == sorted(b.columns)
    order = sorted(a.columns)
    key = lambda d: sorted(tuple(f"{x:.5f}" if isinstance(x, float) else str(x) for x in r) for r in d[order].itertuples(index=False))
    assert key(a) == key(b)
