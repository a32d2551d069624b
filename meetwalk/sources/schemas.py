"""Declared schemas: nothing is inferred on a production path."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

ARCS = "src LONG, dst LONG, weight DOUBLE"
TRANSITIONS = "src LONG, dst LONG, p DOUBLE"
NODES = "node LONG, kind STRING, key STRING, label STRING"
ADJACENCY = "node LONG, nbrs ARRAY<LONG>"
WALKS = "seed LONG, k INT, node LONG, mass DOUBLE"
QUERIES = "query LONG"
FACTOR = "node LONG, b ARRAY<DOUBLE>, f ARRAY<DOUBLE>"
CORE = "i INT, j INT, val DOUBLE"
SCORES = "node LONG, query LONG, score DOUBLE"
TOP_K = "query LONG, rank INT, node LONG, score DOUBLE"
BENCH = "graph STRING, method STRING, phase STRING, r INT, q INT, c DOUBLE, seconds DOUBLE, cells LONG, bytes LONG, status STRING"

TABLES = {
    "events": "event_id LONG, ts TIMESTAMP_NTZ, user_id LONG, event_type STRING, value DOUBLE, props STRING",
    "lineitem": "l_orderkey LONG, l_partkey LONG, l_suppkey LONG, l_linenumber INT, l_quantity DOUBLE, l_extendedprice DOUBLE, l_discount DOUBLE, l_tax DOUBLE, l_returnflag STRING, l_linestatus STRING, l_shipdate TIMESTAMP_NTZ",
    "orders": "o_orderkey LONG, o_custkey LONG, o_orderstatus STRING, o_totalprice DOUBLE, o_orderdate TIMESTAMP_NTZ, o_orderpriority STRING",
    "customer": "c_custkey LONG, c_name STRING, c_nationkey INT, c_acctbal DOUBLE, c_mktsegment STRING",
    "supplier": "s_suppkey LONG, s_name STRING, s_nationkey INT, s_acctbal DOUBLE",
    "part": "p_partkey LONG, p_name STRING, p_brand STRING, p_type STRING, p_size INT, p_retailprice DOUBLE",
    "nation": "n_nationkey INT, n_name STRING, n_regionkey INT",
    "region": "r_regionkey INT, r_name STRING",
    "pages": "page_id LONG, url STRING, html STRING",
    "documents": "doc_id LONG, text STRING, lang STRING, source STRING, n_chars LONG",
    "labels": "doc_id LONG, quality INT, toxic INT",
    "embeddings": "vec_id LONG, embedding ARRAY<FLOAT>, label INT",
    "conversations": "conv_id LONG, turn LONG, role STRING, text STRING",
    "benchmark": "item_id LONG, text STRING",
}


def struct(ddl: str) -> T.StructType:
    return T.StructType.fromDDL(ddl)


def require_columns(df: DataFrame, ddl: str) -> DataFrame:
    """df with just the columns of ddl, cast to its types; an error names what is missing."""
    wanted = struct(ddl)
    missing = [f.name for f in wanted if f.name not in df.columns]
    if missing:
        raise ValueError(f"missing columns: {', '.join(missing)}")
    return df.select(*[df[f.name].cast(f.dataType).alias(f.name) for f in wanted])
