"""Graphs over the given tables. Each builder gives distinct directed arcs (src, dst, weight)."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meetwalk.graph import meetings
from meetwalk.graph.ids import dense_ids, two_kinds
from meetwalk.params import LOCAL_ARCS

#: The arcs of the six-node worked example, nodes a to f as 0 to 5: fixed values.
TOY_ARCS = [(3, 0), (3, 2), (3, 5), (0, 1), (2, 1), (4, 1), (0, 3), (4, 3), (5, 3), (2, 4), (5, 4)]
#: Vectors in a block of the exact neighbour search.
NEIGHBOUR_BLOCK = 2048


def _arcs(df: DataFrame) -> DataFrame:
    return df.select("src", "dst").na.drop().distinct().withColumn("weight", F.lit(1.0))


def toy_talk(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(a, b, 1.0) for a, b in TOY_ARCS], "src long, dst long, weight double")


def user_succession_counts(events: DataFrame) -> DataFrame:
    """(src, dst, times): how often one user's event is followed by another user's. The order is
    global; minutes are ordered each by itself, and joined by the first event of the next that has any."""
    e = events.filter(F.col("user_id").isNotNull() & F.col("ts").isNotNull()).select("ts", "event_id", F.col("user_id").cast("long").alias("u"), F.date_trunc("minute", "ts").alias("minute"))
    within = Window.partitionBy("minute").orderBy("ts", "event_id")
    steps = e.withColumn("nxt", F.lead("u").over(within))
    ends = e.groupBy("minute").agg(F.min_by("u", F.struct("ts", "event_id")).alias("first_u"))  # half a million rows a year
    following = ends.select("minute", F.lead("first_u").over(Window.orderBy("minute")).alias("next_first"))
    steps = steps.join(following, "minute").withColumn("nxt", F.coalesce("nxt", "next_first"))
    return steps.filter("nxt is not null and nxt != u").groupBy(F.col("u").alias("src"), F.col("nxt").alias("dst")).agg(F.count("*").alias("times"))


def user_succession(events: DataFrame) -> DataFrame:
    return _arcs(user_succession_counts(events))


def user_succession_top(events: DataFrame, k: int = 3) -> DataFrame:
    """Each user's k most frequent successors, ties by id."""
    by_user = Window.partitionBy("src").orderBy(F.desc("times"), "dst")
    return _arcs(user_succession_counts(events).withColumn("rank", F.row_number().over(by_user)).filter(F.col("rank") <= k))


def co_part(lineitem: DataFrame) -> DataFrame:
    """Parts that were bought together, both ways."""
    i = lineitem.select("l_orderkey", F.col("l_partkey").alias("part")).na.drop().distinct()
    return _arcs(i.select("l_orderkey", F.col("part").alias("src")).join(i.select("l_orderkey", F.col("part").alias("dst")), "l_orderkey").filter("src != dst"))


def purchase(orders: DataFrame, lineitem: DataFrame, to: str = "supplier", symmetrise: bool = False) -> DataFrame:
    """Customer to supplier or part; the two kinds have even and odd ids."""
    item = lineitem.select(F.col("l_orderkey").alias("o_orderkey"), F.col("l_suppkey" if to == "supplier" else "l_partkey").alias("to"))
    arcs = _arcs(two_kinds(orders.select("o_orderkey", "o_custkey").join(item, "o_orderkey"), "o_custkey", "to"))
    return arcs.union(arcs.select(F.col("dst"), F.col("src"), "weight")) if symmetrise else arcs


def extract_links(html) -> F.col:
    """All href targets of a page, by a pattern on the JVM side."""
    return F.regexp_extract_all(html, F.lit('href="([^"]*)"'), F.lit(1))


def page_links(pages: DataFrame) -> DataFrame:
    """Page to each target; targets are numbered in the order of their text."""
    link = pages.select("page_id", F.explode(extract_links(F.col("html"))).alias("key"))
    return _arcs(two_kinds(link.join(dense_ids(link), "key"), "page_id", "node"))


def host(url) -> F.col:
    """The host of a URL without 'www.', 'm.', port, query and fragment."""
    return F.regexp_replace(F.lower(F.regexp_extract(url, r"^(?:[a-zA-Z]+://)?([^/:?#]+)", 1)), r"^(www|m)\.", "")


def vector_neighbours(embeddings: DataFrame, k: int = 5, blocks: int | None = None) -> DataFrame:
    """The k nearest vectors by cosine, ties by id, by exact search. Rows are cut into blocks of about
    NEIGHBOUR_BLOCK (so that a task's product fits whatever the number of rows), each pair of blocks
    is one task of dense products, and only k rows a vector and block move on."""
    import pandas as pd

    blocks = blocks or max(8, -(-embeddings.count() // NEIGHBOUR_BLOCK))
    v = embeddings.filter("embedding is not null").select(F.col("vec_id").cast("long").alias("id"), F.transform("embedding", lambda x: x.cast("double")).alias("v"), F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("b"))
    spread = v.withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    rows = spread.select(F.col("b").alias("q"), F.col("other").alias("t"), F.lit(True).alias("asks"), "id", "v").union(spread.select(F.col("other").alias("q"), F.col("b").alias("t"), F.lit(False), "id", "v"))

    def nearest(part: pd.DataFrame) -> pd.DataFrame:
        ask, have = part[part["asks"]], part[~part["asks"]]
        if not len(ask) or not len(have):
            return pd.DataFrame({"src": [], "dst": [], "cosine": []})
        unit = lambda d: (m := np.stack(d["v"].to_numpy())) / np.maximum(np.linalg.norm(m, axis=1), 1e-300)[:, None]
        s = np.round(unit(ask) @ unit(have).T, 12)
        ids = have["id"].to_numpy()
        s[ask["id"].to_numpy()[:, None] == ids[None, :]] = -np.inf
        order = np.lexsort((np.broadcast_to(ids, s.shape), -s), axis=1)[:, :k]
        out = pd.DataFrame({"src": np.repeat(ask["id"].to_numpy(), order.shape[1]), "dst": ids[order].ravel(), "cosine": np.take_along_axis(s, order, 1).ravel()})
        return out[np.isfinite(out["cosine"])]

    found = rows.groupBy("q", "t").applyInPandas(nearest, "src long, dst long, cosine double")
    best = Window.partitionBy("src").orderBy(F.desc("cosine"), "dst")
    return _arcs(found.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k))


def document_lines(documents: DataFrame, min_length: int = 20) -> DataFrame:
    """Document to each line longer than min_length that it shares with others, as a graph of two
    kinds: as many arcs as lines, where shared_lines has the square of a line's holders. Lines are
    numbered in the order of their text."""
    line = documents.select("doc_id", F.explode(F.split("text", "\n")).alias("key")).filter(F.length("key") > min_length).distinct()
    line = line.join(line.groupBy("key").count().filter("count > 1").select("key"), "key", "left_semi")
    return _arcs(two_kinds(line.join(dense_ids(line), "key"), "doc_id", "node"))


def _line_holders(documents: DataFrame, min_length: int) -> DataFrame:
    """(h, doc): digests of lines longer than min_length and who holds them, each once."""
    line = documents.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).filter(F.length("line") > min_length)
    return line.select(F.col("doc_id").cast("long").alias("doc"), F.unhex(F.sha2("line", 256)).alias("h")).na.drop().distinct()


def line_meetings(documents: DataFrame, min_length: int = 20) -> meetings.Meetings | None:
    """Documents that meet in a line longer than min_length, where one process can hold who holds the
    shared lines (at most LOCAL_ARCS); else None."""
    line = _line_holders(documents, min_length)
    if (line.groupBy("h").agg(F.count("*").alias("n")).filter("n > 1").agg(F.sum("n")).first()[0] or 0) > LOCAL_ARCS:
        return None
    held = line.groupBy("h").agg(F.collect_list("doc").alias("docs")).filter("size(docs) > 1").select("docs").toArrow().column(0).combine_chunks()
    docs, sizes = held.flatten().to_numpy(), held.value_lengths().to_numpy().astype(np.int64)
    ids, members = np.unique(docs, return_inverse=True)
    ends = np.cumsum(sizes)
    return meetings.by_node(ids, members, members.astype(np.int32), np.repeat(ends - sizes, sizes), np.repeat(ends, sizes))


def shared_lines(documents: DataFrame, min_length: int = 20) -> DataFrame:
    """Documents that share a line longer than min_length, both ways. Lines are joined by digest."""
    if (m := line_meetings(documents, min_length)) is not None:
        return meetings.arcs(documents.sparkSession, m)
    line = _line_holders(documents, min_length)
    shared = line.groupBy("h").agg(F.count("*").alias("n")).filter("n > 1").select("h")
    line = line.join(shared, "h", "left_semi")
    return _arcs(line.select("h", F.col("doc").alias("src")).join(line.select("h", F.col("doc").alias("dst")), "h").filter("src != dst"))


def nation_flow(customer: DataFrame, orders: DataFrame, lineitem: DataFrame, supplier: DataFrame, top: int | None = 4) -> DataFrame:
    """Nation of the customer to nations of the suppliers, the most frequent ones, ties by id."""
    n = (
        lineitem.select("l_orderkey", "l_suppkey")
        .join(orders.select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
        .join(customer.select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("long").alias("src")), "o_custkey")
        .join(supplier.select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("long").alias("dst")), "l_suppkey")
        .groupBy("src", "dst")
        .agg(F.count("*").alias("times"))
    )
    if top:
        by = Window.partitionBy("src").orderBy(F.desc("times"), "dst")
        n = n.withColumn("rank", F.row_number().over(by)).filter(F.col("rank") <= top)
    return _arcs(n)


def part_supply(lineitem: DataFrame) -> DataFrame:
    return _arcs(two_kinds(lineitem.select("l_partkey", "l_suppkey"), "l_partkey", "l_suppkey"))


def turn_succession(conversations: DataFrame) -> DataFrame:
    """A turn's text to the next turn's text; texts are numbered in their order."""
    along = Window.partitionBy("conv_id").orderBy("turn")
    c = conversations.filter("text is not null").select("conv_id", "turn", F.concat_ws("|", "role", "text").alias("key"))
    ids = dense_ids(c)
    c = c.withColumn("nxt", F.lead("key").over(along)).filter("nxt is not null").select("key", "nxt").distinct()
    return _arcs(c.join(ids.withColumnRenamed("node", "src"), "key").join(ids.select(F.col("key").alias("nxt"), F.col("node").alias("dst")), "nxt"))


def event_flow(events: DataFrame) -> DataFrame:
    """Event type to the type of the same user's next event; types are numbered in their order."""
    along = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = events.filter("event_type is not null").withColumn("nxt", F.lead("event_type").over(along)).filter("nxt is not null").select(F.col("event_type").alias("key"), "nxt").distinct()
    ids = dense_ids(e.select("key").union(e.select("nxt")))
    return _arcs(e.join(ids.withColumnRenamed("node", "src"), "key").join(ids.select(F.col("key").alias("nxt"), F.col("node").alias("dst")), "nxt"))


def reply_within(events: DataFrame, minutes: int = 10) -> DataFrame:
    """Users with an event at most some minutes after another user's: stretches of the events in order
    of time, where one process can hold them (at most LOCAL_ARCS), else a range join, by bins of that
    length and their neighbours."""
    width = minutes * 60
    e = events.select(F.col("user_id").cast("long").alias("u"), F.unix_timestamp(F.col("ts").cast("timestamp")).alias("t")).na.drop()
    if e.count() <= LOCAL_ARCS:
        rows = e.toArrow()
        t = rows.column("t").to_numpy()
        order = np.argsort(t, kind="stable")
        ids, u = np.unique(rows.column("u").to_numpy()[order], return_inverse=True)
        t = t[order]
        start, stop = np.searchsorted(t, t, "right"), np.searchsorted(t, t + width, "right")
        return meetings.arcs(events.sparkSession, meetings.by_node(ids, u, u.astype(np.int32), start, stop))
    e = e.withColumn("bin", F.floor(F.col("t") / width))
    later = e.select(F.col("u").alias("dst"), F.col("t").alias("t2"), F.explode(F.array(F.col("bin"), F.col("bin") - 1)).alias("bin"))
    near = e.withColumnRenamed("u", "src").join(later, "bin").filter((F.col("t2") > F.col("t")) & (F.col("t2") - F.col("t") <= width) & (F.col("src") != F.col("dst")))
    return _arcs(near)


def previous_other(events: DataFrame) -> DataFrame:
    """As-of form of succession: each event's last event of another user before it, by a window per
    day; arcs from the earlier user to the later one."""
    order = Window.partitionBy(F.to_date("ts")).orderBy("ts", "event_id")
    e = events.select("ts", "event_id", F.col("user_id").cast("long").alias("dst")).withColumn("before", F.lag("dst").over(order))
    changed = e.withColumn("cand", F.when(F.col("before") != F.col("dst"), F.col("before")))
    return _arcs(changed.withColumn("src", F.last("cand", ignorenulls=True).over(order)).filter("src != dst"))


def activity_last_hour(events: DataFrame) -> DataFrame:
    """(event_id, recent): the user's events in the hour before each event, by a range frame."""
    e = events.withColumn("t", F.unix_timestamp(F.col("ts").cast("timestamp")))
    frame = Window.partitionBy("user_id").orderBy("t").rangeBetween(-3600, 0)
    return e.select("event_id", F.count("*").over(frame).alias("recent"))
