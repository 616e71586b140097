"""Graph views over the tables. Each text is SQL that Spark and DuckDB read alike, with {table} for a table.

vid = key * 16 + kind; kinds: 1 customer, 2 order, 3 part, 4 supplier, 5 nation, 6 region, 7 user, 8 event
key, 9 page, 10 linked path, 11 document, 12 vector, 13 conversation turn.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from semgraph.functions.graph import nearest_by_tiles

from semgraph.model import SemanticGraph, graph_of, quad_code
from semgraph.session import load

VIEWS = {
    "trade": """SELECT o_custkey * 16 + 1 AS a, o_orderkey * 16 + 2 AS b FROM {orders}
        UNION ALL SELECT l_orderkey * 16 + 2, l_partkey * 16 + 3 FROM {lineitem}
        UNION ALL SELECT l_partkey * 16 + 3, l_suppkey * 16 + 4 FROM {lineitem}""",
    "cop": """SELECT o_custkey * 16 + 1 AS a, o_orderkey * 16 + 2 AS b FROM {orders}
        UNION ALL SELECT l_orderkey * 16 + 2, l_partkey * 16 + 3 FROM {lineitem}""",
    "order_part": "SELECT l_orderkey * 16 + 2 AS a, l_partkey * 16 + 3 AS b FROM {lineitem}",
    "sparse": "SELECT l_orderkey * 16 + 2 AS a, l_partkey * 16 + 3 AS b FROM {lineitem} WHERE l_quantity = 50",
    "rf": "SELECT l_orderkey * 16 + 2 AS a, l_partkey * 16 + 3 AS b FROM {lineitem} WHERE l_quantity >= 48 AND l_returnflag = 'R' AND l_linestatus = 'F'",
    "urgent": "SELECT o_custkey * 16 + 1 AS a, o_orderkey * 16 + 2 AS b FROM {orders} WHERE o_orderpriority = '1-URGENT'",
    "geo": """SELECT c_custkey * 16 + 1 AS a, CAST(c_nationkey AS BIGINT) * 16 + 5 AS b FROM {customer}
        UNION ALL SELECT s_suppkey * 16 + 4, CAST(s_nationkey AS BIGINT) * 16 + 5 FROM {supplier}
        UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 16 + 5, CAST(n_regionkey AS BIGINT) * 16 + 6 FROM {nation}""",
    "turns": "SELECT (x.conv_id * 1000 + x.turn) * 16 + 13 AS a, (y.conv_id * 1000 + y.turn) * 16 + 13 AS b FROM {conversations} x JOIN {conversations} y ON x.conv_id = y.conv_id AND y.turn = x.turn + 1",
    "customer_chain": """SELECT a, b FROM (SELECT o_orderkey * 16 + 2 AS a, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) * 16 + 2 AS b FROM {orders}) WHERE b IS NOT NULL""",
    "chain": "SELECT x.o_orderkey * 16 + 2 AS a, y.o_orderkey * 16 + 2 AS b FROM {orders} x JOIN {orders} y ON y.o_orderkey = x.o_orderkey + 1",
    "ladder": """SELECT x.o_orderkey * 16 + 2 AS a, y.o_orderkey * 16 + 2 AS b FROM {orders} x JOIN {orders} y ON y.o_orderkey = x.o_orderkey + 2
        UNION ALL SELECT x.o_orderkey * 16 + 2, y.o_orderkey * 16 + 2 FROM {orders} x JOIN {orders} y ON y.o_orderkey = x.o_orderkey + 1 WHERE x.o_orderkey % 2 = 0""",
    "copies": """SELECT x.doc_id * 16 + 11 AS a, y.least * 16 + 11 AS b FROM {documents} x JOIN (SELECT text, min(doc_id) AS least FROM {documents} GROUP BY text HAVING count(*) > 1) y ON x.text = y.text WHERE x.doc_id <> y.least""",
    "hub": """SELECT o_orderkey * 16 + 2 AS a, CAST(ascii(o_orderpriority) AS BIGINT) * 16 AS b FROM {orders}
        UNION ALL SELECT l_orderkey * 16 + 2, l_suppkey * 16 + 4 FROM {lineitem}""",
    # a linked path is named by the least page that links to it and its place among the paths of that page
    "page_link": """SELECT page_id * 16 + 9 AS a, (least * 4096 + place) * 16 + 10 AS b FROM (
        SELECT page_id, href, min(page_id) OVER (PARTITION BY href) AS least FROM (SELECT page_id, explode(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM {pages}) t) l
        JOIN (SELECT href AS h, least AS m, row_number() OVER (PARTITION BY least ORDER BY href) AS place FROM (
            SELECT href, min(page_id) AS least FROM (SELECT page_id, explode(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM {pages}) t GROUP BY href) u) p ON href = h AND least = m""",
}

#: Types of the order-part arcs: (order, edge, part, reverse). Reverse is the edge type itself (coarse), 99 minus
#: it (hundred), or, for returned lines, null: their edges have a meaning in one direction only (one_way).
PROFILES = {
    "coarse": ("ascii(o_orderstatus)", "ascii(l_returnflag) * 100 + ascii(l_linestatus)", "ascii(p_type) * 100 + ascii(substring(p_type, 2, 1))", "etype"),
    "hundred": ("CAST(CAST(round(o_totalprice * 100) AS BIGINT) % 100 AS INT)", "CAST(l_quantity - 1 AS INT) + CASE WHEN l_linestatus = 'O' THEN 50 ELSE 0 END", "p_size - 1 + 50 * CAST(p_partkey % 2 AS INT)", "99 - etype"),
}
PROFILES["one_way"] = (*PROFILES["coarse"][:3], "CASE WHEN etype >= 8200 THEN NULL ELSE etype END")


def typed_sql(profile: str) -> str:
    """Edges a, b, t_src, t_fwd, t_rev, t_dst of orders and parts."""
    order, edge, part, reverse = PROFILES[profile]
    return f"""SELECT a, b, t_src, etype AS t_fwd, {reverse} AS t_rev, t_dst FROM (
        SELECT l_orderkey * 16 + 2 AS a, l_partkey * 16 + 3 AS b, {order} AS t_src, {edge} AS etype, {part} AS t_dst
        FROM {{lineitem}} JOIN {{orders}} ON l_orderkey = o_orderkey JOIN {{part}} ON l_partkey = p_partkey)"""


def run_sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    """The text over the Parquet tables that it names in braces."""
    return spark.sql(text, **{t: load(spark, sf_dir, t) for t in set(re.findall(r"\{(\w+)\}", text))})


def plain_sql(text: str) -> str:
    """The text for an engine where the tables have their own names."""
    return re.sub(r"\{(\w+)\}", r"\1", text).replace("explode(", "unnest(")


def near_vec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each vector and its nearest one of the same label, by cosine."""
    near = nearest_by_tiles(load(spark, sf_dir, "embeddings"))
    return near.select((F.col("vec_id") * 16 + 12).alias("a"), (F.col("near") * 16 + 12).alias("b"))


def view_edges(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    if view == "near_vec":
        return near_vec(spark, sf_dir)
    return run_sql(spark, sf_dir, VIEWS[view])


def view_graph(spark: SparkSession, sf_dir: str, view: str) -> SemanticGraph:
    return graph_of(view_edges(spark, sf_dir, view))


def typed_graph(spark: SparkSession, sf_dir: str, profile: str = "coarse") -> SemanticGraph:
    """Order-part arcs with types and quad codes; eid names an edge by content, with a count among equals."""
    edges = run_sql(spark, sf_dir, typed_sql(profile))
    nth = F.row_number().over(Window.partitionBy("a", "b", "t_fwd", "t_rev").orderBy("t_src", "t_dst"))
    names = edges.columns
    g = graph_of(edges.withColumn("nth", nth).select(*names, F.xxhash64(*names, "nth").alias("eid")))
    return SemanticGraph(g.vertices, g.arcs.withColumn("quad", quad_code(*map(F.col, ("t_src", "t_fwd", "t_rev", "t_dst")))))
