"""Adjacency layouts behind one interface: rows, arrays, and arrays in fixed-size chunks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def adjacency_arrays(arcs: DataFrame) -> DataFrame:
    """src, degree and the sorted neighbours."""
    return arcs.groupBy("src").agg(F.count(F.lit(1)).alias("degree"), F.sort_array(F.collect_list("dst")).alias("neighbours"))


def adjacency_chunks(arcs: DataFrame, size: int = 1024) -> DataFrame:
    """src, chunk and its neighbours: a hub is many rows, none over `size`."""
    place = F.row_number().over(Window.partitionBy("src").orderBy("dst")) - 1
    return arcs.select("src", "dst", F.floor(place / size).alias("chunk")).groupBy("src", "chunk").agg(F.sort_array(F.collect_list("dst")).alias("neighbours"))


def arc_rows(packed: DataFrame) -> DataFrame:
    """Back to rows src, dst."""
    return packed.select("src", F.explode("neighbours").alias("dst"))


def with_layout(arcs: DataFrame, layout: str) -> DataFrame:
    """The arcs as read back through a layout: edges, array or chunked."""
    pairs = arcs.select("src", "dst")
    return {"edges": lambda: pairs, "array": lambda: arc_rows(adjacency_arrays(pairs)), "chunked": lambda: arc_rows(adjacency_chunks(pairs))}[layout]()
