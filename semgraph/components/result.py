"""What every component method returns, and the checks and summaries over it."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semgraph.operators.hotjoin import join_unique
from semgraph.session import stage_table

#: Lookups of labels of at most this many rows (two numbers each) are broadcast.
SMALL = 200_000


@dataclass
class ComponentResult:
    """labels(vid, component) with the counters of the run."""

    labels: DataFrame
    rounds: int
    pairs_count: int = 0
    phase_seconds: dict[str, float] = field(default_factory=dict)
    log: list[dict] = field(default_factory=list)


def renamed(labels: DataFrame, names: DataFrame, small: int = SMALL) -> DataFrame:
    """labels(vid, component) with each component replaced by its name in names(component, name, n), all given.

    n is the component's size. One component may hold most of the vertices: no task gets all of them.
    """
    return join_unique(labels, names, ["component"], "n", small=small).select("vid", F.col("name").alias("component"))


def canonical_labels(labels: DataFrame, small: int = SMALL) -> DataFrame:
    """Every component renamed to its least vertex."""
    labels = stage_table(labels, "labels")
    least = labels.groupBy("component").agg(F.min("vid").alias("name"), F.count(F.lit(1)).alias("n"))
    return renamed(labels, stage_table(least, "least"), small)


def component_sizes(labels: DataFrame) -> DataFrame:
    return labels.groupBy("component").agg(F.count(F.lit(1)).alias("size"))


def component_histogram(labels: DataFrame) -> DataFrame:
    return component_sizes(labels).groupBy("size").agg(F.count(F.lit(1)).alias("components"))


def leaders(labels: DataFrame) -> DataFrame:
    return labels.groupBy("component").agg(F.min("vid").alias("leader"))


def verify_labels(arcs: DataFrame, labels: DataFrame) -> DataFrame:
    """Arcs whose two ends carry different labels: none, if the labels are right."""
    a, b = labels.toDF("src", "src_component"), labels.toDF("dst", "dst_component")
    return arcs.select("src", "dst").join(a, "src").join(b, "dst").filter("src_component <> dst_component")
