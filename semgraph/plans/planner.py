"""Plan choices made in Python, each with its reason."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from semgraph.operators.typefilter import LITERALS


def choose_filter(quads: int, has_quad_column: bool) -> tuple[str, str]:
    if has_quad_column and quads <= LITERALS:
        return "isin", f"{quads} codes fit a literal list, which reaches the scan"
    return "broadcast", "the target's quadruples are few against any graph: semi join without a shuffle of arcs"


def choose_frontier(rows: int, small: int = 100_000) -> tuple[str, str]:
    return ("broadcast", f"{rows} rows are under {small}") if rows <= small else ("shuffle", f"{rows} rows are over {small}")


def choose_components(levels: list[int]) -> tuple[str, str]:
    """From the sizes of the shells of a bounded probe."""
    if not levels or levels[-1] < max(levels) / 2:
        return "overrun", "the probe's shells shrink again: low diameter"
    return "star", "the probe is still growing or level: a long way to go"


def explain(spark: SparkSession, quads: int, has_quad: bool, frontier: int, shells: list[int]) -> DataFrame:
    rows = [("filter", *choose_filter(quads, has_quad)), ("frontier", *choose_frontier(frontier)), ("components", *choose_components(shells))]
    return spark.createDataFrame(rows, "decision string, choice string, reason string")


def operators(df: DataFrame) -> list[str]:
    """Physical operator names of a plan, for tests and reviews."""
    import re

    return re.findall(r"^[ :+\-*()\d]*([A-Z]\w+)", df._jdf.queryExecution().executedPlan().toString(), re.M)
