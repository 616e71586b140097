"""Joins with hot keys."""

import pytest

from semgraph.operators.hotjoin import join_unique


@pytest.mark.parametrize("share", [2, 5, 1000])
def test_hot_and_cold_keys_join_whole(spark, share):
    keys = [7] * 60 + [8] * 30 + list(range(100, 110)) + [None, 999]
    rows = spark.createDataFrame([(k, i) for i, k in enumerate(keys)], "k long, i int")
    lookup = spark.createDataFrame([(7, 60, "a"), (8, 30, "b"), (5, 0, "none")] + [(k, 1, f"c{k}") for k in range(100, 110)], "k long, n long, v string")
    got = sorted(map(tuple, join_unique(rows, lookup, ["k"], "n", share).collect()), key=lambda r: r[1])
    names = {7: "a", 8: "b"} | {k: f"c{k}" for k in range(100, 110)}
    assert got == [(k, i, names[k]) for i, k in enumerate(keys) if k in names]


def test_empty_inputs(spark):
    rows, lookup = spark.createDataFrame([], "k long, i int"), spark.createDataFrame([], "k long, n long, v string")
    got = join_unique(rows, lookup, ["k"], "n")
    assert got.columns == ["k", "i", "v"] and not got.collect()
