"""Searches from both ends go on until the pairs are settled."""

import pytest

from semgraph.components import flood, methods
from semgraph.model import graph_of
from semgraph.operators import stconn


def test_a_bound_on_rounds_is_never_silent(spark):
    g = graph_of(spark.createDataFrame([(i, i + 1) for i in range(1, 9)], "a long, b long"))
    with pytest.raises(RuntimeError):
        stconn.st_connect_many(g, spark.createDataFrame([(1, 9)], "s long, t long"), max_rounds=3)


@pytest.mark.parametrize("options", [{"method": "overrun"}, {"method": "overrun", "shortcut_every": 1, "hub_mode": "none"}, {"method": "three_phase"}, {"method": "propagation"}])
def test_floods_beyond_a_broadcast_label_alike(spark, monkeypatch, options):
    # a path of 13 rounds and more, so that deltas are folded, a hub, and a component of its own
    edges = [(i, i + 1) for i in range(1, 14)] + [(20, 20 + i) for i in range(1, 9)] + [(14, 28), (40, 41)]
    g = graph_of(spark.createDataFrame(edges, "a long, b long"))
    want = {v: 40 if v >= 40 else 1 for e in edges for v in e}
    few = methods.connected_components(g, **options)
    monkeypatch.setattr(flood, "SMALL", 0)
    many = methods.connected_components(g, **options)
    assert dict(few.labels.collect()) == dict(many.labels.collect()) == want
    assert (few.rounds, few.log) == (many.rounds, many.log)
