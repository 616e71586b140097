"""What the third review found."""

import os
import random

import duckdb
import pytest

from semgraph.functions import graph as fn
from semgraph.plans import catalog, planner, relational
from semgraph.session import shared_dir
from test_findings_r02 import equals_sql, rows_of
from test_surface import TABLES


@pytest.fixture(scope="module")
def con(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", ["q_vector_cosine", "q_udf_cosine"])
def test_vector_searches_ask_for_every_vector(spark, sf, con, name):
    equals_sql(spark, sf, con, name)
    asked = {r["vec_id"] for r in catalog.QUERIES[name](spark, sf).collect()}
    assert asked == {i for (i,) in con.execute("select vec_id from embeddings").fetchall()}


@pytest.mark.parametrize("measure", [lambda: relational._cosines("a", "b"), lambda: fn.cosine_udf("a.embedding", "b.embedding")], ids=["jvm", "udf"])
def test_blocks_of_vectors_find_the_nearest(spark, tmp_path, measure):
    rng = random.Random(7)
    rows = [(i * 3 - 20, [float(rng.randint(-3, 3)) for _ in range(5)], i % 2) for i in range(40)]
    rows += [(200 + i, rows[5][1], 1) for i in range(6)]  # copies, the least id of which is near
    rows += [(300, [1.0] * 5, 2), (301, [0.0] * 5, 3), (302, [1.0] * 5, 3), (303, [2.0] * 5, 3)]  # alone; without a direction
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    want = duckdb.connect().execute(relational._NEAR.replace("embeddings", f"'{tmp_path}/embeddings.parquet/*.parquet'"))
    found, want = rows_of(relational._nearest(spark, str(tmp_path), measure(), tile=4, rows=3), want)
    assert found == want and len(found) == len(rows) - 1


def test_large_sides_are_broadcast_too(spark, sf, con, monkeypatch):
    plans, parts = [], relational._broadcast_parts

    def seen(*args):
        made = parts(*args)
        plans.append([[n for n in planner.operators(p) if "Join" in n] for p in made])
        return made

    monkeypatch.setattr(relational, "_broadcast_parts", seen)
    left = lambda: {f for f in os.listdir(shared_dir(spark).removeprefix("file://")) if f.startswith(("dealt", "joined"))}
    before = left()
    for at_once, pieces in ((100, [15, 2]), (500, [3])):
        plans.clear()
        found, want = rows_of(catalog.QUERIES["q_join_broadcast"](spark, sf, at_once=at_once), con.execute(catalog.SQL["q_join_broadcast"]))
        assert found == want and found
        assert [len(p) for p in plans] == pieces
        assert all(len(names) == 1 and names[0].startswith("BroadcastHashJoin") for p in plans for names in p)
    assert len(left() - before) == 2 and not [f for f in left() - before if f.startswith("dealt")]  # a result of each run
