"""The queries over all rows equal their SQL."""

import duckdb
import pytest

from semgraph.plans import catalog


@pytest.mark.parametrize("name", ["q_walk_classes", "q_join_left", "q_join_right", "q_join_full", "q_walk_isomorphic"])
def test_all_rows(spark, sf, name):
    con = duckdb.connect()
    for t in ("orders", "lineitem", "events"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    found = catalog.QUERIES[name](spark, sf)
    want = con.execute(catalog.SQL[name])
    names = [c[0] for c in want.description]
    rows = sorted(want.fetchall(), key=repr)
    assert sorted((tuple(r) for r in found.select(*names).collect()), key=repr) == rows
    if name == "q_walk_classes":
        assert len(rows) == con.execute("select count(distinct user_id) from events").fetchone()[0]
