"""Queries of the graph kernels, and the catalogue of all queries with their SQL."""

from __future__ import annotations

import sys

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semgraph.components import methods
from semgraph.components.result import component_histogram, component_sizes
from semgraph.model import SLOT, SemanticGraph
from semgraph.operators import exact, layered, stconn, sweep, typefilter, walks
from semgraph.operators.traverse import Admission, SearchSpec, bfs_levels, random_walks, reach_by_type, traverse
from semgraph.plans import relational
from semgraph.sources.generate import POWERLAW_1024, draw, draw_sql, powerlaw, powerlaw_edges_of, uniform_random
from semgraph.sources.views import VIEWS, plain_sql, run_sql, typed_graph, typed_sql, view_graph
from semgraph.streaming import events

QUERIES, SQL = dict(relational.QUERIES), dict(relational.SQL)


def _add(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


# components


_NEAR_VEC = f"SELECT vec_id * 16 + 12 AS a, near * 16 + 12 AS b FROM ({relational.SQL['q_matrix_cosine']})"


def _arcs_cte(view: str) -> str:
    text = _NEAR_VEC if view == "near_vec" else plain_sql(VIEWS[view])
    return f"edges AS MATERIALIZED ({text}), arcs AS MATERIALIZED (SELECT a, b FROM edges UNION ALL SELECT b, a FROM edges)"


def components_sql(view: str) -> str:
    return f"""WITH RECURSIVE {_arcs_cte(view)},
        cc(vid, component) USING KEY (vid) AS (
            SELECT DISTINCT a, a FROM arcs
            UNION
            SELECT x.b, min(c.component) FROM cc c JOIN arcs x ON x.a = c.vid JOIN recurring.cc r ON r.vid = x.b WHERE c.component < r.component GROUP BY x.b)
        SELECT vid, component FROM cc"""


_METHODS = {
    "overrun": {"method": "overrun"},
    "overrun_max": {"method": "overrun", "order": "max"},
    "overrun_degree": {"method": "overrun", "order": "degree", "hub_mode": "none"},
    "three_phase": {"method": "three_phase"},
    "three_phase_search": {"method": "three_phase", "relabel": "search", "cover_rounds": 2},
    "three_phase_chunked": {"method": "three_phase", "layout": "chunked", "hub_mode": "serial", "top": 2},
    "three_phase_array": {"method": "three_phase", "layout": "array"},
    "hook": {"method": "hook"},
    "star": {"method": "star"},
    "propagate": {"method": "propagation"},
    "serial": {"method": "serial"},
    "auto": {"method": "auto"},
}
_RUNS = [("trade", ("overrun", "three_phase", "hook", "star", "propagate", "serial")), ("sparse", ("overrun", "overrun_max", "overrun_degree", "three_phase_search", "three_phase_chunked", "three_phase_array", "star", "auto")), ("geo", ("overrun", "three_phase", "hook")), ("turns", ("star", "auto")), ("copies", ("overrun", "star")), ("urgent", ("three_phase", "overrun")), ("rf", ("hook",)), ("customer_chain", ("star", "overrun")), ("page_link", ("overrun", "three_phase", "star", "auto")), ("near_vec", ("star",))]


def _components(view: str, **options):
    return lambda spark, sf: methods.connected_components(view_graph(spark, sf, view), **options).labels.select("vid", "component")


for _view, _names in _RUNS:
    for _name in _names:
        _add(f"cc_{_name}_{_view}", _components(_view, **_METHODS[_name]), components_sql(_view))

_ONE = "SELECT o_orderkey * 16 + 2 AS vid, (SELECT min(o_orderkey) FROM orders) * 16 + 2 AS component FROM orders"
_add("cc_chain_shortcut", _components("chain", method="overrun", shortcut_every=1, hub_mode="none"), _ONE)
_add("cc_chain_star", _components("chain", method="star"), _ONE)
_add("cc_ladder_star", _components("ladder", method="star"), _ONE)
_add("component_sizes_sparse", lambda spark, sf: component_sizes(_components("sparse", method="star")(spark, sf)), f"SELECT component, count(*) AS size FROM ({components_sql('sparse')}) GROUP BY 1")
_add("component_histogram_sparse", lambda spark, sf: component_histogram(_components("sparse", method="hook")(spark, sf)), f"SELECT size, count(*) AS components FROM (SELECT component, count(*) AS size FROM ({components_sql('sparse')}) GROUP BY 1) GROUP BY 1")

# searches


def _first(g: SemanticGraph, n: int = 1) -> DataFrame:
    return g.vertices.select("vid").orderBy("vid").limit(n)


def reach_sql(view: str, depth: int | None = None, arcs: str | None = None) -> str:
    bound = f" AND d.depth < {depth}" if depth else ""
    return f"""WITH RECURSIVE {arcs or _arcs_cte(view)},
        d(vid, depth) USING KEY (vid) AS (
            SELECT min(a), 0 FROM arcs
            UNION
            SELECT x.b, min(d.depth) + 1 FROM d JOIN arcs x ON x.a = d.vid LEFT JOIN recurring.d r ON r.vid = x.b WHERE r.vid IS NULL{bound} GROUP BY x.b)
        SELECT vid, depth FROM d"""


_TYPED = f"edges AS MATERIALIZED ({plain_sql(typed_sql('coarse'))}), every AS MATERIALIZED (SELECT a, b, t_src, t_fwd, t_rev, t_dst FROM edges UNION ALL SELECT b, a, t_dst, t_rev, t_fwd, t_src FROM edges)"
_SOME = [6570, 6579, 7870]
_add("search_both_type", lambda spark, sf: reach_by_type(g := typed_graph(spark, sf), _first(g), _SOME), reach_sql("", arcs=f"{_TYPED}, arcs AS MATERIALIZED (SELECT a, b FROM every WHERE t_fwd IN (6570, 6579, 7870))").replace("SELECT min(a), 0 FROM arcs", "SELECT min(a), 0 FROM every"))
_add("bfs_levels_trade", lambda spark, sf: bfs_levels(g := view_graph(spark, sf, "trade"), _first(g), 3).select("vid", "depth"), reach_sql("trade", 3))
_add("search_either_reach", lambda spark, sf: traverse(g := view_graph(spark, sf, "order_part"), _first(g), SearchSpec(admit=lambda: F.lit(False)), Admission.EITHER, max_rounds=4).state.select("vid", "depth"), reach_sql("order_part", 4))


def _test_only(spark, sf):
    g = view_graph(spark, sf, "order_part")
    steps = traverse(g, _first(g), SearchSpec(), Admission.TEST_ONLY, max_rounds=3).state
    return steps.groupBy("depth", "vid").agg(F.count(F.lit(1)).alias("walks"))


_add("search_test_only_hops", _test_only, f"""WITH RECURSIVE {_arcs_cte("order_part")}, w(depth, vid) AS (SELECT 0, min(a) FROM arcs UNION ALL SELECT depth + 1, b FROM w JOIN arcs ON a = vid WHERE depth < 3) SELECT depth, vid, count(*) AS walks FROM w GROUP BY ALL""")


def _cover(mode: str):
    def run(spark, sf):
        found = sweep.cover(view_graph(spark, sf, "hub"), SearchSpec(), Admission.BOTH, hub_mode=mode, top=2)
        roots = found.state.groupBy(F.col("depth").alias("at")).agg(F.count(F.lit(1)).alias("n")).select(F.lit("depth").alias("what"), "at", "n")
        arcs = [df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(what).alias("what"), F.lit(0).alias("at"), "n") for what, df in (("tree", found.tree_arcs), ("other", found.other_arcs))]
        return roots.union(arcs[0]).union(arcs[1])

    return run


def _cover_sql(mode: str) -> str:
    """Depths from the roots that the mode starts from, tree arcs (one for each vertex that is no root) and the rest.

    serial: the second hub is a root of its own only if the first did not reach it.
    """
    top = "SELECT a AS vid FROM arcs GROUP BY a ORDER BY count(*) DESC, a LIMIT {}"
    start = {"none": "SELECT DISTINCT a AS vid FROM arcs"}.get(mode, top.format(1 if mode == "serial" else 2))
    return f"""WITH RECURSIVE {_arcs_cte('hub')}, start AS MATERIALIZED ({start}),
        d(vid, depth) USING KEY (vid) AS (
            SELECT vid, 0 FROM start
            UNION
            SELECT x.b, min(d.depth) + 1 FROM d JOIN arcs x ON x.a = d.vid LEFT JOIN recurring.d r ON r.vid = x.b WHERE r.vid IS NULL GROUP BY x.b),
        every AS (SELECT DISTINCT a AS vid FROM arcs),
        s AS MATERIALIZED (SELECT every.vid, coalesce(d.depth, 0) AS depth FROM every LEFT JOIN d USING (vid))
        SELECT 'depth' AS what, depth AS at, count(*) AS n FROM s GROUP BY 2
        UNION ALL SELECT 'tree', 0, count(*) FROM s WHERE depth > 0
        UNION ALL SELECT 'other', 0, (SELECT count(*) FROM arcs) - (SELECT count(*) FROM s WHERE depth > 0)"""


for _mode in ("serial", "joint", "recursive", "none"):
    _add(f"cover_{_mode}_hub", _cover(_mode), _cover_sql(_mode))


def _either_true(spark, sf):
    g = typed_graph(spark, sf)
    return traverse(g, _first(g), SearchSpec(admit=lambda: F.col("t_fwd").isin(*_SOME)), Admission.EITHER, max_rounds=3).state.select("vid", "depth")


def _either_sql() -> str:
    """Heads that are new, or met by an arc that passes the test, are searched from again; the last round counts."""
    text = f"WITH {_TYPED}, v0 AS (SELECT min(a) AS vid, 0 AS depth FROM every), f0 AS (SELECT vid FROM v0)"
    for i in (1, 2, 3):
        text += f""", f{i} AS MATERIALIZED (SELECT DISTINCT b AS vid FROM every JOIN f{i - 1} ON a = vid WHERE b NOT IN (SELECT vid FROM v{i - 1}) OR t_fwd IN ({', '.join(map(str, _SOME))})),
            v{i} AS MATERIALIZED (SELECT vid, {i} AS depth FROM f{i} UNION ALL SELECT vid, depth FROM v{i - 1} WHERE vid NOT IN (SELECT vid FROM f{i}))"""
    return f"{text} SELECT vid, depth FROM v3"


_add("search_either_true", _either_true, _either_sql())


def _path_counts(spark, sf):
    g = view_graph(spark, sf, "order_part")
    spec = SearchSpec(on_root={"paths": F.lit(1).cast("long")}, on_tree={"paths": F.col("paths"), "parents": F.col("src")}, on_discover={"weight": F.col("paths") * F.col("depth")}, merge={"paths": F.sum, "parents": F.count_distinct})
    return traverse(g, _first(g), spec, max_rounds=4).state.select("vid", "depth", "paths", F.coalesce("parents", F.lit(0)).cast("long").alias("parents"), F.col("weight").cast("long").alias("weight"))


_add("search_merge_paths", _path_counts, f"""WITH RECURSIVE {_arcs_cte("order_part")},
        d(vid, depth, paths, parents) USING KEY (vid) AS (
            SELECT min(a), 0, CAST(1 AS BIGINT), CAST(0 AS BIGINT) FROM arcs
            UNION
            SELECT x.b, min(d.depth) + 1, CAST(sum(d.paths) AS BIGINT), count(DISTINCT x.a) FROM d JOIN arcs x ON x.a = d.vid LEFT JOIN recurring.d r ON r.vid = x.b WHERE r.vid IS NULL AND d.depth < 4 GROUP BY x.b)
        SELECT vid, depth, paths, parents, paths * depth AS weight FROM d""")


def _flow_walks(spark, sf):
    flow = run_sql(spark, sf, "SELECT event_id AS eid, ascii(event_type) AS src, ascii(nxt) AS dst FROM (SELECT event_id, event_type, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM {events}) WHERE nxt IS NOT NULL")
    g = SemanticGraph(flow.select(F.col("src").cast("long").alias("vid")).distinct(), flow.select("eid", F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")))
    return random_walks(g, g.vertices, 4, 42)


_luck = "md5(concat_ws(':', eid, walk, '{}:42'))"
_add("random_walk_events", _flow_walks, f"""WITH g AS MATERIALIZED (SELECT event_id AS eid, CAST(ascii(event_type) AS BIGINT) AS src, CAST(ascii(nxt) AS BIGINT) AS dst FROM (SELECT event_id, event_type, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL),
    w0 AS (SELECT DISTINCT src AS walk, src AS vid FROM g)
    {"".join(f", w{i} AS (SELECT walk, arg_min(dst, struct_pack(l := {_luck.format(i)}, d := dst)) AS vid FROM w{i - 1} JOIN g ON src = vid GROUP BY walk)" for i in range(1, 5))}
    {" UNION ALL ".join(f"SELECT walk, {i} AS pos, vid FROM w{i}" for i in range(5))}""")

# typed filter and layered matching

#: A walk of six arcs over the coarse types: (tail, edge, head).
STEPS = [(70, 8270, 6967), (6967, 6579, 79), (79, 7870, 8384), (8384, 8279, 80), (80, 6570, 8082), (8082, 8270, 70)]


def coarse_walk() -> walks.Walk:
    return walks.Walk([(i, i + 1, t, f, f, h) for i, (t, f, h) in enumerate(STEPS)])


_QUADS = ", ".join(f"({t}, {f}, {f}, {h})" for t, f, h in STEPS)
_MATCHED = f"WITH {_TYPED} SELECT DISTINCT a AS src, b AS dst, t_fwd FROM every WHERE (t_src, t_fwd, t_rev, t_dst) IN ({_QUADS})"


def _typed_query(method: str):
    def run(spark, sf):
        found = typefilter.typed_edges(typed_graph(spark, sf), walks.as_frame(spark, coarse_walk().arcs), method=method)
        return found.select("src", "dst", "t_fwd").distinct()

    return run


for _method in ("isin", "broadcast", "nested", "traverse"):
    _add(f"typed_edges_{_method}", _typed_query(_method), _MATCHED)
_add("q_typed_nested", _typed_query("nested"), _MATCHED)
_add("typed_quad_counts", lambda spark, sf: typefilter.quad_counts(typed_graph(spark, sf), walks.as_frame(spark, coarse_walk().arcs)), f"WITH {_TYPED} SELECT t_src, t_fwd, t_rev, t_dst, count(*) AS arcs FROM every WHERE (t_src, t_fwd, t_rev, t_dst) IN ({_QUADS}) GROUP BY ALL")
_HUNDRED = f"edges AS MATERIALIZED ({plain_sql(typed_sql('hundred'))}), every AS MATERIALIZED (SELECT a, b, t_src, t_fwd, t_rev, t_dst FROM edges UNION ALL SELECT b, a, t_dst, t_rev, t_fwd, t_src FROM edges)"
_add("typed_edges_hundred", lambda spark, sf: typefilter.typed_edges(g := typed_graph(spark, sf, "hundred"), g.arcs.filter("src % 16 = 2").orderBy("src", "dst", "t_fwd").limit(20)).groupBy("t_src", "t_fwd", "t_rev", "t_dst").agg(F.count(F.lit(1)).alias("arcs")), f"WITH {_HUNDRED}, t AS (SELECT t_src, t_fwd, t_rev, t_dst FROM every WHERE a % 16 = 2 ORDER BY a, b, t_fwd LIMIT 20) SELECT t_src, t_fwd, t_rev, t_dst, count(*) AS arcs FROM every WHERE (t_src, t_fwd, t_rev, t_dst) IN (SELECT * FROM t) GROUP BY ALL")
#: Some quadruples of edges that have a meaning in one direction only, and one that has both.
_ONE_WAY = [(70, 8270, None, 6967), (6967, None, 8270, 70), (79, 7879, 7879, 8384)]


def _nullsafe(method: str):
    def run(spark, sf):
        target = walks.as_frame(spark, [(i, i + 1, *q) for i, q in enumerate(_ONE_WAY)])
        return typefilter.typed_edges(typed_graph(spark, sf, "one_way"), target, method=method).select("src", "dst", "t_fwd", "t_rev")

    return run


_null_match = " OR ".join(" AND ".join(f"{c} IS NOT DISTINCT FROM {'NULL' if v is None else v}" for c, v in zip(typefilter.TYPES, q)) for q in _ONE_WAY)
_null_sql = f"WITH edges AS MATERIALIZED ({plain_sql(typed_sql('one_way'))}), every AS MATERIALIZED (SELECT a, b, t_src, t_fwd, t_rev, t_dst FROM edges UNION ALL SELECT b, a, t_dst, t_rev, t_fwd, t_src FROM edges) SELECT a AS src, b AS dst, t_fwd, t_rev FROM every WHERE {_null_match}"
_add("typed_edges_nullsafe", _nullsafe("auto"), _null_sql)
_add("typed_edges_nullsafe_join", _nullsafe("broadcast"), _null_sql)
_add("typed_subgraph_size", lambda spark, sf: spark.createDataFrame([(typefilter.typed_subgraph(typed_graph(spark, sf), walks.as_frame(spark, coarse_walk().arcs), max_edges=10)[0],)], "arcs long"), f"WITH {_TYPED} SELECT count(*) AS arcs FROM every WHERE (t_src, t_fwd, t_rev, t_dst) IN ({_QUADS})")


def _layers_sql(prune: bool) -> str:
    # equal parallel edges are edges of their own
    out = f"WITH {_TYPED}, s AS MATERIALIZED (SELECT a, b, t_src, t_fwd, t_rev, t_dst FROM every)"
    for i, (t, f, h) in enumerate(STEPS):
        active = f" AND a IN (SELECT b FROM l{i - 1})" if i else ""
        out += f", l{i} AS MATERIALIZED (SELECT a, b FROM s WHERE t_src = {t} AND t_fwd = {f} AND t_rev = {f} AND t_dst = {h}{active})"
    if prune:
        last = len(STEPS) - 1
        for i in range(last, -1, -1):
            out += f", p{i} AS MATERIALIZED (SELECT a, b FROM l{i}{'' if i == last else f' WHERE b IN (SELECT a FROM p{i + 1})'})"
    return out


def _layers(spark, sf, prune="none", small=layered.SMALL):
    return layered.layered_matches(typed_graph(spark, sf), coarse_walk(), prune=prune, small=small)


def _stage_rows(letter: str) -> str:
    return " UNION ALL ".join(f"SELECT {i} AS stage, count(*) AS arcs, count(DISTINCT b) AS active FROM {letter}{i} HAVING count(*) > 0" for i in range(len(STEPS)))


_add("layered_stage_sizes", lambda spark, sf: _layers(spark, sf).stage_sizes(), f"{_layers_sql(False)} {_stage_rows('l')}")
_add("layered_pruned", lambda spark, sf: _layers(spark, sf, "backward").stage_sizes(), f"{_layers_sql(True)} {_stage_rows('p')}")
_add("layered_edges", lambda spark, sf: _layers(spark, sf).arcs.select("stage", "src", "dst"), f"{_layers_sql(False)} " + " UNION ALL ".join(f"SELECT {i} AS stage, a AS src, b AS dst FROM l{i}" for i in range(len(STEPS))))
_add("layered_active_rows", lambda spark, sf: _layers(spark, sf).active_rows().groupBy("stage").agg(F.count(F.lit(1)).alias("active")), f"{_layers_sql(False)} SELECT 0 AS stage, count(DISTINCT a) AS active FROM l0 UNION ALL " + " UNION ALL ".join(f"SELECT {i + 1} AS stage, count(DISTINCT b) AS active FROM l{i} HAVING count(*) > 0" for i in range(len(STEPS))))
_CHAIN = " ".join(f"JOIN l{i} ON l{i}.a = l{i - 1}.b" for i in range(1, len(STEPS)))
_add("match_count", lambda spark, sf: spark.createDataFrame([(layered.count_matches(_layers(spark, sf)),)], "walks long"), f"{_layers_sql(False)} SELECT count(*) AS walks FROM l0 {_CHAIN}")
_add("walks_by_join", lambda spark, sf: exact.walks_by_join(typed_graph(spark, sf), coarse_walk()), f"{_layers_sql(False)} SELECT l0.a AS v0, {', '.join(f'l{i}.b AS v{i + 1}' for i in range(len(STEPS)))} FROM l0 {_CHAIN}")


def _match_first(spark, sf):
    return layered.extract_match(_layers(spark, sf), starts="all").select("pos", "src", "dst")


_FIRST = ", ".join(f"p{i}.a, p{i}.b" for i in range(len(STEPS)))
_PICKED = " ".join(f"JOIN p{i} ON p{i}.a = p{i - 1}.b" for i in range(1, len(STEPS)))
_add("match_first", _match_first, f"{_layers_sql(True)}, best AS MATERIALIZED (SELECT {', '.join(f'p{i}.a AS a{i}, p{i}.b AS b{i}' for i in range(len(STEPS)))} FROM p0 {_PICKED} ORDER BY {_FIRST} LIMIT 1) " + " UNION ALL ".join(f"SELECT {i} AS pos, a{i} AS src, b{i} AS dst FROM best" for i in range(len(STEPS))))
_add("layered_stage_sizes_distributed", lambda spark, sf: _layers(spark, sf, small=0).stage_sizes(), f"{_layers_sql(False)} {_stage_rows('l')}")
_add("layered_pruned_distributed", lambda spark, sf: _layers(spark, sf, "backward", small=0).stage_sizes(), f"{_layers_sql(True)} {_stage_rows('p')}")
_add("match_best", lambda spark, sf: layered.extract_best(_layers(spark, sf))[0].select("pos", "src", "dst"))


def _find(profile: str, shape: str, walk: str, edges: int = 20, length: int = 120):
    def run(spark, sf):
        g = typed_graph(spark, sf, profile)
        target = walks.cut_target(g, edges=edges, shape=shape)
        return layered.find_subgraph(g, target, walk=walk, length=length).quality.drop("match")

    return run


_add("match_quality_euler", _find("hundred", "search", "euler"), None)
_add("match_quality_random", _find("hundred", "search", "random"), None)
_add("match_quality_concat", _find("coarse", "star", "concat"), None)


def _conflicts(spark, sf):
    """The best match of a 20-edge target by a walk of 120: where the images of a target vertex differ."""
    g = typed_graph(spark, sf, "coarse")
    found = layered.find_subgraph(g, walks.cut_target(g, edges=20, shape="search"), walk="random", best=True, max_edges=sys.maxsize)
    return layered.match_conflicts(found.rows).groupBy("distinct").agg(F.count(F.lit(1)).alias("targets"))


_add("match_conflicts", _conflicts)


def _exact(match):
    def run(spark, sf):
        g = typed_graph(spark, sf, "hundred")
        g = SemanticGraph(g.vertices, g.arcs.filter("src <> dst"))
        wide = g.arcs.groupBy("src").agg(F.count_distinct("dst").alias("n")).filter("n >= 3").agg(F.min("src")).first()[0]
        return match(g, walks.cut_target(g, wide, edges=3, shape="star")).agg(F.count(F.lit(1)).alias("assignments"))

    return run


_STAR_SQL = f"""WITH {_HUNDRED}, s AS MATERIALIZED (SELECT DISTINCT a, b, t_src, t_fwd, t_rev, t_dst FROM every),
    t AS MATERIALIZED (SELECT row_number() OVER (ORDER BY b) AS i, t_src, t_fwd, t_rev, t_dst FROM every WHERE a = (SELECT min(a) FROM (SELECT a FROM every GROUP BY a HAVING count(DISTINCT b) >= 3)) ORDER BY b LIMIT 3),
    m AS MATERIALIZED (SELECT i, a, b FROM s JOIN t USING (t_src, t_fwd, t_rev, t_dst))
    SELECT count(*) AS assignments FROM m x JOIN m y ON x.i = 1 AND y.i = 2 AND y.a = x.a AND y.b <> x.b JOIN m z ON z.i = 3 AND z.a = x.a AND z.b <> x.b AND z.b <> y.b"""
_add("match_exact_star", _exact(exact.match_exact), _STAR_SQL)
_add("match_branch_bound_star", _exact(exact.match_branch_bound), _STAR_SQL)


def _tour(spark, sf):
    target = walks.cut_target(typed_graph(spark, sf), edges=20)
    tour = walks.euler_tour(target)
    return spark.createDataFrame([(len(tour.arcs), len(set(tour.arcs)), tour.arcs[0][0] == tour.arcs[-1][1])], "arcs int, distinct_arcs int, closed boolean")


_add("euler_tour_target", _tour, "SELECT 40 AS arcs, 40 AS distinct_arcs, true AS closed")

# s-t connectivity

_PAIRS = "SELECT x.vid AS s, y.vid AS t FROM (SELECT vid, row_number() OVER (ORDER BY vid) AS n FROM v) x JOIN (SELECT vid, row_number() OVER (ORDER BY vid DESC) AS n FROM v) y ON x.n = y.n WHERE x.n <= {n}"


def _pairs(spark, sf, n: int = 6) -> DataFrame:
    # the pairs are a stated query set: the i-th customer from below with the i-th from above
    c = run_sql(spark, sf, "SELECT DISTINCT o_custkey * 16 + 1 AS vid FROM {orders}")
    low, high = (r["vid"] for r in c.orderBy("vid").limit(n).collect()), (r["vid"] for r in c.orderBy(F.desc("vid")).limit(n).collect())
    return spark.createDataFrame(list(zip(low, high)), "s long, t long")


def _distance_sql(n: int) -> str:
    return f"""WITH RECURSIVE {_arcs_cte("cop")}, v AS (SELECT DISTINCT o_custkey * 16 + 1 AS vid FROM orders), pairs AS MATERIALIZED ({_PAIRS.format(n=n)}),
        d(s, vid, depth) USING KEY (s, vid) AS (
            SELECT s, s, 0 FROM pairs
            UNION
            SELECT d.s, x.b, min(d.depth) + 1 FROM d JOIN arcs x ON x.a = d.vid LEFT JOIN recurring.d r ON r.s = d.s AND r.vid = x.b WHERE r.vid IS NULL GROUP BY d.s, x.b)
        SELECT pairs.s, t, depth AS distance FROM pairs LEFT JOIN d ON d.s = pairs.s AND d.vid = t"""


_add("st_distance_pairs", lambda spark, sf: stconn.st_connect_many(view_graph(spark, sf, "cop"), _pairs(spark, sf)).select("s", "t", "distance"), _distance_sql(6))
_add("st_distance_pairs_distributed", lambda spark, sf: stconn.st_connect_many(view_graph(spark, sf, "cop"), _pairs(spark, sf), small=0).select("s", "t", "distance"), _distance_sql(6))
_add("st_one_sided_pairs", lambda spark, sf: stconn.st_connect_many(view_graph(spark, sf, "cop"), _pairs(spark, sf), sided=1).select("s", "t", "distance"), _distance_sql(6))


def _meet_sql(arcs: str, pairs: str) -> str:
    """Distances and visited counts: levels from both ends of each pair, then the sides taken in turn by size."""
    return f"""WITH RECURSIVE {arcs}, pairs AS MATERIALIZED ({pairs}),
        ends AS MATERIALIZED (SELECT s AS v FROM pairs UNION SELECT t FROM pairs),
        d(v, vid, depth) USING KEY (v, vid) AS (
            SELECT v, v, 0 FROM ends
            UNION
            SELECT d.v, x.b, min(d.depth) + 1 FROM d JOIN arcs x ON x.a = d.vid LEFT JOIN recurring.d r ON r.v = d.v AND r.vid = x.b WHERE r.vid IS NULL GROUP BY d.v, x.b),
        size AS MATERIALIZED (SELECT v, depth, CAST(sum(count(*)) OVER (PARTITION BY v ORDER BY depth) AS BIGINT) AS n FROM d GROUP BY v, depth),
        far AS MATERIALIZED (SELECT pairs.s, pairs.t, d.depth AS distance FROM pairs LEFT JOIN d ON d.v = pairs.s AND d.vid = pairs.t),
        turn(s, t, ds, dt) AS (
            SELECT s, t, 0, 0 FROM pairs
            UNION ALL
            SELECT w.s, w.t, CASE WHEN a.n < b.n THEN ds + 1 ELSE ds END, CASE WHEN a.n < b.n THEN dt ELSE dt + 1 END
            FROM turn w JOIN far f ON f.s = w.s AND f.t = w.t JOIN size a ON a.v = w.s AND a.depth = ds JOIN size b ON b.v = w.t AND b.depth = dt
            WHERE ds + dt < coalesce(distance, 1000000)),
        last AS (SELECT s, t, max(ds) AS ds, max(dt) AS dt FROM turn GROUP BY s, t)
        SELECT l.s, l.t, f.distance, (SELECT max(n) FROM size WHERE v = l.s AND depth <= l.ds) AS visited_s, (SELECT max(n) FROM size WHERE v = l.t AND depth <= l.dt) AS visited_t
        FROM last l JOIN far f ON f.s = l.s AND f.t = l.t"""


_COP_PAIRS = f"WITH v AS (SELECT DISTINCT o_custkey * 16 + 1 AS vid FROM orders) {_PAIRS.format(n=6)}"
_add("st_visited_counts", lambda spark, sf: stconn.st_connect_many(view_graph(spark, sf, "cop"), _pairs(spark, sf)).select("s", "t", "visited_s", "visited_t"), f"SELECT s, t, visited_s, visited_t FROM ({_meet_sql(_arcs_cte('cop'), _COP_PAIRS)})")
_add("st_visited_counts_distributed", lambda spark, sf: stconn.st_connect_many(view_graph(spark, sf, "cop"), _pairs(spark, sf), small=0).select("s", "t", "visited_s", "visited_t"), f"SELECT s, t, visited_s, visited_t FROM ({_meet_sql(_arcs_cte('cop'), _COP_PAIRS)})")

#: Pairs on the chain of orders one of which is over 64 apart.
_LONG = "SELECT CAST({a} AS BIGINT) * 16 + 2 AS s, CAST({a} + {d} AS BIGINT) * 16 + 2 AS t"
_FAR = " UNION ALL ".join(_LONG.format(a=a, d=d) for a, d in ((0, 68), (200, 3), (400, 1)))
_add("st_chain_far", lambda spark, sf: stconn.st_connect_many(view_graph(spark, sf, "chain"), spark.sql(_FAR)).select("s", "t", "distance"), f"SELECT s, t, CAST((t - s) // 16 AS INT) AS distance FROM ({_FAR})")

#: Sizes of the uniform random graphs of the size sweep, all of mean degree 8, and the pairs asked for on each.
SWEEP, SWEEP_PAIRS = (1 << 10, 1 << 11, 1 << 12), 20


def sweep_pairs(spark, n: int, pairs: int = SWEEP_PAIRS) -> DataFrame:
    i = F.col("id")
    return spark.range(pairs).select(draw(i, "s42", n).alias("s"), draw(i, "e42", n).alias("t"))


def _sweep(spark, sf):
    out = None
    for n in SWEEP:
        found = stconn.st_connect_many(uniform_random(spark, n, 8), sweep_pairs(spark, n)).select(F.lit(n).cast("long").alias("n"), "s", "t", "distance", "visited_s", "visited_t")
        out = found if out is None else out.union(found)
    return out


def _sweep_sql(n: int) -> str:
    arcs = f"edges AS MATERIALIZED (SELECT {draw_sql('i', 'a42', n)} AS a, {draw_sql('i', 'b42', n)} AS b FROM range({n * 4}) t(i)), arcs AS MATERIALIZED (SELECT DISTINCT a, b FROM (SELECT a, b FROM edges UNION ALL SELECT b, a FROM edges))"
    pairs = f"SELECT DISTINCT {draw_sql('i', 's42', n)} AS s, {draw_sql('i', 'e42', n)} AS t FROM range({SWEEP_PAIRS}) t(i)"
    return f"SELECT CAST({n} AS BIGINT) AS n, s, t, distance, visited_s, visited_t FROM ({_meet_sql(arcs, pairs)})"


_add("st_uniform_sweep", _sweep, " UNION ALL ".join(map(_sweep_sql, SWEEP)))


def _single(search):
    def run(spark, sf):
        g, (s, t) = view_graph(spark, sf, "cop"), _pairs(spark, sf, 1).first()
        return spark.createDataFrame([(s, t, search(g, s, t).distance)], "s long, t long, distance int")

    return run


_add("st_two_sided", _single(stconn.st_connect), _distance_sql(1))
_add("st_one_sided", _single(stconn.st_one_sided), _distance_sql(1))
_add("st_local", _single(stconn.st_on_driver), _distance_sql(1))


def _path(spark, sf):
    g, (s, t) = view_graph(spark, sf, "cop"), _pairs(spark, sf, 1).first()
    found = stconn.st_connect(g, s, t)
    steps = spark.createDataFrame(list(zip(found.path, found.path[1:])), "src long, dst long")
    n = g.arcs.join(steps, ["src", "dst"], "left_semi").distinct().count()
    return spark.createDataFrame([(found.distance, n)], "distance int, valid_steps int")


_add("st_path_valid", _path, f"SELECT distance, distance AS valid_steps FROM ({_distance_sql(1)})")

# generators


def _powerlaw_sql() -> str:
    n, first, at, parts = sum(v for v, _ in POWERLAW_1024), 0, 0, []
    for size, arcs in POWERLAW_1024:
        parts.append(f"SELECT i, {draw_sql('i', 'a42', size)} + {first} AS a, {draw_sql('i', 'b42', n)} AS b FROM range({at}, {at + arcs}) t(i)")
        first, at = first + size, at + arcs
    return " UNION ALL ".join(parts)


#: Generated edges are named by the lines of orders, an edge for each line; uniform ones by the orders.
_LINES, _ORDERS = "SELECT l_orderkey * 8 + l_linenumber AS i FROM {lineitem}", "SELECT o_orderkey AS i FROM {orders}"


def _lines_powerlaw(spark, sf) -> DataFrame:
    return powerlaw_edges_of(run_sql(spark, sf, _LINES))


def _lines_tail_sql() -> str:
    first, upto, cases = 0, 0, ""
    for size, arcs in POWERLAW_1024:
        upto += arcs
        cases += f" WHEN {draw_sql('i', 'l42', sum(a for _, a in POWERLAW_1024))} < {upto} THEN {draw_sql('i', 'a42', size)} + {first}"
        first += size
    return f"CASE{cases} END"


_add("gen_powerlaw_degrees", lambda spark, sf: _lines_powerlaw(spark, sf).groupBy("a").agg(F.count(F.lit(1)).alias("degree")), f"SELECT a, count(*) AS degree FROM (SELECT {_lines_tail_sql()} AS a FROM ({plain_sql(_LINES)})) GROUP BY 1")
_add("gen_uniform_degrees", lambda spark, sf: uniform_random(spark, 4096, ids=run_sql(spark, sf, _ORDERS)).arcs.groupBy("src").agg(F.count(F.lit(1)).alias("degree")), f"WITH e AS (SELECT {draw_sql('i', 'a42', 4096)} AS a, {draw_sql('i', 'b42', 4096)} AS b FROM ({plain_sql(_ORDERS)})) SELECT src, count(*) AS degree FROM (SELECT a AS src FROM e UNION ALL SELECT b FROM e) GROUP BY 1")
_add("gen_types_reciprocal", lambda spark, sf: _lines_powerlaw(spark, sf).groupBy("t_fwd", "t_rev").agg(F.count(F.lit(1)).alias("n")), f"SELECT CAST(f AS INT) AS t_fwd, CAST(99 - f AS INT) AS t_rev, count(*) AS n FROM (SELECT {draw_sql('i', 't42', 100)} AS f FROM ({plain_sql(_LINES)})) GROUP BY ALL")

_add("cc_overrun_powerlaw", lambda spark, sf: methods.connected_components(powerlaw(spark), "overrun").labels.select("vid", "component"), f"""WITH RECURSIVE edges AS MATERIALIZED ({_powerlaw_sql()}), arcs AS MATERIALIZED (SELECT a, b FROM edges UNION ALL SELECT b, a FROM edges),
        cc(vid, component) USING KEY (vid) AS (
            SELECT v, v FROM range({sum(v for v, _ in POWERLAW_1024)}) t(v)
            UNION
            SELECT x.b, min(c.component) FROM cc c JOIN arcs x ON x.a = c.vid JOIN recurring.cc r ON r.vid = x.b WHERE c.component < r.component GROUP BY x.b)
        SELECT vid, component FROM cc""")

# streaming

_add("stream_tumbling", events.tumbling, "SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1")
_add("stream_append_vs_complete", lambda spark, sf: events.tumbling(spark, sf, "append"), "SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1 HAVING start + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
_add("stream_sliding", events.sliding, "SELECT start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2000-01-01') - k * INTERVAL 6 HOUR FOR k IN [0, 1, 2, 3]]) AS start FROM events) GROUP BY ALL")
_add("stream_session", events.session_windows, """SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT user_id, ts, sum(CASE WHEN p IS NULL OR ts >= p + INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g
    FROM (SELECT user_id, ts, event_id, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events)) GROUP BY user_id, g""")
_add("stream_dedup", events.deduplicated, "SELECT DISTINCT user_id, props FROM events")
_WANTED = [("click", 3), ("purchase", 7), ("view", 11)]
_add("stream_typed_filter", lambda spark, sf: events.typed_filter(spark, sf, _WANTED), f"SELECT event_id, event_type, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events WHERE (event_type, CAST(json_extract_string(props, '$.k') AS INT)) IN ({', '.join(map(str, _WANTED))})")
_add("stream_interval_join", events.interval_join, "SELECT c.event_id AS click_id, p.event_id AS purchase_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR")
_add("stream_user_flow", lambda spark, sf: events.user_flow(spark, sf).groupBy("from_type", "to_type").agg(F.count(F.lit(1)).alias("n")), "SELECT a AS from_type, b AS to_type, count(*) AS n FROM (SELECT event_type AS a, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events) WHERE b IS NOT NULL GROUP BY ALL")
_USER_KEY = "SELECT user_id * 16 + 7 AS a, CAST(json_extract_string(props, '$.k') AS BIGINT) * 16 + 8 AS b FROM events WHERE event_type = 'purchase' AND value > 60"
#: The events arrive in three batches by id; the filter of the last one knows the first one's times.
_LATE = """SELECT count(*) AS dropped FROM events WHERE event_id % 10 = 0
    AND date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events WHERE event_id % 10 > 1)"""
_add("stream_late_rows", lambda spark, sf: spark.createDataFrame([(events.late_rows(spark, events.arrivals(spark, sf))[1],)], "dropped long"), _LATE)
_add("stream_components", events.incremental_components, components_sql("geo").replace(plain_sql(VIEWS["geo"]), _USER_KEY))
