"""Component labelling: three phases, overrun, hook and shortcut, propagation, serial, and a choice among them."""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semgraph.components.flood import flood, start_state
from semgraph.components.result import SMALL, ComponentResult, canonical_labels, renamed
from semgraph.components.star import label_star_contraction
from semgraph.model import SemanticGraph
from semgraph.operators.hotjoin import join_unique
from semgraph.operators.sweep import split_by_degree
from semgraph.session import drop_staged, stage_table
from semgraph.sources.layouts import with_layout


def _roots(g: SemanticGraph, hub_mode: str, top: int) -> list[DataFrame]:
    """Root sets in the order in which their searches start; the last is every vertex."""
    if hub_mode == "none":
        return [g.vertices]
    hubs = split_by_degree(g, top=top).select("vid")
    if hub_mode == "serial":
        return [hubs.filter(F.col("vid") == r["vid"]) for r in hubs.collect()] + [g.vertices]
    return [hubs, g.vertices]


def _cover(g: SemanticGraph, arcs: DataFrame, roots: list[DataFrame], *, overrun: bool, rank: DataFrame | None, max_rounds: int | None, shortcut_every: int | None, log: list) -> tuple[DataFrame, int]:
    state, rounds = None, 0
    for own in roots:
        fresh = start_state(g.vertices, own, rank)
        if state is not None:
            mine = fresh.withColumnsRenamed({"p": "fp", "label": "fl"})
            fresh = state.join(mine, "vid").select("vid", F.coalesce("p", "fp").alias("p"), F.coalesce("label", "fl").alias("label"))
        state, n = flood(arcs, fresh, overrun=overrun, max_rounds=max_rounds, shortcut_every=shortcut_every, log=log)
        rounds += n
    return state, rounds


def label_overrun(g: SemanticGraph, *, order: str = "min", hub_mode: str = "joint", top: int = 1, shortcut_every: int | None = None, max_rounds: int | None = None) -> ComponentResult:
    """One phase: where searches meet the lesser label goes on. order: min or max id, or degree (hubs win)."""
    rank = None
    if order == "max":
        rank = g.vertices.select("vid", (-F.col("vid")).alias("p"))
    elif order == "degree":
        rank = g.arcs.groupBy(F.col("src").alias("vid")).agg((-F.count(F.lit(1))).alias("p"))
    elif order != "min":
        raise ValueError(order)
    arcs, log, began = stage_table(g.arcs.select("src", "dst").distinct(), "arcs"), [], time.time()
    g = SemanticGraph(stage_table(g.vertices.select("vid").distinct(), "vertices"), arcs)
    state, rounds = _cover(g, arcs, _roots(g, hub_mode, top), overrun=True, rank=rank, max_rounds=max_rounds, shortcut_every=shortcut_every, log=log)
    return ComponentResult(state.select("vid", F.col("label").alias("component")), rounds, 0, {"flood": time.time() - began}, log)


def label_three_phase(g: SemanticGraph, *, hub_mode: str = "joint", top: int = 1, cover_rounds: int | None = None, relabel: str = "join", layout: str = "edges") -> ComponentResult:
    """Partial labels by a cover, components of the pairs of labels that meet, then new labels.

    cover_rounds bounds the floods; the pair set absorbs the rest. relabel: join (look the leader up) or search
    (one search from each leader). layout is that of the adjacency the floods read.
    """
    arcs = stage_table(with_layout(g.arcs, layout), "arcs")
    g = SemanticGraph(stage_table(g.vertices.select("vid").distinct(), "vertices"), arcs)
    log, marks = [], [time.time()]
    state, rounds = _cover(g, arcs, _roots(g, hub_mode, top), overrun=False, rank=None, max_rounds=cover_rounds, shortcut_every=None, log=log)
    labels = state.select("vid", "label")
    a, b = labels.toDF("src", "sl"), labels.toDF("dst", "dl")
    pairs = stage_table(arcs.join(a, "src").join(b, "dst").filter("sl <> dl").select(F.least("sl", "dl").alias("src"), F.greatest("sl", "dl").alias("dst")).distinct(), "pairs")
    n = pairs.count()
    marks.append(time.time())
    if n:
        merged = label_hook_shortcut(pairs)
        rounds += merged.rounds
        leader = merged.labels.withColumnsRenamed({"vid": "label", "component": "leader"})
    else:
        leader = pairs.select(F.col("src").alias("label"), F.col("dst").alias("leader"))
    marks.append(time.time())
    if relabel == "join":
        labels = stage_table(labels.withColumnRenamed("label", "component"), "partial")
        sizes = labels.groupBy("component").agg(F.count(F.lit(1)).alias("n"))
        names = sizes.join(leader.withColumnRenamed("label", "component"), "component", "left").select("component", F.coalesce("leader", "component").alias("name"), "n")
        out = renamed(labels, stage_table(names, "names"))
    else:
        own = labels.select("label").distinct().join(leader, "label", "left").select(F.coalesce("leader", "label").alias("vid")).distinct()
        found, more = flood(arcs, start_state(g.vertices, own), overrun=False, log=log)
        out, rounds = found.select("vid", F.col("label").alias("component")), rounds + more
    out = stage_table(out, "labels")
    marks.append(time.time())
    return ComponentResult(out, rounds, n, dict(zip(("cover", "pairs", "relabel"), (y - x for x, y in zip(marks, marks[1:])))), log)


def label_hook_shortcut(edges: DataFrame, max_rounds: int = 60) -> ComponentResult:
    """Roots hook to the least neighbouring root, then pointers jump until every tree is a star."""
    edges = stage_table(edges.select("src", "dst").filter("src is not null and dst is not null").distinct(), "edges")
    ends = edges.select(F.col("src").alias("vid")).union(edges.select("dst")).distinct()
    parent = stage_table(ends.select("vid", F.col("vid").alias("parent")), "parent")
    log = []
    for round_ in range(1, max_rounds + 2):
        if round_ > max_rounds:
            raise RuntimeError(f"roots still hook after {max_rounds} rounds")
        p, q = parent.toDF("src", "ps"), parent.toDF("dst", "pd")
        meet = stage_table(edges.join(p, "src").join(q, "dst").filter("ps <> pd").select(F.greatest("ps", "pd").alias("vid"), F.least("ps", "pd").alias("low")).groupBy("vid").agg(F.min("low").alias("low")), "meet")
        n = meet.count()
        log.append({"round": round_, "roots_hooked": n})
        if not n:
            break
        parent = stage_table(parent.join(meet, "vid", "left").select("vid", F.coalesce("low", "parent").alias("parent")), "parent")
        while True:
            # a parent of many children is looked up once, and only those whose parent moves are written
            used = parent.groupBy("parent").agg(F.count(F.lit(1)).alias("n"))
            up = stage_table(used.join(parent.toDF("parent", "grand"), "parent").select("parent", "n", "grand"), "up")
            if up.filter("grand <> parent").isEmpty():
                break
            jumped = stage_table(join_unique(parent, up, ["parent"], "n", small=SMALL).select("vid", F.col("grand").alias("parent")), "parent")
            drop_staged(parent)
            drop_staged(up)
            parent = jumped
    return ComponentResult(parent.select("vid", F.col("parent").alias("component")), len(log), log=log)


def label_propagation(g: SemanticGraph, max_rounds: int | None = None) -> ComponentResult:
    """Baseline: every vertex takes the least label around it, each round."""
    log: list = []
    arcs = stage_table(g.arcs.select("src", "dst").distinct(), "arcs")
    state, rounds = flood(arcs, start_state(g.vertices, g.vertices), overrun=True, max_rounds=max_rounds, log=log)
    return ComponentResult(state.select("vid", F.col("label").alias("component")), rounds, log=log)


def union_find(pairs) -> dict[int, int]:
    """Least member of the set of each id that the pairs name."""
    root: dict[int, int] = {}
    for a, b in pairs:
        x, y = a, b
        for z in (x, y):
            root.setdefault(z, z)
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        while root[y] != y:
            root[y] = root[root[y]]
            y = root[y]
        root[max(x, y)] = min(x, y)
    for v in root:
        r = v
        while root[r] != r:
            r = root[r]
        root[v] = r
    return root


def spanning_links(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(vertex, least vertex of its set) for all that are not the least: union-find over arrays."""
    ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    a, b, root = at[: len(a)], at[len(a) :], np.arange(len(ids))
    while len(a):
        a, b = root[a], root[b]
        apart = a != b
        a, b = a[apart], b[apart]
        np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
        while (up := root[root] != root).any():
            root[up] = root[root[up]]
    moved = np.flatnonzero(root != np.arange(len(root)))
    return ids[moved], ids[root[moved]]


def _forests(batches, cut: int = 2_000_000):
    """The links of each `cut` edges or so of a task."""
    def solved():
        links = spanning_links(*(np.concatenate([b.column(c).to_numpy() for b in held]) for c in (0, 1)))
        return pa.RecordBatch.from_arrays([pa.array(c) for c in links], ["src", "dst"])

    held, size = [], 0
    for batch in batches:
        held.append(batch)
        size += batch.num_rows
        if size >= cut:
            yield solved()
            held, size = [], 0
    if held:
        yield solved()


def label_serial(edges: DataFrame, limit: int = 2_000_000) -> ComponentResult:
    """Baseline: sequential union-find on the driver, up to `limit` different edges.

    Beyond that no single process holds the edges: each task has its own union-find, and star contraction joins
    the tasks' forests. Vertices with loops alone are left out there, as ends without an edge to others.
    """
    spark = edges.sparkSession
    once = stage_table(edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).filter("a is not null").distinct(), "edges")
    if once.count() > limit:
        return label_star_contraction(once.filter("b is not null").mapInArrow(_forests, "src long, dst long"))
    root = union_find((r[0], r[1]) for r in once.toLocalIterator())
    table = pa.table({"vid": pa.array(root.keys(), pa.int64()), "component": pa.array(root.values(), pa.int64())})
    return ComponentResult(spark.createDataFrame(table), 1)


def choose(g: SemanticGraph, probe_rounds: int = 6) -> str:
    """'overrun' where a bounded flood from a hub reaches most of what it will, else 'star' (long chains)."""
    arcs = stage_table(g.arcs.select("src", "dst").distinct(), "arcs")
    log: list = []
    flood(arcs, start_state(g.vertices, split_by_degree(SemanticGraph(g.vertices, arcs), top=1)), overrun=False, max_rounds=probe_rounds, log=log)
    return "overrun" if not log or log[-1]["changed"] == 0 or log[-1]["changed"] < max(x["changed"] for x in log) / 2 else "star"


def connected_components(g: SemanticGraph, method: str = "auto", **options) -> ComponentResult:
    """(vid, component) of every vertex, the component named by its least vertex."""
    if method == "auto":
        method = choose(g)
    if method in ("star", "hook", "serial"):
        run = {"star": label_star_contraction, "hook": label_hook_shortcut, "serial": label_serial}[method]
        found = run(g.arcs, **options)
        all_ = g.vertices.select("vid").join(found.labels, "vid", "left").select("vid", F.coalesce("component", "vid").alias("component"))
        found.labels = all_
    else:
        run = {"overrun": label_overrun, "three_phase": label_three_phase, "propagation": label_propagation}[method]
        found = run(g, **options)
    found.labels = canonical_labels(found.labels)
    return found
