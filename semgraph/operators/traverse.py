"""Customisable frontier search.

A search is rounds of one plan: frontier rows join the arcs, the admission rule sorts the candidates into tree
arcs and other arcs, racing writers of one head are folded by a minimum, and the winners are the next frontier.
Hooks are Columns, so a round stays inside generated code.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from enum import Enum

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semgraph.model import SemanticGraph
from semgraph.session import drop_staged, stage_table


class Admission(Enum):
    """When a candidate arc is a tree arc: test and unvisited; test or unvisited; test alone."""

    BOTH = "both"
    EITHER = "either"
    TEST_ONLY = "test_only"


def classify(admission: Admission, visited: Column, test: Column, other_on_fail: bool = False) -> Column:
    """'tree', 'other' or null (nothing) for each candidate."""
    if admission is Admission.BOTH:
        return F.when(test & ~visited, "tree").when(test | F.lit(other_on_fail), "other")
    if admission is Admission.EITHER:
        return F.when(~visited | test, "tree").otherwise("other")
    return F.when(test, "tree").otherwise("other")


@dataclass
class SearchSpec:
    """The visitor: user fields and hooks, all over the columns of a candidate.

    A candidate has src, dst, depth, root and the user fields of its tail, the arc's columns, visited, and the
    head's fields as dst_<field>. `on_root` makes the fields of a root, `on_tree` those that a tree arc gives its
    head, `admit` is the visit test, `order` decides between racing writers. `merge` has, for fields that all
    racing writers share in, the aggregate over their on_tree values (F.min, F.sum, F.collect_set, ...); other
    fields come from the winner. `on_discover` sets fields once a vertex is discovered, from vid, depth, root,
    parent and the fields themselves; roots are discovered too. `on_other` adds columns to other arcs.
    """

    on_root: dict[str, Column] = field(default_factory=dict)
    on_discover: dict[str, Column] = field(default_factory=dict)
    on_tree: dict[str, Column] = field(default_factory=dict)
    on_other: dict[str, Column] = field(default_factory=dict)
    admit: Callable[[], Column] = lambda: F.lit(True)
    order: Callable[[], Column] = lambda: F.lit(0)
    merge: dict[str, Callable[[Column], Column]] = field(default_factory=dict)
    fork: str | None = None  # "path" keeps the ancestors of each row, "parent" (always there) the last of them
    reads_head: bool = False  # whether admit looks at visited or dst_ columns


@dataclass
class Traversal:
    state: DataFrame
    tree_arcs: DataFrame
    other_arcs: DataFrame
    rounds: int
    log: list[dict]


def _directed(arcs: DataFrame, direction: str) -> DataFrame:
    if direction == "out":
        return arcs
    turned = arcs.select(*(F.col({"src": "dst", "dst": "src"}.get(c, c)).alias(c) for c in arcs.columns))
    return turned if direction == "in" else arcs.unionByName(turned)


class _Visited:
    """The state as parts, one for each round. Where a round only adds vertices, nothing is rewritten; every
    few rounds the parts are folded."""

    def __init__(self, first: DataFrame, adds_only: bool):
        self.parts, self.adds_only, self.own = [first], adds_only, False

    def rows(self) -> DataFrame:
        return _union(self.parts)

    def add(self, frontier: DataFrame) -> None:
        if self.adds_only and len(self.parts) < 12:
            self.parts.append(frontier)
            return
        before = self.rows() if self.adds_only else self.rows().join(frontier.select("vid"), "vid", "left_anti")
        whole = stage_table(before.unionByName(frontier), "state")
        if self.own:
            drop_staged(self.parts[0])
        self.parts, self.own = [whole], True


def traverse(g: SemanticGraph, roots: DataFrame, spec: SearchSpec, admission: Admission = Admission.BOTH, *, direction: str = "out", max_rounds: int | None = None, stop_when: Callable[[DataFrame], bool] | None = None, small_frontier: int = 100_000, state: DataFrame | None = None, other_on_fail: bool = False) -> Traversal:
    """Search from all roots(vid) at once. With a state given, its vertices are visited already.

    TEST_ONLY keeps no visited marks: its state has a row for each step of each walk, and max_rounds must be set.
    A frontier of at most small_frontier rows is broadcast to the arcs instead of shuffled. Racing writers are
    folded by a partial aggregate, so a hub gets one row from each task. Other arcs are whatever is not a tree
    arc; they are worked out only where they are read.
    """
    if admission is Admission.TEST_ONLY and max_rounds is None:
        raise ValueError("a search without visited marks needs max_rounds")
    walks = admission is Admission.TEST_ONLY
    fields = list(dict.fromkeys([*spec.on_root, *spec.on_tree, *spec.on_discover]))
    path = ["path"] if spec.fork == "path" else []

    def discovered(rows: DataFrame) -> DataFrame:
        return rows.select(*(spec.on_discover[c].alias(c) if c in spec.on_discover else c for c in rows.columns)) if spec.on_discover else rows

    start = roots.select("vid").distinct()
    if state is not None:
        start = start.join(state, "vid", "left_anti")
    start = start.select("vid", F.lit(0).alias("depth"), F.col("vid").alias("root"), F.lit(None).cast("long").alias("parent"), *(spec.on_root.get(f, F.lit(None)).alias(f) for f in fields), *([F.array("vid").alias("path")] if path else []))
    frontier = stage_table(discovered(start), "frontier")
    known = _Visited(frontier, adds_only=walks or admission is Admission.BOTH)
    if state is not None:
        known.parts.insert(0, state)
    arcs, tree, other, log, round_ = _directed(g.arcs, direction), [], [], [], 0
    extra = [c for c in arcs.columns if c not in ("src", "dst")]
    size = frontier.count()
    while size and (max_rounds is None or round_ < max_rounds) and not (stop_when and stop_when(known.rows())):
        round_ += 1
        tails = frontier.withColumnRenamed("vid", "src").drop("parent")
        cand = arcs.join(F.broadcast(tails) if size <= small_frontier else tails, "src")
        if admission is Admission.BOTH and not other_on_fail and not spec.reads_head:
            cand = cand.filter(spec.admit())  # a failing test needs no look at the state
        if walks:
            cand = cand.withColumn("visited", F.lit(False))
        else:
            heads = known.rows().select(F.col("vid").alias("dst"), F.lit(True).alias("seen"), *(F.col(f).alias(f"dst_{f}") for f in fields))
            cand = cand.join(heads, "dst", "left").withColumn("visited", F.coalesce("seen", F.lit(False))).drop("seen")
        cand = cand.withColumn("class", classify(admission, F.col("visited"), spec.admit(), other_on_fail)).filter("class is not null")
        cand = stage_table(cand.withColumn("_row", F.monotonically_increasing_id()), "round")
        grown = {"vid": F.col("dst"), "depth": (F.col("depth") + 1).cast("int"), "root": F.col("root"), "parent": F.col("src"), **{f: spec.on_tree.get(f, F.col(f) if f in cand.columns else F.lit(None)) for f in fields}, **({"path": F.array_append("path", F.col("dst"))} if path else {})}
        steps = cand.filter("class = 'tree'")
        if walks:
            won = steps.select("_row", *(c.alias(k) for k, c in grown.items()))
        else:
            first = F.struct(spec.order().alias("_order"), "src", *(F.col(c).alias(f"_x{i}") for i, c in enumerate(extra)), "_row", F.struct(*(c.alias(k) for k, c in grown.items())).alias("_new"))
            shared = [fold(spec.on_tree[f]).alias(f) for f, fold in spec.merge.items()]
            won = steps.groupBy("dst").agg(F.min(first).alias("_w"), *shared)
            won = won.select("_w._row", *(F.col(k) if k in spec.merge else F.col(f"_w._new.{k}").alias(k) for k in grown))
        won = stage_table(discovered(won), "frontier")
        tree.append(cand.join(won.select("_row"), "_row", "left_semi").select("src", "dst", *extra, F.lit(round_).alias("round")))
        lost = cand.join(won.select("_row"), "_row", "left_anti")
        other.append(lost.select("src", "dst", *extra, *(c.alias(k) for k, c in spec.on_other.items()), F.lit(round_).alias("round")))
        frontier = won.drop("_row")
        size = frontier.count()
        log.append({"round": round_, "frontier": size})
        if size:
            known.add(frontier)
    none = arcs.limit(0).select("src", "dst", *extra, F.lit(0).alias("round"))
    join = lambda parts, empty: _union(parts) if parts else empty
    return Traversal(known.rows(), join(tree, none), join(other, none), round_, log)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def reach_by_type(g: SemanticGraph, roots: DataFrame, etypes: list[int], column: str = "t_fwd") -> DataFrame:
    """vid, depth of what the roots reach over arcs of the given types only; the test is pushed to the arcs."""
    spec = SearchSpec(admit=lambda: F.col(column).isin(*etypes))
    return traverse(g, roots, spec).state.select("vid", "depth")


def expand_shell(arcs: DataFrame, frontier: DataFrame, visited: DataFrame) -> DataFrame:
    """The next breadth-first shell: vid and the least parent, of heads not visited."""
    heads = arcs.join(frontier.select(F.col("vid").alias("src")), "src").groupBy(F.col("dst").alias("vid")).agg(F.min("src").alias("parent"))
    return heads.join(visited.select("vid"), "vid", "left_anti")


def bfs_levels(g: SemanticGraph, sources: DataFrame, max_depth: int | None = None) -> DataFrame:
    """vid, depth, parent by whole shells."""
    return traverse(g, sources, SearchSpec(), max_rounds=max_depth).state.select("vid", "depth", "parent")


def random_walks(g: SemanticGraph, starts: DataFrame, length: int, seed: int = 42, key: str = "eid") -> DataFrame:
    """walk, pos, vid: one arc at random at each step, by the least md5 of (key, step, seed); ends at sinks."""
    now = stage_table(starts.select(F.col("vid").alias("walk"), "vid", F.lit(0).alias("pos")), "walks")
    steps = [now]
    for step in range(1, length + 1):
        cand = now.join(g.arcs, now["vid"] == g.arcs["src"]).select("walk", "dst", key)
        luck = F.md5(F.concat_ws(":", F.col(key).cast("string"), F.col("walk").cast("string"), F.lit(f"{step}:{seed}")))
        now = stage_table(cand.groupBy("walk").agg(F.min_by("dst", F.struct(luck, "dst")).alias("vid")).withColumn("pos", F.lit(step)), "walks")
        steps.append(now)
    return _union(steps).select("walk", "pos", "vid")
