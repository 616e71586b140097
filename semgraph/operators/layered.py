"""Walk-driven matching through a layered graph.

Layer i holds the arcs with the walk's i-th quadruple whose tail is a head of layer i - 1. Arcs are first cut
down to the walk's quadruples. Where at most SMALL are left, one task does all stages (local_layers.py); else
stages are unrolled a few at a time into one plan, then staged.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from semgraph.model import SemanticGraph
from semgraph.operators import local_layers
from semgraph.operators.typefilter import typed_edges
from semgraph.operators.walks import Arc, Walk, as_frame, concat_tours, euler_tour, random_walk_of
from semgraph.session import drop_staged, stage_table


#: Arcs (rows of four numbers) that one task may hold.
SMALL = 2_000_000


@dataclass
class Layers:
    """arcs(stage, src, dst, eid) of a walk of `length` arcs; `small` if one task may hold them all.

    parts: by stage, the one staged table with the stage's arcs, so that a plan scans it and not all tables.
    """

    arcs: DataFrame
    walk: Walk
    length: int
    small: bool = False
    parts: dict[int, DataFrame] = field(default_factory=dict)

    def at(self, stage: int) -> DataFrame:
        """The arcs of one stage."""
        if self.parts and stage not in self.parts:
            return next(iter(self.parts.values())).limit(0)
        return self.parts.get(stage, self.arcs).filter(F.col("stage") == stage)

    def stage_sizes(self) -> DataFrame:
        """stage, arcs, active (distinct heads) of the stages that have any."""
        return self.arcs.groupBy("stage").agg(F.count(F.lit(1)).alias("arcs"), F.count_distinct("dst").alias("active"))

    def active_rows(self) -> DataFrame:
        """(stage, vid): row 0 has the tails of the first arcs, row i the heads after i arcs."""
        first = self.arcs.filter("stage = 0").select(F.lit(0).alias("stage"), F.col("src").alias("vid"))
        return first.union(self.arcs.select(F.col("stage") + 1, "dst")).distinct()

    def layered_graph(self) -> SemanticGraph:
        """Vertices are (stage, vid) pairs, named by a struct; arcs link consecutive rows."""
        arcs = self.arcs.select(F.struct("stage", F.col("src").alias("vid")).alias("src"), F.struct((F.col("stage") + 1).alias("stage"), F.col("dst").alias("vid")).alias("dst"))
        return SemanticGraph(self.active_rows().select(F.struct("stage", "vid").alias("vid")), arcs)


def _active(arcs: DataFrame, column: str) -> DataFrame:
    return arcs.select(F.col(column).alias("vid")).distinct()


def layered_matches(g: SemanticGraph, walk: Walk, *, prefilter: bool = True, prune: str = "none", checkpoint_every: int = 6, small: int = SMALL) -> Layers:
    """All layers; stops early when no vertex is active.

    Equal parallel arcs count each, for their eids differ. If at most `small` typed arcs are left, one task makes
    the layers; small=0 always takes the distributed way, which gives the same.
    """
    spark, quads = g.arcs.sparkSession, walk.quads()
    typed = g.arcs
    if prefilter and walk.arcs:
        typed = typed_edges(g, as_frame(spark, walk.arcs))
    typed = stage_table(typed.select("src", "dst", "eid", "quad"), "typed")
    if small and typed.count() <= small:
        arcs = stage_table(local_layers.forward(typed, quads), "layers")
        drop_staged(typed)
        out = Layers(arcs, walk, len(quads), arcs.count() <= small)
        return prune_backward(out, checkpoint_every) if prune == "backward" else out
    done: list[DataFrame] = []
    parts: dict[int, DataFrame] = {}
    active = None
    for begin in range(0, len(quads), checkpoint_every):
        group = []
        for i in range(begin, min(begin + checkpoint_every, len(quads))):
            layer = typed.filter(F.col("quad") == quads[i]).select("src", "dst", "eid")
            if active is not None:
                layer = layer.join(active, layer["src"] == active["vid"], "left_semi")
            active = _active(layer, "dst")
            group.append(layer.select(F.lit(i).alias("stage"), "src", "dst", "eid"))
        staged = group[0]
        for layer in group[1:]:
            staged = staged.union(layer)
        staged = stage_table(staged, "layers")
        done.append(staged)
        parts |= dict.fromkeys(range(begin, begin + len(group)), staged)
        last = staged.filter(F.col("stage") == begin + len(group) - 1)
        active = stage_table(_active(last, "dst"), "active")
        if active.isEmpty():
            break
    arcs = done[0] if done else typed.limit(0).select(F.lit(0).alias("stage"), "src", "dst", "eid")
    for more in done[1:]:
        arcs = arcs.union(more)
    out = Layers(arcs, walk, len(quads), parts=parts)
    return prune_backward(out, checkpoint_every) if prune == "backward" else out


def prune_backward(layers: Layers, checkpoint_every: int = 6) -> Layers:
    """Only the arcs that lie on a complete walk: a full reducer from the last row."""
    if layers.small:
        return Layers(stage_table(local_layers.prune(layers.arcs, layers.length), "pruned"), layers.walk, layers.length, True)
    kept, parts, need = [], {}, None
    group: list[DataFrame] = []
    for i in range(layers.length - 1, -1, -1):
        layer = layers.at(i)
        if need is not None:
            layer = layer.join(need, layer["dst"] == need["vid"], "left_semi")
        need = _active(layer, "src")
        group.append(layer)
        if len(group) == checkpoint_every or i == 0:
            part = group[0]
            for more in group[1:]:
                part = part.union(more)
            part = stage_table(part, "pruned")
            need = stage_table(_active(part.filter(F.col("stage") == i), "src"), "need")
            kept.append(part)
            parts |= dict.fromkeys(range(i, i + len(group)), part)
            group = []
    arcs = kept[0] if kept else layers.arcs
    for more in kept[1:]:
        arcs = arcs.union(more)
    return Layers(arcs, layers.walk, layers.length, parts=parts)


def count_matches(layers: Layers, checkpoint_every: int = 6) -> int:
    """The number of walks in the layered graph: path counts summed row by row."""
    if not layers.length:
        return 0
    paths = None
    for i in range(layers.length):
        layer = layers.at(i)
        if paths is None:
            step = layer.groupBy(F.col("dst").alias("vid")).agg(F.count(F.lit(1)).cast("decimal(38,0)").alias("n"))
        else:
            step = layer.join(paths, layer["src"] == paths["vid"]).groupBy(F.col("dst").alias("vid")).agg(F.sum("n").cast("decimal(38,0)").alias("n"))
        paths = stage_table(step, "paths") if i % checkpoint_every == checkpoint_every - 1 else step
    return int(paths.agg(F.sum("n")).first()[0] or 0)


def _found(layers: Layers, paths: DataFrame) -> DataFrame:
    """Walks of local_layers with the target's arcs beside them."""
    names = layers.arcs.sparkSession.createDataFrame([(i, a[0], a[1]) for i, a in enumerate(layers.walk.arcs)], "pos int, target_src long, target_dst long")
    return stage_table(paths.join(F.broadcast(names), "pos").select("match", "pos", "target_src", "target_dst", "src", "dst", "eid", "score"), "match")


def _rows(spark, layers: Layers, paths: list[list[tuple[int, int, int]]]) -> DataFrame:
    """match, pos, target_src, target_dst, src, dst, eid."""
    flat = [(m, i, a[0], a[1], *arc) for m, path in enumerate(paths) for i, (a, arc) in enumerate(zip(layers.walk.arcs, path))]
    return spark.createDataFrame(flat, "match int, pos int, target_src long, target_dst long, src long, dst long, eid long")


def extract_match(layers: Layers, *, starts: str = "first", limit: int = 1) -> DataFrame:
    """The first `limit` walks by the least arc (src, dst, eid) at each step, from the least start or from all starts."""
    spark = layers.arcs.sparkSession
    if layers.small:
        return _found(layers, local_layers.first_walks(layers.arcs, layers.length, starts, limit)).drop("score")
    pruned = prune_backward(layers)
    paths = None
    for i in range(layers.length):
        step = pruned.at(i).select("src", "dst", "eid")
        if paths is None:
            grown = step.select("dst", F.array(F.struct("src", "dst", "eid")).alias("path"))
            if starts == "first":
                least = step.agg(F.min("src").alias("s")).first()["s"]
                grown = grown.filter(F.col("path")[0]["src"] == least)
        else:
            tip = paths.select(F.col("dst").alias("src"), "path")
            grown = step.join(tip, "src").select("dst", F.array_append("path", F.struct("src", "dst", "eid")).alias("path"))
        grown = grown.orderBy("path").limit(limit)
        paths = stage_table(grown, "paths") if i % 8 == 7 else grown
    if paths is None:
        return _rows(spark, layers, [])
    found = sorted(([tuple(a) for a in r["path"]] for r in paths.select("path").collect()))
    return _rows(spark, layers, found[:limit])


def revisits(stage: int, names: list[int], seen: Column, head: Column) -> Column:
    """The default measure of closeness: a target vertex met again counts 1 if its image is the last one, else -1;
    a new one counts -1 if its image is taken."""
    earlier = [j for j in range(stage + 1) if names[j] == names[stage + 1]]
    if earlier:
        return F.when(seen[earlier[-1]] == head, 1).otherwise(-1)
    return F.when(F.array_contains(seen, head), -1).otherwise(0)


def extract_best(layers: Layers, beam: int = 4, metric: Callable[[int, list[int], Column, Column], Column] | None = None) -> tuple[DataFrame, int]:
    """The walk of the highest score by a beam of `beam` per (stage, vertex), and the score; ties by vertices.

    metric(stage, names, seen, head) is what the stage's arc adds to the score: names are the target's vertices
    along the walk, seen the images of names[0] to names[stage], head the image of names[stage + 1]. The
    default is revisits().
    """
    spark, names = layers.arcs.sparkSession, layers.walk.vertices()
    if layers.small and metric is None:
        rows = _found(layers, local_layers.best_walk(layers.arcs, names, beam))
        top = rows.agg(F.max("score")).first()[0]
        return rows.drop("score"), int(top or 0)
    metric = metric or revisits
    pruned = prune_backward(layers)
    paths, old = None, None
    for i in range(layers.length):
        step = pruned.at(i).select("src", "dst", "eid")
        if paths is None:
            grown = step.select("dst", F.array("src", "dst").alias("seen"), F.array("eid").alias("path"))
            grown = grown.withColumn("score", metric(0, names, F.slice("seen", 1, 1), F.col("dst")).cast("long"))
        else:
            tip = paths.select(F.col("dst").alias("src"), "seen", "path", "score")
            gain = metric(i, names, F.col("seen"), F.col("dst"))
            grown = step.join(tip, "src").select("dst", F.array_append("seen", F.col("dst")).alias("seen"), F.array_append("path", F.col("eid")).alias("path"), (F.col("score") + gain).alias("score"))
        order = F.row_number().over(Window.partitionBy("dst").orderBy(F.desc("score"), F.col("seen")))
        grown = grown.withColumn("place", order).filter(F.col("place") <= beam).drop("place")
        paths = grown
        if i % 4 == 3:
            paths = stage_table(grown, "beam")
            if old is not None:
                drop_staged(old)
            old = paths
    if paths is None:
        return _rows(spark, layers, []), 0
    best = paths.orderBy(F.desc("score"), "seen").limit(1).collect()
    return (_rows(spark, layers, [list(zip(best[0]["seen"], best[0]["seen"][1:], best[0]["path"]))]), best[0]["score"]) if best else (_rows(spark, layers, []), 0)


def match_quality(match: DataFrame, target: list[Arc]) -> DataFrame:
    """For each match: consistent and conflicting target vertices, distinct edges, covered target arcs, exact."""
    ends = match.select("match", F.col("target_src").alias("t"), F.col("src").alias("v")).union(match.select("match", "target_dst", "dst")).distinct()
    images = ends.groupBy("match", "t").agg(F.count(F.lit(1)).alias("images"), F.min("v").alias("v"))
    vertices = images.groupBy("match").agg(F.sum(F.when(F.col("images") == 1, 1).otherwise(0)).alias("consistent_vertices"), F.sum(F.when(F.col("images") > 1, 1).otherwise(0)).alias("conflicting_vertices"), F.count_distinct("v").alias("distinct_images"), F.count(F.lit(1)).alias("targets"))
    edges = match.groupBy("match").agg(F.count_distinct("eid").alias("distinct_edges"), F.count_distinct("target_src", "target_dst").alias("covered_arcs"))
    wanted = len({(a[0], a[1]) for a in target})
    exact = (F.col("conflicting_vertices") == 0) & (F.col("distinct_images") == F.col("targets")) & (F.col("covered_arcs") == wanted)
    return vertices.join(edges, "match").select("match", "consistent_vertices", "conflicting_vertices", "distinct_edges", "covered_arcs", exact.alias("exact"))


def match_conflicts(match: DataFrame) -> DataFrame:
    """match, target, images, distinct: the vertices that each target vertex was mapped to, in order, and how many."""
    ends = match.select("match", F.col("target_src").alias("target"), F.col("src").alias("v")).union(match.select("match", "target_dst", "dst"))
    return ends.groupBy("match", "target").agg(F.sort_array(F.collect_set("v")).alias("images")).withColumn("distinct", F.size("images"))


@dataclass
class Match:
    rows: DataFrame
    quality: DataFrame
    layers: Layers
    typed_arcs: int
    seconds: dict[str, float]

    def filter_share(self) -> float:
        """The part of the time that the compound type filter takes."""
        return self.seconds["filter"] / max(sum(self.seconds.values()), 1e-9)


def find_subgraph(g: SemanticGraph, target: list[Arc], *, walk: str = "euler", length: int = 120, repeats: int = 2, seed: int = 42, max_edges: int = 10**7, best: bool = False, small: int = SMALL) -> Match | None:
    """Walk, filter, layers, extraction, quality; None if the filter leaves more than max_edges arcs."""
    spark, marks = g.arcs.sparkSession, [time.time()]
    way = {"euler": lambda: euler_tour(target), "random": lambda: random_walk_of(target, length, seed), "concat": lambda: concat_tours(target, repeats, seed)}[walk]()
    typed = stage_table(typed_edges(g, as_frame(spark, target)), "typed")
    n = typed.count()
    marks.append(time.time())
    if n > max_edges:
        return None
    layers = layered_matches(SemanticGraph(g.vertices, typed), way, prefilter=False, small=small)
    marks.append(time.time())
    rows = extract_best(layers)[0] if best else extract_match(layers)
    marks.append(time.time())
    return Match(rows, match_quality(rows, target), layers, n, dict(zip(("filter", "layers", "extract"), (b - a for a, b in zip(marks, marks[1:])))))
