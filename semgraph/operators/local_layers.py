"""Layered matching inside one task, for typed arcs whose number was checked beforehand.

A target's typed arcs are few against the graph, yet a walk has over a hundred stages, each of which would cost
a distributed round. Below a stated number of arcs the whole search is done by array operations in one task; the
results are those of the distributed form.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

ARC = "stage int, src long, dst long, eid long"


def in_one_task(df: DataFrame, solve: Callable[[dict[str, np.ndarray]], pa.RecordBatch], schema: str) -> DataFrame:
    """solve over all rows of df, whose size the caller has checked, as arrays by column."""
    names = df.columns

    def run(batches):
        held = [b for b in batches if b.num_rows]
        columns = {n: np.concatenate([np.empty(0, np.int64), *(b.column(n).to_numpy(zero_copy_only=False) for b in held)]).astype(np.int64) for n in names}
        yield solve(columns)

    return df.repartition(1).mapInArrow(run, schema)


def _batch(columns: dict[str, np.ndarray], kinds: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns.values(), kinds)], list(columns))


def _layer_batch(layers: list[dict[str, np.ndarray]]) -> pa.RecordBatch:
    stage = [np.full(len(x["src"]), i) for i, x in enumerate(layers)]
    join = lambda parts: np.concatenate([np.empty(0, np.int64), *parts])
    return _batch({"stage": join(stage), **{c: join([x[c] for x in layers]) for c in ("src", "dst", "eid")}}, [pa.int32(), *[pa.int64()] * 3])


def forward(typed: DataFrame, quads: list[int]) -> DataFrame:
    """The arcs of every layer of typed(src, dst, eid, quad)."""

    def solve(x):
        of = {q: np.flatnonzero(x["quad"] == q) for q in set(quads)}
        layers, active = [], None
        for q in quads:
            own = of[q] if active is None else of[q][np.isin(x["src"][of[q]], active)]
            active = np.unique(x["dst"][own])
            layers.append({c: x[c][own] for c in ("src", "dst", "eid")})
            if not len(active):
                break
        return _layer_batch(layers)

    return in_one_task(typed.select("src", "dst", "eid", "quad"), solve, ARC)


def _split(x: dict[str, np.ndarray], length: int) -> list[dict[str, np.ndarray]]:
    order = np.lexsort((x["eid"], x["dst"], x["src"], x["stage"]))
    at = np.searchsorted(x["stage"][order], np.arange(length + 1))
    return [{c: x[c][order[a:b]] for c in ("src", "dst", "eid")} for a, b in zip(at, at[1:])]


def _pruned(layers: list[dict[str, np.ndarray]]) -> list[dict[str, np.ndarray]]:
    out, need = [], None
    for x in reversed(layers):
        if need is not None:
            keep = np.isin(x["dst"], need)
            x = {c: v[keep] for c, v in x.items()}
        need = np.unique(x["src"])
        out.append(x)
    return out[::-1]


def prune(arcs: DataFrame, length: int) -> DataFrame:
    """The arcs on complete walks of arcs(stage, src, dst, eid)."""
    return in_one_task(arcs.select("stage", "src", "dst", "eid"), lambda x: _layer_batch(_pruned(_split(x, length))), ARC)


def _extend(layer: dict[str, np.ndarray], tips: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(path, arc) for every arc of a layer, sorted by src, that leaves the tip of a path."""
    lo, hi = np.searchsorted(layer["src"], tips, "left"), np.searchsorted(layer["src"], tips, "right")
    path = np.repeat(np.arange(len(tips)), hi - lo)
    return path, np.arange(len(path)) - np.repeat(np.cumsum(hi - lo) - (hi - lo), hi - lo) + np.repeat(lo, hi - lo)


MATCH = "match int, pos int, src long, dst long, eid long, score long"


def _paths_batch(paths: list[list[tuple[int, int, int]]], scores: list[int]) -> pa.RecordBatch:
    flat = [(m, i, *arc, s) for m, (p, s) in enumerate(zip(paths, scores)) for i, arc in enumerate(p)]
    columns = dict(zip(("match", "pos", "src", "dst", "eid", "score"), map(np.array, zip(*flat)) if flat else [np.empty(0, np.int64)] * 6))
    return _batch(columns, [pa.int32(), pa.int32(), *[pa.int64()] * 4])


def first_walks(arcs: DataFrame, length: int, starts: str, limit: int) -> DataFrame:
    """The first `limit` complete walks by (src, dst, eid) of each arc in turn."""

    def solve(x):
        layers = _pruned(_split(x, length))
        if not length or not len(layers[0]["src"]):
            return _paths_batch([], [])
        first = [tuple(int(layers[0][c][i]) for c in ("src", "dst", "eid")) for i in range(len(layers[0]["src"]))]
        if starts == "first":
            first = [a for a in first if a[0] == first[0][0]]
        paths = [[a] for a in sorted(first)[:limit]]
        for layer in layers[1:]:
            grown = []
            for p in paths:  # in order, and each has a next arc: the first `limit` are found at once
                for i in _extend(layer, np.array([p[-1][1]]))[1][: limit - len(grown)]:
                    grown.append([*p, tuple(int(layer[c][i]) for c in ("src", "dst", "eid"))])
                if len(grown) == limit:
                    break
            paths = grown
        return _paths_batch(paths, [0] * len(paths))

    return in_one_task(arcs.select("stage", "src", "dst", "eid"), solve, MATCH)


def best_walk(arcs: DataFrame, names: list[int], beam: int) -> DataFrame:
    """The walk of the highest score by a beam for each (stage, head), as Layers' extract_best scores it."""
    length = len(names) - 1

    def solve(x):
        layers = _pruned(_split(x, length))
        if length < 1 or not len(layers[0]["src"]):
            return _paths_batch([], [])
        a = layers[0]
        seen = np.column_stack([a["src"], a["dst"]])
        score = np.where(a["src"] == a["dst"], 1, -1) if names[0] == names[1] else np.zeros(len(seen), np.int64)
        arc, up = [np.arange(len(seen))], []
        for i in range(length):
            if i:
                layer = layers[i]
                path, at = _extend(layer, seen[:, -1])
                dst = layer["dst"][at]
                earlier = [j for j in range(i + 1) if names[j] == names[i + 1]]
                gain = np.where(seen[path, earlier[-1]] == dst, 1, -1) if earlier else -(seen[path] == dst[:, None]).any(1).astype(np.int64)
                score, seen = score[path] + gain, np.column_stack([seen[path], dst])
                up.append(path)
                arc.append(at)
            rank = np.lexsort(seen.T[::-1])  # by the whole sequence of vertices
            place = np.empty(len(rank), np.int64)
            place[rank] = np.arange(len(rank))
            order = np.lexsort((place, -score, seen[:, -1]))
            heads = seen[order, -1]
            start = np.concatenate(([0], np.flatnonzero(heads[1:] != heads[:-1]) + 1))
            nth = np.arange(len(order)) - np.repeat(start, np.diff(np.append(start, len(order))))
            keep = order[nth < beam]
            score, seen, arc[-1] = score[keep], seen[keep], arc[-1][keep]
            if up:
                up[-1] = up[-1][keep]
        top = min(range(len(score)), key=lambda j: (-score[j], tuple(seen[j])))
        best, walk, j = int(score[top]), [], top
        for i in range(length - 1, -1, -1):
            walk.append(tuple(int(layers[i][c][arc[i][j]]) for c in ("src", "dst", "eid")))
            j = up[i - 1][j] if i else j
        return _paths_batch([walk[::-1]], [best])

    return in_one_task(arcs.select("stage", "src", "dst", "eid"), solve, MATCH)
