"""Near-duplicates: SimHash finds and gates the pairs, shingle multisets decide.

A text is the set of its marks: the j-th copy of a shingle is a mark of its own, so overlaps of sets are those
of multisets. Equal sets fold into one node. Pairs are found in two ways. The first is the SimHash search of
simhash.py: the 64-bit fingerprints' blocks, all pairs within NEAR bits. Pairs near t differ in more bits than any
affordable number of blocks allows, so a second search adds to it: two sets of similarity t share one of their first m -
ceil(t m) + 1 marks in any common order, so nodes meet at those marks, at most LEAST of them in hash order, and sizes
and 256-bit fingerprints part strangers there. What either finds hangs together in gate components, which hold all
pairs at or over t. Inside each, similarity is computed from the texts. Large groups are cut into tiles and each pair of
tiles is a group of its own: nothing is capped, and only spanning links leave a task.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType, StructField, StructType

from semgraph.components.star import label_star_contraction
from semgraph.llm.common import doc_rows, parts_for
from semgraph.llm.simhash import _MIX, _mixed, close_links, majority, shingle_hashes
from semgraph.operators.hotjoin import join_unique
from semgraph.session import stage_table

#: The SimHash search: all pairs whose first fingerprint words differ by NEAR bits, from BLOCKS blocks CHOOSE of which make a key.
NEAR, BLOCKS, CHOOSE = 3, 6, 3
#: A pair of similarity t has no mark in common among the LEAST first with chance (1 - t) ** LEAST: 7e-12 at 0.8.
LEAST = 16
#: Bits of 256 that may differ: at similarity 0.8, 39 +- 6 are expected, for sets of at most SMALL marks up to 48.
RADIUS, SMALL, SMALL_RADIUS = 64, 16, 80
_WORDS = 4
_ROUNDING = 1e-9


def marks(text: str | None, k: int) -> np.ndarray:
    """The sorted set that stands for the multiset of k-word shingles."""
    h = np.sort(shingle_hashes(text, k))
    starts = np.flatnonzero(np.concatenate(([True], h[1:] != h[:-1]))) if len(h) else np.empty(0, np.int64)
    if len(starts) == len(h):
        return h
    nth = (np.arange(len(h)) - np.repeat(starts, np.diff(np.append(starts, len(h))))).astype(np.uint64)
    return np.sort(np.where(nth > 0, _mixed(h + nth * np.uint64(_MIX[2]), 1), h))


def _find(root: np.ndarray, i: int) -> int:
    while root[i] != i:
        root[i] = root[root[i]]
        i = root[i]
    return i


def _union(root: np.ndarray, i: int, j: int) -> None:
    a, b = _find(root, i), _find(root, j)
    root[max(a, b)] = min(a, b)


def _moved(root: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    moved = np.flatnonzero(root != np.arange(len(root)))
    return moved, np.array([_find(root, i) for i in moved.tolist()], np.int64)


def gate_links(keys: np.ndarray, sizes: np.ndarray, fps: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links (row, root) among rows of equal key, sorted by key and size, that sizes and bits allow."""
    n = len(keys)
    root = np.arange(n)
    live, shift = np.arange(n - 1), 1
    while len(live):
        live = live[live + shift < n]
        live = live[(keys[live] == keys[live + shift]) & (sizes[live] >= threshold * sizes[live + shift] - _ROUNDING)]
        ask = live[root[live] != root[live + shift]]
        limit = np.where(sizes[ask] <= SMALL, SMALL_RADIUS, RADIUS)
        for i in ask[np.bitwise_count(fps[ask] ^ fps[ask + shift]).sum(1) <= limit].tolist():
            _union(root, i, i + shift)
        shift += 1
    return _moved(root)


def alike_links(sets: list[np.ndarray], threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links (row, root) among sets whose similarity is at least threshold; all pairs count."""
    n = len(sets)
    root, heads = np.arange(n), []
    for i, own in enumerate(sets):
        for j in heads[:4]:
            common = len(np.intersect1d(own, sets[j], assume_unique=True))
            if common >= threshold * (len(own) + len(sets[j]) - common) - _ROUNDING:
                _union(root, i, j)
                break
        else:
            heads.append(i)
    if len(heads) > 1:
        # a pair of different groups has an end outside the largest: those are held against all, by postings
        groups = np.array([_find(root, i) for i in range(n)])
        sizes = np.array([len(x) for x in sets])
        at = np.concatenate(([0], np.cumsum(sizes)))
        mark = np.unique(np.concatenate(sets), return_inverse=True)[1]
        doc = np.repeat(np.arange(n), sizes)[np.argsort(mark, kind="stable")]
        df = np.bincount(mark)
        first = np.cumsum(df) - df
        for i in np.flatnonzero(groups != np.argmax(np.bincount(groups))).tolist():
            own = mark[at[i] : at[i + 1]]
            spot = np.arange(df[own].sum()) + np.repeat(first[own] - (np.cumsum(df[own]) - df[own]), df[own])
            common = np.bincount(doc[spot], minlength=n)
            for j in np.flatnonzero((common >= threshold * (sizes[i] + sizes - common) - _ROUNDING) & (common > 0)).tolist():
                _union(root, i, j)
    return _moved(root)


def _by_group(batches, cut: int):
    """Lists of batches that hold whole runs of the first column, about `cut` rows each where runs allow."""
    held, size = [], 0
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        size += batch.num_rows
        last = batch.column(0)[batch.num_rows - 1].as_py()
        if size < cut or held[0].column(0)[0].as_py() == last:
            continue
        begin = int(np.searchsorted(batch.column(0).to_numpy(), last))
        done = [*held[:-1], batch.slice(0, begin)]
        if begin or held[-2].column(0)[held[-2].num_rows - 1].as_py() != last:
            yield done
            held, size = [batch.slice(begin)], batch.num_rows - begin
    if held:
        yield held


def _tiled(rows: DataFrame, node: str, tiles: str, *group: str) -> DataFrame:
    """rows with a column g: the group, or each pair of its tiles that the node's own tile is in."""
    t = F.col(tiles).cast("int")
    own = F.pmod(F.xxhash64(node), t).cast("int")
    pair = F.when(t <= 1, F.array(F.lit(0))).otherwise(F.transform(F.sequence(F.lit(0), t - 1), lambda o: F.least(own, o) * t + F.greatest(own, o)))
    return rows.withColumn("pair", F.explode(pair)).withColumn("g", F.xxhash64(*group, "pair"))


def _links(*columns):
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], ["src", "dst"])


def simhash_links(nodes: DataFrame, tile: int = 4096) -> DataFrame:
    """src, dst that connect the nodes (node, _f0) whose first fingerprint words differ by at most NEAR bits."""
    named = stage_table(nodes.select("node", F.col("_f0").alias("f0")), "fingerprints")
    first = stage_table(named.groupBy("f0").agg(F.min("node").alias("least"), F.count(F.lit(1)).alias("copies")), "prints")
    links = close_links(first.select(F.col("least").alias("node"), "f0"), words=1, radius=NEAR, blocks=BLOCKS, choose=CHOOSE, tile=tile)
    # nodes of one fingerprint: a link each to the least of them
    equal = join_unique(named, first.filter("copies > 1"), ["f0"], "copies").filter("node <> least").select(F.col("node").alias("src"), F.col("least").alias("dst"))
    return links.union(equal)


def _gate_components(nodes: DataFrame, threshold: float, tile: int) -> DataFrame:
    """vid, component of the nodes that SimHash finds close, or that share a mark with one they may be alike to."""
    names = [f"_f{i}" for i in range(_WORDS)]
    keyed = nodes.select(F.explode("_least").alias("mark"), "node", "_size", *names)
    often = keyed.groupBy("mark").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("mark", "n", F.ceil(F.col("n") / tile).alias("tiles"))
    # a passage may be in much of the texts
    grouped = _tiled(join_unique(keyed, stage_table(often, "marks_often"), ["mark"], "n"), "node", "tiles", "mark").select("g", "node", "_size", *names)

    def run(batches):
        for group in _by_group(batches, 20_000):
            rows = np.concatenate([np.column_stack([c.to_numpy(zero_copy_only=False) for c in b.columns]) for b in group])
            moved, roots = gate_links(rows[:, 0], rows[:, 2], rows[:, 3:].view(np.uint64), threshold)
            yield _links(rows[moved, 1], rows[roots, 1])

    parts = parts_for(nodes)
    found = grouped.repartition(parts, "g").sortWithinPartitions("g", "_size").mapInArrow(run, "src long, dst long")
    return label_star_contraction(simhash_links(nodes, tile).union(found).distinct()).labels


def _verified_links(texts: DataFrame, nodes: DataFrame, gate: DataFrame, shingle: int, threshold: float, tile: int) -> DataFrame:
    """src, dst that connect, inside each gate component, the nodes whose texts are alike."""
    of = stage_table(nodes.select("node", "_size").join(gate.withColumnRenamed("vid", "node"), "node"), "gate")
    # a tile is bounded by its marks too, so that long texts do not fill a worker
    load = F.greatest(F.col("n") / tile, F.col("total") / (tile * 1000))
    per = stage_table(of.groupBy("component").agg(F.count(F.lit(1)).alias("n"), F.sum("_size").alias("total")).select("component", "n", F.ceil(load).alias("tiles")), "tiles")
    asked = _tiled(join_unique(of, per, ["component"], "n"), "node", "tiles", "component").select("g", "node")
    grouped = asked.join(texts.hint("merge"), "node").select("g", "node", "text")

    def run(batches):
        def solved(names, sets):
            moved, roots = alike_links(sets, threshold)
            names = np.array(names, np.int64)
            return _links(names[moved], names[roots])

        now, names, sets = None, [], []
        for g, node, text in doc_rows(batches):
            if g != now and names:
                yield solved(names, sets)
                names, sets = [], []
            now = g
            names.append(node)
            sets.append(marks(text, shingle))
        if names:
            yield solved(names, sets)

    parts = parts_for(texts)
    return grouped.repartition(parts, "g").sortWithinPartitions("g").mapInArrow(run, "src long, dst long").distinct()


def keep_one(docs: DataFrame, *, shingle: int = 5, threshold: float = 0.8, tile: int = 4096, verify_tile: int = 1024, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row of each group, all columns as they are: that of least id, rows without an id last.

    Rows are a group if their shingle multisets are alike, sum of minima over sum of maxima at or over
    threshold, directly or through others. Rows count by their text alone: ids may be null or repeat. Null
    texts and texts without words are alike. An empty table gives an empty one.
    """
    at = docs.columns.index(text)
    extra = [*(StructField(n, LongType()) for n in ["_k0", "_k1", "_size", *(f"_f{i}" for i in range(_WORDS))]), StructField("_least", ArrayType(LongType()))]
    given = docs.withColumn("_row", F.monotonically_increasing_id())

    def run(batches):
        for batch in batches:
            numbers, least = [], []
            for (t,) in doc_rows([pa.RecordBatch.from_arrays([batch.column(at)], ["text"])]):
                m = marks(t, shingle)
                name = np.frombuffer(xxhash.xxh3_128_digest(m.tobytes()), np.int64)
                numbers.append([*name, len(m), majority(m), *(majority(_mixed(m, i)) for i in range(1, _WORDS))])
                first = len(m) - int(np.ceil(threshold * len(m) - _ROUNDING)) + 1 if len(m) else 0
                least.append(m[: min(first, LEAST)].view(np.int64))
            columns = np.array(numbers, np.int64).reshape(-1, 3 + _WORDS).T
            yield pa.RecordBatch.from_arrays([*batch.columns, *map(pa.array, columns), pa.array(least, pa.list_(pa.int64()))], [*batch.schema.names, *(f.name for f in extra)])

    rows = stage_table(given.mapInArrow(run, StructType([*given.schema.fields, *extra])), "marks")
    id_ = F.col(f"`{doc_id}`")
    firsts = stage_table(rows.groupBy("_k0", "_k1").agg(F.min(F.struct(id_.isNull(), id_, F.col("_row"))).alias("first")).select(F.col("first._row").alias("node"), "first"), "nodes")
    nodes = stage_table(rows.select(F.col("_row").alias("node"), "_size", *(f"_f{i}" for i in range(_WORDS)), "_least").join(firsts.select("node").hint("merge"), "node"), "node_marks")
    gate = _gate_components(nodes, threshold, tile)
    links = _verified_links(rows.select(F.col("_row").alias("node"), F.col(f"`{text}`").alias("text")), nodes, stage_table(gate, "gates"), shingle, threshold, verify_tile)
    labels = label_star_contraction(links).labels
    roots = firsts.join(labels.withColumnRenamed("vid", "node").hint("merge"), "node", "left")
    chosen = roots.groupBy(F.coalesce("component", "node").alias("root")).agg(F.min("first").alias("first")).select(F.col("first._row").alias("_row"))
    # the rows grow with the documents: never broadcast, so that small tables take the plan of large ones
    return rows.join(stage_table(chosen, "kept").hint("merge"), "_row", "left_semi").select(*(F.col(f"`{c}`") for c in docs.columns))
