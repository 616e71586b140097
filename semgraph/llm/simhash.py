"""SimHash near-duplicates: fingerprints, pigeonhole blocks, Hamming check, components.

Equal fingerprints fold into one node first, so exact copies never meet in a join. Nodes are dealt out by
block keys: close pairs share a block, whatever bits differ. A block's rows are compared in a task by
vectorised XOR and bit counts, and only a spanning set of links leaves it, never all pairs. Blocks over
`tile` rows are cut into tiles, and each pair of tiles is a group of its own: nothing is capped.
"""

from __future__ import annotations

from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semgraph.components.star import label_star_contraction
from semgraph.llm.common import doc_rows, narrow, parts_for
from semgraph.operators.hotjoin import join_unique
from semgraph.session import stage_table

SEED = 42
#: Increments that derive further hash words from the first (odd constants of a published mixer).
_MIX = (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB)


def shingle_hashes(text: str | None, k: int) -> np.ndarray:
    """XXH64 of each k-word shingle, repeats included; fewer words than k: the whole sequence."""
    words = text.encode().lower().split() if text else []  # bytes: only A-Z change, only ASCII spaces part
    if not words:
        return np.empty(0, np.uint64)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = np.concatenate(([0], ends[:-1]))
    n = max(1, len(words) - k + 1)
    cut = map(slice, starts[:n].tolist(), (ends[min(k, len(words)) - 1 :] - 1).tolist())
    return np.fromiter(map(xxhash.xxh64_intdigest, map(joined.__getitem__, cut), repeat(SEED)), np.uint64, n)


def _mixed(h: np.ndarray, i: int) -> np.ndarray:
    h = h + np.uint64(_MIX[0] * i % (1 << 64))
    h = (h ^ (h >> np.uint64(30))) * np.uint64(_MIX[1])
    h = (h ^ (h >> np.uint64(27))) * np.uint64(_MIX[2])
    return h ^ (h >> np.uint64(31))


_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").astype(np.int64)


def majority(h: np.ndarray) -> int:
    """A bit is 1 if set in over half of the hashes."""
    if len(h) < 3000:
        ones = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    else:
        bytes_ = h.view(np.uint8).reshape(-1, 8)
        ones = np.concatenate([np.bincount(bytes_[:, b], minlength=256) @ _BITS for b in range(8)])
    return int(np.packbits(ones * 2 > len(h), bitorder="little").view(np.int64)[0]) if len(h) else 0


def fingerprints(docs: DataFrame, *, shingle: int = 3, words: int = 1, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id and f0..f{words-1}: a fingerprint of 64 x words bits. No words: all bits zero."""
    names = [f"f{i}" for i in range(words)]

    def run(batches):
        for batch in batches:
            prints = []
            for (t,) in doc_rows([batch.select(["text"])]):
                h = shingle_hashes(t, shingle)
                prints.append([majority(h)] + [majority(_mixed(h, i)) for i in range(1, words)])
            columns = np.array(prints, np.int64).reshape(-1, words).T
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *map(pa.array, columns)], ["doc_id", *names])

    return narrow(docs, text, doc_id).mapInArrow(run, "doc_id long, " + ", ".join(f"{n} long" for n in names))


def block_keys(words: int, blocks: int, choose: int) -> list[Column]:
    """Keys of which pairs within blocks - choose bits share one at least: each is `choose` of `blocks` parts."""
    per_word = blocks // words
    edges = [64 * i // per_word for i in range(per_word + 1)]
    parts = [(F.shiftrightunsigned(F.col(f"f{w}"), lo).bitwiseAND((1 << (hi - lo)) - 1), hi - lo) for w in range(words) for lo, hi in zip(edges, edges[1:])]
    keys = []
    for table, chosen in enumerate(combinations(parts, choose)):
        key = F.lit(0).cast("long")
        for value, width in chosen:
            key = F.shiftleft(key, width).bitwiseOR(value)
        keys.append(F.struct(F.lit(table).alias("t"), key.alias("k")))
    return keys


def group_links(keys: np.ndarray, fps: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links (row, root) among rows of equal key, sorted by key, that are within radius."""
    n = len(fps)
    root = np.arange(n)

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    live, shift = np.arange(n - 1), 1
    while len(live):
        live = live[live + shift < n]
        live = live[keys[live] == keys[live + shift]]
        ask = live[root[live] != root[live + shift]]
        if len(ask):
            near = ask[np.bitwise_count(fps[ask] ^ fps[ask + shift]).sum(1) <= radius]
            for i in near.tolist():
                a, b = find(i), find(i + shift)
                if a != b:
                    root[max(a, b)] = min(a, b)
        shift += 1
    for i in np.flatnonzero(root != np.arange(n)).tolist():
        root[i] = find(i)
    moved = np.flatnonzero(root != np.arange(n))
    return moved, root[moved]


def close_links(nodes: DataFrame, *, words: int, radius: int, blocks: int, choose: int, tile: int = 4096) -> DataFrame:
    """src, dst: links that connect nodes (node, f0..) whose fingerprints differ by at most radius bits."""
    names = [f"f{i}" for i in range(words)]
    keyed = nodes.select("node", *names, F.explode(F.array(*block_keys(words, blocks, choose))).alias("key")).select(F.col("key.t").alias("t"), F.col("key.k").alias("k"), "node", *names)
    sizes = keyed.groupBy("t", "k").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    # a block may hold much of the nodes
    shared = join_unique(keyed, stage_table(sizes.select("t", "k", "n", F.ceil(F.col("n") / tile).cast("int").alias("tiles")), "blocks"), ["t", "k"], "n")
    tiles = F.col("tiles")
    own = F.pmod(F.xxhash64("node"), tiles).cast("int")
    pair = F.when(tiles <= 1, F.array(F.lit(0))).otherwise(F.transform(F.sequence(F.lit(0), tiles - 1), lambda o: F.least(own, o) * tiles + F.greatest(own, o)))
    grouped = shared.select("t", "k", F.explode(pair).alias("pair"), "node", *names).select(F.xxhash64("t", "k", "pair").alias("g"), "node", *names)

    def links(batches):
        held: list[np.ndarray] = []

        def solved(rows):
            moved, roots = group_links(rows[:, 0], rows[:, 2:].view(np.uint64), radius)
            return pa.RecordBatch.from_arrays([pa.array(rows[moved, 1]), pa.array(rows[roots, 1])], ["src", "dst"])

        size = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(np.column_stack([c.to_numpy(zero_copy_only=False) for c in batch.columns]))
            size += batch.num_rows
            if size < 20_000 or held[-1][0, 0] == held[-1][-1, 0] == held[0][0, 0]:
                continue
            rows = np.concatenate(held)
            cut = int(np.searchsorted(rows[:, 0], rows[-1, 0]))
            if cut:
                yield solved(rows[:cut])
            held, size = [rows[cut:]], len(rows) - cut
        if held:
            yield solved(np.concatenate(held))

    n = parts_for(nodes)
    found = grouped.repartition(n, "g").sortWithinPartitions("g").mapInArrow(links, "src long, dst long")
    return found.distinct()


def near_duplicates(docs: DataFrame, *, shingle: int = 3, words: int = 1, radius: int = 2, blocks: int = 4, choose: int = 2, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, f0.. and component_id (least doc_id linked, directly or through others) of each row.

    Pairs within blocks - choose bits are found without exception; radius may be larger, then pairs in
    between are found if they share a key. Null texts have no words: fingerprint zero, linked like any
    other. Rows that repeat a doc_id are judged each by its own text. A null doc_id gets the least id of its
    component, or null. An empty table gives an empty one.
    """
    names = [f"f{i}" for i in range(words)]
    prints = stage_table(fingerprints(docs, shingle=shingle, words=words, text=text, doc_id=doc_id), "fingerprints")
    name = F.col("f0") if words == 1 else F.xxhash64(*names)
    nodes = stage_table(prints.groupBy(*names).agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("copies")).withColumn("node", name), "nodes")
    links = close_links(nodes, words=words, radius=radius, blocks=blocks, choose=choose)
    labels = label_star_contraction(links).labels
    of = stage_table(nodes.join(labels, nodes["node"] == labels["vid"], "left").select(*names, "copies", "least", F.coalesce("component", "node").alias("root")), "roots")
    least = stage_table(of.groupBy("root").agg(F.min("least").alias("component_id"), F.count(F.lit(1)).alias("members")), "least")
    # one component may hold much of the nodes, one fingerprint much of the documents
    classes = stage_table(join_unique(of, least, ["root"], "members").select(*names, "copies", "component_id"), "classes")
    return join_unique(prints, classes, names, "copies").select("doc_id", *names, "component_id")
