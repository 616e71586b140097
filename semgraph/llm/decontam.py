"""Benchmark decontamination: SimHash of item-sized windows, multi-index Hamming blocks, exact check.

A window is as many words as an item. Its fingerprint is looked up in tables of the items' fingerprint
blocks, each item entered under every block value within radius // blocks bits: any item within the radius
shares an entry. Candidates are verified by the similarity of shingle multisets, sum of minima over sum of
maxima. A window can only reach the threshold if enough of its shingles occur in the benchmark at all, so
fingerprints are made for those windows alone; that condition is necessary and loses nothing. A document shorter
than an item is one window, held against all items of that length without a fingerprint.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semgraph.llm.common import doc_rows, narrow
from semgraph.llm.simhash import SEED

_WORD = re.compile(r"\w+")
_PRIMES = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63], np.uint64)


def shingles(words: list[str], k: int) -> list[str]:
    return [" ".join(words[i : i + k]) for i in range(len(words) - k + 1)]


def window_prints(grams: list[str], size: int, starts: np.ndarray) -> np.ndarray:
    """SimHash of the `size` shingles from each start, by running bit sums."""
    h = np.fromiter(map(xxhash.xxh64_intdigest, grams, repeat(SEED)), "<u8", len(grams))
    bits = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    sums = np.vstack([np.zeros((1, 64), np.int32), np.cumsum(bits, 0, dtype=np.int32)])
    ones = sums[starts + size] - sums[starts]
    return np.packbits(ones * 2 > size, axis=1, bitorder="little").view("<u8")[:, 0]


class BlockIndex:
    """All fingerprints within `radius` bits of a query, through four tables of 16-bit blocks.

    A pair within the radius has a block that differs in at most radius // 4 bits. Half of these flips are
    entered for each item, the other half are tried for each query, so the tables stay small at a wide radius.
    """

    BLOCKS, WIDTH = 4, 16

    def __init__(self, prints: np.ndarray, radius: int):
        self.prints, self.radius = prints, radius
        near = radius // self.BLOCKS
        masks = lambda bits: np.array([sum(1 << b for b in c) for r in range(bits + 1) for c in combinations(range(self.WIDTH), r)], np.int64)
        flips, self.probes = masks(near - near // 2), masks(near // 2)
        self.tables = []
        for b in range(self.BLOCKS):
            own = (prints >> np.uint64(b * self.WIDTH)).astype(np.int64) & 0xFFFF
            value = (own[:, None] ^ flips).ravel()
            order = np.argsort(value, kind="stable")
            item = (order // len(flips)).astype(np.int32)
            self.tables.append((np.searchsorted(value[order], np.arange((1 << self.WIDTH) + 1)), item))

    def within(self, queries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Pairs (query number, item number), each once."""
        pairs = [np.empty(0, np.int64)]
        for begin in range(0, len(queries), 256):  # bounds the candidates held at once
            own = queries[begin : begin + 256]
            for b, (at, item) in enumerate(self.tables):
                v = ((own >> np.uint64(b * self.WIDTH)).astype(np.int64)[:, None] & 0xFFFF) ^ self.probes
                n = (at[v + 1] - at[v]).ravel()
                q = np.repeat(np.repeat(np.arange(len(own)), len(self.probes)), n)
                spot = np.arange(len(q)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(at[v].ravel(), n)
                near = np.bitwise_count(own[q] ^ self.prints[item[spot]]) <= self.radius
                pairs.append((begin + q[near]) * len(self.prints) + item[spot[near]])
        found = np.unique(np.concatenate(pairs))
        return found // max(len(self.prints), 1), found % max(len(self.prints), 1)


class Benchmark:
    """Items of one block: words, shingles and the block index."""

    def __init__(self, items: list[tuple[int, str]], k: int, threshold: float, radius: int):
        parts = [(i, w) for i, t in items if (w := _WORD.findall((t or "").lower()))]
        self.k, self.threshold = k, threshold
        self.ids, self.sizes = [i for i, _ in parts], [len(w) for _, w in parts]
        self.words = {w: n for n, w in enumerate(sorted({w for _, ws in parts for w in ws}), 1)}
        self.bags = [Counter(shingles(w, min(k, len(w)))) for _, w in parts]
        self.grams: dict[int, np.ndarray] = {}
        for width in {min(k, s) for s in self.sizes}:
            own = [self.rolled(np.array([self.words[x] for x in w], np.uint64), width) for _, w in parts if min(k, len(w)) == width]
            self.grams[width] = np.unique(np.concatenate(own))
        prints = [window_prints(g := shingles(w, min(k, len(w))), len(g), np.array([0]))[0] for _, w in parts]
        self.index = BlockIndex(np.array(prints, np.uint64), radius)
        self.of_size: dict[int, list[int]] = {}
        for item, size in enumerate(self.sizes):
            self.of_size.setdefault(size, []).append(item)

    @staticmethod
    def rolled(ids: np.ndarray, width: int) -> np.ndarray:
        n = len(ids) - width + 1
        return sum((ids[j : j + n] * _PRIMES[j % 5] + np.uint64(j) for j in range(width)), np.zeros(max(n, 0), np.uint64))

    def matches(self, text: str | None):
        """(item, similarity, start word, words) of the best window of each item at or over the threshold."""
        words = _WORD.findall(text.lower()) if text else []
        if not words or not self.ids:
            return
        ids = np.fromiter(map(self.words.get, words, repeat(0)), np.uint64, len(words))
        known = ids > 0
        for width, grams in self.grams.items():
            n = len(words) - width + 1
            if n < 1:
                continue
            runs = np.concatenate(([0], np.cumsum(known)))
            maybe = np.flatnonzero(runs[width:] - runs[:-width] == width)
            if not len(maybe):
                continue
            h = self.rolled(ids, width)[maybe]
            spot = np.minimum(np.searchsorted(grams, h), len(grams) - 1)
            hit = np.zeros(n + 1, np.int64)
            hit[maybe[grams[spot] == h] + 1] = 1
            hits = np.cumsum(hit)
            if not hits[-1]:
                continue
            best: dict[int, tuple[float, int, int]] = {}
            gram_text = None
            for size in sorted({s for s in self.sizes if min(self.k, s) == width}):
                m = size - width + 1
                if n < m:
                    # the whole document is the window
                    if n < self.threshold * m - 1e-9 or hits[-1] < self.threshold / (1 + self.threshold) * (n + m) - 1e-9:
                        continue
                    bag = Counter(shingles(words, width))
                    for item in self.of_size[size]:
                        common = sum((bag & self.bags[item]).values())
                        similarity = common / (n + m - common)
                        if similarity >= self.threshold:
                            best[item] = (similarity, 0, len(words))
                    continue
                need = 2 * self.threshold / (1 + self.threshold) * m
                starts = np.flatnonzero(hits[m:] - hits[:-m] >= need - 1e-9)
                if not len(starts):
                    continue
                if gram_text is None:
                    gram_text = shingles(words, width)
                lo, hi = int(starts[0]), int(starts[-1]) + m
                queries = window_prints(gram_text[lo:hi], m, starts - lo)
                for q, item in zip(*(x.tolist() for x in self.index.within(queries))):
                    if self.sizes[item] != size:
                        continue
                    at = int(starts[q])
                    bag = Counter(gram_text[at : at + m])
                    common = sum((bag & self.bags[item]).values())
                    similarity = common / (2 * m - common)
                    if similarity >= self.threshold and similarity > best.get(item, (0.0,))[0]:
                        best[item] = (similarity, at, size)
            for item, (similarity, at, n_words) in best.items():
                yield self.ids[item], similarity, at, n_words


def _spread(docs: DataFrame, benchmark: DataFrame, shingle: int, threshold: float, radius: int, block_items: int, item_text: str, item_id: str) -> Iterator[Broadcast]:
    """The items, broadcast in blocks of at most block_items."""
    spark = docs.sparkSession
    items = benchmark.select(benchmark[item_id].cast("long").alias("item_id"), benchmark[item_text].cast("string").alias("body")).filter("item_id is not null and body is not null").distinct()
    n = items.count()
    parts = max(1, -(-n // (block_items * 3 // 4)))
    for part in range(parts):
        rows = [tuple(r) for r in items.filter(F.pmod(F.xxhash64("item_id", "body"), F.lit(parts)) == part).collect()]
        yield spark.sparkContext.broadcast(Benchmark(sorted(rows), shingle, threshold, radius))


def contaminated(docs: DataFrame, benchmark: DataFrame, *, shingle: int = 5, threshold: float = 0.8, radius: int = 19, block_items: int = 4096, text: str = "text", doc_id: str = "doc_id", item_text: str = "text", item_id: str = "item_id") -> DataFrame:
    """doc_id, item_id, similarity, start_word, n_words: the best window of each pair at or over the threshold.

    Words are runs of letters, digits and underscores in lower case, so marks around words do not hide a
    passage. Items under `shingle` words must be there word for word. Null and empty texts and items match
    nothing. Repeated rows give a row each. The items are sent out in blocks of at most block_items, each a
    pass over the documents, so what is broadcast is bounded whatever the size of the benchmark.
    """
    out = None
    for spread in _spread(docs, benchmark, shingle, threshold, radius, block_items, item_text, item_id):

        def run(batches, spread=spread):
            for batch in batches:
                found = [(key, *m) for key, body in doc_rows([batch]) for m in spread.value.matches(body)]
                kinds = (pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64())
                columns = zip(*found) if found else [[]] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], ["doc_id", "item_id", "similarity", "start_word", "n_words"])

        found = narrow(docs, text, doc_id).mapInArrow(run, "doc_id long, item_id long, similarity double, start_word long, n_words long")
        out = found if out is None else out.union(found)
    return out


def keep_clean(docs: DataFrame, benchmark: DataFrame, *, shingle: int = 5, threshold: float = 0.8, radius: int = 19, block_items: int = 4096, text: str = "text", item_text: str = "text", item_id: str = "item_id") -> DataFrame:
    """The rows of docs, all columns as they are, that `contaminated` finds nothing in.

    Each row is judged by its own text where it is read, so ids may be null or repeat and no text is shuffled.
    """
    at, schema = docs.columns.index(text), docs.schema
    for spread in _spread(docs, benchmark, shingle, threshold, radius, block_items, item_text, item_id):

        def run(batches, spread=spread):
            for batch in batches:
                texts = pa.RecordBatch.from_arrays([batch.column(at)], ["text"])
                clean = [next(spread.value.matches(t), None) is None for (t,) in doc_rows([texts])]
                yield batch.filter(pa.array(clean, pa.bool_()))

        docs = docs.mapInArrow(run, schema)
    return docs
