"""Lexical retrieval packing: windows are filled with the seed document's nearest unused neighbours.

Token ids are staged once, with the corpus-wide document frequency of every id. Documents are then dealt into
shards by a lexical key: the ids that come first in a random order weighted by BM25 weight. Two documents agree
in the first of them with a chance equal to their weighted similarity, whatever the size of the corpus, so near
neighbours meet in a shard; a hot key goes on over further ids and the document id, so no shard outgrows its
bounds. A shard has a BM25 inverted index over token ids, with the corpus-wide frequencies. Long documents first
give up their full windows; what is left of each document seeds or fills a window, best neighbours first. The
neighbour that overflows a window is cut, so only the last window of a shard is short, and that is cut into
power-of-two sequences.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semgraph.llm.common import byte_tokenizer, doc_rows, narrow, parts_for
from semgraph.session import stage_table

K1, B = 1.2, 0.75
#: How many ids of a document make its lexical key.
KEY_IDS = 4


def inverse_frequency(df: np.ndarray, n: int) -> np.ndarray:
    return np.log1p((n - df + 0.5) / (df + 0.5))


def term_counts(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    ordered = np.sort(ids, kind="stable")
    starts = np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1]))) if len(ids) else np.empty(0, np.int64)
    return ordered[starts], np.diff(np.append(starts, len(ids)))


def bm25_weights(tf: np.ndarray, length: float, mean: float, idf: np.ndarray) -> np.ndarray:
    return idf * tf * (K1 + 1) / (tf + K1 * (1 - B + B * length / max(mean, 1.0)))


def _luck(terms: np.ndarray) -> np.ndarray:
    """A fixed number between 0 and 1 for each id."""
    h = terms.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
    return ((h ^ (h >> np.uint64(29))) >> np.uint64(11)).astype(np.float64) / (1 << 53) + 1e-18


def lexical_key(ids: np.ndarray, idf: np.ndarray, luck: np.ndarray, mean: float) -> bytes:
    """The first ids by exponential races whose rates are the BM25 weights: a weighted minimum hash.

    luck is -log of a fixed draw for each id. A tie by id; behind the ids stands a checksum of all ids.
    """
    terms, tf = term_counts(ids)
    race = luck[terms] / np.maximum(bm25_weights(tf, len(ids), mean, idf[terms]), 1e-9)
    if len(race) > KEY_IDS:
        first = np.argpartition(race, KEY_IDS - 1)[:KEY_IDS]
        terms, race = terms[first], race[first]
    key = terms[np.lexsort((terms, race))].astype(">u4").tobytes()
    return key.ljust(4 * KEY_IDS, b"\0") + zlib.crc32(ids).to_bytes(4, "big")


class ShardIndex:
    """BM25 postings of one shard: documents are rows of token ids, terms are ids.

    idf and mean are those of the corpus; without them those of the shard. query_terms bounds the terms of a
    query to its heaviest; None, the default, takes all.
    """

    def __init__(self, ids: list[np.ndarray], idf: np.ndarray | None = None, mean: float | None = None, query_terms: int | None = None):
        self.n, self.query_terms = len(ids), query_terms
        counted = [term_counts(x) for x in ids]
        sizes = np.array([len(t) for t, _ in counted], np.int64)
        lengths = np.array([len(x) for x in ids], np.float64)
        term, tf = np.concatenate([t for t, _ in counted]), np.concatenate([c for _, c in counted]).astype(np.float32)
        doc = np.repeat(np.arange(self.n), sizes)
        in_shard = np.bincount(term, minlength=1)
        idf = inverse_frequency(in_shard, self.n) if idf is None else idf
        weight = bm25_weights(tf, lengths[doc], lengths.mean() if mean is None else mean, idf[term])
        self.own = np.concatenate(([0], np.cumsum(sizes)))
        self.own_terms, self.own_weight = term, weight
        order = np.argsort(term, kind="stable")
        self.doc, self.weight = doc[order], weight[order]
        self.at = np.concatenate(([0], np.cumsum(in_shard)))

    def forget(self, gone: np.ndarray) -> None:
        """Drop the postings of documents that are used up."""
        stays = ~gone[self.doc]
        self.doc, self.weight = self.doc[stays], self.weight[stays]
        self.at = np.concatenate(([0], np.cumsum(stays)))[self.at]

    def scores(self, i: int) -> np.ndarray:
        """BM25 of every document of the shard for the terms of document i."""
        terms, weight = self.own_terms[self.own[i] : self.own[i + 1]], self.own_weight[self.own[i] : self.own[i + 1]]
        if self.query_terms and len(terms) > self.query_terms:
            terms = terms[np.argpartition(weight, -self.query_terms)[-self.query_terms :]]
        first = self.at[terms]
        n = self.at[terms.astype(np.int64) + 1] - first
        spot = np.arange(n.sum()) + np.repeat(first - (np.cumsum(n) - n), n)
        return np.bincount(self.doc[spot], self.weight[spot], self.n)


def pack_shard(ids: list[np.ndarray], window: int, idf: np.ndarray | None = None, mean: float | None = None, query_terms: int | None = None) -> Iterator[list[tuple[int, int, int]]]:
    """Sequences of (document index, start, length); each id lies in exactly one piece."""
    for i, x in enumerate(ids):
        for start in range(0, len(x) - window + 1, window):
            yield [(i, start, window)]
    start = np.array([len(x) // window * window for x in ids], np.int64)
    left = np.array([len(x) for x in ids], np.int64) - start
    index = ShardIndex(ids, idf, mean, query_terms)
    waiting = list(np.argsort(left, kind="stable"))
    carry, known, seeds = -1, index.n, 0
    while True:
        seeds += 1
        if seeds % 16 == 0 and (rest := int((left > 0).sum())) < 0.8 * known:
            index.forget(left == 0)
            known = rest
        if carry < 0:
            while waiting and not left[waiting[-1]]:
                waiting.pop()
            if not waiting:
                return
        seed = carry if carry >= 0 else waiting[-1]
        pieces, free, carry = [(int(seed), int(start[seed]), int(left[seed]))], window - int(left[seed]), -1
        start[seed] += left[seed]
        left[seed] = 0
        if free:
            near = index.scores(seed)
            near[left == 0] = -1
            for j in _best_first(near):
                take = min(free, int(left[j]))
                pieces.append((int(j), int(start[j]), take))
                start[j] += take
                left[j] -= take
                free -= take
                if left[j]:
                    carry = j
                if not free:
                    break
        if free:
            yield from _powers(pieces)
        else:
            yield pieces


def _best_first(scores: np.ndarray) -> Iterator[int]:
    """Indices of scores >= 0, highest first, ties by index; the head is taken without a full sort."""
    head = 32
    if len(scores) > 4 * head:
        edge = np.partition(scores, -head)[-head]
        if edge > 0:
            top = np.flatnonzero(scores > edge)
            yield from top[np.argsort(-scores[top], kind="stable")]
            scores = np.where(scores > edge, -1, scores)
    order = np.argsort(-scores, kind="stable")
    yield from order[: int((scores >= 0).sum())]


def _powers(pieces: list[tuple[int, int, int]]) -> Iterator[list[tuple[int, int, int]]]:
    """A short window as sequences whose lengths are powers of two, so that none needs padding."""
    total = sum(p[2] for p in pieces)
    while total:
        room = 1 << (total.bit_length() - 1)
        total -= room
        out = []
        while room:
            i, at, n = pieces.pop(0)
            take = min(n, room)
            out.append((i, at, take))
            room -= take
            if take < n:
                pieces.insert(0, (i, at + take, n - take))
        yield out


def token_table(docs: DataFrame, tokenizer: str, end_id: int, ranks: str | None, pattern: str | None) -> DataFrame:
    """kind `doc`: doc_id and its ids; kind `df`: for each task documents, tokens and the documents of each id."""

    def run(batches):
        tok = byte_tokenizer(tokenizer, ranks, pattern)
        df, n, total = np.zeros(max(tok.size, end_id + 1), np.int64), 0, 0

        def rows(kind, keys, ids, counts):
            return pa.RecordBatch.from_arrays([pa.array([kind] * len(ids), pa.string()), pa.array(keys, pa.int64()), pa.array(ids, pa.binary()), pa.array(counts, pa.int64())], ["kind", "doc_id", "ids", "n"])

        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                keys, ids, counts = [], [], []
                for key, body in doc_rows([batch.slice(at, 256)]):
                    own = np.append(tok.encode(body), np.array([end_id], tok.dtype))
                    df[term_counts(own)[0]] += 1
                    n, total = n + 1, total + len(own)
                    keys.append(key)
                    ids.append(own.tobytes())
                    counts.append(len(own))
                yield rows("doc", keys, ids, counts)
        if n:
            yield rows("df", [n], [df.astype("<i8").tobytes()], [total])

    return docs.mapInArrow(run, "kind string, doc_id long, ids binary, n long")


def corpus_statistics(table: DataFrame, size: int) -> tuple[np.ndarray, float]:
    """idf of each of `size` ids and the mean length of a document: one number an id reaches the driver."""

    def run(batches):
        df = np.zeros(size, np.int64)
        for batch in batches:
            for (raw,) in doc_rows([batch], 16):
                df += np.frombuffer(raw, "<i8")
        used = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array(df[used])], ["id", "n"])

    tasks = table.filter("kind = 'df'")
    n, total = tasks.agg(F.sum("doc_id"), F.sum("n")).first()
    df = np.zeros(size, np.int64)
    for i, c in tasks.select("ids").mapInArrow(run, "id int, n long").groupBy("id").agg(F.sum("n")).collect():
        df[i] = c
    return inverse_frequency(df, n or 0), (total or 0) / max(n or 0, 1)


def dealt_by_key(table: DataFrame, idf: np.ndarray, mean: float, dtype: str, partitions: int | None = None) -> DataFrame:
    """doc_id and ids of all documents, in partitions of neighbouring lexical keys and sorted by them.

    The bounds of the partitions are quantiles of the keys of a sample of rows, about 40 keys a partition and
    a million at most; they set the sizes of partitions alone. Behind a key stand a checksum of the ids and a
    hash of the document id, so copies of one text are many keys.
    """
    spark, n = table.sparkSession, partitions or parts_for(table)
    luck = -np.log(_luck(np.arange(len(idf))))
    spread = spark.sparkContext.broadcast((idf, luck, mean))  # two numbers an id

    def run(batches):
        idf, luck, mean = spread.value
        for batch in batches:
            keys = [lexical_key(np.frombuffer(raw, dtype), idf, luck, mean) for (raw,) in doc_rows([batch.select(["ids"])])]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("ids"), batch.column("tie"), pa.array(keys, pa.binary())], ["doc_id", "ids", "tie", "key"])

    docs = table.filter("kind = 'doc'").select("doc_id", "ids", F.unhex(F.lpad(F.hex(F.xxhash64("doc_id")), 16, "0")).alias("tie"))
    schema = "doc_id long, ids binary, tie binary, key binary"
    rows = table.filter("kind = 'df'").agg(F.sum("doc_id")).first()[0] or 0
    share = min(1.0, min(40 * n, 1_000_000) / max(rows, 1))
    keys = sorted(bytes(k) for (k,) in docs.sample(share, seed=7).mapInArrow(run, schema).select(F.concat("key", "tie")).collect())
    bounds = spark.sparkContext.broadcast([keys[len(keys) * i // n] for i in range(1, n)] if keys else [])

    def place(batches):
        for batch in run(batches):
            spots = [bisect_right(bounds.value, k + t) for k, t in zip(batch.column("key").to_pylist(), batch.column("tie").to_pylist())]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(spots, pa.int32())], [*batch.schema.names, "part"])

    placed = docs.mapInArrow(place, f"{schema}, part int")
    return placed.repartitionById(n, "part").sortWithinPartitions("key", "tie", "doc_id").select("doc_id", "ids")


def pack_documents(docs: DataFrame, tokenizer: str, *, window: int = 2048, end_id: int = 1, ranks: str | None = None, pattern: str | None = None, shard_tokens: int = 500_000, shard_docs: int = 512, query_terms: int | None = None, partitions: int | None = None, with_ids: bool = False, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """A row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids if asked).

    A document is its ids and end_id; a null or empty text is end_id alone. Repeated rows are packed each.
    Null ids are kept. An empty table gives no piece. sequence_id is (partition, counter), the same at every
    attempt of a task, for tasks see their rows in the order of key, id and ids. A shard closes at shard_tokens
    or shard_docs, so memory is bounded by these and by the longest document. A seed is a query of all its
    terms; query_terms takes only as many of its heaviest.
    """
    table = stage_table(token_table(narrow(docs, text, doc_id), tokenizer, end_id, ranks, pattern), "ids")
    tok = byte_tokenizer(tokenizer, ranks, pattern)
    dtype = tok.dtype
    idf, mean = corpus_statistics(table, max(tok.size, end_id + 1))
    spread = table.sparkSession.sparkContext.broadcast((idf, mean))

    def shards(batches):
        keys, ids, total = [], [], 0
        for key, raw in doc_rows(batches):
            keys.append(key)
            ids.append(np.frombuffer(raw, dtype))
            total += len(ids[-1])
            if total >= shard_tokens or len(ids) >= shard_docs:
                yield keys, ids
                keys, ids, total = [], [], 0
        if ids:
            yield keys, ids

    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
    kinds = [pa.int64()] * 7 + [pa.list_(pa.int32())] * with_ids

    def pack(batches):
        from pyspark import TaskContext

        idf, mean = spread.value
        sequence = TaskContext.get().partitionId() << 40
        for keys, ids in shards(batches):
            out = []
            for pieces in pack_shard(ids, window, idf, mean, query_terms):
                offset = 0
                for i, at, n in pieces:
                    own = ids[i][at : at + n].astype("<u4")
                    out.append((keys[i], at, n, zlib.crc32(own.tobytes()), len(ids[i]), sequence, offset, *([own.astype(np.int32)] * with_ids)))
                    offset += n
                sequence += 1
                if len(out) >= 20_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], names + ["ids"] * with_ids)
                    out = []
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], names + ["ids"] * with_ids)

    dealt = dealt_by_key(table, idf, mean, dtype.str, partitions)
    return dealt.mapInArrow(pack, ", ".join(f"{c} long" for c in names) + ", ids array<int>" * with_ids)
