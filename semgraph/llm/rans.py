"""Token ids as range-asymmetric-numeral-system blocks with one shared, static frequency table.

A block codes a run of whole documents by interleaved lanes: token i belongs to lane i mod lanes, and all
lanes advance together, so coding is vector arithmetic. Renormalised words are in the order in which the
decoder asks for them. Every `checkpoint_steps` steps is a checkpoint: the lane states there. The envelope is
Parquet with a row for each checkpoint: its states, the words up to the next one, a checksum of their ids, and
what part of which documents they are. So a block is decoded by as many tasks as it has checkpoints, from any of
them; only the checksums of documents that go over a checkpoint are put together afterwards. Blocks do not depend
on one another. Any store that Spark writes to will do, and a lost task is redone without harm by the commit
protocol.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semgraph.llm.common import byte_tokenizer, doc_rows, narrow, parts_for
from semgraph.session import drop_staged, new_path, stage_table

_LOW = np.uint64(1 << 31)
_32 = np.uint64(32)


@dataclass
class Table:
    """Frequencies that sum to 2**bits, each at least 1."""

    freq: np.ndarray
    bits: int

    def __post_init__(self):
        self.cum = np.concatenate(([0], np.cumsum(self.freq)))[:-1].astype(np.uint64)
        self.symbol = np.repeat(np.arange(len(self.freq), dtype=np.uint32), self.freq)
        self.freq = self.freq.astype(np.uint64)

    @classmethod
    def of(cls, counts: np.ndarray, bits: int = 20) -> Table:
        """Scaled counts; every symbol keeps a slot, and rounding is settled on the most frequent ones."""
        counts = counts.astype(np.float64)
        room = (1 << bits) - len(counts)
        if room < 0:
            raise ValueError("more symbols than slots")
        share = counts / max(counts.sum(), 1) * room
        freq = np.floor(share).astype(np.int64) + 1
        spare = (1 << bits) - int(freq.sum())
        order = np.argsort(np.floor(share) - share, kind="stable")
        freq[order[: spare % len(freq)]] += 1
        freq += spare // len(freq)
        return cls(freq, bits)


def encode(ids: np.ndarray, table: Table, lanes: int, checkpoint_steps: int) -> tuple[bytes, bytes]:
    """(words, checkpoints). A checkpoint is the step, the word position and the lane states before it."""
    n, k = len(ids), np.uint64(table.bits)
    steps = -(-n // lanes)
    state = np.full(lanes, _LOW, np.uint64)
    chunks, marks, written = [], [], 0
    for step in range(steps - 1, -1, -1):
        s = ids[step * lanes : (step + 1) * lanes]
        x, f = state[: len(s)], table.freq[s]
        full = x >= (f << (np.uint64(63) - k))
        if full.any():
            chunks.append(x[full].astype(np.uint32))
            written += len(chunks[-1])
            x = np.where(full, x >> _32, x)
        q = x // f
        state[: len(s)] = (q << k) + (x - q * f) + table.cum[s]
        if step % checkpoint_steps == 0:
            marks.append((step, written, state.copy()))
    words = np.concatenate(chunks[::-1]) if chunks else np.empty(0, np.uint32)
    head = [np.array([step, written - at], "<u8").tobytes() + x.astype("<u8").tobytes() for step, at, x in reversed(marks)]
    return words.astype("<u4").tobytes(), b"".join(head)


def decode_part(n: int, words: bytes, states: bytes, table: Table, lanes: int) -> np.ndarray:
    """The n ids that follow a checkpoint, from its lane states and the words after it."""
    state, stream, at = np.frombuffer(states, "<u8").copy(), np.frombuffer(words, "<u4").astype(np.uint64), 0
    k, mask = np.uint64(table.bits), np.uint64((1 << table.bits) - 1)
    out = np.empty(n, np.uint32)
    for begin in range(0, n, lanes):
        m = min(lanes, n - begin)
        x = state[:m]
        slot = x & mask
        s = table.symbol[slot]
        out[begin : begin + m] = s
        x = table.freq[s] * (x >> k) + slot - table.cum[s]
        short = np.flatnonzero(x < _LOW)
        x[short] = (x[short] << _32) | stream[at : at + len(short)]
        at += len(short)
        state[:m] = x
    return out


def parts_of(n: int, words: bytes, checkpoints: bytes, lanes: int, checkpoint_steps: int) -> list[tuple[int, int, bytes, bytes]]:
    """(first id, ids, lane states, words) of each checkpoint of a block of n ids."""
    marks = np.frombuffer(checkpoints, "<u8").reshape(-1, lanes + 2)
    ends = [*marks[1:, 1].tolist(), len(words) // 4]
    size = lanes * checkpoint_steps
    return [(i * size, min(size, n - i * size), m[2:].tobytes(), words[4 * int(m[1]) : 4 * end]) for i, (m, end) in enumerate(zip(marks, ends))]


def decode(n: int, words: bytes, checkpoints: bytes, table: Table, lanes: int, checkpoint_steps: int, first: int = 0) -> np.ndarray:
    """The ids of a whole block from checkpoint number `first` to the end."""
    parts = parts_of(n, words, checkpoints, lanes, checkpoint_steps)[first:] if n else []
    return np.concatenate([np.empty(0, np.uint32), *(decode_part(m, w, x, table, lanes) for _, m, x, w in parts)])


def _shifted(crc: int, n: int) -> int:
    """The checksum register after n further zero bytes: a product by a power of x over GF(2)."""

    def times(a: int, b: int) -> int:
        out = 0
        for bit in range(31, -1, -1):
            if a >> bit & 1:
                out ^= b
            b = (b >> 1) ^ (0xEDB88320 if b & 1 else 0)
        return out

    power, square = 1 << 31, 1 << 23  # x**0 and x**8 in the reflected order of bits
    while n:
        if n & 1:
            power = times(power, square)
        square = times(square, square)
        n >>= 1
    return times(power, crc)


def crc32_combine(a: int, b: int, n: int) -> int:
    """crc32 of two byte strings in a row from their own, the second of n bytes."""
    return _shifted(a, n) ^ b


def write_ids(docs: DataFrame, path: str, tokenizer: str, *, end_id: int = 0, ranks: str | None = None, pattern: str | None = None, bits: int = 20, lanes: int = 1024, checkpoint_steps: int = 128, block_tokens: int = 1_000_000, partitions: int | None = None, text: str = "text", doc_id: str = "doc_id") -> dict[str, str]:
    """Write the blocks of all documents in ascending doc_id order; returns the paths of blocks and table.

    A document is its ids and end_id; null and empty texts are end_id alone. Null ids come first. Rows that
    repeat an id follow one another in the order of their texts. An empty table gives no block. A block closes
    at block_tokens, after a whole document, so memory follows the longest document. First the sorted ids
    and the histogram of each task are staged, then the blocks are coded from there.
    """
    spark = docs.sparkSession

    def stage(batches):
        from pyspark import TaskContext

        tok = byte_tokenizer(tokenizer, ranks, pattern)
        counts, shard, start = np.zeros(tok.size, np.int64), TaskContext.get().partitionId(), 0
        names = ["kind", "shard", "start", "n_tokens", "doc_ids", "lengths", "ids"]

        def row(kind, n, keys, lengths, ids):
            return pa.RecordBatch.from_arrays([pa.array([x], k) for x, k in zip((kind, shard, start, n, keys, lengths, ids), (pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary()))], names)

        keys, parts, total = [], [], 0
        for key, body in doc_rows(batches, 64):
            ids = np.append(tok.encode(body), np.array([end_id], tok.dtype))
            keys.append(key)
            parts.append(ids)
            total += len(ids)
            if total >= block_tokens:
                block = np.concatenate(parts)
                counts += np.bincount(block, minlength=tok.size)
                yield row("block", total, keys, list(map(len, parts)), block.tobytes())
                start, keys, parts, total = start + total, [], [], 0
        if parts:
            block = np.concatenate(parts)
            counts += np.bincount(block, minlength=tok.size)
            yield row("block", total, keys, list(map(len, parts)), block.tobytes())
            start += total
        if start:
            yield row("histogram", start, None, None, counts.astype("<i8").tobytes())

    n = partitions or parts_for(docs)
    dealt = narrow(docs, text, doc_id).repartitionByRange(n, F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    staged_path = new_path(spark, "ids")
    schema = "kind string, shard int, start long, n_tokens long, doc_ids array<long>, lengths array<long>, ids binary"
    dealt.mapInArrow(stage, schema).write.partitionBy("kind").option("compression", "zstd").parquet(staged_path)
    staged = spark.read.schema(schema).parquet(staged_path)
    tok = byte_tokenizer(tokenizer, ranks, pattern)
    size, wide = tok.size, tok.dtype
    # one row for each task and one number for each id of the vocabulary reach the driver
    totals = dict(staged.filter("kind = 'histogram'").select("shard", "n_tokens").collect())
    counts = np.zeros(size, np.int64)
    for i, c in staged.filter("kind = 'histogram'").select("ids").mapInArrow(_histogram(size), "id int, n long").groupBy("id").agg(F.sum("n")).collect():
        counts[i] = c
    first, at = {}, 0
    for shard in sorted(totals):
        first[shard], at = at, at + totals[shard]
    table = Table.of(counts, bits)
    freq = table.freq.astype("<u4").tobytes()
    table_path, block_path = f"{path}/table", f"{path}/blocks"
    spark.createDataFrame([(bits, lanes, checkpoint_steps, end_id, zlib.crc32(freq), bytearray(freq))], "bits int, lanes int, checkpoint_steps int, end_id int, crc32 long, freq binary").coalesce(1).write.parquet(table_path)

    def code(batches):
        own = Table(np.frombuffer(freq, "<u4").astype(np.int64), bits)
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.int64(), pa.binary(), pa.binary())
        for batch in batches:
            for i in range(batch.num_rows):
                shard, start, n_tokens, keys, lengths, raw = (c[i].as_py() for c in batch.columns)
                ids, block = np.frombuffer(raw, wide), first[shard] + start
                words, marks = encode(ids, own, lanes, checkpoint_steps)
                ends = np.cumsum(lengths)
                for number, (at, n, states, some) in enumerate(parts_of(n_tokens, words, marks, lanes, checkpoint_steps)):
                    lo, hi = (int(np.searchsorted(ends, x, "right")) for x in (at, at + n - 1))
                    values = (block, block + at, number, n, keys[lo : hi + 1], lengths[lo : hi + 1], (block + ends[lo : hi + 1] - lengths[lo : hi + 1]).tolist(), zlib.crc32(ids[at : at + n].astype("<u4").tobytes()), states, some)
                    yield pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(values, kinds)], _PART)

    blocks = staged.filter("kind = 'block'").select("shard", "start", "n_tokens", "doc_ids", "lengths", "ids")
    blocks.mapInArrow(code, _PART_SCHEMA).write.option("compression", "zstd").parquet(block_path)
    drop_staged(staged)
    return {"blocks": block_path, "table": table_path}


_PART = ["block", "start", "checkpoint", "n_tokens", "doc_ids", "lengths", "doc_starts", "ids_crc32", "states", "words"]
_PART_SCHEMA = "block long, start long, checkpoint int, n_tokens long, doc_ids array<long>, lengths array<long>, doc_starts array<long>, ids_crc32 long, states binary, words binary"


def _histogram(size: int):
    def run(batches):
        total = np.zeros(size, np.int64)
        for batch in batches:
            for (raw,) in doc_rows([batch], 16):
                total += np.frombuffer(raw, "<i8")
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array(total[used])], ["id", "n"])

    return run


def read_ids(spark: SparkSession, path: str, *, with_ids: bool = False) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 (and ids if asked) of each document, decoded from every checkpoint.

    A row of the envelope is decoded by itself, so the tasks are as many as the files and row groups allow,
    whatever the blocks are. A document within one checkpoint is done there; the pieces of others, at most
    two documents a checkpoint, meet by their start.
    """
    head = spark.read.parquet(f"{path}/table").first()
    freq, bits, lanes = bytes(head["freq"]), head["bits"], head["lanes"]
    if zlib.crc32(freq) != head["crc32"]:
        raise ValueError("the frequency table is damaged")
    extra = ["ids"] * with_ids
    schema = "doc_id long, start long, n_tokens long, at long, n long, crc long" + ", ids array<int>" * with_ids

    def run(batches):
        table = Table(np.frombuffer(freq, "<u4").astype(np.int64), bits)
        for batch in batches:
            for i in range(batch.num_rows):
                start, n, keys, lengths, starts, crc, states, words = (c[i].as_py() for c in batch.columns)
                ids = decode_part(n, words, states, table, lanes).astype("<u4")
                if zlib.crc32(ids.tobytes()) != crc:
                    raise ValueError(f"the part at token {start} is damaged")
                lo = np.maximum(np.array(starts) - start, 0)
                hi = np.minimum(np.array(starts) + np.array(lengths) - start, n)
                parts = [ids[a:b] for a, b in zip(lo.tolist(), hi.tolist())]
                out = [pa.array(keys, pa.int64()), pa.array(starts, pa.int64()), pa.array(lengths, pa.int64()), pa.array(lo + start - np.array(starts)), pa.array(hi - lo), pa.array([zlib.crc32(p.tobytes()) for p in parts], pa.int64())]
                yield pa.RecordBatch.from_arrays(out + [pa.array([p.astype(np.int32) for p in parts], pa.list_(pa.int32()))] * with_ids, ["doc_id", "start", "n_tokens", "at", "n", "crc", *extra])

    def joined(batches):
        now = None
        for doc, start, n_tokens, at, n, crc, *ids in doc_rows(batches):
            if now is not None and now[1] == start:
                now[3] = crc32_combine(now[3], crc, 4 * n)
                if ids:
                    now[4].append(np.array(ids[0], np.int32))
                continue
            if now is not None:
                yield _whole(now, with_ids)
            now = [doc, start, n_tokens, crc, [np.array(x, np.int32) for x in ids]]
        if now is not None:
            yield _whole(now, with_ids)

    stored = spark.read.schema(_PART_SCHEMA).parquet(f"{path}/blocks")
    parts = stored.select("start", "n_tokens", "doc_ids", "lengths", "doc_starts", "ids_crc32", "states", "words").mapInArrow(run, schema)
    parts = stage_table(parts, "parts")
    within = parts.filter("n = n_tokens").select("doc_id", "start", "n_tokens", F.col("crc").alias("ids_crc32"), *extra)
    over = parts.filter("n < n_tokens").repartition("start").sortWithinPartitions("start", "at")
    return within.unionByName(over.mapInArrow(joined, "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids))


def _whole(now: list, with_ids: bool) -> pa.RecordBatch:
    doc, start, n_tokens, crc, ids = now
    columns = [pa.array([x], pa.int64()) for x in (doc, start, n_tokens, crc)]
    return pa.RecordBatch.from_arrays(columns + [pa.array([np.concatenate(ids)], pa.list_(pa.int32())) for _ in range(with_ids)], ["doc_id", "start", "n_tokens", "ids_crc32"] + ["ids"] * with_ids)
