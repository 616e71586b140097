"""Token counts: pieces are counted once per distinct pre-token, joined to document frequencies and summed.

First the distinct pre-tokens of the corpus, with their occurrences, are gathered by partial aggregation and the
pieces of each are counted once. The most frequent ones, a bounded number, go to every task as a table, so their
occurrences are summed where the document is read. The others are few occurrences by nature: only they are
shuffled, as (row, pre-token, frequency), and joined with their counts. No id of a document is ever kept.
"""

from __future__ import annotations

import re
from collections import Counter

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semgraph.llm.common import doc_rows, narrow
from semgraph.operators.hotjoin import join_unique
from semgraph.session import stage_table

_SPACE = "▁"
_RUNS = re.compile(r" +[^ ]+| +\Z")
#: Pre-tokens of more characters than this are named by a digest, which is longer, so the two never meet.
_LONG = 64


def pretoken_key(part: str) -> str:
    return part if len(part) <= _LONG else xxhash.xxh3_128_hexdigest(part.encode()) * 3


class PieceCounter:
    """Counts the pieces of a text as the sentencepiece library does, without begin or end.

    Exact because no piece of the model has a space after another character: merges then never cross the
    start of a run of spaces. For a model without that property every text is one pre-token (`splits` false).
    """

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces = (self.model.id_to_piece(i) for i in range(self.model.get_piece_size()))
        probes = ("a  b", " a\n b ", "x")
        self.splits = not any(re.search(f"[^{_SPACE}]{_SPACE}", p) for p in pieces)
        self.splits = self.splits and all(self.count(p) == len(self.model.encode(p)) for p in probes)

    def pretokens(self, text: str | None) -> list[str]:
        """Pre-tokens in order, each without its first space (the library puts one before each text)."""
        if not text:
            return []
        if not self.splits:
            return [text]
        if _SPACE in text:
            text = text.replace(_SPACE, " ")
        if text[0] == " " or text[-1] == " " or "  " in text:
            return [run[1:] for run in _RUNS.findall(" " + text)]
        return text.split(" ")

    def pieces(self, part: str) -> int:
        return len(self.model.encode(part)) if part else 1

    def count(self, text: str | None) -> int:
        """The same sum for one text alone."""
        return sum(self.pieces(part) * n for part, n in Counter(self.pretokens(text)).items())


_counters: dict[str, PieceCounter] = {}


def _counter(path: str) -> PieceCounter:
    if path not in _counters:
        _counters[path] = PieceCounter(path)
    return _counters[path]


def count_pretokens(docs: DataFrame, model_path: str, *, held: int = 300_000) -> DataFrame:
    """part, n, digest, pieces: the distinct pre-tokens of docs(text), their occurrences and their pieces.

    digest is the key of a long pre-token, else null.

    A task holds at most `held` distinct pre-tokens and those of one batch before it sends them on.
    """

    def gather(batches):
        counter, seen = _counter(model_path), Counter()

        def sent():
            return pa.RecordBatch.from_arrays([pa.array(seen.keys(), pa.string()), pa.array(seen.values(), pa.int64())], ["part", "n"])

        for (text,) in doc_rows(batches):
            seen.update(counter.pretokens(text))
            if len(seen) >= held:
                yield sent()
                seen = Counter()
        if seen:
            yield sent()

    def pieces(batches):
        counter = _counter(model_path)
        for batch in batches:
            parts = batch.column("part").to_pylist()
            long = [pretoken_key(p) if len(p) > _LONG else None for p in parts]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(long, pa.string()), pa.array(map(counter.pieces, parts), pa.int64())], ["part", "n", "digest", "pieces"])

    found = docs.select("text").mapInArrow(gather, "part string, n long").groupBy("part").agg(F.sum("n").alias("n"))
    return found.mapInArrow(pieces, "part string, n long, digest string, pieces long")


def _frequent(counts: DataFrame, limit: int) -> dict[str, int]:
    """Pieces of at most `limit` short pre-tokens: those of at least 2**p occurrences, p as small as that allows."""
    short = counts.filter("digest is null")
    power = F.floor(F.log2("n")).cast("int")
    room, least = limit, None
    for p, n in sorted(short.groupBy(power.alias("p")).agg(F.count(F.lit(1))).collect(), reverse=True):  # a row for each power
        room -= n
        if room < 0:
            break
        least = p
    return dict(short.filter(power >= least).select("part", "pieces").collect()) if least is not None else {}


def token_counts(docs: DataFrame, model_path: str, limit: int = 4096, *, frequent: int = 300_000, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, n_bytes, n_tokens and over_limit (n_tokens > limit) of each row.

    A null text counts as empty (0 bytes, 0 tokens). Repeated rows and null ids give a row each. An empty
    table gives an empty one. At most `frequent` pre-tokens of 64 characters or fewer are broadcast; the result
    is the same for any number, 0 included.
    """
    spark = docs.sparkSession
    given = narrow(docs, text, doc_id)
    counts = stage_table(count_pretokens(given, model_path), "pretokens")
    table = spark.sparkContext.broadcast(_frequent(counts, frequent))

    def count(batches):
        counter, known = _counter(model_path), table.value
        for batch in batches:
            sums, parts, times = [], [], []
            for (body,) in doc_rows([batch.select(["text"])]):
                total, rare = 0, {}
                for part, n in Counter(counter.pretokens(body)).items():
                    pieces = known.get(part)
                    if pieces is None:
                        rare[pretoken_key(part)] = n
                    else:
                        total += pieces * n
                sums.append(total)
                parts.append(list(rare))
                times.append(list(rare.values()))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("n_bytes"), pa.array(sums, pa.int64()), pa.array(parts, pa.list_(pa.string())), pa.array(times, pa.list_(pa.int64()))], ["doc_id", "n_bytes", "n_known", "keys", "times"])

    sized = given.select("doc_id", "text", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"))
    summed = sized.mapInArrow(count, "doc_id long, n_bytes long, n_known long, keys array<string>, times array<long>")
    summed = stage_table(summed.withColumn("row", F.monotonically_increasing_id()), "sums")
    rare = summed.select("row", F.explode(F.arrays_zip("keys", "times")).alias("x")).select("row", F.col("x.keys").alias("key"), F.col("x.times").alias("times"))
    met = join_unique(rare, counts.select(F.coalesce("digest", "part").alias("key"), "n", "pieces"), ["key"], "n")
    more = met.groupBy("row").agg(F.sum(F.col("times") * F.col("pieces")).alias("n_rare"))
    whole = summed.filter(F.size("keys") == 0).select("doc_id", "n_bytes", F.col("n_known").alias("n_tokens"))
    rest = summed.filter(F.size("keys") > 0).join(more, "row").select("doc_id", "n_bytes", (F.col("n_known") + F.col("n_rare")).alias("n_tokens"))
    return whole.unionByName(rest).withColumn("over_limit", F.col("n_tokens") > limit)
