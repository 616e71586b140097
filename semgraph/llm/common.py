"""What the operators share: column choice, holdout rule, words, partition counts and tokenizers.

Every operator selects the columns it needs first, so extra columns and clashing names never matter. Null
texts count as empty unless an operator says otherwise.
"""

from __future__ import annotations

import base64
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed value: what parts words.
SPACES = r"[\x20\x09-\x0D]+"
HOLDOUT_FOLDS = 5


def narrow(df: DataFrame, text: str = "text", doc_id: str = "doc_id", **more: str) -> DataFrame:
    """doc_id as long and text as string under their standard names, with any columns asked for by keyword."""
    cols = [df[f"`{doc_id}`"].cast("long").alias("doc_id"), df[f"`{text}`"].cast("string").alias("text")]
    return df.select(*cols, *(df[f"`{v}`"].alias(k) for k, v in more.items()))


def held_out(doc_id: Column) -> Column:
    """True for every fifth document by checksum of its id; false for a null id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % HOLDOUT_FOLDS == 0, F.lit(False))


def words_column(text: Column) -> Column:
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACES), "")


def parts_for(df: DataFrame, bytes_each: int = 64 << 20) -> int:
    """Partitions for a shuffle of df: the session's number, or more where the plan's size asks for them.

    The size is that of the files behind the plan; where Spark knows none (local rows) the session decides.
    """
    base = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return base if size >= 1 << 60 else max(base, -(-size // bytes_each))


#: Characters whose classes are the same in every Unicode version that the two libraries may carry.
_STABLE = re.compile(r"[^\x00-\x7f\u00a0-\u024f\u0391-\u03c9\u0400-\u045f\u2010-\u2027\u2030-\u205e\u20a0-\u20b5\u2190-\u22ff\u3001-\u30fe\u4e00-\u9fbb\uac00-\ud7a3]")


class ByteTokenizer:
    """Ids of a byte-level BPE file of the tokenizers library.

    Where the ranks of the same vocabulary are given, texts of long-settled characters without special
    strings are merged by tiktoken, which is several times faster; all others go to the library itself.
    """

    def __init__(self, path: str, ranks: str | None = None, pattern: str | None = None):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.size = self.library.get_vocab_size()
        self.dtype = np.dtype("<u2") if self.size <= 1 << 16 else np.dtype("<u4")
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        self.fast = None
        if ranks:
            import tiktoken

            with open(ranks, "rb") as f:
                table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.fast = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=table, special_tokens={})

    def encode(self, text: str | None) -> np.ndarray:
        if not text:
            ids = []
        elif self.fast is None or any(s in text for s in self.special) or not (text.isascii() or not _STABLE.search(text)):
            ids = self.library.encode(text, add_special_tokens=False).ids
        else:
            ids = self.fast.encode_ordinary(text)
        return np.array(ids, self.dtype)


_loaded: dict = {}


def byte_tokenizer(path: str, ranks: str | None = None, pattern: str | None = None) -> ByteTokenizer:
    """One for each Python worker, kept between tasks."""
    if (path, ranks) not in _loaded:
        _loaded[path, ranks] = ByteTokenizer(path, ranks, pattern)
    return _loaded[path, ranks]


def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
    """The rows one by one, as tuples of Python values; long texts are never all held as strings."""
    for batch in batches:
        columns = batch.columns
        for i in range(batch.num_rows):
            yield tuple(c[i].as_py() for c in columns)


def doc_rows(batches: Iterator[pa.RecordBatch], size: int = 256) -> Iterator[tuple]:
    """As rows(), decoded in slices of `size` rows, which is faster."""
    for batch in batches:
        for at in range(0, batch.num_rows, size):
            yield from zip(*(c.to_pylist() for c in batch.slice(at, size).columns))
