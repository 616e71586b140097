"""Language identification by rank-order profiles of character n-grams (one to three letters).

A profile lists the most frequent n-grams of a language. A document's own list is compared with each by the
out-of-place distance: the sum of rank differences, with the full penalty for n-grams a profile lacks.
Code points are packed into one integer for an n-gram, so counting is sorting.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from semgraph.llm.common import doc_rows, held_out, narrow

UNKNOWN = "und"
_CHUNK = 1 << 20
_letters: list[np.ndarray] = []


def _letter_table() -> np.ndarray:
    if not _letters:
        _letters.append(np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000))
    return _letters[0]


def ngram_counts(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """(codes, counts) of the 1- to 3-grams of lower-cased letters and single spaces; none without a letter."""
    points = np.frombuffer((text or "").lower().encode("utf-32-le"), "<u4").astype(np.int64)
    letter = _letter_table()[points]
    if not letter.any():
        return np.empty(0, np.int64), np.empty(0, np.int64)
    points = np.where(letter, points, 32)
    keep = np.concatenate(([letter[0]], letter[1:] | letter[:-1]))
    points = np.concatenate(([32], points[keep], np.full(int(letter[-1]), 32)))
    codes, counts = [], []
    for at in range(0, len(points), _CHUNK):
        a = points[at : at + _CHUNK + 2]
        one = a[: min(_CHUNK, len(a))]
        two = a[:-1] | a[1:] << 21
        three = a[:-2] | a[1:-1] << 21 | a[2:] << 42
        grams = np.concatenate((one[one != 32], two[: min(_CHUNK, len(two))], three[a[1:-1] != 32][:_CHUNK]))
        c, n = np.unique(grams, return_counts=True)
        codes.append(c)
        counts.append(n)
    if len(codes) == 1:
        return codes[0], counts[0]
    c, back = np.unique(np.concatenate(codes), return_inverse=True)
    return c, np.bincount(back, np.concatenate(counts)).astype(np.int64)


def ranked(codes: np.ndarray, counts: np.ndarray, top: int) -> np.ndarray:
    """The most frequent codes in order, ties by code."""
    return codes[np.lexsort((codes, -counts))[:top]]


@dataclass
class Profiles:
    """Sorted codes with their ranks for each language."""

    languages: list[str]
    codes: list[np.ndarray]
    ranks: list[np.ndarray]
    top: int

    def predict(self, text: str | None) -> tuple[str, float]:
        return self.judge(text)[:2]

    def judge(self, text: str | None) -> tuple[str, float, float]:
        """The nearest language, its share of the weight of all, and its mean out-of-place distance (0 to 1)."""
        codes, counts = ngram_counts(text)
        if not len(codes) or not self.languages:
            return UNKNOWN, 0.0, 1.0
        own = ranked(codes, counts, self.top)
        place = np.arange(len(own))
        distance = np.empty(len(self.languages))
        for i, (known, rank) in enumerate(zip(self.codes, self.ranks)):
            at = np.minimum(np.searchsorted(known, own), len(known) - 1)
            distance[i] = np.where(known[at] == own, np.minimum(np.abs(rank[at] - place), self.top), self.top).mean() / self.top
        weight = np.exp((distance.min() - distance) / 0.03)
        best = int(distance.argmin())
        return self.languages[best], float(weight[best] / weight.sum()), float(distance[best])


def fit_profiles(docs: DataFrame, *, top: int = 400, sample: int = 500, text: str = "text", lang: str = "lang", doc_id: str = "doc_id") -> Profiles:
    """Profiles from at most about `sample` whole labelled documents of each language.

    The sample is by hash of the id below a share set from the languages' counts, the same at each run.
    Held-out documents, null languages and null texts teach nothing. What reaches the driver is `top` n-grams
    for each language.
    """
    given = narrow(docs, text, doc_id, lang=lang).filter(~held_out(F.col("doc_id")) & F.col("lang").isNotNull())
    sizes = dict(given.groupBy("lang").count().collect())  # a row for each language
    if not sizes:
        return Profiles([], [], [], top)
    share = F.create_map(*[F.lit(x) for k, n in sorted(sizes.items()) for x in (k, int(min(1.0, sample / n) * 1_000_000))])
    chosen = given.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < share[F.col("lang")]).select("lang", "text")

    def count(batches):
        total: dict[str, dict[int, int]] = {}
        for name, body in doc_rows(batches):
            own = total.setdefault(name, {})
            for c, n in zip(*(x.tolist() for x in ngram_counts(body))):
                own[c] = own.get(c, 0) + n
        for name, own in total.items():
            yield pa.RecordBatch.from_arrays([pa.array([name] * len(own), pa.string()), pa.array(list(own), pa.int64()), pa.array(list(own.values()), pa.int64())], ["lang", "code", "n"])

    grams = chosen.mapInArrow(count, "lang string, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n"))
    order = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "code"))
    best: dict[str, list[tuple[int, int]]] = {}
    for name, code, rank in grams.select("lang", "code", (order - 1).alias("rank")).filter(F.col("rank") < top).collect():
        best.setdefault(name, []).append((code, rank))
    names = sorted(best)
    tables = [np.array(sorted(best[k]), np.int64) for k in names]
    return Profiles(names, [t[:, 0].copy() for t in tables], [t[:, 1].copy() for t in tables], top)


def identify(docs: DataFrame, profiles: Profiles, *, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, held_out, lang_pred and score (0 to 1) of each row.

    `und` with score 0 if the text is null or has no letter, or if nothing was learned. Ties go to the first
    language by name. Repeated rows and null ids are scored each.
    """
    spread = docs.sparkSession.sparkContext.broadcast(profiles)  # top codes for each language: bounded

    def run(batches):
        for batch in batches:
            found = [spread.value.predict(t) for (t,) in doc_rows([batch.select(["text"])])]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())], ["doc_id", "lang_pred", "score"])

    out = narrow(docs, text, doc_id).mapInArrow(run, "doc_id long, lang_pred string, score double")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def keep_identified(docs: DataFrame, profiles: Profiles, *, min_score: float = 0.5, max_distance: float = 0.7, text: str = "text") -> DataFrame:
    """The rows of docs, all columns as they are, whose language is told.

    A row is rejected if its text is null or has no letter, if no language has a score of min_score (the
    nearest are about as near), or if even the nearest is over max_distance away (none of the learned languages:
    most n-grams are not in its profile). Each row is judged where it is read, so no text is shuffled and the
    plan is the same at every size. Repeated rows and null ids are judged each; an empty table gives an empty one.
    """
    spread = docs.sparkSession.sparkContext.broadcast(profiles)  # as in identify: bounded
    at = docs.columns.index(text)

    def told(text):
        name, score, distance = spread.value.judge(text)
        return name != UNKNOWN and score >= min_score and distance <= max_distance

    def run(batches):
        for batch in batches:
            texts = pa.RecordBatch.from_arrays([batch.column(at)], ["text"])
            known = [told(t) for (t,) in doc_rows([texts])]
            yield batch.filter(pa.array(known, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
