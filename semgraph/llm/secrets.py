"""Secret scans: three patterns, and character Markov models that tell random strings from ordinary words.

Native: a pattern's matches and the pieces between them give the offsets. Both models are tables of character
pairs counted in Spark; their log-likelihood ratio is one literal array that a Column looks up.
"""

from __future__ import annotations

import base64
import hashlib
import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semgraph.llm.common import narrow, words_column

#: The base patterns, with the group that is measured and its least length.
BASE = {
    "assign": (r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8),
    "access": (r"AKIA[A-Z0-9]+", 0, 16),
    "hex": (r"[0-9a-f]{32,}", 0, 32),
}
KINDS = [*BASE, "random"]
CANDIDATE = r"[A-Za-z0-9+/_=-]{20,}"
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-"
_SIDE = len(ALPHABET) + 1


def _found(steps: DataFrame, kind: str, pattern: str, group: int, least: int) -> DataFrame:
    """Adds column `kind`: array of (start, end, text) of the matches whose measured group is long enough."""
    m, p, g = f"_m_{kind}", f"_p_{kind}", f"_g_{kind}"
    any_ = F.size(m) > 0
    # the values a row without matches gets are empty arrays
    out = steps.withColumn(m, F.regexp_extract_all("t", F.lit(pattern), F.lit(0)))
    out = out.withColumn(p, F.when(any_, F.split("t", pattern))).withColumn(g, F.when(any_, F.regexp_extract_all("t", F.lit(pattern), F.lit(group))))
    walk = F.expr(
        f"aggregate(sequence(0, size({m}) - 1), named_struct('at', 0, 'out', cast(array() AS array<struct<s: int, e: int, v: string>>)), "
        f"(a, i) -> named_struct('at', a.at + length({p}[i]) + length({m}[i]), 'out', "
        f"CASE WHEN length({g}[i]) >= {least} THEN array_append(a.out, named_struct('s', a.at + length({p}[i]), 'e', a.at + length({p}[i]) + length({m}[i]), 'v', {g}[i])) ELSE a.out END), a -> a.out)"
    )
    none = F.expr("cast(array() AS array<struct<s: int, e: int, v: string>>)")
    return out.withColumn(kind, F.when(any_, walk).otherwise(none)).drop(m, p, g)


@dataclass
class MarkovRatio:
    """Log-likelihood ratio of each pair of characters: random strings against ordinary words."""

    table: list[float]

    def mean(self, value: Column) -> Column:
        """Mean ratio for each pair of the value's characters."""
        codes = F.transform(F.filter(F.split(value, ""), lambda c: c != ""), lambda c: F.instr(F.lit(ALPHABET), c))
        pairs = F.zip_with(codes, F.slice(codes, 2, F.greatest(F.size(codes) - 1, F.lit(1))), lambda a, b: a * _SIDE + b)
        lit = F.lit(self.table)
        return F.aggregate(F.filter(pairs, lambda x: x.isNotNull()), F.lit(0.0), lambda acc, x: acc + F.element_at(lit, (x + 1).cast("int"))) / F.greatest(F.size(codes) - 1, F.lit(1))


def random_samples(n: int = 1500) -> list[str]:
    """Made strings of label random: hex, base64 and capital alphanumerics from hashes."""
    out = []
    for i in range(n):
        raw = hashlib.sha512(str(i).encode()).digest()
        out.append((raw[:20].hex(), base64.b64encode(raw[:30]).decode(), base64.b32encode(raw[:15]).decode(), base64.urlsafe_b64encode(raw[:24]).decode())[i % 4])
    return out


#: Parts of ordinary identifiers, put together in the usual ways.
_PARTS = "get set user name item list count index value total first last next data file path read write open close load save find make order price date time start end page link text line word token field table query result error handler config option default current previous number string object class method request response server client".split()


def ordinary_samples() -> list[str]:
    out = []
    for i, a in enumerate(_PARTS):
        for step in (1, 7, 13, 29):
            b, c = _PARTS[(i + step) % len(_PARTS)], _PARTS[(i + 2 * step + 1) % len(_PARTS)]
            out += [f"{a}_{b}_{c}", f"{a}{b.title()}{c.title()}", f"{a.title()}{b.title()}", f"{a}-{b}-{c}", f"/{a}/{b}/{c}"]
    return out


def _pair_counts(values: DataFrame) -> DataFrame:
    codes = F.transform(F.filter(F.split("value", ""), lambda c: c != ""), lambda c: F.instr(F.lit(ALPHABET), c))
    pairs = values.select("random", codes.alias("c")).filter(F.size("c") > 1).select("random", F.explode(F.expr(f"transform(sequence(0, size(c) - 2), i -> c[i] * {_SIDE} + c[i + 1])")).alias("pair"))
    return pairs.groupBy("random", "pair").agg(F.count(F.lit(1)).alias("n"))


def train(samples: DataFrame) -> MarkovRatio:
    """From samples(value string, random boolean). The driver gets a count for each pair of the alphabet."""
    counts = {(r["random"], r["pair"]): r["n"] for r in _pair_counts(samples.filter("value is not null and random is not null")).collect()}
    table = [0.0] * (_SIDE * _SIDE)
    sums = {k: [sum(counts.get((k, a * _SIDE + b), 0) for b in range(_SIDE)) for a in range(_SIDE)] for k in (True, False)}
    for a in range(_SIDE):
        for b in range(_SIDE):
            p, q = ((counts.get((k, a * _SIDE + b), 0) + 0.5) / (sums[k][a] + 0.5 * _SIDE) for k in (True, False))
            table[a * _SIDE + b] = math.log(p / q)
    return MarkovRatio(table)


def labelled_samples(docs: DataFrame, *, sample: int = 3000, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """Made samples of both labels, and long ordinary words from about `sample` documents, taken by hash."""
    spark = docs.sparkSession
    given = narrow(docs, text, doc_id)
    n = given.count()
    share = int(min(1.0, sample / max(n, 1)) * 1_000_000)
    chosen = given.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < share)
    words = chosen.select(F.explode(words_column(F.col("text"))).alias("value")).filter("value rlike '^[A-Za-z]{6,}$'").select("value", F.lit(False).alias("random"))
    made = [(s, True) for s in random_samples()] + [(s, False) for s in ordinary_samples()]
    return spark.createDataFrame(made, "value string, random boolean").union(words)


def scan_secrets(docs: DataFrame, model: MarkovRatio, *, least_mean: float = 0.4, text: str = "text", doc_id: str = "doc_id", keep: bool = False) -> DataFrame:
    """doc_id, text, base and spans: arrays of (start, rank, end, kind) in code points, by start and then kind.

    The models add long strings that look random and overlap no base span. Null texts have no span. Repeated
    rows and null ids are scanned each. With keep the whole row goes along as the struct `row`.
    """
    kept = ["row"] * keep
    given = narrow(docs.withColumn("row", F.struct("*")) if keep else docs, text, doc_id, **{k: k for k in kept})
    steps = given.withColumn("t", F.coalesce("text", F.lit("")))
    for kind, (pattern, group, least) in BASE.items():
        steps = _found(steps, kind, pattern, group, least)
    steps = _found(steps, "random", CANDIDATE, 0, 20)
    tag = lambda kind, rank: F.transform(kind, lambda x: F.struct(x.s.alias("start"), F.lit(rank).alias("rank"), x.e.alias("end"), F.lit(kind).alias("kind")))
    steps = steps.withColumn("base", F.array_sort(F.concat(*(tag(k, i) for i, k in enumerate(BASE)))))
    odd = F.filter("random", lambda x: ~F.exists("base", lambda b: (b.start < x.e) & (x.s < b.end)) & (model.mean(x.v) > least_mean))
    steps = steps.withColumn("random", F.when(F.size("random") > 0, odd).otherwise(F.col("random")))
    spans = F.when(F.size("random") > 0, F.array_sort(F.concat("base", tag("random", len(BASE))))).otherwise(F.col("base"))
    return steps.select("doc_id", "text", *kept, "base", spans.alias("spans"))


def joined(spans: str) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x.kind, x.start.cast("string"), x.end.cast("string"))), ",")


def secret_report(scanned: DataFrame) -> DataFrame:
    """The digest of scan_secrets(): counts by kind, the checksum of the base spans, all spans."""
    count = lambda k: F.size(F.filter("base", lambda x: x.kind == k)).cast("long").alias(f"n_{k}")
    return scanned.select("doc_id", *map(count, BASE), F.sha2(joined("base").cast("binary"), 256).alias("base_sha256"), joined("spans").alias("spans"))


def redact(scanned: DataFrame, mark: str = "[SECRET]") -> DataFrame:
    """scan_secrets() with the spans of each text replaced by a mark; other texts are untouched."""
    cut = F.expr(
        "aggregate(spans, named_struct('at', 0, 'out', ''), (a, x) -> named_struct("
        "'at', greatest(a.at, x.end), 'out', CASE WHEN x.start >= a.at THEN concat(a.out, substring(text, a.at + 1, x.start - a.at), '%s') ELSE a.out END), "
        "a -> concat(a.out, substring(text, a.at + 1, length(text))))" % mark
    )
    return scanned.withColumn("text", F.when(F.size("spans") > 0, cut).otherwise(F.col("text"))).drop("base", "spans")
