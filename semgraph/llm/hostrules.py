"""Host-level quality rules: failure rates by domain, shrunk with an empirical beta prior.

The prior's mean is that of the hosts' rates; its variance is theirs less what sampling alone explains. A host
fails if its shrunk rate is over `ratio` times the prior's mean, but never below `floor` and always above `cap`.

Native: words, windows and lines are built-in array functions. A document's statistics are computed once,
staged as a few numbers, summed by domain with partial aggregation, and the verdicts joined back.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semgraph.llm.common import SPACES, narrow, words_column
from semgraph.operators.hotjoin import join_unique
from semgraph.session import stage_table

SYMBOLS = r"[#*$%&|<>]"


def base_counts(docs: DataFrame) -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words to doc_id, text and any further columns.

    Repeats are first looked for by window hashes; only texts that have one sort their windows themselves,
    so equal hashes of unequal windows never count.
    """
    text = F.coalesce("text", F.lit(""))
    kept = [c for c in docs.columns if c != "text"]
    lines = F.filter(F.split(text, "\n"), lambda x: F.length(F.btrim(x, F.lit(" \t\n\x0b\x0c\r"))) > 0)
    step = docs.select(*kept, words_column(text).alias("w"), lines.alias("lines"), (F.length(text) - F.length(F.regexp_replace(text, f"{SYMBOLS}+", ""))).cast("long").alias("n_symbols"))
    step = step.select(*kept, "w", "n_symbols", F.size("w").alias("n"), F.length(F.array_join("w", "")).cast("long").alias("word_chars"), (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"), F.transform("w", lambda x: F.xxhash64(x)).alias("h"))
    hashes = F.expr("CASE WHEN n >= 5 THEN transform(sequence(0, n - 5), i -> xxhash64(h[i], h[i + 1], h[i + 2], h[i + 3], h[i + 4])) ELSE array() END")
    step = step.withColumn("wh", hashes).withColumn("again", F.size(F.array_distinct("wh")) < F.size("wh"))
    windows = F.expr("CASE WHEN again THEN array_sort(transform(sequence(0, n - 5), i -> struct(concat_ws(' ', slice(w, i + 1, 5)) AS s, i AS i))) END")
    step = step.withColumn("sorted", windows)
    spots = F.expr("array_sort(transform(filter(sequence(0, size(sorted) - 1), j -> (j > 0 AND sorted[j].s = sorted[j - 1].s) OR (j < size(sorted) - 1 AND sorted[j].s = sorted[j + 1].s)), j -> sorted[j].i))")
    step = step.withColumn("spots", F.when(F.col("again"), spots))
    covered = F.expr("CASE WHEN size(spots) > 0 THEN 5 + aggregate(sequence(1, size(spots)), 0, (acc, j) -> acc + CASE WHEN j < size(spots) THEN least(5, spots[j] - spots[j - 1]) ELSE 0 END) ELSE 0 END")
    return step.select(*kept, F.col("n").cast("long").alias("n_words"), "word_chars", "n_symbols", "n_dup_lines", F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"))


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def rule_failures(symbols_per_100_words: int = 20, dup_lines_per_100_words: int = 3) -> Column:
    """True if any rule fails: the base ones, too many symbols, too many repeated lines."""
    return base_failed() | (100 * F.col("n_symbols") > symbols_per_100_words * F.col("n_words")) | (100 * F.col("n_dup_lines") > dup_lines_per_100_words * F.col("n_words"))


def host_rates(stats: DataFrame, *, ratio: float = 2.5, floor: float = 0.3, cap: float = 0.6) -> DataFrame:
    """host, n, failures, the shrunk rate, and the limit that it must not pass.

    Method of moments for rates of binomial counts: var(rate) = v + avg((m (1 - m) - v) / n) is solved for the
    variance v between hosts. The prior's strength m (1 - m) / v - 1 is kept between 10 and 1000 documents,
    so that a few documents never condemn a host;
    where v is not positive, hosts do not differ and it is 1000.
    """
    hosts = stats.groupBy("host").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("failed").cast("long")).alias("failures"))
    hosts = stage_table(hosts, "hosts")
    rate = F.col("failures") / F.col("n")
    m, spread, small = hosts.agg(F.avg(rate), F.var_pop(rate), F.avg(1 / F.col("n"))).first()  # three numbers
    m, spread, small = m or 0.0, spread or 0.0, small or 0.0
    v = (spread - m * (1 - m) * small) / (1 - small) if small < 1 else 0.0
    strength = min(max(m * (1 - m) / v - 1, 10.0), 1000.0) if v > 0 else 1000.0
    limit = min(max(ratio * m, floor), cap)
    return hosts.select("host", "n", "failures", ((F.col("failures") + m * strength) / (F.col("n") + strength)).alias("rate"), F.lit(limit).alias("limit"))


def judge_hosts(docs: DataFrame, *, ratio: float = 2.5, floor: float = 0.3, cap: float = 0.6, host: str = "source", text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, the counts, base_failed, host, host_rate and kept of each row.

    kept is false if the base rules fail or if the host's shrunk failure rate is over its limit (host_rates()).
    A null text has no words, and fails. Null hosts are one host. Repeated rows are judged each. An empty table
    gives an empty one. A host of many documents is not piled up in one task.
    """
    stats = base_counts(narrow(docs, text, doc_id, host=host))
    # the host's name is never null from here on: an empty mark before it tells null from the text
    name = F.when(F.col("host").isNull(), F.lit("")).otherwise(F.concat(F.lit("="), F.col("host").cast("string")))
    stats = stats.withColumn("base_failed", base_failed()).withColumn("failed", rule_failures()).withColumn("given", F.col("host")).withColumn("host", name)
    stats = stage_table(stats, "stats")
    rates = stage_table(host_rates(stats, ratio=ratio, floor=floor, cap=cap).select("host", "n", F.col("rate").alias("host_rate"), (F.col("rate") <= F.col("limit")).alias("host_kept")), "rates")
    joined = join_unique(stats, rates, ["host"], "n")
    return joined.withColumn("host", F.col("given")).withColumn("kept", ~F.col("base_failed") & F.col("host_kept")).drop("given", "host_kept")


#: The whole result in DuckDB's SQL.
ORACLE = f"""
WITH w AS (
  SELECT doc_id, source AS host, coalesce(text, '') AS t,
         list_filter(regexp_split_to_array(coalesce(text, ''), '{SPACES}'), lambda x: x <> '') AS w,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS l
  FROM documents),
win AS (
  SELECT doc_id, i, array_to_string(w[i:i+4], ' ') AS s
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM w WHERE len(w) >= 5)),
rep AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, s) AS c FROM win) WHERE c > 1),
cov AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + 5)) AS p FROM rep) GROUP BY doc_id),
b AS (
  SELECT w.doc_id, host, CAST(len(w) AS BIGINT) AS n_words,
         CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
         CAST(length(t) - length(regexp_replace(t, '{SYMBOLS}', '', 'g')) AS BIGINT) AS n_symbols,
         CAST(len(l) - len(list_distinct(l)) AS BIGINT) AS n_dup_lines,
         CAST(coalesce(cov.n, 0) AS BIGINT) AS n_repeat_words
  FROM w LEFT JOIN cov ON w.doc_id = cov.doc_id),
f AS (
  SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed,
         n_words < 10 OR 100 * n_repeat_words > 20 * n_words OR 100 * n_symbols > 20 * n_words OR 100 * n_dup_lines > 3 * n_words AS failed
  FROM b),
h AS (SELECT host, count(*) AS n, count(*) FILTER (failed) AS failures FROM f GROUP BY host),
p AS (SELECT avg(failures / n) AS m, var_pop(failures / n) AS s, avg(1 / n) AS z FROM h),
r AS (SELECT m, CASE WHEN z < 1 THEN (s - m * (1 - m) * z) / (1 - z) ELSE 0 END AS v FROM p),
q AS (SELECT m, CASE WHEN v > 0 THEN least(greatest(m * (1 - m) / v - 1, 10.0), 1000.0) ELSE 1000.0 END AS k, least(greatest(2.5 * m, 0.3), 0.6) AS top FROM r)
SELECT f.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND (h.failures + q.m * q.k) / (h.n + q.k) <= q.top AS kept
FROM f JOIN h ON f.host IS NOT DISTINCT FROM h.host CROSS JOIN q
"""
