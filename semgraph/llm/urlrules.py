"""URL filters: host and path rules first, then association rules mined by FP-growth.

A URL is a set of tokens. FP-growth finds token combinations that go with the label `block`; rules of enough
support and confidence, none of which contains another, are matched by an inverted index: URL tokens join
rule tokens, and a rule fires when all its tokens have met. Matching is once per distinct URL.
"""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semgraph.operators.hotjoin import join_unique
from semgraph.session import drop_staged, stage_table

#: The base rules. The longest rule that fits wins.
BASE_RULES = {"org/": "allow", "example.org/es/": "block", "example.org/en/1": "block", "com/fr/": "allow", "com/de/": "block"}
_BLOCK, _ALLOW = "y:block", "y:allow"


def host_of(url: Column) -> Column:
    """What follows the first :// up to / ? # or the end, with A-Z lower-cased; else empty."""
    raw = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)\A.*?://([^/?#]*)", 1)
    return F.translate(raw, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)\A.*?://[^/?#]*([^?#]*)", 1)


def base_rule(host: Column, path: Column, rules: dict[str, str] = BASE_RULES) -> Column:
    """The longest rule that fits host or a parent domain of it and starts the path; else null."""
    out = F.lit(None).cast("string")
    for rule in sorted(rules, key=len):
        name, _, rest = rule.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith("/" + rest)
        out = F.when(fits, F.lit(rule)).otherwise(out)
    return out


def url_tokens(url: Column, host: Column, path: Column) -> Column:
    """Distinct tokens: host labels and their parts, the domain, path segments with place (digits as #), query keys."""
    mark = lambda kind, values: F.transform(F.filter(values, lambda x: x != ""), lambda x: F.concat(F.lit(kind), x))
    labels = F.split(host, r"\.")
    parts = F.filter(F.split(host, r"[.\-]"), lambda x: ~F.array_contains(labels, x))
    domain = F.array(F.array_join(F.slice(F.reverse(labels), 1, 2), "<"))
    segments = F.transform(F.split(F.regexp_replace(path, "[0-9]+", "#"), "/"), lambda x, i: F.when(x != "", F.concat(i.cast("string"), F.lit(":"), x)).otherwise(F.lit("")))
    keys = F.regexp_extract_all(F.coalesce(url, F.lit("")), F.lit(r"[?&]([^=&#]+)"), F.lit(1))
    return F.array_distinct(F.concat(mark("h:", labels), mark("w:", parts), mark("d:", domain), mark("p:", segments), mark("q:", keys)))


def mine_rules(labelled: DataFrame, *, min_support: float = 0.004, min_count: int = 5, min_confidence: float = 0.9, max_tokens: int | None = None) -> DataFrame:
    """rule_id, tokens, size, confidence of the rules for `block`, from labelled(tokens, verdict).

    A rule's tokens and the label must be together in a share min_support of the rows and in min_count rows at
    least; min_count decides where rows are few. max_tokens bounds the tokens of a rule, None does not. Of rules
    one of which contains another only the shorter stays. Their number is bounded by the tokens of a URL and
    1 / min_support, whatever the number of rows. Rows without tokens or verdict teach nothing. Without enough
    blocked rows there is no rule.
    """
    items = labelled.filter("verdict is not null and size(tokens) > 0").select(F.array_append("tokens", F.when(F.col("verdict") == "block", F.lit(_BLOCK)).otherwise(F.lit(_ALLOW))).alias("items"))
    items = stage_table(items, "items")
    n = items.count()
    # half a row below the bound, so that rounding never moves it
    support = min(1.0, max(min_support, (min_count - 0.5) / max(n, 1)))
    model = FPGrowth(itemsCol="items", minSupport=support, minConfidence=min_confidence).fit(items)
    rules = model.associationRules.filter(F.col("consequent") == F.array(F.lit(_BLOCK)))
    if max_tokens is not None:
        rules = rules.filter(F.size("antecedent") <= max_tokens)
    rules = rules.filter(F.round(F.col("support") * n) >= min_count)
    rules = stage_table(rules.select(F.xxhash64(F.array_sort("antecedent")).alias("rule_id"), F.array_sort("antecedent").alias("tokens"), F.size("antecedent").alias("size"), "confidence"), "rules")
    drop_staged(items)
    index = rules.select("rule_id", "size", F.explode("tokens").alias("token"))
    small = index.select(F.col("rule_id").alias("inner"), F.col("size").alias("inner_size"), "token")
    within = index.join(small, "token").filter("inner_size < size").groupBy("rule_id", "inner", "inner_size").agg(F.count(F.lit(1)).alias("met")).filter("met = inner_size")
    return rules.join(within.select("rule_id").distinct(), "rule_id", "left_anti")


def match_rules(urls: DataFrame, rules: DataFrame) -> DataFrame:
    """url, fired (number of rules) and confidence (the highest) of the URLs(url, tokens) that a rule fits."""
    tokens = urls.select("url", F.explode("tokens").alias("token"))
    index = rules.select("rule_id", "size", "confidence", F.explode("tokens").alias("token"))
    met = tokens.join(index, "token").groupBy("url", "rule_id", "size", "confidence").agg(F.count(F.lit(1)).alias("met")).filter("met = size")
    return met.groupBy("url").agg(F.count(F.lit(1)).alias("fired"), F.max("confidence").alias("confidence"))


def judge_urls(pages: DataFrame, labels: DataFrame | None = None, *, url: str = "url", page_id: str = "page_id", **mining) -> DataFrame:
    """page_id, host, path, rule, verdict and fired of each row.

    labels(url, verdict) teaches the miner; without it the URLs that a base rule judges do. The verdict is the
    base rule's, else block if a mined rule fires, else allow; `mining` goes to mine_rules(). Null URLs have empty host and path, and are
    allowed. Repeated rows and null ids are judged each.
    """
    given = pages.select(pages[page_id].cast("long").alias("page_id"), pages[url].cast("string").alias("url"))
    distinct = given.filter("url is not null").groupBy("url").agg(F.count(F.lit(1)).alias("pages"))
    distinct = distinct.withColumn("host", host_of(F.col("url"))).withColumn("path", path_of(F.col("url")))
    distinct = distinct.withColumn("rule", base_rule(F.col("host"), F.col("path")))
    distinct = stage_table(distinct.withColumn("tokens", url_tokens(F.col("url"), F.col("host"), F.col("path"))), "urls")
    verdicts = F.create_map(*[F.lit(x) for kv in BASE_RULES.items() for x in kv])
    if labels is None:
        taught = distinct.select("tokens", verdicts[F.col("rule")].alias("verdict"))
    else:
        taught = distinct.join(labels.select(F.col("url").cast("string").alias("url"), "verdict"), "url").select("tokens", "verdict")
    rules = mine_rules(taught, **mining)
    fired = match_rules(distinct.filter("rule is null"), rules)
    verdict = F.coalesce(verdicts[F.col("rule")], F.when(F.col("fired") > 0, F.lit("block")).otherwise(F.lit("allow")))
    judged = distinct.join(fired.select("url", "fired"), "url", "left").select("url", "pages", "host", "path", "rule", verdict.alias("verdict"), F.coalesce("fired", F.lit(0)).cast("long").alias("fired"))
    # every URL has its verdict: pages of a much used URL are not shuffled, those without URL do not join
    known = join_unique(given.filter("url is not null"), stage_table(judged, "verdicts"), ["url"], "pages").drop("url")
    none = given.filter("url is null").select("page_id", F.lit("").alias("host"), F.lit("").alias("path"), F.lit(None).cast("string").alias("rule"), F.lit("allow").alias("verdict"), F.lit(0).cast("long").alias("fired"))
    return known.unionByName(none)
