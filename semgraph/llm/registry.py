"""The queries of the training-data operators, with the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semgraph.llm import decontam, hostrules, langid, packing, quality, rans, secrets, simhash, tokens, urlrules
from semgraph.session import load, new_path


def _vocabulary(name: str) -> str:
    from semgraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_bpe() -> dict[str, str]:
    from semgraph import _tokenizer_assets

    return {"tokenizer": _vocabulary("byte_bpe_50k.json"), "ranks": _vocabulary("byte_bpe_50k.tiktoken"), "pattern": _tokenizer_assets.PATTERN}


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.token_counts(load(spark, sf_dir, "documents"), _vocabulary("piece_bpe_32k.model"), 4096)


def op2_lexical_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(load(spark, sf_dir, "documents"), **byte_bpe(), window=2048, end_id=1)


def op3_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(load(spark, sf_dir, "documents"), shingle=3, words=1, radius=2, blocks=4, choose=2)
    return found.select("doc_id", F.lower(F.lpad(F.hex("f0"), 16, "0")).alias("fingerprint"), "component_id")


def op4_rans_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = new_path(spark, "rans")
    rans.write_ids(load(spark, sf_dir, "documents"), path, **byte_bpe(), end_id=0)
    return rans.read_ids(spark, path)


def op5_host_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = hostrules.judge_hosts(load(spark, sf_dir, "documents"))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op6_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.contaminated(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return langid.identify(docs, langid.fit_profiles(docs))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return quality.score_quality(docs, quality.fit_rules(docs, load(spark, sf_dir, "labels")))


def op9_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return secrets.secret_report(secrets.scan_secrets(docs, secrets.train(secrets.labelled_samples(docs))))


def op10_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlrules.judge_urls(load(spark, sf_dir, "pages"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_token_counts, op2_lexical_packing, op3_simhash_near_dedup, op4_rans_output, op5_host_rules, op6_benchmark_decontamination, op7_language_id, op8_quality_rules, op9_secret_scan, op10_url_rules, pipeline)}

ORACLE_SQL: dict[str, str] = {"op5_host_rules": hostrules.ORACLE}
