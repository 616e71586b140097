"""From raw documents to packed sequences: five stages, each written as Parquet and reread by the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semgraph.llm import decontam, langid, neardup, packing, registry, secrets
from semgraph.session import load, stage_table


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is identified; those without a letter go."""
    return langid.keep_identified(docs, langid.fit_profiles(docs))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of texts of similarity 0.8 or more over five-word shingles, that of least id."""
    return neardup.keep_one(docs, shingle=5, threshold=0.8)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of the benchmark."""
    return decontam.keep_clean(docs, load(spark, sf_dir, "benchmark"))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with secrets replaced by a mark and n_chars kept true."""
    model = secrets.train(secrets.labelled_samples(docs))
    clean = secrets.redact(secrets.scan_secrets(docs, model, keep=True))
    new = {"text": F.col("text"), "n_chars": F.length("text").cast("long")}
    return clean.select(*(new.get(c, F.col("row")[c]).alias(c) for c in docs.columns))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of 2048 tokens."""
    return packing.pack_documents(docs, **registry.byte_bpe(), window=2048, end_id=1)


STAGES = [("language ID", keep_known_languages), ("SimHash near-dedup", drop_near_duplicates), ("benchmark decontamination", drop_contaminated), ("secret scans", redact_secrets), ("packing", pack)]

#: SQL has neither XXH64 nor the tokenizer, so the stages are tested against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stage_table(stage(spark, docs, sf_dir), name.replace(" ", "_"))
    return docs
