"""The pipeline's stages on a small corpus, and every operator on nulls, repeats and empty tables."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from semgraph.llm import decontam, hostrules, langid, packing, quality, rans, registry, secrets, simhash, tokens, urlrules
from semgraph.session import load, new_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, spans int, w string, f0 int"
ROWS = [(1, None, None, None, None, 1, "a", 2), (2, "", "en", "s", 0, None, None, None), (2, "", "en", "s", 0, None, None, None), (None, "a b c", "en", "s", 5, 1, "x", 1), (3, "one two three four five six " * 3000, "en", "s", 1, 1, "x", 1), (4, "1 2 3 \n\n", None, "t", 1, 1, "x", 1), (5, "a b c", "en", "s", 5, 1, "x", 1)]


@pytest.fixture(scope="module", params=["odd", "empty"])
def docs(request, spark):
    return spark.createDataFrame(ROWS if request.param == "odd" else [], SCHEMA)


def test_operators_take_odd_and_empty_tables(spark, docs):
    n = docs.count()
    model = registry._vocabulary("piece_bpe_32k.model")
    assert tokens.token_counts(docs, model).count() == n
    assert packing.pack_documents(docs, **registry.byte_bpe(), with_ids=True).agg(F.sum(F.size("ids"))).first()[0] == packing.pack_documents(docs, **registry.byte_bpe()).agg(F.sum("length")).first()[0]
    assert simhash.near_duplicates(docs).count() == n
    path = new_path(spark, "rans")
    rans.write_ids(docs, path, **registry.byte_bpe())
    assert rans.read_ids(spark, path, with_ids=True).count() == n
    assert hostrules.judge_hosts(docs).count() == n
    items = spark.createDataFrame([(1, "one two three four five six one"), (2, None), (None, "x"), (3, "a b c")], "item_id long, text string")
    found = {(r["doc_id"], r["item_id"]) for r in decontam.contaminated(docs, items).collect()}
    assert found == ({(3, 1), (None, 3), (5, 3)} if n else set())
    got = langid.identify(docs, langid.fit_profiles(docs)).collect()
    assert len(got) == n and all(r["lang_pred"] == "und" for r in got if r["doc_id"] in (1, 2, 4))
    kept = langid.keep_identified(docs, langid.fit_profiles(docs))
    assert kept.columns == docs.columns and sorted(r["doc_id"] or 0 for r in kept.collect()) == sorted(r["doc_id"] or 0 for r in got if r["lang_pred"] != "und")
    labels = spark.createDataFrame([(1, 0), (3, 1), (5, None), (None, 1)], "doc_id long, quality int")
    assert quality.score_quality(docs, quality.fit_rules(docs, labels)).filter("score between 0 and 1").count() == n
    assert secrets.secret_report(secrets.scan_secrets(docs, secrets.train(secrets.labelled_samples(docs)), keep=True)).count() == n


def test_near_duplicates_of_odd_rows(spark):
    got = simhash.near_duplicates(spark.createDataFrame(ROWS, SCHEMA)).collect()
    of = {r["doc_id"]: r["component_id"] for r in got}
    assert of[1] == of[2] == 1 and of[None] == of[5] == 5


def test_url_rules_on_an_empty_table(spark):
    assert urlrules.judge_urls(spark.createDataFrame([], "page_id long, url string, host int")).count() == 0


def test_pipeline_stages(spark, sf):
    docs = load(spark, sf, "documents")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["language ID", "SimHash near-dedup", "benchmark decontamination", "secret scans", "packing"]
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        path = new_path(spark, "test")
        docs.write.parquet(path)
        docs = spark.read.parquet(path)
        kept[name] = {r["doc_id"]: r["text"] for r in docs.collect()}
    texts = list(kept["SimHash near-dedup"].values())
    assert len(set(texts)) == len(texts) < len(kept["language ID"])
    leaks = {r["doc_id"] for r in decontam.contaminated(load(spark, sf, "documents"), load(spark, sf, "benchmark")).collect()}
    assert leaks and not leaks & kept["benchmark decontamination"].keys()
    assert kept["secret scans"].keys() == kept["benchmark decontamination"].keys()
    assert not any('token = "' in t for t in kept["secret scans"].values())
    pieces = corpus_pipeline.run(spark, sf)
    assert {r["doc_id"] for r in pieces.select("doc_id").distinct().collect()} == kept["secret scans"].keys()
