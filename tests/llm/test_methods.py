"""The dealt methods themselves: joins of pre-tokens, ranking, decoding from checkpoints, verdicts, mining, spans."""

import math
import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
from semgraph import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from semgraph.llm import packing, rans, registry, tokens
from semgraph.session import load, new_path

PIECES = registry._vocabulary("piece_bpe_32k.model")


@pytest.mark.parametrize("frequent", [0, 40, 200_000])
def test_op1_counts_do_not_depend_on_what_is_broadcast(spark, sf, frequent):
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    texts = [r["text"] for r in load(spark, sf, "documents").select("text").collect()][:60]
    texts += [None, "", "   ", "x" * 5000 + " " + "x" * 5000, "  two  spaces ▁ mark ", "a\tb\nc \n ", "<s> é 漢字かな" * 40, texts[0]]
    docs = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, n int")
    got = {r["doc_id"]: r["n_tokens"] for r in tokens.token_counts(docs, PIECES, frequent=frequent).collect()}
    assert got == {i: len(model.encode(t or "")) for i, t in enumerate(texts)}
    counts = tokens.count_pretokens(docs, PIECES, held=100)
    assert counts.count() == counts.select("part").distinct().count()  # each is counted once


def brute_bm25(ids, i):
    """Scores of every document for the terms of document i, by the formula."""
    n, mean = len(ids), sum(map(len, ids)) / len(ids)
    df = Counter(t for x in ids for t in set(x))
    out = []
    for x in ids:
        tf = Counter(x)
        score = 0.0
        for t in set(ids[i]):
            if tf[t]:
                idf = math.log(1 + (n - df[t] + 0.5) / (df[t] + 0.5))
                score += idf * tf[t] * 2.2 / (tf[t] + 1.2 * (0.25 + 0.75 * len(x) / mean))
        out.append(score)
    return out


def test_op2_ranking_is_bm25(sf):
    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = [t for (t,) in duckdb.sql(f"select text from '{sf}/documents.parquet' order by doc_id limit 80").fetchall()]
    ids = [e.ids[:400] for e in tok.encode_batch(texts, add_special_tokens=False)]
    index = packing.ShardIndex([np.array(x, np.uint16) for x in ids])
    for i in range(0, 80, 7):
        assert np.allclose(index.scores(i), brute_bm25(ids, i), rtol=1e-4)
        want = np.argsort(-np.array(brute_bm25(ids, i)), kind="stable")[:10]
        assert set(list(packing._best_first(index.scores(i)))[:10]) == set(want.tolist())


def test_op2_a_window_takes_the_nearest_first():
    rng = np.random.default_rng(0)
    topics = [rng.integers(100 * t, 100 * t + 100, (10, 200)) for t in range(5)]
    ids = [x.astype(np.uint16) for t in topics for x in t]
    for pieces in packing.pack_shard(ids, 1000):
        if sum(p[2] for p in pieces) == 1000:
            assert len({i // 10 for i, _, _ in pieces}) == 1  # five documents of one topic fill a window


def test_op2_near_documents_meet_in_a_shard(spark):
    rng = np.random.default_rng(1)
    words = [f"word{i}" for i in range(3000)]
    texts = []
    for _ in range(400):
        base = list(rng.choice(words, 120))
        texts.append(" ".join(base))
        base[: 12] = rng.choice(words, 12)
        texts.append(" ".join(base))
    order = rng.permutation(800)
    docs = spark.createDataFrame([(int(i), texts[i]) for i in order], "doc_id long, text string")
    rows = packing.pack_documents(docs, **registry.byte_bpe(), shard_docs=20, partitions=4).select("doc_id", "sequence_id").collect()
    seen = defaultdict(set)
    for r in rows:
        seen[r["sequence_id"]].add(r["doc_id"])
    together = {d // 2 for s in seen.values() for d in s if d ^ 1 in s}
    assert len(together) >= 240  # of 400 pairs; 20 of 800 documents are in a shard


def test_op2_op4_take_very_long_and_odd_documents(spark):
    texts = ["word and word " * 40_000, None, "", "é" * 9000, "<|endoftext|> x", "x"]
    docs = spark.createDataFrame([(i if i != 3 else None, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, ids int")
    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = {i if i != 3 else None: tok.encode(t or "", add_special_tokens=False).ids for i, t in enumerate(texts)}
    path = new_path(spark, "rans")
    rans.write_ids(docs, path, **registry.byte_bpe(), block_tokens=5000, lanes=64, checkpoint_steps=10)
    assert spark.read.parquet(f"{path}/blocks").count() > 100
    for r in rans.read_ids(spark, path, with_ids=True).collect():
        own = [*want[r["doc_id"]], 0]
        assert r["ids"] == own and r["ids_crc32"] == zlib.crc32(np.array(own, "<u4").tobytes()) and r["n_tokens"] == len(own)
    pieces = defaultdict(list)
    for r in packing.pack_documents(docs, **registry.byte_bpe(), with_ids=True, shard_tokens=3000).collect():
        pieces[r["doc_id"]].append((r["start"], r["ids"]))
    assert {d: [x for _, p in sorted(ps) for x in p] for d, ps in pieces.items()} == {d: [*x, 1] for d, x in want.items()}


def test_op4_a_damaged_part_is_noticed(spark, tmp_path):
    docs = spark.createDataFrame([(1, "some words to write")], "doc_id long, text string")
    path = new_path(spark, "rans")
    rans.write_ids(docs, path, **registry.byte_bpe())
    broken = new_path(spark, "rans")
    spark.read.parquet(f"{path}/table").write.parquet(f"{broken}/table")
    spark.read.parquet(f"{path}/blocks").withColumn("ids_crc32", F.col("ids_crc32") + 1).write.parquet(f"{broken}/blocks")
    with pytest.raises(Exception, match="damaged"):
        rans.read_ids(spark, broken).collect()


def test_op5_drops_the_documents_of_a_host_that_deserves_it(spark):
    from semgraph.llm import hostrules

    good = "these are quite ordinary words that stand on one line and never repeat themselves at all"
    bad = good + " #a $b %c &d *e <f >g |h #i $j"  # too many symbols: a failure that the base rules do not have
    rows = []
    for h in range(12):
        rows += [(len(rows) + i, bad if i % 10 == 0 else good, f"host{h}") for i in range(40)]
    rows += [(1000 + i, bad if i % 20 else good, "spam") for i in range(60)]
    rows += [(2000, bad, "small"), (3000, good, None), (3001, good, None), (3002, None, "host1"), (3002, good, "host1")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = [(r["doc_id"], r["host"], r["base_failed"], r["kept"]) for r in hostrules.judge_hosts(docs).collect()]
    assert len(got) == len(rows)
    assert all(k == (h != "spam" and not b) for _, h, b, k in got)  # one bad document of a host proves nothing
    assert sum(h == "spam" and not b and not k for _, h, b, k in got) == 60
    assert sum(h is None and k for _, h, _, k in got) == 2


def test_op5_prior_leaves_sampling_noise_out(spark):
    from semgraph.llm import hostrules

    rng = np.random.default_rng(2)
    alike = [(f"h{h}", bool(f)) for h in range(300) for f in rng.random(20) < 0.2]
    spread = [(f"h{h}", bool(f)) for h in range(300) for f in rng.random(20) < rng.beta(4, 16)]
    for rows, low, high in ((alike, 60, 1000.5), (spread, 12, 35)):
        rates = hostrules.host_rates(spark.createDataFrame(rows, "host string, failed boolean")).collect()
        # strength from two hosts of unlike rates: rate = (failures + m k) / (20 + k)
        a, b = min(rates, key=lambda r: r["failures"]), max(rates, key=lambda r: r["failures"])
        k = (b["failures"] - a["failures"]) / (b["rate"] - a["rate"]) - 20
        assert low <= k <= high


def test_op7_equals_plain_out_of_place_distances(spark, sf):
    from semgraph.llm import langid

    rows = duckdb.sql(f"select doc_id, text, lang from '{sf}/documents.parquet'").fetchall() + [(-1, None, None), (-2, "12 ... 3", "en"), (-3, "É", "fr"), (-4, "a  b\n\nÄb", None)]

    def grams(text):
        clean = re.sub(r"[^\w]|[\d_]", " ", (text or "").lower())
        clean = "".join(c if c.isalpha() else " " for c in clean)
        if not clean.strip():
            return Counter()
        clean = " " + re.sub(" +", " ", clean).strip() + " "
        out = Counter()
        for n in (1, 2, 3):
            out.update(g for g in (clean[i : i + n] for i in range(len(clean) - n + 1)) if g != " " and not (n == 3 and g[1] == " "))
        return out

    def ranks(counts, top=400):
        code = lambda g: sum(ord(c) << 21 * i for i, c in enumerate(g))
        return {g: i for i, g in enumerate(sorted(counts, key=lambda g: (-counts[g], code(g)))[:top])}

    learned = defaultdict(Counter)
    for d, t, lang in rows:
        if lang is not None and t is not None and zlib.crc32(str(d).encode()) % 5:
            learned[lang] += grams(t)
    profiles = {k: ranks(v) for k, v in sorted(learned.items())}
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = {r["doc_id"]: r for r in langid.identify(docs, langid.fit_profiles(docs, sample=10**6)).collect()}
    for d, t, _ in rows:
        own = ranks(grams(t))
        if not own:
            assert (got[d]["lang_pred"], got[d]["score"]) == ("und", 0.0)
            continue
        far = {k: sum(min(abs(p[g] - i), 400) if g in p else 400 for g, i in own.items()) / len(own) / 400 for k, p in profiles.items()}
        best = min(far, key=far.get)
        weight = {k: math.exp((far[best] - v) / 0.03) for k, v in far.items()}
        assert got[d]["lang_pred"] == best and got[d]["score"] == pytest.approx(1 / sum(weight.values())), d


def test_language_stage_rejects_what_is_no_known_language(spark, sf):
    import corpus_pipeline

    docs = load(spark, sf, "documents").limit(150)
    odd = [(9001, "Καλημέρα κόσμε, αυτό είναι ένα κείμενο στα ελληνικά για τη δοκιμή"), (9002, "12345 --- 67"), (9003, None), (9004, "это русский текст, которого модель никогда не видела")]
    more = spark.createDataFrame([(d, t, None, "s", 0) for d, t in odd], docs.schema)
    kept = {r["doc_id"] for r in corpus_pipeline.keep_known_languages(spark, docs.union(more), sf).collect()}
    assert kept == {r["doc_id"] for r in docs.collect() if r["text"] and re.search("[A-Za-z]", r["text"])}


def plain_statistics(text):
    text = text or ""
    words = [w for w in re.split(r"[\x20\x09-\x0D]+", text) if w]
    lines = text.split("\n")
    count = lambda p: len(re.findall(p, text))
    n, chars = max(len(words), 1), max(len(text), 1)
    return [len(words), (len(text) - len(words)) / n, count("[#*$%&<>]") / n, count("[A-Z]") / chars, count("[!?]") / n, count("[0-9]") / chars, count(r"\|") / n, len(set(words)) / n, len(set(lines)) / max(len(lines), 1), count("[.]") / n]


def test_op8_equals_rules_applied_one_by_one(spark):
    from semgraph.llm import quality

    sf = "/root/testdata/sf0.01"
    docs = load(spark, sf, "documents")
    model = quality.fit_rules(docs, load(spark, sf, "labels"))
    assert 3 <= len(model.rules) <= 300 and any(len(r) > 1 for r in model.rules)
    odd = spark.createDataFrame([(-1, None), (-2, ""), (-3, "\n\n"), (-4, "A B " * 30_000)], "doc_id long, text string")
    rows = docs.select("doc_id", "text").union(odd)
    got = {r["doc_id"]: r for r in quality.score_quality(rows, model).collect()}
    for d, t in rows.collect():
        x = plain_statistics(t)
        z = model.intercept + sum(w for rule, w in zip(model.rules, model.weights) if all((x[f] > cut) == above for f, above, cut in rule))
        p = 1 / (1 + math.exp(-z))
        assert got[d]["score"] == pytest.approx(p, abs=1e-9) and got[d]["predicted"] == int(got[d]["score"] >= 0.3), d


def test_op8_ties_and_one_label(spark):
    from semgraph.llm import quality

    docs = spark.createDataFrame([(i, "same text " * 20) for i in range(60)], "doc_id long, text string")
    for labels in ([(i, i % 2) for i in range(60)], [(i, 1) for i in range(60)], []):
        model = quality.fit_rules(docs, spark.createDataFrame(labels, "doc_id long, quality int"))
        scores = {r["score"] for r in quality.score_quality(docs, model).collect()}
        assert len(scores) == 1 and 0 < scores.pop() < 1


def test_op9_finds_random_strings_and_spares_ordinary_ones(spark):
    import random
    import string

    from semgraph.llm import secrets

    rng = random.Random(11)
    parts = "market river garden window camera summer bridge kitchen travel history music planet silver copper forest engine report ticket balance account manual version product support project season market member".split()
    alphabets = [string.ascii_letters + string.digits, string.ascii_uppercase + string.digits, string.ascii_lowercase + string.digits, string.ascii_letters + string.digits + "+/"]
    secret = ["".join(rng.choice(a) for _ in range(rng.randrange(24, 44))) for a in alphabets for _ in range(60)]
    plain = []
    for _ in range(80):
        w = [rng.choice(parts) for _ in range(5)]
        plain += ["_".join(w), "".join(x.title() for x in w), "/" + "/".join(w), "-".join(w)]
    docs = spark.createDataFrame([(i, f"see {s} here") for i, s in enumerate(secret + plain)], "doc_id long, text string")
    ordinary = spark.createDataFrame([(0, "the quick brown foxes jumped over several sleeping hounds yesterday evening")], "doc_id long, text string")
    model = secrets.train(secrets.labelled_samples(ordinary))
    got = {r["doc_id"]: r["spans"] for r in secrets.secret_report(secrets.scan_secrets(docs, model)).collect()}
    hits = [got[i] == f"random:4:{4 + len(s)}" for i, s in enumerate(secret)]
    false = [plain[i] for i in range(len(plain)) if got[len(secret) + i]]
    assert np.mean(hits) >= 0.95 and len(false) <= 0.03 * len(plain), (np.mean(hits), false[:5])


def test_op6_op9_take_very_long_texts(spark):
    from semgraph.llm import decontam, secrets

    words = [f"w{i % 977}" for i in range(120_000)]
    item = "one exam question that nobody should find in a training text ever again"
    words[100_000:100_000] = item.split() + ['password="Secret12345"']
    docs = spark.createDataFrame([(1, " ".join(words)), (2, "x" * 300_000), (3, None)], "doc_id long, text string")
    items = spark.createDataFrame([(7, item)], "item_id long, text string")
    assert [(r["doc_id"], r["start_word"]) for r in decontam.contaminated(docs, items).collect()] == [(1, 100_000)]
    got = {r["doc_id"]: r["n_assign"] for r in secrets.secret_report(secrets.scan_secrets(docs, secrets.train(secrets.labelled_samples(docs)))).collect()}
    assert got == {1: 1, 2: 0, 3: 0}


@pytest.mark.parametrize("rows", ["odd", "empty"])
def test_every_stage_takes_odd_and_empty_tables(spark, sf, rows):
    import corpus_pipeline

    schema = "doc_id long, text string, lang string, source string, n_chars long"
    text = "the quick brown fox jumps over the lazy dog near the old river bank of the town"
    given = [(1, None, None, None, None), (None, text, "en", None, 5), (2, "", "en", "s", 0), (2, "", "en", "s", 0), (3, text + " " + "and on it goes " * 9000, "en", "s", 1), (None, None, None, None, None), (4, text, "en", "s", 5), (4, text, "en", "s", 5)]
    docs = spark.createDataFrame(given if rows == "odd" else [], schema)
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
        path = new_path(spark, "odd")
        docs.write.parquet(path)
        docs = spark.read.parquet(path)
        if name != "packing":
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    want = {3, 4} if rows == "odd" else set()
    assert {r["doc_id"] for r in docs.select("doc_id").distinct().collect()} == want
