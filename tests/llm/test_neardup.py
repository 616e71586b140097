"""The pipeline's stages that drop rows: near-duplicates against brute force, and rows without or with shared ids."""

import random
from collections import Counter

import duckdb
import numpy as np
import pytest

import corpus_pipeline
from semgraph.llm import neardup

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def frame(spark, rows):
    return spark.createDataFrame([(d, t, "en", "s", len(t or "")) for d, t in rows], SCHEMA)


def bag(text):
    w = (text or "").lower().split()
    return Counter(" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else Counter()


def similarity(a, b):
    common = sum((a & b).values())
    union = sum(a.values()) + sum(b.values()) - common
    return common / union if union else 1.0


def least_ids(texts):
    """The least id of each group, from all pairs."""
    bags = {d: bag(t) for d, t in texts.items()}
    root = {d: d for d in texts}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    names = sorted(texts)
    for i, a in enumerate(names):
        for b in names[:i]:
            if similarity(bags[a], bags[b]) >= 0.8:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {d for d in names if find(d) == d}


def edited():
    """Texts and copies at similarities around 0.8, some of short or repeated text."""
    rng = random.Random(4)
    words = [f"w{i}" for i in range(400)]
    out = []
    for n in (4, 6, 9, 12, 30, 60, 120, 400):
        for changes in range(0, 12):
            base = [rng.choice(words) for _ in range(n)]
            if changes % 4 == 3:
                base += [base[0]] * (n // 4)
            copy = list(base)
            for _ in range(max(1, n * changes // 400) if changes else 0):
                copy[rng.randrange(len(copy))] = "other"
            out += [" ".join(base), " ".join(copy + ["end"] * (changes % 3))]
    return dict(enumerate(out))


def test_near_duplicates_equal_brute_force(spark, sf):
    texts = dict(duckdb.sql(f"select doc_id, text from '{sf}/documents.parquet'").fetchall())
    texts |= {10_000 + d: t for d, t in edited().items()}
    bags = [bag(t) for d, t in texts.items() if d >= 10_000]
    near = [similarity(a, b) for a, b in zip(bags[::2], bags[1::2])]
    assert sum(0.8 <= s < 0.9 for s in near) >= 5 and sum(0.6 < s < 0.8 for s in near) >= 5
    kept = corpus_pipeline.drop_near_duplicates(spark, frame(spark, texts.items()), sf).collect()
    assert sorted(r["doc_id"] for r in kept) == sorted(least_ids(texts))


@pytest.mark.parametrize("tile", [2, 1024])
def test_tiles_change_nothing(spark, tile):
    texts = edited()
    assert {r["doc_id"] for r in neardup.keep_one(frame(spark, texts.items()), tile=tile, verify_tile=tile).collect()} == least_ids(texts)


def test_alike_links_hold_all_pairs():
    rng = np.random.default_rng(2)
    sets = [np.sort(rng.choice(30, 20, replace=False)).astype(np.uint64) for _ in range(60)]
    root = np.arange(60)
    for i, j in zip(*neardup.alike_links(sets, 0.66)):
        root[i] = j
    want = np.arange(60)
    for _ in range(60):
        for i in range(60):
            for j in range(i):
                common = len(np.intersect1d(sets[i], sets[j]))
                if common / (40 - common) >= 0.66:
                    want[i] = want[j] = min(want[i], want[j])
    assert len(set(want)) > 1 and (np.unique(root, return_inverse=True)[1] == np.unique(want, return_inverse=True)[1]).all()


TEXT = "the quick brown fox jumps over the lazy dog near the old river bank"
OTHER = "nothing here is like any of the other rows of this table at all"


def test_one_row_of_each_group_stays_whatever_its_id(spark, sf):
    rows = [(7, TEXT), (7, TEXT), (None, TEXT), (None, OTHER), (None, OTHER), (3, "a clean row that repeats an id of the table"), (3, "another clean row with the very same id but its own words"), (5, None), (None, ""), (6, " ")]
    kept = [(r["doc_id"], r["text"]) for r in corpus_pipeline.drop_near_duplicates(spark, frame(spark, rows), sf).collect()]
    assert sorted(kept, key=repr) == sorted([(7, TEXT), (None, OTHER), rows[5], rows[6], (5, None)], key=repr)


def test_leaks_are_judged_row_by_row(spark, sf):
    leak = duckdb.sql(f"select text from '{sf}/benchmark.parquet' order by length(text) desc limit 1").fetchall()[0][0]
    rows = [(None, f"so it goes {leak} and on"), (None, OTHER), (1, leak), (1, TEXT), (2, TEXT), (3, None)]
    kept = [(r["doc_id"], r["text"]) for r in corpus_pipeline.drop_contaminated(spark, frame(spark, rows), sf).collect()]
    assert sorted(kept, key=repr) == sorted([(None, OTHER), (1, TEXT), (2, TEXT), (3, None)], key=repr)
