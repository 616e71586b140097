"""Leaks in documents shorter than the item, against every window of at most the item's length."""

import random
import re
from collections import Counter

from semgraph.llm import decontam


def test_documents_shorter_than_the_item(spark):
    rng = random.Random(7)
    items = {i: [f"i{i}w{rng.randrange(60)}" for _ in range(n)] for i, n in enumerate([39, 39, 60, 12, 4, 25])}
    texts = {}
    for i, w in items.items():
        for cut in range(0, 12):
            for own in (w[cut:], w[: len(w) - cut], w[cut // 2 : len(w) - cut // 2], ["before"] * cut + w[cut:]):
                texts[len(texts)] = " ".join(own)
    want = {}
    for d, t in texts.items():
        words = re.findall(r"\w+", t)
        for i, w in items.items():
            k = min(5, len(w))
            grams, bag = decontam.shingles(words, k), Counter(decontam.shingles(w, k))
            m = len(w) - k + 1
            for at in range(max(1, len(grams) - m + 1)):
                own = Counter(grams[at : at + m])
                common = sum((own & bag).values())
                s = common / (sum(own.values()) + m - common)
                if s >= 0.8:
                    want[d, i] = max(s, want.get((d, i), 0))
    short = {(d, i) for d, i in want if len(texts[d].split()) < len(items[i])}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    marked = spark.createDataFrame([(i, " ".join(w)) for i, w in items.items()], "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]): (r["similarity"], r["start_word"], r["n_words"]) for r in decontam.contaminated(docs, marked).collect()}
    assert len(short) > 40 and short <= got.keys() == want.keys()
    assert all(s == want[p] for p, (s, _, _) in got.items())
    assert all(got[d, i][1:] == (0, len(texts[d].split())) for d, i in short)
