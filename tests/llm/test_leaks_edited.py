"""Edited copies of test items against full alignment of every document with every item."""

import random

from stopaudit.llm import decontaminate


def found_and_wanted(spark, texts, copies):
    docs = spark.createDataFrame(list(enumerate(copies)), "doc_id long, text string")
    items = spark.createDataFrame(list(enumerate(texts)), "item_id long, text string")
    got = {(r.doc_id, r.item_id): r.score for r in decontaminate.find_leaks(docs, items).collect()}
    words = decontaminate.ItemWords()
    ids = [words.learn(t) for t in texts]
    want = {}
    for d, c in enumerate(copies):
        for k, x in enumerate(ids):
            share = decontaminate.smith_waterman(x, words.of(c))[0] / (2 * len(x)) if len(x) else 0
            if share >= 0.5:
                want[d, k] = round(share, 4)
    return got, want


def test_regular_edits(spark, sf):
    texts = [r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").orderBy("item_id").collect()]
    copies = []
    for t in texts:
        w = t.split()
        for step in (3, 4):
            for phase in range(step):
                copies.append(" ".join("changed" if i % step == phase else x for i, x in enumerate(w)))
        for step in (1, 2):
            copies.append(" ".join(x + " put" * (i % step == step - 1) for i, x in enumerate(w)))
        copies.append(" ".join(x for i, x in enumerate(w) if i % 3))
    got, want = found_and_wanted(spark, texts, copies)
    assert got == want and len(want) > 6 * len(texts)


def test_random_edits_and_short_items(spark):
    rng = random.Random(5)
    pool = [f"v{i}" for i in range(40)]
    texts = [" ".join(rng.choice(pool) for _ in range(n)) for n in (1, 2, 3, 4, 5, 6, 9, 14, 25) for _ in range(3)]
    copies = []
    for t in texts * 6:
        w = [x for x in t.split() for x in rng.choices([[x], [], ["z"], [x, "z"], [x, rng.choice(pool)]], [6, 1, 1, 1, 1])[0]]
        copies.append(" ".join(rng.choices(pool, k=rng.randrange(40)) + w + rng.choices(pool, k=rng.randrange(40))))
    got, want = found_and_wanted(spark, texts, copies)
    assert got == want and want
