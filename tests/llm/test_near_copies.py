"""Near-copy stage of the pipeline against all pairs of shingle sets."""

import pytest

from stopaudit.llm import simhash


def pair_of(name: int, cut_words: int, changed: int) -> tuple[str, str]:
    """Two texts; each changed word, away from the others, exchanges five shingles of ``cut_words`` - 4."""
    words = [f"w{name}x{i}" for i in range(cut_words)]
    other = list(words)
    for k in range(changed):
        other[6 + k * (cut_words - 8) // changed] = f"n{name}y{k}"
    return " ".join(words), " ".join(other)


def jaccard(a: str, b: str) -> float:
    x, y = (set(zip(*[t.split()[i:] for i in range(5)], strict=False)) for t in (a, b))
    return len(x & y) / len(x | y)


def kept(spark, texts: list[str]) -> set[int]:
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return {r.doc_id for r in simhash.drop_near_duplicates(docs).collect()}


def test_copies_at_the_similarity_are_found(spark):
    pairs = [pair_of(i, 229, 5) for i in range(400)]  # 200 of 250 shingles
    assert min(jaccard(*p) for p in pairs) == max(jaccard(*p) for p in pairs) == 0.8
    lost = len(kept(spark, [t for p in pairs for t in p])) - 400
    assert lost <= 8, lost


def test_crowded_buckets_are_compared_whole(spark):
    from stopaudit.operators.graph import connected_components as components

    # one bucket; neighbours along a chain differ in 20 bits, others in 40 or more
    rows = [(i, i, [sum(1 << b for b in range(64) if (i * 20 <= 64 * w + b < i * 20 + 20)) - (1 << 64) * (i * 20 <= 64 * w + 63 < i * 20 + 20) for w in range(4)], [7]) for i in range(12)]
    classes = spark.createDataFrame(rows, "node long, supplier long, words array<long>, bands array<long>")
    prints = spark.createDataFrame([(i, bytearray()) for i in range(12)], "supplier long, sets binary")
    chains = [{tuple(r) for r in components(simhash.near_links(classes, prints, 40, 4, most, 0.0)).collect()} for most in (1024, 6)]
    assert chains[0] == chains[1] == {(i, 0) for i in range(12)}


def test_texts_below_the_similarity_stay(spark):
    pairs = [pair_of(i, 228, 6) for i in range(200)]  # 194 of 254 shingles
    assert 0.76 < min(jaccard(*p) for p in pairs) <= max(jaccard(*p) for p in pairs) < 0.77
    assert len(kept(spark, [t for p in pairs for t in p])) == 400


def exhaustive(texts: list[str], similarity: float = 0.8) -> list[int]:
    """Smallest number of each text's group, from all pairs of shingle sets; texts of fewer than five words are one shingle."""
    sets = []
    for t in texts:
        w = t.lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) > 5 else {tuple(w)} if w else set())
    holders: dict = {}
    for i, s in enumerate(sets):
        for x in s:
            holders.setdefault(x, []).append(i)
    group = list(range(len(texts)))

    def root(i: int) -> int:
        while group[i] != i:
            i = group[i]
        return i

    for i, s in enumerate(sets):
        shared: dict = {}
        for x in s:
            for j in holders[x]:
                if j < i:
                    shared[j] = shared.get(j, 0) + 1
        for j, n in shared.items():
            if n >= similarity * (len(s) + len(sets[j]) - n) - 1e-9:
                a, b = root(i), root(j)
                group[max(a, b)] = min(a, b)
    empty = [i for i, s in enumerate(sets) if not s]
    for i in empty:
        group[i] = empty[0]
    return [root(i) for i in range(len(texts))]


@pytest.mark.parametrize("copies", [1, 4])
def test_recall_on_a_whole_table(spark, sf, copies):
    """Against all pairs: no text stays that should go but for a share below one in fifty, none goes that should stay; alike at two sizes.

    The larger table holds the smaller one four times over under other words, so that its pairs are the same ones in each part.
    """
    docs = spark.read.parquet(f"{sf.replace('0.001', '0.01')}/documents.parquet").select("doc_id", "text").orderBy("doc_id").collect()
    texts = [" ".join((f"{w}{c}" if c else w) for w in (r.text or "").split()) for c in range(copies) for r in docs]
    want = exhaustive(texts)
    gone = {i for i, g in enumerate(want) if g != i}
    found = {r.doc_id for r in simhash.drop_near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).select("doc_id").collect()}
    lost = gone & found
    assert len(gone) > 50 * copies and len(lost) <= len(gone) / 50, (len(gone), len(lost))
    assert not set(range(len(texts))) - found - gone


def test_rows_are_judged_one_by_one(spark):
    """Repeated keys with different texts all stay; rows without a key go if they are copies; of equal rows one stays."""
    text = lambda n: " ".join(f"w{n}x{i}" for i in range(60))
    rows = [(1, text(1), "a"), (1, text(2), "a"), (1, text(1), "b"), (None, text(2), "a"), (None, text(3), "a"), (None, text(3), "a"), (2, text(4), "a"), (2, text(4), "a"), (3, text(5), "z")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, row string").repartition(3)
    kept = sorted(((r.doc_id, r.text) for r in simhash.drop_near_duplicates(docs).collect()), key=str)
    assert kept == sorted([(1, text(1)), (1, text(2)), (None, text(3)), (2, text(4)), (3, text(5))], key=str)
