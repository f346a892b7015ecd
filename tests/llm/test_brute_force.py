"""Operators against plain re-computations on small or random inputs, and the pipeline on the small tables."""

import hashlib
import random
from collections import Counter

import numpy as np
import xxhash

from stopaudit.llm import automaton, bpe, decontaminate, language, quality, shards, simhash, substrings, token_files
from stopaudit.llm.queries import byte_vocabulary


def test_perfect_hash():
    rng = np.random.default_rng(1)
    for n in (0, 1, 2, 50, 3000):
        keys = np.unique(rng.integers(0, 1 << 62, n).astype(np.uint64))
        index = token_files.PerfectHash.build(keys)
        assert sorted(index(keys).tolist()) == list(range(len(keys)))
    shard = token_files.Shard(token_files.pack_shard([None, -5, 7, 7, 9], [b"\1\0", b"\2\0\3\0", b"", b"\4\0", b"\5\0"], 2))
    ordinal, runs = shard.locate(np.array([-5, 7, 9, 8]))
    assert ordinal.tolist() == [1, 2, 4, -1] and runs.tolist() == [1, 2, 1, 0] and shard.ids(1).tolist() == [2, 3]


def test_encoders_equal_the_library():
    from tokenizers import Tokenizer

    path = byte_vocabulary()
    library, own, cached = Tokenizer.from_file(path), bpe.Encoder(path), token_files.LibraryEncoder(path)
    random.seed(1)
    pool = [chr(c) for c in [*range(1, 0x600), *range(0x2000, 0x2070), *range(0x3040, 0x3100), *range(0x1F600, 0x1F640)]]
    texts = []
    for _ in range(1500):
        k = random.random()
        body = "".join(random.choice(pool) if random.random() < k else random.choice("  \n\n  aehtnio12345'|<>_#.,") for _ in range(random.randint(0, 40)))
        texts.append(body + random.choice(["", "<|endoftext|>", "aaaaaaaaaaaaaa", "<|endoftext|><|endoftext|>x", "      ", "abababab"]))
    for text, e, c in zip(texts, library.encode_batch(texts, add_special_tokens=False), cached(texts), strict=True):
        ids = own(text)
        assert ids.tolist() == e.ids == np.frombuffer(c, "<u2").tolist()
        assert own.vocabulary.decode(ids) == library.decode(e.ids, skip_special_tokens=False)


class Groups(shards.MinimaxPartition):
    """The search over an in-memory list of (key, size)."""

    def __init__(self, items, n):
        self.items, self.shards = sorted(items), n

    def _bins(self, low, width, among, step):
        keep = None if among is None else {(b.low - low) // width for b in among}
        found = {}
        for key, size in self.items:
            if keep is None or (key - low) // width in keep:
                found.setdefault((key - low) // step, []).append(size)
        return [shards.Bin(low + b * step, step, sum(v), max(v), len(v)) for b, v in sorted(found.items())]


def test_minimax_capacity(monkeypatch):
    random.seed(3)
    for _ in range(300):
        n, k = random.randint(1, 150), random.randint(1, 24)
        items = sorted((key, random.randint(8, random.choice([50, 3000]))) for key in random.sample(range(5000), n))
        bins = [shards.Bin(key, 1, size, size, 1) for key, size in items]
        coarse = Groups(items, k)
        width, cells = 1024, coarse._bins(items[0][0], 1024, None, 1024)
        while True:
            capacity, wanted = shards.open_bins(cells, k)
            if not wanted:
                break
            width = max(b.width for b in wanted)
            wanted = [b for b in wanted if b.width == width]
            gone = {b.low for b in wanted}
            cells = sorted([*(b for b in cells if b.low not in gone), *coarse._bins(items[0][0], width, wanted, max(1, width // 4))], key=lambda b: b.low)

        def needed(c):
            count = load = 0
            for _, size in items:
                if not count or load + size > c:
                    count, load = count + 1, 0
                load += size
            return count

        assert needed(capacity) <= k and capacity >= max(s for _, s in items)
        assert capacity == max(s for _, s in items) or needed(capacity - 1) > k
        cuts = shards.even_cuts(bins, k, capacity)
        loads = Counter()
        for key, size in items:
            loads[sum(key >= c for c in cuts)] += size
        assert max(loads.values()) <= capacity and cuts == sorted(cuts)


def test_bit_sliced_links():
    rng = np.random.default_rng(0)
    for _ in range(25):
        words = rng.integers(0, 1 << 62, 6).astype(np.uint64)[rng.integers(0, 6, int(rng.integers(1, 250)))]
        for _ in range(int(rng.integers(0, 5))):
            words = words ^ (np.uint64(1) << rng.integers(0, 64, len(words)).astype(np.uint64))
        words = np.unique(words)
        n, radius = len(words), int(rng.choice([1, 3, 5]))
        node, bucket = rng.permutation(n), np.sort(rng.integers(0, 2, n))
        a, b = simhash.link_batch(bucket, node, words.reshape(-1, 1), radius)
        want, got = {int(x): int(x) for x in node}, {int(x): int(x) for x in node}

        def root(x, p):
            while p[x] != x:
                x = p[x]
            return x

        def join(x, y, p):
            x, y = root(x, p), root(y, p)
            p[max(x, y)] = min(x, y)

        for i in range(n):
            for j in range(i):
                if bucket[i] == bucket[j] and int(words[i] ^ words[j]).bit_count() <= radius:
                    join(int(node[i]), int(node[j]), want)
        for x, y in zip(a.tolist(), b.tolist(), strict=True):
            join(x, y, got)
        assert all(root(x, want) == root(x, got) for x in want) and len(a) <= n


def test_simhash_query(spark, sf):
    got = {r.doc_id: r for r in simhash.simhash_components(spark.read.parquet(f"{sf}/documents.parquet")).collect()}
    prints = {}
    for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect():
        w = (r.text or "").encode().lower().split()
        h = [xxhash.xxh64_intdigest(b" ".join(w[i : i + 3]), 42) for i in range(max(1, len(w) - 2))] if w else []
        prints[r.doc_id] = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
    ids = sorted(prints)
    parent = {i: i for i in ids}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in ids:
        for j in ids:
            if j < i and (prints[i] ^ prints[j]).bit_count() <= 3:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    assert all(got[i].fingerprint == format(prints[i], "016x") and got[i].component_id == root(i) for i in ids)


def test_crowded_buckets_are_split_without_loss(spark):
    rows = [(i, [(1 << (i % 3)) ^ (1 << (40 + i % 5)) ^ (i << 20 if i % 7 == 0 else 0)]) for i in range(60)]
    prints = spark.createDataFrame(rows, "doc_id long, words array<long>")
    found = [{(r.doc_id, r.component_id) for r in simhash.linked_prints(prints, 3, most).collect()} for most in (4096, 2)]
    assert found[0] == found[1] and len({c for _, c in found[0]}) < 60


def test_prints_without_a_key_link(spark):
    """0, 7 and 63 differ in three bits each from the next: one component, also where the middle one has no key."""
    for keys, want in (((1, None, 2), 1), ((None, 4, None), 4), ((None, None, None), None), ((5, 3, None), 3)):
        prints = spark.createDataFrame([(k, [w]) for k, w in zip(keys, (0, 7, 63), strict=True)], "doc_id long, words array<long>")
        assert {r.component_id for r in simhash.linked_prints(prints).collect()} == {want}


def repeats_by_hand(rows, window=35):
    words = [(t or "").encode().split() for _, t in rows]
    met = Counter(tuple(w[i : i + window]) for w in words for i in range(len(w) - window + 1))
    out = []
    for (key, _), w in zip(rows, words, strict=True):
        gone = bytearray(len(w))
        for i in range(len(w) - window + 1):
            if met[tuple(w[i : i + window])] > 1:
                gone[i : i + window] = b"\1" * window
        out.append((key, len(w), sum(gone), hashlib.sha256(b" ".join(x for x, g in zip(w, gone, strict=True) if not g)).hexdigest()))
    return sorted(out, key=str)


def test_repeats(spark):
    random.seed(5)
    some = lambda n: [f"w{random.randrange(400)}" for _ in range(n)]
    passages = [some(60), some(41), some(35)]
    rows = []
    for i in range(150):
        w = some(random.randint(0, 60)) + random.choice(passages)[random.choice([0, 0, 0, 3]) :] + some(random.randint(0, 50))
        if random.random() < 0.3:
            w[random.randrange(len(w))] = f"EDIT{random.randint(0, 3)}"
        rows.append((i, " ".join(w)))
    rows += [(300, rows[3][1]), (301, None), (302, ""), (303, " ".join(some(36) * 2)), (304, " ".join(["a"] * 90)), (4, rows[5][1]), (None, rows[7][1])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for crowd in (256, 3):
        assert sorted((tuple(r) for r in substrings.remove_repeats(docs, 35, crowd=crowd).collect()), key=str) == repeats_by_hand(rows)


def test_suffix_automaton():
    random.seed(2)
    for _ in range(40):
        seqs = [[random.choice("ab") for _ in range(random.randint(0, 14))] for _ in range(4)]
        weights = [random.randint(1, 3) for _ in seqs]
        a = automaton.SuffixAutomaton()
        for s, w in zip(seqs, weights, strict=True):
            a.add(s, w)
        a.count()
        met = Counter()
        for s, w in zip(seqs, weights, strict=True):
            for i in range(len(s) - 3):
                met[tuple(s[i : i + 4])] += w
        text = [random.choice("abc") for _ in range(30)]
        covered = {j for x, y in a.matches(text, 4, 2) for j in range(x, y)}
        assert covered == {j for i in range(27) if met[tuple(text[i : i + 4])] >= 2 for j in range(i, i + 4)}


def test_smith_waterman():
    rng = np.random.default_rng(1)

    def best(a, b):
        h = np.zeros((len(a) + 1, len(b) + 1), int)
        for i in range(1, len(a) + 1):
            for j in range(1, len(b) + 1):
                h[i, j] = max(0, h[i - 1, j - 1] + (2 if a[i - 1] == b[j - 1] else -1), h[i - 1, j] - 1, h[i, j - 1] - 1)
        return h.max()

    for _ in range(120):
        a, b = rng.integers(0, 6, rng.integers(1, 20)), rng.integers(0, 6, rng.integers(1, 25))
        score, x, y = decontaminate.smith_waterman(a, b)
        assert score == best(a, b) and (not score or best(a, b[x:y]) == score)


def test_leaks_exact_and_edited(spark, sf):
    items = spark.read.parquet(f"{sf}/benchmark.parquet")
    texts = [r.text for r in items.orderBy("item_id").collect()]
    random.seed(4)
    edited = texts[3].split()
    for i in range(0, len(edited), 9):
        edited[i] = "changed"
    noise = " ".join(f"n{random.randrange(10**6)}" for _ in range(300))
    docs = spark.createDataFrame([(1, noise + " " + texts[0] + " " + noise), (2, noise + " " + " ".join(edited)), (3, noise)], "doc_id long, text string")
    found = {(r.doc_id, r.item_id): r.score for r in decontaminate.find_leaks(docs, items).collect()}
    assert found[1, 0] == 1.0 and found[2, 3] > 0.6 and all(d != 3 for d, _ in found)
    sliced = decontaminate.find_leaks(docs, items, most_words=200).collect()
    assert {(r.doc_id, r.item_id) for r in sliced} == set(found)


def test_viterbi():
    rng = np.random.default_rng(0)
    for _ in range(150):
        s = rng.normal(size=(int(rng.integers(1, 60)), 4)) * rng.choice([0.3, 1, 3])
        s[:, 0] += rng.choice([0, 1, 3])
        penalty = float(rng.choice([1, 3, 8]))
        value = np.zeros(4)
        for row in s:
            value = (value[:, None] - penalty * (1 - np.eye(4))).max(axis=0) + row
        path = language.best_path(s, penalty)
        assert abs(s[np.arange(len(s)), path].sum() - penalty * (np.diff(path) != 0).sum() - value.max()) < 1e-6


def test_language_accuracy_and_spans(spark, sf):
    docs = spark.read.parquet(f"{sf.replace('0.001', '0.01')}/documents.parquet")
    model = language.fit_language(docs, per_language=100)
    rows = language.identify(docs, model).where("held_out").join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert sum(r.lang == r.lang_pred for r in rows) / len(rows) > 0.97
    first = {r.lang: " ".join(r.text.split()[:40]) for r in docs.where("n_chars > 600").collect()}
    spans = model.spans(first["en"] + " " + first["de"])
    assert [s for s, _ in spans] == ["en", "de"]


def test_quality_counts_and_outliers(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r.doc_id: r for r in quality.quality(docs).collect()}
    for r in docs.collect():
        w = (r.text or "").encode().split()
        met = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
        again = {j for i in range(len(w) - 7) if met[tuple(w[i : i + 8])] > 1 for j in range(i, i + 8)}
        lines = [x for x in (r.text or "").split("\n") if x.encode().split()]
        want = (len(w), sum(len(x.decode()) for x in w), sum(c in "#*$%&|<>" for c in r.text or ""), len(lines) - len(set(lines)), len(again))
        q = got[r.doc_id]
        assert (q.n_words, q.word_chars, q.n_symbols, q.n_dup_lines, q.n_repeat_words) == want
        assert q.base_failed == (len(w) < 20 or 100 * len(again) > 30 * len(w)) and not (q.base_failed and q.kept)
    random.seed(6)
    plain = [(i, " ".join(f"w{random.randrange(10**5)}" for _ in range(random.randint(80, 400))), "en", "s") for i in range(200)]
    junk = [(1000 + i, " ".join(f"w{random.randrange(10**5)}### ||| " for _ in range(150)), "en", "s") for i in range(40)]
    kept = {r.doc_id: r.kept for r in quality.quality(spark.createDataFrame(plain + junk, "doc_id long, text string, lang string, source string")).collect()}
    assert all(kept[i] for i in range(200)) and not any(kept[1000 + i] for i in range(40))


def test_toxicity_held_out(spark, sf):
    from stopaudit.llm import toxicity

    folder = sf.replace("0.001", "0.1")
    docs, labels = (spark.read.parquet(f"{folder}/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit_toxicity(docs, labels, positives=400, negatives=1000)
    rows = toxicity.score_toxicity(docs.join(labels.select("doc_id"), "doc_id"), model).where("held_out").join(labels, "doc_id").collect()
    good = [r.score for r in rows if r.toxic == 1]
    bad = [r.score for r in rows if r.toxic == 0]
    auc = sum((x > y) + 0.5 * (x == y) for x in good for y in bad) / (len(good) * len(bad))
    assert auc > 0.93


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    seen = [docs]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, seen[-1], sf).cache()
        if name != "bpe encoding":
            assert set(out.columns) == set(docs.columns)
        seen.append(out)
    sizes = [d.count() for d in seen]
    assert sizes[0] > sizes[1] > sizes[2] >= sizes[3] >= sizes[4] == sizes[5]
    assert seen[5].where("not decoded_same").isEmpty()
    before, after = ({r.doc_id: r.text for r in d.collect()} for d in seen[2:4])
    for key, text in after.items():  # what is cut is exactly what the operator's definition says
        assert len(text) <= len(before[key])
    want = {k: n - g for k, n, g, _ in repeats_by_hand(list(before.items()))}
    assert {k: len(t.encode().split()) for k, t in after.items()} == want


def test_outlier_fit_against_a_search(spark):
    """Small groups: the determinant is that of a search from many random starts, and the same points are rejected."""
    rng = np.random.default_rng(8)
    rows, truth = [], {}
    for g in range(4):
        n = 160 + 20 * g
        mix = rng.normal(size=(5, 5)) * 0.5 + np.eye(5) * 1.5
        x = rng.normal(size=(n, 5)) @ mix.T + rng.normal(size=5) * 3
        bad = rng.random(n) < 0.12
        x[bad] = x[bad] * 0.2 + rng.normal(size=5) * 40
        truth[g] = (x, bad)
        rows += [(f"g{g}", *map(float, v)) for v in x]

    def steps(x, h, subset):
        last = np.inf
        for _ in range(60):
            m, c = x[subset].mean(axis=0), np.cov(x[subset].T, bias=True)
            det = np.linalg.slogdet(c)[1]
            if det >= last - 1e-9:
                return last, subset
            last = det
            d = np.einsum("ij,jk,ik->i", x - m, np.linalg.inv(c), x - m)
            subset = np.argsort(d)[:h]
        return last, subset

    fit = spark.createDataFrame(rows, "g string, x0 double, x1 double, x2 double, x3 double, x4 double")
    params = quality.fit_outliers(fit)
    judged = quality._with_distance(fit, params.drop("logdet")).select("g", *[f"x{i}" for i in range(5)], "d2").collect()
    for g, (x, bad) in truth.items():
        h = int(0.75 * len(x))
        best = min((steps(x, h, rng.choice(len(x), 12, replace=False)) for _ in range(300)), key=lambda r: r[0])
        # what the engine fitted: its own points within the inner quantile, after one step of reweighting
        d2 = {tuple(r[f"x{i}"] for i in range(5)): r.d2 for r in judged if r.g == f"g{g}"}
        ours = np.array([d2[tuple(map(float, v))] for v in x])
        m, c = x[best[1]].mean(axis=0), np.cov(x[best[1]].T, bias=True)
        theirs = np.einsum("ij,jk,ik->i", x - m, np.linalg.inv(c), x - m)
        theirs /= max(np.median(theirs) / quality.MEDIAN, 1.0)
        assert ((ours > quality.LIMIT) == bad).all() and ((theirs > quality.LIMIT) == bad).mean() > 0.99
        closest = set(np.argsort(ours)[:h].tolist())
        assert len(closest & set(best[1].tolist())) / h > 0.88  # the fit goes on to all inner points


def test_leaks_against_every_alignment(spark, sf):
    """Every document of the small table aligned with every item: the same pairs and scores."""
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    number: dict = {}
    ids = lambda t: np.array([number.setdefault(w, len(number)) for w in decontaminate.WORD.findall((t or "").lower())], np.int64)
    known = [(k, ids(t)) for k, t in items]
    want = {}
    for d, t in docs:
        words = ids(t)
        for k, item in known:
            if len(item) and np.isin(item, words).sum() >= 0.5 * len(item):  # a score of a half needs half of the words
                score = decontaminate.smith_waterman(item, words)[0] / (2 * len(item))
                if score >= 0.5:
                    want[d, k] = round(score, 4)
    found = decontaminate.find_leaks(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet"))
    assert {(r.doc_id, r.item_id): r.score for r in found.collect()} == want and want


def test_shards_of_the_query_are_minimax(spark, sf):
    """Largest shard of the query's result: no contiguous cut of the groups, in key order, has a smaller one."""
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    groups: dict = {}
    for d, t in docs:
        first, size = groups.get(t, (d, 0))
        groups[t] = min(first, d), size + len((t or "").encode()) + 8
    sizes = [s for _, s in sorted(groups.values())]

    def needed(c):
        count = load = 0
        for s in sizes:
            if not count or load + s > c:
                count, load = count + 1, 0
            load += s
        return count

    low, high = max(sizes), sum(sizes)
    while low < high:
        middle = (low + high) // 2
        low, high = (low, middle) if needed(middle) <= 24 else (middle + 1, high)
    loads = Counter()
    for r in shards.minimax_shards(spark.read.parquet(f"{sf}/documents.parquet"), shards=24).collect():
        loads[r.shard] += r["size"]
    assert max(loads.values()) <= low and sum(loads.values()) == sum(sizes)


def test_word_hashes():
    """Equal words, and only these, have equal hashes, wherever they stand; runs of a long text change nothing."""
    random.seed(9)
    text = "".join(random.choice(["a", "b", "ab", "é", "zz", " ", "\t", "\n\n", "\u00a0", "\x0b", "\x00", "日本"]) for _ in range(5000)).encode()
    words = text.split()
    found = substrings.word_hashes(text).tolist()
    assert len(found) == len(words) and len(set(zip(words, found, strict=True))) == len(set(words)) == len(set(found))
    assert all(substrings.word_hashes(text, most).tolist() == found for most in (1, 7, 100, 4999))
    assert substrings.word_hashes(b"").tolist() == substrings.word_hashes(b" \n").tolist() == []
