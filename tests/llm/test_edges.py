"""Every operator on odd tables: nulls everywhere, empty and blank texts, one very long text, repeated rows, clashing columns, no rows."""

import hashlib
import zlib

import pytest
from pyspark.sql import functions as F

from stopaudit.llm import bpe, decontaminate, html, language, quality, shards, simhash, substrings, token_files, toxicity
from stopaudit.llm.queries import byte_vocabulary

LONG = " ".join(f"word{i % 977} und{i % 31}" for i in range(9000))
ROWS = [
    (1, "the and of to " * 12, "en", "a"), (2, "der die das und " * 12, "de", "a"), (3, None, None, None), (4, "", "en", None), (5, " \n\t ", None, "b"),
    (6, LONG, "en", "b"), (7, LONG, "en", "b"), (8, "A.", "de", "b"), (8, "A.", "de", "b"), (9, "другое слово здесь", None, "c"),
    (None, "no key here at all", "en", "a"), (None, None, None, None), (10, "x" * 5000, "en", "a"), (11, "same\n\nsame\nsame", "fr", "c"),
]
CLASHES = ["words", "key", "doc", "mark", "spans", "place", "size", "node", "bucket", "component_id", "shard", "score", "g", "d2", "host", "page", "label", "w", "l", "first", "same", "x0"]


@pytest.fixture(scope="module")
def docs(spark):
    base = spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string").selectExpr("*", "length(text) AS n_chars")
    return base.selectExpr("*", *[f"'junk' AS {c}" for c in CLASHES]).cache()


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(1, 0), (2, 1), (6, 0), (8, 1), (8, 0), (9, None), (None, 1), (10, 1), (11, 0)], "doc_id long, toxic int")


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=str)


def test_token_files(docs):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(byte_vocabulary())
    got = {}
    for r in token_files.token_files(docs, byte_vocabulary()).collect():
        got.setdefault(r.doc_id, []).append((r.start, r.n_tokens, r.ids_crc32))
    start, want = 0, {}
    for key, text, *_ in sorted(ROWS, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or "")):
        ids = [*library.encode(text or "", add_special_tokens=False).ids, 0]
        want.setdefault(key, []).append((start, len(ids), zlib.crc32(b"".join(i.to_bytes(4, "little") for i in ids))))
        start += len(ids)
    assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v) for k, v in want.items()}


def test_bpe(docs):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(byte_vocabulary())
    want = []
    for key, text, *_ in ROWS:
        ids = library.encode(text or "", add_special_tokens=False).ids
        want.append((key, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((text or "").encode()).hexdigest()))
    assert rows(bpe.encode_decode(docs, byte_vocabulary())) == sorted(want, key=str)


def test_shards(docs):
    got = shards.minimax_shards(docs, shards=4).collect()
    assert len(got) == len(ROWS)
    by = {}
    for r in got:
        by.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    assert len({r.shard for r in got if r.doc_id in (6, 7)}) == 1
    assert all(r["size"] == len((t or "").encode()) + 8 for r in got for k, t, *_ in ROWS if k == r.doc_id and k is not None)


def test_simhash(docs):
    got = simhash.simhash_components(docs).collect()
    assert len(got) == len(ROWS)
    assert {r.component_id for r in got if r.doc_id in (6, 7)} == {6}
    blank = [r for r in got if r.doc_id in (3, 4, 5)]
    assert {(r.fingerprint, r.component_id) for r in blank} == {("0" * 16, 3)}
    kept = simhash.drop_near_duplicates(docs)
    assert kept.columns == docs.columns
    ids = [r.doc_id for r in kept.collect()]
    assert 6 in ids and 7 not in ids and ids.count(8) == 1 and {1, 2, 9, 10, 11} <= set(ids)


def test_language(docs):
    model = language.fit_language(docs)
    got = {r.doc_id: (r.lang_pred, r.score) for r in language.identify(docs, model).collect()}
    assert got[3] == got[4] == got[5] == ("und", 0.0)
    assert all(0 <= s <= 1 for _, s in got.values())


def test_quality(docs):
    got = {r.doc_id: r for r in quality.quality(docs).collect()}
    assert got[3].n_words == got[4].n_words == got[5].n_words == 0 and got[3].base_failed and not got[3].kept
    assert got[6].n_words == 18000 and got[11].n_dup_lines == 2 and got[10].word_chars == 5000


def test_substrings(docs):
    got = {}
    for r in substrings.remove_repeats(docs).collect():
        got.setdefault(r.doc_id, []).append((r.n_words, r.n_removed))
    assert got[6] == got[7] == [(18000, 18000)] and got[3] == [(0, 0)] and got[1] == [(48, 48)]
    cut = substrings.cut_repeats(docs)
    assert cut.columns == docs.columns and {r.doc_id: r.text for r in cut.collect()}[11] == "same\n\nsame\nsame"


def test_leaks(spark, docs):
    items = spark.createDataFrame([(1, "no key here at all"), (2, None), (3, ""), (None, "другое слово здесь"), (1, "no key here at all")], "item_id long, text string")
    got = rows(decontaminate.find_leaks(docs, items).select("doc_id", "item_id", "score"))
    assert got == sorted([(None, 1, 1.0), (None, 1, 1.0), (9, None, 1.0)], key=str)


def test_toxicity(docs, labels):
    model = toxicity.fit_toxicity(docs, labels)
    got = toxicity.score_toxicity(docs, model).collect()
    assert len(got) == len(ROWS) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
    assert toxicity.drop_toxic(docs, model).columns == docs.columns


def test_html(spark):
    page = "<html><body><nav>menu</nav><article><h1>T&amp;x</h1><p>a <b>b</b>\n c<br>d<p>e</article><footer>f</footer>"
    odd = [(1, "http://a.x/1", page), (2, None, None), (3, "x", ""), (None, None, "plain text"), (4, "http://a.x/1", page), (4, "http://a.x/1", page), (5, "http://b", "<p>cut <a href='"), (6, "http://c", "<div class='comments'>no</div><div>yes</div><script>var x='</p>'</script>")]
    table = spark.createDataFrame(odd, "page_id long, url string, html string").selectExpr("*", "'j' AS host", "'j' AS page", "'j' AS text", "'j' AS tags")
    got = {}
    for r in html.extract_pages(table).collect():
        got.setdefault(r.page_id, []).append((r.text, r.n_chars))
    assert got[1] == [("T&x\na b c d\ne", 14 - 1)] and got[4] == [got[1][0]] * 2
    assert got[2] == got[3] == [("", 0)] and got[None] == [("plain text", 10)] and got[5] == [("cut", 3)] and got[6] == [("yes", 3)]


def test_no_rows(spark, docs, labels):
    none = docs.limit(0)
    assert token_files.token_files(none, byte_vocabulary()).count() == 0
    assert bpe.encode_decode(none, byte_vocabulary()).count() == 0
    assert shards.minimax_shards(none).count() == 0
    assert simhash.simhash_components(none).count() == 0
    assert simhash.drop_near_duplicates(none).count() == 0
    assert language.identify(none, language.fit_language(none)).count() == 0
    assert quality.quality(none).count() == 0
    assert substrings.remove_repeats(none).count() == 0
    assert decontaminate.find_leaks(none, spark.createDataFrame([], "item_id long, text string")).count() == 0
    assert toxicity.score_toxicity(none, toxicity.fit_toxicity(none, labels.limit(0))).count() == 0
    assert html.extract_pages(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_pipeline_on_odd_rows(spark, docs, labels, tmp_path):
    """All stages over nulls, blanks, repeats, a long text and clashing columns; then over no rows."""
    import corpus_pipeline

    items = spark.createDataFrame([(1, "no key here at all"), (2, None)], "item_id long, text string")
    for folder, table in (("odd", docs), ("none", docs.limit(0))):
        d = str(tmp_path / folder)
        table.select("doc_id", "text", "lang", "source", F.col("n_chars").cast("long").alias("n_chars")).write.parquet(f"{d}/documents.parquet")
        labels.write.parquet(f"{d}/labels.parquet")
        items.write.parquet(f"{d}/benchmark.parquet")
        out = corpus_pipeline.run(spark, d)
        assert out.columns == ["doc_id", "n_tokens", "ids", "decoded_same"] and out.where("not decoded_same").isEmpty()
        ids = [r.doc_id for r in out.collect()]
        # equal texts of 6 and 7 are one document, the leak without a key goes, blank texts are one document
        assert folder == "none" and not ids or ids.count(8) == 1 and 6 in ids and 7 not in ids and 9 in ids and sum(i in (3, 4, 5) for i in ids) == 1
        assert None not in ids
    for _, stage in corpus_pipeline.STAGES[:-1]:  # extra columns come through a single stage
        got = stage(spark, docs, str(tmp_path / "odd"))
        assert got.columns == docs.columns and got.select("words", "size").distinct().count() <= 1


def test_leaks_go_by_row(spark):
    items = spark.createDataFrame([(1, "the quick brown fox jumps over the lazy dog")], "item_id long, text string")
    rows = [(1, "well the quick brown fox jumps over the lazy dog ran"), (1, "a clean text of the same key"), (None, "the quick brown fox jumps over the lazy dog"), (None, "clean"), (2, None)]
    kept = decontaminate.drop_leaks(spark.createDataFrame(rows, "doc_id long, text string"), items)
    assert sorted(((r.doc_id, r.text) for r in kept.collect()), key=str) == sorted([rows[1], rows[3], rows[4]], key=str)


def test_long_pages(spark):
    """A page of two megabytes goes through like a short one; ties between classes and slots do not matter."""
    body = " ".join(f"word{i % 997}" for i in range(250_000))
    rows = [(i, f"http://a.example/{i}", f"<html><body><nav>m</nav><article><h1>T{i}</h1><p>{body if i == 2 else i}</p></article><footer>f</footer></body></html>") for i in range(5)]
    got = {r.page_id: r.text for r in html.extract_pages(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[2] == f"T2\n{body}" and got[0] == "T0\n0"


def test_cut_repeats_on_no_rows(docs):
    assert substrings.cut_repeats(docs.limit(0)).count() == 0
