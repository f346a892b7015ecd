"""The deduced template against brute force, and that it decides what remains of a page."""

import difflib
import re
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from stopaudit.llm import html


def page(i: int, body: str) -> str:
    lines = "".join(f"<p>{x}</p>" for x in ("Get our stories every day", "Read more on this topic", "All rights are with us"))
    return f"<html><body><nav>Home</nav><article><h1>Title {i}</h1>{lines}<p>{body}</p></article></body></html>"


def texts(spark, bodies, wrap=page):
    table = spark.createDataFrame([(i, f"http://a.example/{i}", wrap(i, b)) for i, b in enumerate(bodies)], "page_id long, url string, html string")
    return [r.text for r in html.extract_pages(table).orderBy("page_id").collect()]


BODIES = [f"What happened in place {i} was seen by {i + 7} people, who told us all about it at length that day." + " More of it." * i for i in range(6)]


def test_template_lines_leave_a_marked_article(spark):
    assert texts(spark, BODIES) == [f"Title {i}\n{b}" for i, b in enumerate(BODIES)]


def test_equal_pages_keep_their_article(spark):
    found = texts(spark, ["The same long story stands on all of the pages of this host, word for word."] * 6)
    assert all("same long story" in t for t in found)


def test_without_a_template_the_lines_stay(spark):
    """One page alone has no template: what the others' template takes away is there."""
    assert "Get our stories" in texts(spark, BODIES[:1])[0] and not any("Get our stories" in t for t in texts(spark, BODIES))


def bare(i: int, body: str) -> str:
    """No element says what it is."""
    parts = "".join(f"<p>{x}</p>" for x in body.split(" More "))
    return f"<html><body><div>Home {i}</div><div>Buy {i} of these</div><div><h1>Title {i}</h1>{parts}</div><div>Call {i * 17} for help</div></body></html>"


def test_main_part_without_any_mark(spark):
    """Four alike elements: roles tell them apart, and the text in them says which one is the main part."""
    want = [f"Title {i}\n" + b.replace(" More ", "\n") for i, b in enumerate(BODIES)]
    assert texts(spark, BODIES, bare) == want
    # equally many paragraphs on all pages part the main element further, but do not cut it down
    same = [b.split(" More ")[0] + f" More one {i}. More two {i}." for i, b in enumerate(BODIES)]
    assert texts(spark, same, bare) == [f"Title {i}\n" + b.replace(" More ", "\n") for i, b in enumerate(same)]


def test_classes_against_brute_force(spark):
    """Occurrence vectors page by page: the same classes of the same tokens."""
    rows = [(i, "http://a.example/x", wrap(i, b)) for i, (b, wrap) in enumerate(zip(BODIES * 2, [page] * 6 + [bare] * 6, strict=True))]
    pages = html.hosted(spark.createDataFrame(rows, "page_id long, url string, html string"))
    vectors, kind = defaultdict(lambda: [0] * len(rows)), {}
    counts = [{t: len(p) for t, (_, p) in html.page_tokens(h).items()} for _, _, h in rows]
    for i, (_, _, h) in enumerate(rows):
        for token, (k, places) in html.page_tokens(h).items():
            met = {c[token] for c in counts if token in c}
            if len(met) == 1 and max(met) > 1:  # one role for each occurrence
                for role in range(1, len(places) + 1):
                    vectors[token, role][i] = 1
                    kind[token, role] = k
            else:
                vectors[token, 0][i] = len(places)
                kind[token, 0] = k
    classes = defaultdict(set)
    for t, v in vectors.items():
        if sum(n > 0 for n in v) >= 3:
            classes[tuple(v)].add(t)
    want = {frozenset(c) for c in classes.values() if len(c) >= 3}
    found = defaultdict(set)
    for r in html.deduce_templates(pages).collect():
        found[r["class"]].add((r.token, r.role))
    assert {frozenset(c) for c in found.values()} == want and len(want) > 2
    root = max((c for c in want if sum(kind[t] > 0 for t in c) > 1), key=lambda c: sum(n > 0 for n in vectors[next(iter(c))]))
    assert found[0] == root


def test_nesting(spark):
    """A list in the menu and a list in the main part are classes of their own, each in one slot of the root."""
    wrap = lambda i, b: "<html><body><ul class='menu'>" + "".join(f"<li><a href='/{j}'>m{i}{j}</a></li>" for j in range(2 + i % 3)) + f"</ul><div><h1>T{i}</h1><p>{b}</p><dl>" + "".join(f"<dt>k{i}{j}</dt><dd>v{j}{i}</dd>" for j in range(1 + i % 4)) + "</dl></div></body></html>"
    rows = html.hosted(spark.createDataFrame([(i, "http://a.example/x", wrap(i, b)) for i, b in enumerate(BODIES)], "page_id long, url string, html string"))
    template = html.deduce_templates(rows)
    some = html.template_rows(template)
    mass, nested = html.slot_facts(rows.join(some, "host"))
    slots = [r.slot for r in nested.collect()]
    assert len(slots) == 2 and None not in slots and len(set(slots)) == 2
    order = [r.kind for r in some.first().root]
    assert order.count(html.OPEN) == order.count(html.CLOSE) and mass.count() == 1


STRIP = [(r"<(/?)article", r"<\1div"), (r"<(/?)nav", r"<\1div"), (r"<(/?)footer", r"<\1div"), (r" class=\"[^\"]*\"", "")]


@pytest.mark.parametrize("folder", ["sf0.01"])
def test_pages_without_marks_agree(spark, sf, folder):
    """All that says what an element is taken out of the given pages: on hosts with a template, the text is much the same."""
    pages = spark.read.parquet(f"{sf.replace('sf0.001', folder)}/pages.parquet").select("page_id", "url", "html")
    plain = F.col("html")
    for pattern, by in STRIP:
        plain = F.regexp_replace(plain, pattern, by.replace("\\1", "$1"))
    marked = {r.page_id: r.text for r in html.extract_pages(pages).collect()}
    bare_ = {r.page_id: r.text for r in html.extract_pages(pages.withColumn("html", plain)).collect()}
    host = {r.page_id: re.sub(r"^\w+://([^/?#]*).*", r"\1", r.url).lower() for r in pages.collect()}
    large = {h for h, n in Counter(host.values()).items() if n >= 5}
    alike = [difflib.SequenceMatcher(None, marked[i].split(), bare_[i].split(), autojunk=False).ratio() for i in marked if host[i] in large]
    assert len(alike) > 80 and sum(alike) / len(alike) >= 0.95, sum(alike) / len(alike)
