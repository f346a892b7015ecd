"""Main text of web pages by template deduction over the pages of a host.

1. Tokens. A page is read into tags, told apart by their path of tags and classes, and text nodes, told
   apart by path and text. Of every token, a host keeps how many pages hold it, the smallest and largest number of
   occurrences, the sum of its places, and a sum of hashes of (page, occurrences). Equal sums of hashes mean equal
   occurrence vectors; sums add up inside the task before the shuffle. A token that occurs equally often, more than
   once, on all its pages plays several roles, one for each occurrence: each role is a token of its own.
2. Classes. Tokens of a host with the same vector form an equivalence class. Classes of ``least_size`` tokens or
   more on ``least_pages`` pages or more are valid: parts of the template. The class on most pages is the root; its
   tokens, in the order of their places, part a page into slots. A page's token counts as the root's only if it comes
   behind the ones met before. Another class nests in a slot of the root if all its tokens lie in that slot on all pages.
3. Main part. Over all pages of the host, the slot with most text that is neither template nor link is found. The innermost
   element of the root around it that holds half of the text of the element around it is the host's main part.
4. Extraction. What stands in the slots of the main part remains, less the template's own text and less elements that
   say they are no content (navigation, footers, asides, forms, scripts, notices, adverts, comments). An element that
   says it is the article is used as a check: where it holds most of that text, it is what remains.

Text is template if its class is on half of the host's pages, or has tags of its own; so a passage that several pages
share stays. Where the template holds more than half of a main part, the pages are copies of each other, and it stays whole.

A page of a host with too few pages has no template and is extracted by its own elements alone: the marked article, or what
is not mostly links.

Host templates are bounded by a page's size each. All together are broadcast only while they hold fewer
than ``most_broadcast`` tokens; beyond, pages and templates are joined by host, and Spark splits hosts
that are too large for a task.

Defined cases: null pages are empty; unclosed and cut tags are closed by what follows; a null address is a
host of its own. Ties between classes go to the larger one, then to the smaller sum; between slots to the first.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stopaudit.llm.common import by_task, cut, slices

TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][\w:-]*)((?:[^>"']|"[^"]*(?:"|\Z)|'[^']*(?:'|\Z))*)(?:>|\Z)""", re.S)
ATTRIBUTE = re.compile(r"""(?<![\w-])(class|id|role|hidden|aria-hidden|style)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)

# Element names by their part in a page.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe svg math canvas object xmp".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form"
    " h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre section select summary table tbody td"
    " tfoot th thead tr ul".split()
)
ENDS_PARAGRAPH = BLOCKS - frozenset("body html head tbody td tfoot th thead tr option optgroup".split())
NO_CONTENT = frozenset("nav footer aside form button select menu dialog head label input fieldset".split())
NO_CONTENT_ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog alert form menu menubar toolbar".split())
NO_CONTENT_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising banner breadcrumb breadcrumbs comment comments consent cookie cookies disqus discussion"
    " footer gdpr header masthead menu modal nav navbar navigation newsletter notice notices notification overlay pager pagination popup promo"
    " promotion recommended related replies respond share sharing sidebar skip social sponsor sponsored subscribe subscription tags toolbar widget widgets".split()
)
CONTAINERS = frozenset("html body div main article section td center aside header footer nav form fieldset".split())
MAIN_WORDS = frozenset("article-body articlebody post-content entry-content article-content story-body".split())


@dataclass
class Node:
    """An open element."""

    name: str
    path: str
    dropped: bool
    main: bool
    link: bool


def _token(*parts: str) -> int:
    return xxhash.xxh64_intdigest("\x1f".join(parts).encode("utf-8", "replace"), 1) - (1 << 63)


def _marks(name: str, attributes: str) -> tuple[str, bool, bool]:
    """Class label of an element, whether it says it is no content, whether it says it is the main part."""
    if name == "body" or not attributes.strip():
        return "", name in NO_CONTENT, name in ("article", "main")
    label, dropped, main = "", name in NO_CONTENT, name in ("article", "main")
    for m in ATTRIBUTE.finditer(attributes):
        kind, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
        if kind == "role":
            dropped |= value in NO_CONTENT_ROLES
            main |= value in ("main", "article")
        elif kind in ("class", "id"):
            label = label or value if kind == "class" else label
            names = value.split()
            main |= any(n in MAIN_WORDS for n in names)
            dropped |= any(p in NO_CONTENT_WORDS for n in names for p in (n, *re.split(r"[-_:]+", n)))
        elif kind in ("hidden", "aria-hidden"):
            dropped |= value in ("", "hidden", "true")
        elif kind == "style":
            dropped |= "display:none" in value.replace(" ", "")
    return label, dropped, main


def read_page(source: str) -> Iterator[tuple[str, int, object]]:
    """Events of a page: ("open", token, node), ("close", token, node), ("single", token, node) and ("text", token, (text, node))."""
    stack: list[Node] = [Node("", "", False, False, False)]
    at, end = 0, len(source)

    def close(to: int) -> Iterator[tuple[str, int, object]]:
        while len(stack) > to:
            node = stack.pop()
            yield "close", _token("/", node.path), node

    while at < end:
        m = TOKEN.search(source, at)
        stop = m.start() if m else end
        if stop > at:
            text = html.unescape(source[at:stop])
            yield "text", _token("t", stack[-1].path, text), (text, stack[-1])
        if not m:
            break
        at = m.end()
        if m[2] is None:
            continue
        name = m[2].lower()
        if m[1]:
            depth = next((i for i in range(len(stack) - 1, 0, -1) if stack[i].name == name), 0)
            if depth:
                yield from close(depth)
            continue
        if name in RAW:  # its content is no markup and no text of the page
            ends = re.compile(rf"</{name}\s*>", re.I).search(source, at)
            path = f"{stack[-1].path}/{name}"
            yield "single", _token("<", path), Node(name, path, True, False, False)
            at = ends.end() if ends else (end if name in ("script", "style", "title", "textarea") else at)
            continue
        if name in ENDS_PARAGRAPH:
            depth = next((i for i in range(len(stack) - 1, 0, -1) if stack[i].name == "p"), 0)
            if depth:
                yield from close(depth)
        if name in ("li", "dt", "dd", "tr", "td", "th", "option"):
            mates = {"dt": ("dt", "dd"), "dd": ("dt", "dd"), "td": ("td", "th"), "th": ("td", "th")}.get(name, (name,))
            fence = ("ul", "ol", "menu", "dl", "table", "select")
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].name in fence:
                    break
                if stack[i].name in mates:
                    yield from close(i)
                    break
        parent = stack[-1]
        label, dropped, main = _marks(name, m[3])
        if name == "header":
            dropped |= not parent.main
        path = f"{parent.path}/{name}" + (f".{label}" if label else "")
        node = Node(name, path, parent.dropped or dropped, parent.main or (main and not parent.dropped), parent.link or name == "a")
        single = name in VOID or m[3].endswith("/")
        yield "single" if single else "open", _token("<", path), node
        if not single:
            stack.append(node)
    yield from close(1)


#: Kinds of tokens: text, ends of elements that may be a page's main part, other tags.
TEXT, OPEN, CLOSE, TAG = range(4)


def page_tokens(source: str) -> dict[int, tuple[int, list[int]]]:
    """Kind and places of every token of a page."""
    found: dict[int, tuple[int, list[int]]] = {}
    for place, (kind, token, what) in enumerate(read_page(source)):
        if token not in found:
            code = TEXT if kind == "text" else TAG if what.name not in CONTAINERS else OPEN if kind == "open" else CLOSE
            found[token] = code, []
        found[token][1].append(place)
    return found


@dataclass
class Block:
    """A run of text without a block boundary inside."""

    pieces: list[tuple[str, bool]] = field(default_factory=list)  # text, and whether the template has it
    dropped: bool = False
    main: bool = False
    linked: int = 0
    slot: int = 0

    def text(self) -> str:
        return " ".join("".join(t for t, _ in self.pieces).split())

    def fixed(self) -> bool:
        return all(f for t, f in self.pieces if t.strip())


class Template:
    """Template of a host: the root's tokens in order (token, role, kind), texts, tags of nested classes, and the text in each slot."""

    def __init__(self, root: list[tuple[int, int, int]], texts: set[tuple[int, int]], mass: dict[int, int] | None = None, nested: dict[int, int] | None = None):
        self.place = {(t, r): i for i, (t, r, _) in enumerate(root)}
        self.roles = {t for t, r, _ in root if r} | {t for t, r in texts if r}
        self.texts, self.nested = texts, nested or {}
        self.first, self.last = self._main_part([k for *_, k in root], mass) if mass else (0, len(root))

    @staticmethod
    def _main_part(kinds: list[int], mass: dict[int, int]) -> tuple[int, int]:
        """First and last slot of the main part; slot i lies behind i of the root's tokens.

        From the slot with most text outwards: the innermost element that holds half of the text of the element around it.
        """
        held = lambda a, b: sum(n for slot, n in mass.items() if a <= slot <= b)
        top = min(mass, key=lambda slot: (-mass[slot], slot))
        open_, around = [], []
        for i, kind in enumerate(kinds, 1):
            if kind == OPEN:
                open_.append(i)
            elif kind == CLOSE and open_:
                first = open_.pop()
                if first <= top < i:
                    around.append((first, i - 1))  # inner elements end first
        around.append((0, len(kinds)))
        return next((inner for inner, outer in zip(around, around[1:], strict=False) if 2 * held(*inner) >= held(*outer)), around[-1])

    def walk(self, source: str) -> Iterator[tuple[str, int, object, int]]:
        """Events of a page with the slot that each one stands in; a text of the template has its slot's complement."""
        met: dict[int, int] = {}
        slot = 0
        for kind, token, what in read_page(source):
            role = 0
            if token in self.roles:
                role = met[token] = met.get(token, 0) + 1
            at = self.place.get((token, role), -1)
            if at >= slot:
                slot = at + 1
            yield kind, token, what, ~slot if kind == "text" and ((token, role) in self.texts or (token, 0) in self.texts) else slot


def blocks_of(source: str, template: Template) -> list[Block]:
    """Blocks of text in page order."""
    out: list[Block] = []
    block = Block()
    for kind, _, what, slot in template.walk(source):
        if kind == "text":
            text, node = what
            block.pieces.append((text, slot < 0))
            block.dropped, block.main, block.slot = node.dropped, node.main, max(slot, ~slot)
            if node.link:
                block.linked += len(text)
            continue
        if what.name == "br":
            block.pieces.append((" ", True))
        elif what.name in BLOCKS:
            if block.pieces:
                out.append(block)
            block = Block()
    if block.pieces:
        out.append(block)
    return [b for b in out if b.text()]


def length(blocks: list[Block]) -> int:
    return sum(len(b.text()) for b in blocks)


def main_text(source: str | None, template: Template | None) -> str:
    """Main text of a page, given its host's template."""
    if not source:
        return ""
    blocks = [b for b in blocks_of(source, template or NO_TEMPLATE) if not b.dropped]
    if template is None:
        marked = [b for b in blocks if b.main]
        return "\n".join(b.text() for b in marked or [b for b in blocks if 2 * b.linked <= len(b.text())])
    inside = [b for b in blocks if template.first <= b.slot <= template.last]
    marked = [b for b in blocks if b.main]
    if marked and 2 * length([b for b in inside if b.main]) >= length(inside):
        inside = marked  # the article's own mark agrees with the template, or says where else it is
    varying = [b for b in inside if not b.fixed()]
    if 2 * length(varying) < length(inside):
        varying = inside
    if not marked:
        size: dict[int, list[int]] = {}
        for b in varying:
            n = size.setdefault(b.slot, [0, 0])
            n[0] += len(b.text())
            n[1] += b.linked
        varying = [b for b in varying if 2 * size[b.slot][1] <= size[b.slot][0]]
    return "\n".join(b.text() for b in varying)


NO_TEMPLATE = Template([], set())
_MASK = (1 << 64) - 1


def _mixed(page: int, n: int) -> int:
    x = ((page & _MASK) ^ (n * 0x9E3779B97F4A7C15 & _MASK)) * 0xBF58476D1CE4E5B9 & _MASK
    return (x ^ (x >> 31)) * 0x94D049BB133111EB


TOKENS = "host string, token long, role int, kind int, pages long, signature long, least int, most int, place long"


def _occurrences(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per host, token and role: pages that hold it, its vector's signature, occurrences and places, summed over the partition's pages.

    Role 0 is the token as a whole; the others are its occurrences, while their number is the same on all pages.
    """
    kinds = (pa.string(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64())
    names = [c.split()[0] for c in TOKENS.split(", ")]

    def flush(sums: dict) -> pa.RecordBatch:
        rows = [(*k, v[0], v[1], ((v[2] + (1 << 63)) & _MASK) - (1 << 63), *v[3:]) for k, v in sums.items() if not k[2] or (e := sums[k[0], k[1], 0])[3] == e[4]]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)

    sums: dict[tuple[str, int, int], list] = {}
    for batch in batches:
        for some in slices(batch, "html"):
            for host, page, source in zip(some["host"].to_pylist(), some["page"].to_pylist(), some["html"].to_pylist(), strict=True):
                once = _mixed(page, 1)
                for token, (kind, places) in page_tokens(source or "").items():
                    n = len(places)
                    whole = sums.get((host, token, 0))
                    if whole is None:
                        whole = sums[host, token, 0] = [kind, 0, 0, n, n, 0]
                    whole[1] += 1
                    whole[2] += once if n == 1 else _mixed(page, n)
                    whole[3], whole[4] = min(whole[3], n), max(whole[4], n)
                    whole[5] += places[0]
                    if n > 1 and whole[3] == whole[4]:
                        for role, place in enumerate(places, 1):
                            entry = sums.setdefault((host, token, role), [kind, 0, 0, n, n, 0])
                            entry[1] += 1
                            entry[2] += once
                            entry[5] += place
        if len(sums) > 40_000:
            yield flush(sums)
            sums = {}
    if sums:
        yield flush(sums)


def host_of(url: str = "url"):
    """Host part of an address."""
    return F.coalesce(F.lower(F.regexp_extract(F.col(url).cast("string"), r"^(?:[A-Za-z][\w+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)", 1)), F.lit(""))


def deduce_templates(pages: DataFrame, least_size: int = 3, least_pages: int = 3, least_share: float = 0.5) -> DataFrame:
    """Tokens of the valid classes of every host: (host, token, role, kind, class, is_template, place); class 0 is the root.

    ``is_template`` tells the texts that are template from those that some pages share by chance.
    """
    tokens = pages.select("host", "page", "html").mapInArrow(by_task(_occurrences), TOKENS)
    # sums wrap around as in the task; decimals keep Spark from refusing the overflow
    wrapped = F.expr("cast(pmod(sum(cast(signature as decimal(20,0))), cast(18446744073709551616 as decimal(20,0))) as decimal(20,0))")
    per = tokens.groupBy("host", "token", "role").agg(F.min("kind").alias("kind"), F.sum("pages").alias("pages"), wrapped.alias("signature"), F.min("least").alias("least"), F.max("most").alias("most"), F.sum("place").alias("place"))
    constant = (F.col("least") == F.col("most")) & (F.col("most") > 1)
    per = cut(per.where((F.col("pages") >= least_pages) & ((F.col("role") > 0) == constant)).drop("least", "most"))
    hosts = per.groupBy("host").agg(F.max("pages").alias("host_pages"))
    classes = per.groupBy("host", "signature", "pages").agg(F.count(F.lit(1)).alias("size"), F.count_if(F.col("kind") > 0).alias("tags"))
    valid = classes.where(F.col("size") >= least_size).join(hosts, "host")
    number = F.row_number().over(Window.partitionBy("host").orderBy((F.col("tags") > 1).desc(), F.col("pages").desc(), F.col("size").desc(), "signature")) - 1
    named = valid.select("host", "signature", "pages", number.alias("class"), ((F.col("pages") >= least_share * F.col("host_pages")) | (F.col("tags") > 1)).alias("is_template"))
    return per.join(named, ["host", "signature", "pages"]).select("host", "token", "role", "kind", "class", "is_template", "place")


def template_rows(template: DataFrame) -> DataFrame:
    """One row per host: the root in order, the template's texts, and the tags of the other classes."""
    root, text = F.col("class") == 0, F.col("kind") == 0
    pick = lambda when, *c: F.sort_array(F.collect_list(F.when(when, F.struct(*c))))
    return template.groupBy("host").agg(
        pick(root & ~text, "place", "token", "role", "kind").alias("root"), pick(text & F.col("is_template"), "token", "role").alias("texts"), pick(~root & ~text & (F.col("role") == 0), "token", "class").alias("nested")
    )


def _read_template(row: dict, mass: list[dict] | None) -> Template | None:
    if not row["root"]:
        return None
    return Template([(r["token"], r["role"], r["kind"]) for r in row["root"]], {(t["token"], t["role"]) for t in row["texts"]}, {m["slot"]: m["chars"] for m in mass or ()}, {t["token"]: t["class"] for t in row["nested"]})


def _templates(batch: pa.RecordBatch, known: dict, with_mass: bool) -> Iterator[Template | None]:
    """Template of each row's host; every host is read once while it stays in the table."""
    hosts = batch["host"].to_pylist()
    for i, host in enumerate(hosts):
        if host not in known:
            if len(known) > 1000:
                known.clear()
            row = {c: batch[c][i].as_py() for c in ("root", "texts", "nested")}
            known[host] = _read_template(row, batch["mass"][i].as_py() if with_mass else None)
        yield known[host]


SLOTS = "host string, class int, slot int, last int, chars long"


def _slots(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per host and slot the characters of text that is neither template nor link nor in elements without content; per nested class the slots of its tags."""
    known: dict = {}
    chars: dict[tuple[str, int], int] = {}
    spans: dict[tuple[str, int], tuple[int, int]] = {}

    def flush() -> pa.RecordBatch:
        rows = [(h, 0, s, s, n) for (h, s), n in chars.items()] + [(h, c, a, b, 0) for (h, c), (a, b) in spans.items()]
        kinds = (pa.string(), pa.int32(), pa.int32(), pa.int32(), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], [x.split()[0] for x in SLOTS.split(", ")])

    for batch in batches:
        for some in slices(batch, "html"):
            hosts = some["host"].to_pylist()
            for host, source, template in zip(hosts, some["html"].to_pylist(), _templates(some, known, False), strict=True):
                if template is None or not source:
                    continue
                for kind, token, what, slot in template.walk(source):
                    if kind == "text":
                        if slot >= 0 and not what[1].link and not what[1].dropped:
                            chars[host, slot] = chars.get((host, slot), 0) + len(what[0].strip())
                    elif token in template.nested:
                        key = (host, template.nested[token])
                        a, b = spans.get(key, (slot, slot))
                        spans[key] = (min(a, slot), max(b, slot))
        if len(chars) + len(spans) > 40_000:
            yield flush()
            chars.clear()
            spans.clear()
    if chars or spans:
        yield flush()


def slot_facts(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Text in each slot of every host (host, mass), and the slot in which each nested class lies (host, class, slot; null if it is in several)."""
    sums = rows.select("host", "html", "root", "texts", "nested").where(F.size("root") > 0).mapInArrow(by_task(_slots), SLOTS)
    found = cut(sums.groupBy("host", "class", F.when(F.col("class") == 0, F.col("slot")).alias("s")).agg(F.min("slot").alias("slot"), F.max("last").alias("last"), F.sum("chars").alias("chars")))
    mass = found.where("class = 0").groupBy("host").agg(F.sort_array(F.collect_list(F.struct("slot", "chars"))).alias("mass"))
    return mass, found.where("class > 0").select("host", "class", F.when(F.col("slot") == F.col("last"), F.col("slot")).alias("slot"))


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known: dict = {}
    for batch in batches:
        for some in slices(batch, "html"):
            texts = [main_text(source, template) for source, template in zip(some["html"].to_pylist(), _templates(some, known, True), strict=True)]
            yield pa.RecordBatch.from_arrays([some["page_id"], some["url"], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])


def hosted(pages: DataFrame) -> DataFrame:
    """Pages with their host and a number that tells them apart."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return rows.withColumns({"host": host_of(), "page": F.xxhash64("page_id", "url", "html")})


def extract_pages(pages: DataFrame, most_broadcast: int = 500_000, **options) -> DataFrame:
    """Main text of every page (page_id, url, html)."""
    rows = hosted(pages)
    template = cut(deduce_templates(rows, **options))
    some = template_rows(template)
    small = template.count() <= most_broadcast
    sent = lambda t: F.broadcast(t) if small else t
    mass, _ = slot_facts(rows.join(sent(some), "host"))
    joined = rows.join(sent(some.join(mass, "host", "left")), "host", "left")
    return joined.select("page_id", "url", "html", "host", "root", "texts", "nested", "mass").mapInArrow(by_task(_extract), "page_id long, url string, text string, n_chars long")
