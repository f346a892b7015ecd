"""Removal of word sequences that occur more than once, by suffix automata over reference shards.

What decides: equal segments are found by their hashes (step 2), and so are windows under anchors with very many distinct
segments (step 4); the automata (step 3) decide on all others, which are the ends of shared passages and what lies around edits.

A window of ``window`` words is repeated if its sequence starts at another place too, in any document.

1. Anchors. Every window picks the word 12-gram with the smallest hash inside it. Equal windows pick
   equal anchors, so a window's other occurrences are among the windows of the same anchor value. Adjacent
   windows mostly share their anchor: the stretch of words under one anchor position is a segment. About
   one word in twelve starts one; only hashes and positions travel.
2. Counts. Segments are counted by (anchor, segment). One that occurs twice or more is repeated as a
   whole, whatever the size of its group. Anchors met once need nothing more. What is left are anchors
   under which segments differ, at the ends of shared passages and around edits.
3. Automata. For these anchors each distinct segment is cut out of one text and becomes part of a reference
   shard: a weighted suffix automaton of the words of whole anchor groups, some ten thousand words each.
   The segments stream through their shard's automaton for matching statistics; spans whose windows have
   two or more occurrences are removed. Shards are routed to tasks by anchor rather than broadcast to all
   documents: a window can only be repeated inside its own shard, so each segment meets one automaton, and
   no shard ever has to fit next to all the others.
4. Anchors with more than ``crowd`` distinct segments (a line that thousands of documents quote in other
   surroundings) are not sent to one task. Their windows go in blocks of ``BLOCK``, aligned to the anchor. The
   words that all windows of a block share, its core, are counted first: under a core met once no window
   is repeated. Blocks met twice are repeated as a whole. Only what is left is counted window by window.
   All of this is keyed by hashes of content, which spreads it.

Windows are judged on the input. Equality of whole segments rests on two 64-bit hashes.

Defined cases: a null text has no words. Texts shorter than a window keep all. Repeated rows are
occurrences of their own. Null keys are carried through.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from stopaudit.llm.automaton import SuffixAutomaton
from stopaudit.llm.common import by_task, slices, split_words, store, tidy

GRAM = 12
BASE = 0x9E3779B97F4A7C15
INVERSE = pow(BASE, -1, 1 << 64)
BLOCK = 4
MOST_KEYS = 1_000_000
PACK = 256  # position = start * PACK + windows of the segment


class Rolling:
    """Hashes of all stretches of a word sequence from prefix sums of a polynomial modulo 2^64."""

    #: Powers of the base and of its inverse; kept by the worker up to this length, longer texts work out their own.
    KEPT = 1 << 17
    powers: tuple[np.ndarray, np.ndarray] | None = None

    @staticmethod
    def _powers(size: int) -> tuple[np.ndarray, np.ndarray]:
        found = []
        for base in (BASE, INVERSE):
            powers = np.full(size, base, np.uint64)
            powers[0] = 1
            found.append(np.cumprod(powers, dtype=np.uint64))
        return found[0], found[1]

    def __init__(self, values: np.ndarray):
        n = len(values) + 1
        if n > self.KEPT:
            self.up, down = self._powers(n)
        else:
            if Rolling.powers is None:
                Rolling.powers = self._powers(self.KEPT)
            self.up, down = Rolling.powers
        self.sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values * down[: n - 1], dtype=np.uint64)])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        x = (self.sums[end] - self.sums[start]) * self.up[start] + (end - start).astype(np.uint64)
        x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
        return x ^ (x >> np.uint64(29))


_SEPARATES = np.zeros(256, bool)
_SEPARATES[[*range(9, 14), 32]] = True
_SEPARATOR_BYTES = [bytes([c]) for c in (*range(9, 14), 32)]


def word_hashes(raw: bytes, most: int = 1 << 22) -> np.ndarray:
    """64-bit hashes of the words of a text in UTF-8, worked out on its bytes at once; very long texts in runs that end between words."""
    found, at = [], 0
    while True:
        end = len(raw)
        if end - at > most:  # the last separator of the run, or the first one behind it where a word is longer
            end = max(raw.rfind(c, at, at + most) for c in _SEPARATOR_BYTES)
            if end < 0:
                end = min((x for c in _SEPARATOR_BYTES if (x := raw.find(c, at + most)) >= 0), default=len(raw))
        data = np.frombuffer(raw, np.uint8, end - at, at) if end > at else np.zeros(0, np.uint8)
        edge = np.diff((~_SEPARATES[data]).astype(np.int8), prepend=0, append=0)
        found.append(Rolling(data.astype(np.uint64) + np.uint64(1)).of(np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)))
        at = end + 1
        if at >= len(raw):
            return np.concatenate(found)


def segments(values: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Anchor hash, segment hash, first window and number of windows of each segment."""
    rolling = Rolling(values)
    grams, at = anchors_of(rolling, len(values), window)
    first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
    count = np.diff(np.append(first, len(at)))
    return grams[at[first]], rolling.of(first, first + count + window - 1), first, count


def anchors_of(rolling: Rolling, n: int, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all grams, and for each window the place of its smallest one."""
    grams = rolling.of(np.arange(n - GRAM + 1), np.arange(GRAM, n + 1))
    windows = n - window + 1
    at = np.empty(windows, np.int64)
    view = np.lib.stride_tricks.sliding_window_view(grams, window - GRAM + 1)
    for a in range(0, windows, 1 << 16):
        at[a : a + (1 << 16)] = view[a : a + (1 << 16)].argmin(axis=1)
    return grams, at + np.arange(windows)


def _anchor_rows(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for some in slices(batch, "text"):
                found, row = [], []
                for i, text in enumerate(some["text"].to_pylist()):
                    with np.errstate(over="ignore"):
                        values = word_hashes(text.encode("utf-8", "replace"))
                        if len(values) >= window:
                            found.append(segments(values, window))
                            row.append(np.full(len(found[-1][0]), i))
                if found:
                    anchor, segment, first, count = (np.concatenate(x) for x in zip(*found, strict=True))
                    at = pa.array(np.concatenate(row))
                    yield pa.RecordBatch.from_arrays(
                        [some["doc"].take(at), some["mark"].take(at), pa.array(anchor.view(np.int64)), pa.array(segment.view(np.int64)), pa.array(first * PACK + count)],
                        ["doc", "mark", "anchor", "segment", "place"],
                    )

    return run


TASKS = "doc long, mark long, anchor long, start int, weight long, crowded boolean, words string"


def _cut_segments(window: int):
    """Words of the segments that a text has to supply."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for some in slices(batch, "text"):
                out: dict[str, list] = {c.split()[0]: [] for c in TASKS.split(", ")}
                for doc, mark, text, tasks in zip(*(some[c].to_pylist() for c in ("doc", "mark", "text", "tasks")), strict=True):
                    words = text.encode("utf-8", "replace").split()
                    for t in tasks:
                        start, count = divmod(t["place"], PACK)
                        for k, v in (("doc", doc), ("mark", mark), ("anchor", t["anchor"]), ("start", start), ("weight", t["n"]), ("crowded", t["crowded"]), ("words", b" ".join(words[start : start + count + window - 1]).decode())):
                            out[k].append(v)
                if out["doc"]:
                    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.bool_(), pa.string())
                    yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(out.values(), kinds, strict=True)], list(out))

    return run


def _match_shards(window: int, shard_words: int):
    """Rows sorted by anchor: gather whole anchors into shards, build each shard's automaton, stream its segments."""

    def solve(rows: list[tuple]) -> Iterator[pa.RecordBatch]:
        automaton = SuffixAutomaton()
        for *_, weight, words in rows:
            automaton.add(words, weight)
        automaton.count()
        out = [(doc, mark, start + a, b - a) for doc, mark, _, start, weight, words in rows if weight == 1 for a, b in automaton.matches(words, window, 2)]
        if out:
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*out, strict=True), kinds, strict=True)], ["doc", "mark", "start", "size"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        size = 0
        for batch in batches:
            for doc, mark, anchor, start, weight, words in zip(*(batch[c].to_pylist() for c in ("doc", "mark", "anchor", "start", "weight", "words")), strict=True):
                if size >= shard_words and rows[-1][2] != anchor:
                    yield from solve(rows)
                    rows, size = [], 0
                rows.append((doc, mark, anchor, start, weight, words.encode().split()))
                size += len(rows[-1][-1])
        if rows:
            yield from solve(rows)

    return run


BLOCKS = "doc long, mark long, weight long, start int, size int, c1 long, c2 long, w1 long, w2 long, windows array<struct<h1:long,h2:long>>"


def _block_rows(window: int):
    """Blocks of windows of the segments of crowded anchors, with the hashes of their core, of all their words and of each window."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: dict[str, list] = {c.split()[0]: [] for c in BLOCKS.split(", ")}
            for doc, mark, anchor, start, weight, text in zip(*(batch[c].to_pylist() for c in ("doc", "mark", "anchor", "start", "weight", "words")), strict=True):
                with np.errstate(over="ignore"):
                    values = word_hashes(text.encode())
                    rolls = [Rolling(values), Rolling(values ^ np.uint64(0x5555555555555555))]
                    at = int(anchors_of(rolls[0], len(values), window)[1][0])
                    windows = np.arange(len(values) - window + 1)
                    each = [r.of(windows, windows + window).view(np.int64).tolist() for r in rolls]
                    blocks = (at - windows) // BLOCK  # falls from left to right
                    cuts = [0, *(np.flatnonzero(np.diff(blocks)) + 1).tolist(), len(windows)]
                    first, last = np.array(cuts[:-1]), np.array(cuts[1:])
                    left = at - BLOCK * blocks[first]
                    salt = np.uint64(anchor & 0xFFFFFFFFFFFFFFFF) + blocks[first].astype(np.uint64)
                    core = [(r.of(left, left + window - BLOCK + 1) ^ salt).view(np.int64).tolist() for r in rolls]
                    whole = [r.of(first, last + window - 1).view(np.int64).tolist() for r in rolls]
                for i in range(len(first)):
                    a, b = cuts[i], cuts[i + 1]
                    row = (doc, mark, weight, start + a, b - a + window - 1, core[0][i], core[1][i], whole[0][i], whole[1][i], [{"h1": x, "h2": y} for x, y in zip(each[0][a:b], each[1][a:b], strict=True)])
                    for k, v in zip(out, row, strict=True):
                        out[k].append(v)
            if out["doc"]:
                long, int_ = pa.int64(), pa.int32()
                kinds = (long, long, long, int_, int_, long, long, long, long, pa.list_(pa.struct([("h1", long), ("h2", long)])))
                yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(out.values(), kinds, strict=True)], list(out))

    return run


def crowded_spans(segments: DataFrame, window: int) -> DataFrame:
    """Repeated windows among the segments of crowded anchors, from counts of cores, blocks and single windows."""
    blocks = store(segments.mapInArrow(by_task(_block_rows(window)), BLOCKS), "blocks")
    place = F.struct("doc", "mark", "start", "size")
    whole = blocks.groupBy("c1", "c2", "w1", "w2").agg(F.sum("weight").alias("n"), F.min(place).alias("place"), F.first("windows").alias("windows"))
    cores = whole.groupBy("c1", "c2").agg(F.sum("n").alias("met")).where(F.col("met") > 1)
    open_ = whole.join(cores, ["c1", "c2"])
    taken = open_.where(F.col("n") > 1).select("c1", "c2", "w1", "w2")
    in_blocks = blocks.where(F.col("weight") == 1).join(taken, ["c1", "c2", "w1", "w2"]).select("doc", "mark", "start", "size")
    single = open_.select("n", "place", F.posexplode("windows").alias("i", "h")).select("n", "place", "i", "h.h1", "h.h2")
    again = single.groupBy("h1", "h2").agg(F.sum("n").alias("met")).where(F.col("met") > 1).select("h1", "h2")
    alone = single.where(F.col("n") == 1).join(again, ["h1", "h2"]).select("place.doc", "place.mark", (F.col("place.start") + F.col("i")).cast("int").alias("start"), F.lit(window).alias("size"))
    return in_blocks.unionByName(alone)


def repeated_spans(docs: DataFrame, window: int = 35, crowd: int = 256, shard_words: int = 20_000) -> DataFrame:
    """Spans (doc, mark, start, size) of the texts (doc, mark, text) that consist of repeated windows."""
    anchors = store(docs.where(F.col("text").isNotNull()).mapInArrow(by_task(_anchor_rows(window)), "doc long, mark long, anchor long, segment long, place long"), "anchors")
    place = F.struct("doc", "mark", "place")
    counted = anchors.groupBy("anchor", "segment").agg(F.count(F.lit(1)).alias("n"), F.min(place).alias("first"))
    groups = counted.groupBy("anchor").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("kinds"), F.sum((F.col("n") == 1).cast("int")).alias("singles")).where(F.col("total") > 1)
    classes = counted.join(groups, "anchor").select("anchor", "segment", "n", "first", "kinds", "singles")
    met = anchors.join(classes, ["anchor", "segment"]).select(
        "doc", "mark", "anchor", "place", "n", (F.col("kinds") > crowd).alias("crowded"),
        # one occurrence supplies the words of a segment, if any sibling needs them
        ((F.col("singles") > 0) & (F.col("kinds") > 1) & (place == F.col("first"))).alias("supplies"),
    )
    met = store(met, "met")
    whole = met.where(F.col("n") > 1).select("doc", "mark", F.expr(f"cast(place div {PACK} as int)").alias("start"), F.expr(f"cast(place % {PACK} + {window - 1} as int)").alias("size"))
    tasks = met.where("supplies").groupBy("doc", "mark").agg(F.collect_list(F.struct("place", "anchor", "n", "crowded")).alias("tasks"))
    tasks = store(tasks, "tasks")
    # texts without a task stay where they are, as long as the keys of the others are few enough to be sent
    keys = tasks.select("doc", "mark")
    asked = docs.join(F.broadcast(keys), ["doc", "mark"], "left_semi") if tasks.count() <= MOST_KEYS else docs
    needed = store(asked.join(tasks, ["doc", "mark"]).select("doc", "mark", "text", "tasks").dropDuplicates(["doc", "mark"]).mapInArrow(by_task(_cut_segments(window)), TASKS), "segments")
    columns = ["doc", "mark", "anchor", "start", "weight", "words"]
    routed = needed.where(~F.col("crowded")).select(*columns).repartition("anchor").sortWithinPartitions("anchor")
    spans = "doc long, mark long, start int, size int"
    matched = routed.mapInArrow(by_task(_match_shards(window, shard_words)), spans)
    crowded = crowded_spans(needed.where("crowded").select(*columns), window)
    return whole.unionByName(matched).unionByName(crowded)


def marked(docs: DataFrame) -> DataFrame:
    """Add ``doc`` (null keys get a number of their own) and ``mark``, which tells texts of a repeated key apart."""
    return docs.withColumns({"doc": F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))), "mark": F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary"))})


def with_spans(docs: DataFrame, window: int = 35, **options) -> DataFrame:
    """Add ``spans``, an array of (start, size) in words, null for none. One shuffle of the texts."""
    rows = marked(docs)
    spans = repeated_spans(rows.select("doc", "mark", "text"), window, **options)
    per = spans.groupBy("doc", "mark").agg(F.collect_set(F.struct("start", "size")).alias("spans"))
    return rows.join(per, ["doc", "mark"], "left").drop("doc", "mark")


def kept_mask(n: int, spans: list[dict] | None) -> np.ndarray:
    """True for the words that stay."""
    edge = np.zeros(n + 1, np.int64)
    for s in spans or ():
        edge[s["start"]] += 1
        edge[s["start"] + s["size"]] -= 1
    return np.cumsum(edge[:n]) == 0


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for some in slices(batch, "text"):
            total, removed, sha = [], [], []
            for text, spans in zip(some["text"].to_pylist(), some["spans"].to_pylist(), strict=True):
                words = split_words(text)
                keep = words
                if spans:
                    keep = [words[i] for i in np.flatnonzero(kept_mask(len(words), spans))]
                total.append(len(words))
                removed.append(len(words) - len(keep))
                sha.append(hashlib.sha256(b" ".join(keep)).hexdigest())
            yield pa.RecordBatch.from_arrays([some["doc_id"], pa.array(total, pa.int64()), pa.array(removed, pa.int64()), pa.array(sha)], ["doc_id", "n_words", "n_removed", "kept_sha256"])


def remove_repeats(docs: DataFrame, window: int = 35, **options) -> DataFrame:
    """Per document: words, words removed, digest of what is kept."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return with_spans(rows, window, **options).select("doc_id", "text", "spans").mapInArrow(by_task(_digest), "doc_id long, n_words long, n_removed long, kept_sha256 string")


WORD_RUN = re.compile(rb"[^\x20\x09-\x0D]+[\x20\x09-\x0D]*")


def without_spans(text: str, spans: list[dict] | None) -> str:
    """The text less the words of the spans and the white space behind them; the rest stays as it is."""
    if not spans:
        return text
    raw = text.encode("utf-8", "replace")
    runs = [(m.start(), m.end()) for m in WORD_RUN.finditer(raw)]
    keep = kept_mask(len(runs), spans)
    head = raw[: runs[0][0]] if runs else raw
    return (head + b"".join([raw[a:b] for (a, b), k in zip(runs, keep, strict=True) if k])).decode()


def cut_repeats(docs: DataFrame, window: int = 35, **options) -> DataFrame:
    """Rows of documents with repeated passages cut out of the texts and ``n_chars`` counted again.

    A text that is nothing but repeats stays as an empty one.
    """

    # other columns travel packed, so that their names cannot clash; the text is shuffled once
    other = [c for c in docs.columns if c not in ("doc_id", "text", "n_chars")]
    packed = docs.select(F.col("doc_id"), F.col("text").cast("string").alias("text"), F.struct(F.lit(0).alias("_"), *other).alias("row"))
    rows = with_spans(packed, window, **options)
    rows = rows.select("doc_id", _cut_out(F.col("text"), F.col("spans")).alias("text"), "row")
    rows = rows.select("doc_id", "text", F.length("text").cast("long").alias("n_chars"), "row")
    return rows.select(*[c if c in ("doc_id", "text", "n_chars") else F.col("row")[c].alias(c) for c in docs.columns])


@F.arrow_udf(StringType())
def _cut_out(batches: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
    """Texts without their spans; only texts that have some are unpacked, a slice of bounded size at a time."""
    try:
        for texts, spans in batches:
            found = []
            for some in slices(pa.RecordBatch.from_arrays([texts, spans], ["t", "s"]), "t"):
                cut = pc.is_valid(some["s"])
                pieces = [without_spans(t, s) if t is not None else None for t, s in zip(some["t"].filter(cut).to_pylist(), some["s"].filter(cut).to_pylist(), strict=True)]
                found.append(pc.replace_with_mask(some["t"], cut, pa.array(pieces, texts.type)))
            yield pa.concat_arrays([pa.array([], texts.type), *found])
    finally:
        tidy()
