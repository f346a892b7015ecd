"""Benchmark passages inside documents: pairs of close words as seeds, then Smith-Waterman alignment.

Words are runs of letters, digits and underscores, lower-cased. One pass, which moves no text.

An alignment with M matched words and E errors scores 2M - E, and ``least_score`` asks for 2 * least_score
times the L words of the item, so E is at most 2M - 2 * least_score * L. Of the M - 1 steps from a matched
word to the next, those with two errors or more are E / 2 at most; so least_score * L - 1 steps or more have
one error or none, and both their words lie at a distance of one or two in the item and in the document.
Such pairs are the seeds, all of them. A document is aligned with an item where so many different pairs
stand within the longest stretch that an alignment can have, (3 - 2 * least_score) * L words. No alignment
that reaches the score is lost. Items so short that this asks for no pair are aligned where a word of
theirs stands.

The score is the best local alignment's share of the score of a perfect copy.

The index of items is sent to all tasks only up to ``most_words`` words; larger test sets go through in
slices of that size, each with a pass of its own.

Defined cases: null texts and items without words are never found. Repeated items and documents each
report. Pairs below ``least_score`` are not reported.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stopaudit.llm.common import by_task, slices, text_function

WORD = re.compile(r"\w+")
MATCH, MISMATCH, GAP = 2, -1, -1


class ItemWords(dict):
    """64-bit value of each word of the test items; every other word is 0."""

    def learn(self, text: str | None) -> np.ndarray:
        words = WORD.findall(text.lower()) if text else []
        for w in words:
            if w not in self:
                self[w] = xxhash.xxh64_intdigest(w.encode("utf-8", "replace"), 3) or 1
        return self.of(text)

    def of(self, text: str | None) -> np.ndarray:
        words = WORD.findall(text.lower()) if text else []
        return np.fromiter(map(self.get, words, repeat(0)), np.uint64, len(words))


def pair_hashes(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """One hash for every two words in order."""
    with np.errstate(over="ignore"):
        out = (a ^ (a >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15) + b
        return (out ^ (out >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)


def close_pairs(ids: np.ndarray, short: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Places and hashes of the pairs of known words at a distance of one or two; with ``short`` also of single words."""
    known = np.flatnonzero(ids)
    places, hashes = [], []
    for step in (0, 1, 2) if short else (1, 2):
        at = known[known < len(ids) - step]
        at = at[ids[at + step] != 0]
        places.append(at)
        hashes.append(ids[at] if step == 0 else pair_hashes(ids[at], ids[at + step]))
    return np.concatenate(places), np.concatenate(hashes)


def smith_waterman(a: np.ndarray, b: np.ndarray) -> tuple[int, int, int]:
    """Best local alignment of two word sequences: score, start and end in ``b``.

    Row by row; a run of gaps along a row is a running maximum, as its cost is linear.
    """
    m = len(b)
    steps = np.arange(m + 1) * -GAP
    above, came = np.zeros(m + 1, np.int64), np.arange(m + 1)
    best = (0, 0, 0)
    columns = np.arange(m + 1)
    for word in a:
        value = np.zeros(m + 1, np.int64)
        start = columns.copy()
        diagonal = above[:-1] + np.where(b == word, MATCH, MISMATCH)
        up = above[1:] + GAP
        take = (diagonal > 0) & (diagonal >= up)
        value[1:] = np.maximum(np.maximum(diagonal, up), 0)
        start[1:] = np.where(take, came[:-1], np.where(up > 0, came[1:], columns[1:]))
        lifted = value + steps
        top = np.maximum.accumulate(lifted)
        source = np.maximum.accumulate(np.where(lifted == top, columns, 0))
        reach = top - steps
        value, start = np.where(reach > value, reach, value), np.where(reach > value, start[source], start)
        at = int(value.argmax())
        if value[at] > best[0]:
            best = (int(value[at]), int(start[at]), at)
        above, came = value, start
    return best


@dataclass
class Items:
    """Words of test items and where their seeds stand, sorted by hash."""

    keys: list
    ids: list[np.ndarray]
    words: ItemWords
    least_score: float

    def __post_init__(self):
        size = np.array([len(x) for x in self.ids], np.int64)
        self.need = np.ceil(self.least_score * size - 1 - 1e-9).astype(np.int64)
        self.reach = np.ceil((3 - 2 * self.least_score) * size).astype(np.int64) + 2
        self.short = bool((self.need < 1).any())
        found = [close_pairs(x, bool(n < 1)) for x, n in zip(self.ids, self.need, strict=True)]
        hashes = np.concatenate([h for _, h in found])
        order = np.argsort(hashes, kind="stable")
        self.hashes = hashes[order]
        self.item_of = np.repeat(np.arange(len(self.ids)), [len(h) for _, h in found])[order]
        self.place_of = np.concatenate([p for p, _ in found])[order]


def stretches(at: np.ndarray, need: int, reach: int) -> list[tuple[int, int]]:
    """First and last of the sorted places in which ``need`` different ones stand within ``reach``, overlapping runs as one."""
    need = max(1, need)
    if len(at) < need:
        return []
    first, last = at[: len(at) - need + 1], at[need - 1 :]
    dense = np.flatnonzero(last - first <= reach)
    out: list[tuple[int, int]] = []
    for a, b in zip(first[dense].tolist(), last[dense].tolist(), strict=True):
        if out and a - reach <= out[-1][1] + reach:
            out[-1] = (out[-1][0], b)
        else:
            out.append((a, b))
    return out


def align_document(words: np.ndarray, items: Items) -> list[tuple[int, float, int, int]]:
    """Items found in a document: item number, score, first word and word behind the last one."""
    places, own = close_pairs(words, items.short)
    low = np.searchsorted(items.hashes, own, "left")
    count = np.searchsorted(items.hashes, own, "right") - low
    if not count.any():
        return []
    seed = np.repeat(low - (np.cumsum(count) - count), count) + np.arange(count.sum())
    at, item, place = np.repeat(places, count), items.item_of[seed], items.place_of[seed]
    different = np.unique(item << 32 | place) >> 32
    enough = np.bincount(different, minlength=len(items.ids)) >= np.maximum(items.need, 1)
    keep = enough[item]
    hits = np.unique(item[keep] << 40 | at[keep])
    item, at = hits >> 40, hits & ((1 << 40) - 1)
    edges = np.flatnonzero(np.diff(item, prepend=-1)).tolist() + [len(item)]
    out = []
    for lo, hi in zip(edges[:-1], edges[1:], strict=True):
        i = int(item[lo])
        ids, reach = items.ids[i], int(items.reach[i])
        best: tuple[int, int, int] = (0, 0, 0)
        for first, last in stretches(at[lo:hi], int(items.need[i]), reach):
            a, b = max(0, first - reach), min(len(words), last + reach + 1)
            part = words[a:b]
            if np.isin(ids, part).sum() < items.least_score * len(ids):
                continue
            score, start, end = smith_waterman(ids, part)
            if score > best[0]:
                best = (score, start + a, end + a)
        share = best[0] / (MATCH * len(ids))
        if share >= items.least_score:
            out.append((i, share, best[1], best[2]))
    return out


def _align(items: Items):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = items.words
        for batch in batches:
            for some in slices(batch, "text"):
                rows = []
                for doc, text in zip(some["doc_id"].to_pylist(), some["text"].to_pylist(), strict=True):
                    rows += [(doc, items.keys[i], round(s, 4), a, b) for i, s, a, b in align_document(words.of(text), items)]
                if rows:
                    kinds = (pa.int64(), pa.int64(), pa.float64(), pa.int32(), pa.int32())
                    yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["doc_id", "item_id", "score", "first_word", "end_word"])

    return run


FOUND = "doc_id long, item_id long, score double, first_word int, end_word int"


def _item_slices(benchmark: DataFrame, least_score: float, most_words: int) -> Iterator[Items]:
    keys, ids, size, words = [], [], 0, ItemWords()
    for row in benchmark.select(F.col("item_id").cast("long").alias("k"), F.col("text").cast("string").alias("t")).orderBy("k", "t").toLocalIterator():
        x = words.learn(row.t)
        if not len(x):
            continue
        if keys and size + len(x) > most_words:
            yield Items(keys, ids, words, least_score)
            keys, ids, size, words = [], [], 0, ItemWords()
            x = words.learn(row.t)
        keys.append(row.k)
        ids.append(x)
        size += len(x)
    if keys:
        yield Items(keys, ids, words, least_score)


def find_leaks(docs: DataFrame, benchmark: DataFrame, least_score: float = 0.5, most_words: int = 1_000_000) -> DataFrame:
    """Pairs of documents and test items whose alignment reaches ``least_score``."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    parts = [rows.mapInArrow(by_task(_align(items)), FOUND) for items in _item_slices(benchmark, least_score, most_words)]
    return reduce(DataFrame.unionByName, parts) if parts else rows.sparkSession.createDataFrame([], FOUND)


def drop_leaks(docs: DataFrame, benchmark: DataFrame, least_score: float = 0.5, most_words: int = 1_000_000) -> DataFrame:
    """Rows of documents in which no test item is found, as they are; each row is judged by its own text, whatever its key."""
    for items in _item_slices(benchmark, least_score, most_words):
        docs = docs.where(~has_leak(items)("text"))
    return docs


def has_leak(items: Items):
    """Column function: whether a text holds one of the items; null texts hold none."""
    return text_function("boolean", pa.bool_(), lambda: lambda texts: pa.array([bool(align_document(items.words.of(t), items)) for t in texts], pa.bool_()))
