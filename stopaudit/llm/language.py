"""Language of mixed texts: script ranges narrow the candidates, Viterbi labels the spans.

Every word gets a score per language, the sum of the log-probabilities of its character n-grams in
that language's training text. Words written in a script that a language's training text does not use
exclude that language, if another one uses it. The best path through a text pays a penalty for each
change of language; its runs are the spans. A text's language is the one whose spans hold most
letters, its score their share of the letters.

The path is exact. If no stretch of words speaks for another language by more than half the penalty,
the path that never changes is the best one, which prefix sums show for most texts; only the others
walk through the recursion.

Learned from text and language alone, on a bounded sample of documents outside the hold-out
(``per_language`` in expectation, chosen by key hash). Defined cases: null texts and texts without
letters are ``und`` with score 0. Null languages are not learned. With nothing learned all is ``und``.
"""

from __future__ import annotations

import bisect
import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stopaudit.llm.common import by_task, crc_mod, slices, text_function
from stopaudit.llm.ngrams import WordScores, letters, word_ngrams

SIZES, BITS = (1, 2, 3, 4), 18

#: First code points of script blocks and the script that begins there.
SCRIPT_STARTS = (
    (0x0000, "other"), (0x0041, "latin"), (0x0370, "greek"), (0x0400, "cyrillic"), (0x0530, "armenian"),
    (0x0590, "hebrew"), (0x0600, "arabic"), (0x0700, "other"), (0x0900, "devanagari"), (0x0980, "bengali"),
    (0x0A00, "other"), (0x0B80, "tamil"), (0x0C00, "telugu"), (0x0C80, "other"), (0x0E00, "thai"),
    (0x0E80, "other"), (0x10A0, "georgian"), (0x1100, "hangul"), (0x1200, "ethiopic"), (0x1380, "other"),
    (0x1E00, "latin"), (0x1F00, "greek"), (0x2000, "other"), (0x3040, "kana"), (0x3100, "other"),
    (0x3400, "han"), (0xA000, "other"), (0xAC00, "hangul"), (0xD7B0, "other"), (0xF900, "han"),
    (0xFB00, "latin"), (0xFB07, "other"), (0xFF21, "latin"), (0xFF5B, "other"), (0xFF66, "kana"), (0xFFA0, "other"),
)
_STARTS = [s for s, _ in SCRIPT_STARTS]
SCRIPTS = sorted({n for _, n in SCRIPT_STARTS})
_NUMBER = {n: i for i, n in enumerate(SCRIPTS)}


def script_of(word: str) -> int:
    """Number of the script of most of a word's letters."""
    if max(word) < "\u0370":
        return _NUMBER["latin"]
    found = Counter(bisect.bisect_right(_STARTS, ord(c)) - 1 for c in word if c.isalpha())
    return _NUMBER[SCRIPT_STARTS[min(found, key=lambda k: (-found[k], k))][1]] if found else _NUMBER["other"]


def best_path(scores: np.ndarray, penalty: float) -> np.ndarray:
    """Viterbi over rows of scores with one penalty for each change."""
    n, k = scores.shape
    sums = np.zeros((k, n + 1))
    np.cumsum(scores.T, axis=1, out=sums[:, 1:])
    best = int(sums[:, -1].argmax())
    for other in range(k):
        if other != best:
            gains = sums[other] - sums[best]
            if (gains - np.minimum.accumulate(gains)).max() > penalty / 2:
                break
    else:
        return np.full(n, best)
    value = [0.0] * k
    back: list[list[int]] = []
    span = range(k)
    for row in scores.tolist():
        top = max(span, key=value.__getitem__)
        change = value[top] - penalty
        came = [s if value[s] >= change else top for s in span]
        value = [(value[s] if came[s] == s else change) + row[s] for s in span]
        back.append(came)
    path = np.empty(n, np.int64)
    at = max(span, key=value.__getitem__)
    for i in range(n - 1, -1, -1):
        path[i] = at
        at = back[i][at]
    return path


class LanguageWords(WordScores):
    """Scores of words per language; words without letters score nothing, scripts narrow the rest."""

    def __init__(self, model: LanguageModel):
        self.uses, self.narrow = model.uses, not model.uses.all(axis=1)[_NUMBER["latin"]]
        super().__init__(model.weights, SIZES, BITS)

    def finish(self, new: list[str], start: int) -> None:
        count = np.fromiter(map(letters, new), np.int32, len(new))
        part = self.scores[start : start + len(new)]
        part[count == 0] = 0
        foreign = np.arange(len(new)) if self.narrow else np.array([i for i, w in enumerate(new) if not w.isascii()], np.int64)
        if len(foreign):
            allowed = self.uses[[script_of(new[i]) for i in foreign]]
            narrowed = allowed.any(axis=1) & ~allowed.all(axis=1) & (count[foreign] > 0)
            rows = foreign[narrowed]
            part[rows] = np.where(allowed[narrowed], part[rows], part[rows].min(axis=1, keepdims=True) - 50)
        self.letters[start : start + len(new)] = count


@dataclass
class LanguageModel:
    """Log-probability table per language and the scripts each uses."""

    names: list[str]
    weights: np.ndarray  # buckets x languages
    uses: np.ndarray  # scripts x languages, boolean
    penalty: float = 12.0

    def table(self) -> LanguageWords:
        """A word table for a run of texts."""
        return LanguageWords(self)

    def label(self, split: list[str], words: LanguageWords) -> tuple[np.ndarray, np.ndarray]:
        """The language number of each word of a text and its letters."""
        rows = words.rows(split)
        return best_path(words.scores[rows], self.penalty), words.letters[rows]

    def predict(self, texts: list[str | None], words: LanguageWords) -> list[tuple[str, float]]:
        """Language and score of each text."""
        return [self.one(split, words) for split in words.split(texts)]

    def one(self, split: list[str], words: LanguageWords) -> tuple[str, float]:
        """Language and score of the words of a text."""
        if not split or not self.names:
            return "und", 0.0
        path, count = self.label(split, words)
        total = int(count.sum())
        if not total:
            return "und", 0.0
        held = np.bincount(path, count, len(self.names))
        best = int(held.argmax())
        return self.names[best], float(held[best] / total)

    def spans(self, text: str) -> list[tuple[str, str]]:
        """Runs of one language: its name and the words."""
        if not text or not text.split() or not self.names:
            return []
        split = text.split()
        words = self.table()
        path, _ = self.label(next(words.split([text])), words)
        cuts = [0, *(np.flatnonzero(np.diff(path)) + 1).tolist(), len(split)]
        return [(self.names[path[a]], " ".join(split[a:b])) for a, b in zip(cuts, cuts[1:])]

    def column(self, text: Column | str = "text") -> Column:
        """Language and score of a text column."""
        kind = pa.struct([("lang_pred", pa.string()), ("score", pa.float64())])

        def prepare():
            words = self.table()
            return lambda texts: pa.array([{"lang_pred": n, "score": s} for n, s in self.predict(texts, words)], kind)

        return text_function("lang_pred string, score double", kind, prepare)(text)


def fit_language(docs: DataFrame, per_language: int = 1500, hold_out: int = 2, penalty: float = 12.0, smoothing: float = 0.5) -> LanguageModel:
    """Learn n-gram and script counts of each language from the sample."""
    rows = docs.select(F.col("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    rows = rows.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.coalesce(crc_mod("doc_id", 4) != hold_out, F.lit(True)))
    sizes = {r.lang: r["count"] for r in rows.groupBy("lang").count().collect()}
    names = sorted(sizes)
    if not names:
        return LanguageModel([], np.zeros((1, 0)), np.zeros((len(SCRIPTS), 0), bool), penalty)
    place = F.pmod(F.xxhash64("doc_id", F.lit(17)), F.lit(1 << 20))
    bound = F.create_map(*[x for n in names for x in (F.lit(n), F.lit(max(1, math.ceil((1 << 20) * min(1.0, per_language / sizes[n])))))])
    sample = rows.where(place < bound[F.col("lang")]).select("lang", "text")
    number = {n: i for i, n in enumerate(names)}

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grams = np.zeros((len(names), 1 << BITS), np.int64)
        scripts = np.zeros((len(names), len(SCRIPTS)), np.int64)
        for batch in (some for b in batches for some in slices(b, "text")):
            for lang, text in zip(batch["lang"].to_pylist(), batch["text"].to_pylist(), strict=True):
                k = number[lang]
                split = [w for w in text.lower().split() if letters(w)]
                for a in range(0, len(split), 20_000):
                    bucket, _ = word_ngrams(split[a : a + 20_000], SIZES, BITS)
                    grams[k] += np.bincount(bucket, minlength=1 << BITS)
                for w, n in Counter(split).items():
                    scripts[k, script_of(w)] += n * letters(w)
        whole = np.concatenate([grams, scripts], axis=1)
        k, at = np.nonzero(whole)
        yield pa.RecordBatch.from_arrays([pa.array(k, pa.int32()), pa.array(at, pa.int32()), pa.array(whole[k, at], pa.int64())], ["k", "at", "n"])

    found = sample.mapInArrow(by_task(count), "k int, at int, n long").groupBy("k", "at").agg(F.sum("n").alias("n")).toArrow()
    whole = np.zeros((len(names), (1 << BITS) + len(SCRIPTS)))
    whole[found["k"].to_numpy(), found["at"].to_numpy()] = found["n"].to_numpy()
    grams, scripts = whole[:, : 1 << BITS], whole[:, 1 << BITS :]
    share = (grams + smoothing) / (grams.sum(axis=1, keepdims=True) + smoothing * (1 << BITS))
    weights = np.log(share) - np.log(share).mean(axis=0)  # relative to the mean language: zero speaks for none
    uses = scripts >= 0.001 * np.maximum(1, scripts.sum(axis=1, keepdims=True))
    return LanguageModel(names, weights.T.astype(np.float32), uses.T, penalty)


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """Per document: whether it was held out, predicted language, score."""
    held = F.coalesce(crc_mod("doc_id", 4) == 2, F.lit(False))
    found = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held.alias("held_out"), model.column(F.col("text").cast("string")).alias("found"))
    return found.select("doc_id", "held_out", "found.lang_pred", "found.score")
