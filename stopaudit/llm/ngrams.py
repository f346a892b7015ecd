"""Character n-grams of words, hashed in whole arrays, and word scores from a table of n-gram weights."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np

_STEP, _SPREAD = np.uint64(0x100000001B3), np.uint64(0x9E3779B97F4A7C15)


def word_ngrams(words: Sequence[str], sizes: Sequence[int], bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash buckets of all n-grams of the words and the number of the word each belongs to.

    A word is framed by blanks, so n-grams see where it starts and ends. Words must not be empty or
    hold white space.
    """
    if not words:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    codes = np.frombuffer((" " + " ".join(words) + " ").encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
    blank = codes == 32
    owner = np.cumsum(blank) - 1  # a blank belongs to the word behind it
    inner = np.concatenate([[0], np.cumsum(blank)])
    rolling = np.zeros(len(codes), np.uint64)
    buckets, owners = [], []
    with np.errstate(over="ignore"):
        for n in range(1, max(sizes) + 1):
            m = len(codes) - n + 1
            if m <= 0:
                break
            rolling = rolling[:m] * _STEP + codes[n - 1 :] + np.uint64(1)
            if n not in sizes:
                continue
            ok = ~blank[:m] if n == 1 else np.ones(m, bool)
            if n == 2:
                ok = ~(blank[:m] & blank[1:])
            if n > 2:  # blanks may stand at the ends only
                ok = inner[n - 1 : n - 1 + m] == inner[1 : 1 + m]
            at = np.flatnonzero(ok)
            buckets.append((((rolling[at] + np.uint64(n)) * _SPREAD) >> np.uint64(64 - bits)).astype(np.int64))
            owners.append(np.minimum(owner[at], len(words) - 1))
    return np.concatenate(buckets), np.concatenate(owners)


def letters(word: str) -> int:
    """Number of letters."""
    return len(word) if word.isalpha() else sum(map(str.isalpha, word))


class WordScores:
    """Score vectors of words, each worked out once while it stays in the table."""

    def __init__(self, weights: np.ndarray, sizes: Sequence[int], bits: int, most: int = 250_000):
        self.weights, self.sizes, self.bits, self.most = weights, sizes, bits, most
        self.clear()

    def clear(self) -> None:
        self.at: dict[str, int] = {}
        self.scores = np.zeros((1 << 14, self.weights.shape[1]), np.float32)
        self.letters = np.zeros(1 << 14, np.int32)

    def reserve(self, words: set[str]) -> list[str]:
        """Make sure that the words have scores; returns those that are new."""
        if len(self.at) > self.most:
            self.clear()
        new = [w for w in words if w not in self.at]
        if not new:
            return new
        n, start = len(new), len(self.at)
        while start + n > len(self.scores):
            self.scores = np.concatenate([self.scores, np.zeros_like(self.scores)])
            self.letters = np.concatenate([self.letters, np.zeros_like(self.letters)])
        for a in range(0, n, 20_000):
            some = new[a : a + 20_000]
            bucket, owner = word_ngrams(some, self.sizes, self.bits)
            for k in range(self.weights.shape[1]):
                self.scores[start + a : start + a + len(some), k] = np.bincount(owner, self.weights[bucket, k], len(some))
        self.finish(new, start)
        self.at.update(zip(new, range(start, start + n), strict=True))
        return new

    def finish(self, new: list[str], start: int) -> None:
        """What a user of the table adds for rows from ``start`` on."""

    def split(self, texts: Sequence[str | None], most: int = 1 << 18) -> Iterator[list[str]]:
        """Lower-cased words of each text; words not met before are worked out for many texts at once."""
        group: list[list[str]] = []
        met: set[str] = set()
        size = 0
        for text in texts:
            group.append(text.lower().split() if text else [])
            met.update(group[-1])
            size += len(group[-1])
            if size > most >> 3:
                self.reserve(met)
                yield from group
                group, met, size = [], set(), 0
        self.reserve(met)
        yield from group

    def rows(self, words: list[str]) -> np.ndarray:
        """Row numbers in ``scores`` of words that have been reserved."""
        return np.fromiter(map(self.at.__getitem__, words), np.int64, len(words))
