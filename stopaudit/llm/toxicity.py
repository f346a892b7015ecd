"""Toxicity: a linear classifier over character n-grams scaled by naive Bayes log-count ratios.

Features are the character n-grams of words. For each, the ratio of its share among the n-grams of
toxic and of other documents (presence per document, smoothed) gives a log-count ratio. The classifier
is logistic regression whose feature value is that ratio times the n-gram's count per word of the
document. As it is linear, a word's contribution is the sum over its n-grams, so that scoring a text is
one table lookup per word.

Fitted on a bounded sample of labelled documents (``positives`` and ``negatives`` at most, the first by
key hash); the sample alone is gathered. Of its n-grams, features are those in ``least_documents`` documents or
more whose log-count ratio is ``least_z`` standard errors or more from zero; that is a test of evidence, and no number of
features is set. N-grams are hashed into 2^20 buckets. Scoring covers all documents, whole texts.

Defined cases: null, empty and wordless texts get the score of a text without evidence. Labels that are
null do not count; repeated labels of one key count as toxic if one says so.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stopaudit.llm.common import by_task, crc_mod, cut, slices, text_function
from stopaudit.llm.ngrams import WordScores, word_ngrams

SIZES, BITS = (3, 4, 5, 6), 20


@dataclass
class ToxicityModel:
    """Effective weights of the n-grams that carry any, and the bias."""

    buckets: np.ndarray
    weights: np.ndarray
    bias: float

    def table(self) -> np.ndarray:
        out = np.zeros((1 << BITS, 1), np.float32)
        out[self.buckets, 0] = self.weights
        return out

    def score(self, texts: list[str | None], words: WordScores) -> np.ndarray:
        """Scores between 0 and 1."""
        out = np.full(len(texts), self.bias)
        for i, split in enumerate(words.split(texts)):
            if split:
                out[i] += float(words.scores[words.rows(split), 0].sum(dtype=np.float64)) / len(split)
        return 1 / (1 + np.exp(-np.clip(out, -40, 40)))

    def column(self, text: Column | str = "text") -> Column:
        """Score of a text column."""

        def prepare():
            words = WordScores(self.table(), SIZES, BITS)
            return lambda texts: pa.array(self.score(texts, words), pa.float64())

        return text_function("double", pa.float64(), prepare)(text)


def labelled_sample(docs: DataFrame, labels: DataFrame, positives: int, negatives: int) -> DataFrame:
    """Texts and labels of the sample: label rows are chosen first, so that a bounded table is broadcast."""
    known = labels.where(F.col("toxic").isNotNull() & (crc_mod("doc_id", 5) != 0)).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("label"))
    place = F.xxhash64("doc_id")
    some = [known.where(F.col("label") == v).orderBy(place, "doc_id").limit(n) for v, n in ((1, positives), (0, negatives))]
    chosen = some[0].unionByName(some[1]).groupBy("doc_id").agg(F.max("label").alias("label"))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where(crc_mod("doc_id", 5) != 0).join(F.broadcast(chosen), "doc_id").select("text", "label")


def _presence(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Documents of either label that hold an n-gram, summed over the partition."""
    held = np.zeros((2, 1 << BITS), np.int32)
    for batch in batches:
        for some in slices(batch, "text"):
            for text, label in zip(some["text"].to_pylist(), some["label"].to_pylist(), strict=True):
                bucket, _ = word_ngrams(sorted(set((text or "").lower().split())), SIZES, BITS)
                held[label, np.unique(bucket)] += 1
    at = np.flatnonzero(held.sum(axis=0))
    yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(held[1, at], pa.int64()), pa.array(held[0, at], pa.int64())], ["bucket", "p", "q"])


def _features(ratio_at: np.ndarray):
    """Per document the chosen n-grams with their counts per word."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = np.full(1 << BITS, -1, np.int64)
        number[ratio_at] = np.arange(len(ratio_at))
        for batch in batches:
            features, values = [], []
            for text in batch["text"].to_pylist():
                split = (text or "").lower().split()
                bucket, _ = word_ngrams(split, SIZES, BITS)
                found = number[bucket]
                f, n = np.unique(found[found >= 0], return_counts=True)
                features.append(f.astype(np.int32))
                values.append((n / max(1, len(split))).astype(np.float32))
            yield pa.RecordBatch.from_arrays([batch["label"], pa.array(features, pa.list_(pa.int32())), pa.array(values, pa.list_(pa.float32()))], ["label", "f", "v"])

    return run


def fit_logistic(row: np.ndarray, feature: np.ndarray, value: np.ndarray, label: np.ndarray, n_features: int, penalty: float = 1e-4, rounds: int = 400, rate: float = 0.05) -> tuple[np.ndarray, float]:
    """Logistic regression over sparse rows by Adam on the full batch."""
    n = len(label)
    w, b = np.zeros(n_features + 1), 0.0
    first, second = np.zeros_like(w), np.zeros_like(w)
    for t in range(1, rounds + 1):
        z = np.bincount(row, value * w[feature], n) + w[-1]
        error = 1 / (1 + np.exp(-np.clip(z, -40, 40))) - label
        slope = np.append(np.bincount(feature, value * error[row], n_features) / n + penalty * w[:-1], error.mean())
        first = 0.9 * first + 0.1 * slope
        second = 0.999 * second + 0.001 * slope * slope
        w -= rate * (first / (1 - 0.9**t)) / (np.sqrt(second / (1 - 0.999**t)) + 1e-9)
    b = float(w[-1])
    return w[:-1], b


def fit_toxicity(docs: DataFrame, labels: DataFrame, positives: int = 3000, negatives: int = 6000, least_documents: int = 4, least_z: float = 2.5) -> ToxicityModel:
    """Fit on the bounded sample; what reaches the driver is bounded by it and by the hash table."""
    sample = cut(labelled_sample(docs, labels, positives, negatives))
    counts = sample.mapInArrow(by_task(_presence), "bucket long, p long, q long").groupBy("bucket").agg(F.sum("p").alias("p"), F.sum("q").alias("q"))
    counts = counts.where(F.col("p") + F.col("q") >= least_documents).toArrow()
    bucket, p, q = (counts[c].to_numpy().astype(float) for c in ("bucket", "p", "q"))
    if not len(bucket):
        return ToxicityModel(np.zeros(0, np.int64), np.zeros(0, np.float32), -2.0)
    p, q = p + 1, q + 1
    ratio = np.log(p / p.sum()) - np.log(q / q.sum())
    z = np.abs(ratio) / np.sqrt(1 / p + 1 / q)
    keep = np.flatnonzero(z >= least_z)
    keep = keep[np.lexsort((bucket[keep], -z[keep]))]
    at, ratio = bucket[keep].astype(np.int64), ratio[keep]
    rows = sample.repartition(8).mapInArrow(by_task(_features(at)), "label int, f array<int>, v array<float>").toArrow()
    label = rows["label"].to_numpy().astype(float)
    lengths = np.array([len(x) for x in rows["f"].to_pylist()], np.int64)
    row = np.repeat(np.arange(len(label)), lengths)
    feature = np.concatenate([*rows["f"].to_numpy(), np.zeros(0)]).astype(np.int64)
    value = np.concatenate([*rows["v"].to_numpy(), np.zeros(0)]).astype(float) * ratio[feature] * SCALE
    w, bias = fit_logistic(row, feature, value, label, len(at))
    return ToxicityModel(at, (w * ratio * SCALE).astype(np.float32), bias)


#: Counts per word are small numbers; this brings feature values near one.
SCALE = 50.0


def score_toxicity(docs: DataFrame, model: ToxicityModel, threshold: float = 0.5) -> DataFrame:
    """Per document: whether its label was held out, score, decision."""
    scored = docs.select(F.col("doc_id").cast("long").alias("doc_id"), model.column(F.col("text").cast("string")).alias("score"))
    held = F.coalesce(crc_mod("doc_id", 5) == 0, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, model: ToxicityModel, threshold: float = 0.5) -> DataFrame:
    """Rows of documents below the threshold, as they are."""
    return docs.where(model.column(F.col("text").cast("string")) < threshold)
