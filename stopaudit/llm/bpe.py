"""Exact byte-pair encoding by backtracking over longest matches, and decoding by an offset table.

Encoding a piece of text: an Aho-Corasick automaton over all token strings finds, for each position,
the longest token that starts there. The encoder walks from left to right with these, and accepts a
token behind its left neighbour only if the pair is compatible, that is, if merging the two tokens'
bytes would give the two tokens again. A token that does not fit is replaced by its longest proper
prefix that is a token; with none left, the position is marked as a dead end and the left neighbour is
taken back. Every position dies once at most, so the work is linear in the piece. The result is what
applying the merges in order of rank gives. This rests on merged tokens having ids that rise with their rank, which
is checked when a file is read.

Defined cases: a null text counts as empty and gives no ids. Repeated rows and null keys are answered
row by row.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stopaudit.llm.common import by_task, slices, tidy
from stopaudit.llm.pretokens import pretokens


def byte_letters() -> dict[str, int]:
    """The letters that stand for bytes in byte-level vocabulary files: printable bytes for themselves, the rest from code point 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class Vocabulary:
    """Tokens, merges and special tokens of a byte-level BPE file whose merged tokens have rising ids."""

    def __init__(self, path: str):
        import ahocorasick

        with open(path, encoding="utf-8") as source:
            spec = json.load(source)
        letters = byte_letters()
        model = spec["model"]
        ids = model["vocab"]
        special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.special = special
        size = 1 + max([*ids.values(), *special.values()])
        self.tokens: list[bytes] = [b""] * size
        for name, i in ids.items():
            self.tokens[i] = bytes(letters[c] for c in name) if name not in special else name.encode()
        for name, i in special.items():
            self.tokens[i] = name.encode()
        # pairs of tokens are numbers, first * size + second: half the memory of tuples
        self.size = size
        self.rank: dict[int, int] = {}
        self.left, self.right = [-1] * size, [-1] * size
        before = -1
        for merge in model["merges"]:
            a, b = merge if isinstance(merge, list) else merge.split(" ")
            whole = ids[a + b]
            if whole < before:
                raise ValueError("merged tokens must have rising ids")
            before = whole
            self.rank[ids[a] * size + ids[b]] = whole
            if self.left[whole] < 0:
                self.left[whole], self.right[whole] = ids[a], ids[b]
        usable = {t: i for i, t in enumerate(self.tokens) if t and i not in special.values()}
        self.automaton = ahocorasick.Automaton()
        for t, i in usable.items():
            self.automaton.add_word(t.decode("latin-1"), (len(t), i))
        self.automaton.make_automaton()
        self.shorter = [-1] * size  # longest proper prefix that is a token
        for t, i in usable.items():
            self.shorter[i] = next((usable[t[:n]] for n in range(len(t) - 1, 0, -1) if t[:n] in usable), -1)
        self.length = [len(t) for t in self.tokens]
        self.pairs: dict[int, bool] = {}
        self.offsets = np.concatenate([[0], np.cumsum(self.length)]).astype(np.int64)
        self.blob = np.frombuffer(b"".join(self.tokens), np.uint8)
        del spec, model, ids, usable
        tidy()  # the parsed file is several times the size of the tables

    def _compatible(self, a: int, b: int) -> bool:
        """Whether tokens a and b stay apart: no merge across the seam comes before one inside them."""
        bound = 1 << 60  # merges at or above it come too late, for one side is merged further by then
        while True:
            across = self.rank.get(a * self.size + b)
            if across is not None and across < bound:
                return False
            if self.left[a] < 0 and self.left[b] < 0:
                return True
            # undo the later of the two merges
            if self.left[b] < 0 or (self.left[a] >= 0 and a > b):
                bound, a = a, self.right[a]
            else:
                bound, b = b + 1, self.left[b]

    def compatible(self, a: int, b: int) -> bool:
        """Entry of the pair table, filled as pairs are met."""
        key = a * self.size + b
        known = self.pairs.get(key)
        if known is None:
            if len(self.pairs) > 150_000:
                self.pairs.clear()
            known = self.pairs[key] = self._compatible(a, b)
        return known

    def encode_piece(self, piece: bytes) -> list[int]:
        """Ids of one piece between split points."""
        n = len(piece)
        longest = [(0, -1)] * n
        for end, found in self.automaton.iter(piece.decode("latin-1")):
            at = end + 1 - found[0]
            if found[0] > longest[at][0]:
                longest[at] = found
        dead = bytearray(n + 1)
        out: list[int] = []
        at, token = 0, longest[0][1] if n else -1
        while at < n:
            while token >= 0 and (dead[at + self.length[token]] or (out and not self.compatible(out[-1], token))):
                token = self.shorter[token]
            if token >= 0:
                out.append(token)
                at += self.length[token]
                token = longest[at][1] if at < n else -1
            else:
                if not out:
                    raise ValueError("the vocabulary cannot spell this text")
                dead[at] = 1
                token = out.pop()
                at -= self.length[token]
        return out

    def join(self, ids: np.ndarray, blob: np.ndarray | None = None, offsets: np.ndarray | None = None) -> bytes:
        """Bytes of a run of ids: one gather through the offset table."""
        blob, offsets = (self.blob, self.offsets) if blob is None else (blob, offsets)
        if not len(ids):
            return b""
        start = offsets[ids]
        size = offsets[ids + 1] - start
        ends = np.cumsum(size)
        at = np.arange(int(ends[-1]), dtype=np.int64) + np.repeat(start - ends + size, size)
        return blob[at].tobytes()

    def decode(self, ids: np.ndarray) -> str:
        """Text of a run of ids; bytes that are no UTF-8 become replacement characters."""
        return self.join(ids).decode("utf-8", "replace")


class Encoder:
    """Whole texts: special tokens first, then pieces, each encoded once while it stays in the cache."""

    def __init__(self, path: str, cache_size: int = 150_000):
        self.vocabulary = Vocabulary(path)
        self.cache: dict[str, bytes] = {}
        self.cache_size = cache_size
        names = sorted(self.vocabulary.special, key=len, reverse=True)
        self.names = names

    def _plain(self, text: str) -> bytes:
        pieces, cache = pretokens(text), self.cache
        try:
            return b"".join([cache[p] for p in pieces])
        except KeyError:
            if len(cache) > self.cache_size:
                cache.clear()
            for p in pieces:
                if p not in cache:
                    cache[p] = np.array(self.vocabulary.encode_piece(p.encode("utf-8", "replace")), "<u4").tobytes()
            return b"".join([cache[p] for p in pieces])

    def __call__(self, text: str) -> np.ndarray:
        raw = self._with_special(text, self.names) if any(s in text for s in self.names) else self._plain(text)
        return np.frombuffer(raw, "<u4").astype(np.int64)

    def _with_special(self, text: str, names: list[str]) -> bytes:
        if not names:
            return self._plain(text)
        own = np.array([self.vocabulary.special[names[0]]], "<u4").tobytes()
        return own.join(self._with_special(part, names[1:]) if part else b"" for part in text.split(names[0]))


def encode_decode(docs: DataFrame, tokenizer_path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document: number of ids, digest of the ids in decimal, digest of the text decoded from them.

    Row by row, without a shuffle; texts go through in runs of bounded size.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = Encoder(tokenizer_path)
        vocabulary = encode.vocabulary
        numerals = [b"%d," % i for i in range(len(vocabulary.tokens))]
        digits = np.frombuffer(b"".join(numerals), np.uint8)
        digit_offsets = np.concatenate([[0], np.cumsum([len(x) for x in numerals])]).astype(np.int64)
        for batch in batches:
            for some in slices(batch, "text"):
                counts, ids_sha, text_sha = [], [], []
                for t in some["text"].to_pylist():
                    ids = encode(t or "")
                    counts.append(len(ids))
                    ids_sha.append(hashlib.sha256(vocabulary.join(ids, digits, digit_offsets)[:-1]).hexdigest())
                    text_sha.append(hashlib.sha256(vocabulary.decode(ids).encode()).hexdigest())
                yield pa.RecordBatch.from_arrays(
                    [some["key"], pa.array(counts, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string())],
                    ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
                )

    rows = docs.select(F.col(key).cast("long").alias("key"), F.col(text).cast("string").alias("text"))
    return rows.mapInArrow(by_task(run), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode_documents(docs: DataFrame, tokenizer_path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document its ids, their number, and whether decoding them gives the text back."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = Encoder(tokenizer_path)
        for batch in batches:
            for some in slices(batch, "text"):
                texts = [t or "" for t in some["text"].to_pylist()]
                ids = [encode(t) for t in texts]
                same = [encode.vocabulary.decode(x) == t for x, t in zip(ids, texts, strict=True)]
                columns = [some["key"], pa.array([len(x) for x in ids], pa.int64()), pa.array([x.astype(np.int32) for x in ids], pa.list_(pa.int32())), pa.array(same)]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "n_tokens", "ids", "decoded_same"])

    rows = docs.select(F.col(key).cast("long").alias("key"), F.col(text).cast("string").alias("text"))
    return rows.mapInArrow(by_task(run), "doc_id long, n_tokens long, ids array<int>, decoded_same boolean")
