"""Token-id shards with a minimal perfect hash index over document keys.

A shard is one row of a Parquet table: the keys in ascending order, the length of every document in
ids, the raw little-endian id payload, and an index that finds a key's ordinal in constant time. The
container is Spark's own writer, so shards can live in any store that Spark reaches; the payload
column is raw ids, nothing else.

Index: a cascade of bit arrays. On each level the keys left over are hashed into twice as many cells;
a key alone in its cell is placed there, the others go on to the next level. The rank of a key's bit
is its minimal perfect index; a 32-bit fingerprint stored there rejects foreign keys.

Defined cases: a null text counts as empty; every document ends with the end id, so an empty one has
one id. Null keys sort first and are reached by position only. Rows that repeat a key stay apart, in
order of their text; the index leads to the first of them and ``runs`` says how many follow.
"""

from __future__ import annotations

import os
import zlib
from array import array
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stopaudit.llm.common import by_task, own_folder, slices
from stopaudit.llm.pretokens import is_common, pretokens

SHARD_SCHEMA = (
    "first_key long, n_docs long, n_ids long, width int, keys array<long>, lengths array<int>, payload binary,"
    " level_cells array<int>, bits binary, prints binary, ordinals binary, runs binary"
)
GAMMA, MOST_LEVELS = 2, 48
MOST_BROADCAST = 200_000


def _mix(keys: np.ndarray, seed: int) -> np.ndarray:
    """64-bit finaliser over keys and a seed."""
    x = keys.astype(np.uint64) + np.uint64((seed * 0x9E3779B97F4A7C15 + 0x632BE59BD9B4E019) & 0xFFFFFFFFFFFFFFFF)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def prints_of(keys: np.ndarray) -> np.ndarray:
    """Fingerprints stored beside the index."""
    return (_mix(keys, 977) >> np.uint64(32)).astype(np.uint32)


class PerfectHash:
    """Minimal perfect hash over distinct 64-bit keys."""

    def __init__(self, cells: list[int], bits: np.ndarray):
        self.cells, self.bits = cells, bits
        self.offsets = np.concatenate([[0], np.cumsum(cells)]).astype(np.int64)
        self.rank = np.concatenate([[0], np.cumsum(bits)]).astype(np.int64)

    @classmethod
    def build(cls, keys: np.ndarray) -> PerfectHash:
        cells, parts, left = [], [], keys.astype(np.uint64)
        while len(left):
            if len(cells) == MOST_LEVELS:
                raise ValueError("keys of an index must be distinct")
            n = max(8, GAMMA * len(left))
            at = (_mix(left, len(cells)) % np.uint64(n)).astype(np.int64)
            alone = np.bincount(at, minlength=n) == 1
            cells.append(n)
            parts.append(alone)
            left = left[~alone[at]]
        return cls(cells, np.concatenate(parts) if parts else np.zeros(0, bool))

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        """Index of every key; -1 where no level claims it. Foreign keys may get an index: check prints."""
        keys = keys.astype(np.uint64)
        out = np.full(len(keys), -1, np.int64)
        open_ = np.arange(len(keys))
        for level, n in enumerate(self.cells):
            at = (_mix(keys[open_], level) % np.uint64(n)).astype(np.int64) + self.offsets[level]
            hit = self.bits[at]
            out[open_[hit]] = self.rank[at[hit]]
            open_ = open_[~hit]
            if not len(open_):
                break
        return out


def pack_shard(keys: list[int | None], parts: list[bytes], width: int) -> dict:
    """One row of the shard table from documents in key order."""
    lengths = [len(p) // width for p in parts]
    known = np.array([k for k in keys if k is not None], np.int64).view(np.uint64)
    nulls = len(keys) - len(known)
    distinct, first, runs = np.unique(known, return_index=True, return_counts=True)
    index = PerfectHash.build(distinct)
    at = index(distinct)
    prints, ordinals, repeats = np.zeros(len(distinct), "<u4"), np.zeros(len(distinct), "<u4"), np.zeros(len(distinct), "<u4")
    prints[at], ordinals[at], repeats[at] = prints_of(distinct), first + nulls, runs
    return {
        "first_key": next((k for k in keys if k is not None), None), "n_docs": len(keys), "n_ids": sum(lengths), "width": width,
        "keys": keys, "lengths": lengths, "payload": b"".join(parts), "level_cells": index.cells,
        "bits": np.packbits(index.bits).tobytes(), "prints": prints.tobytes(), "ordinals": ordinals.tobytes(), "runs": repeats.tobytes(),
    }


class Shard:
    """Keyed access to a packed shard."""

    def __init__(self, row: dict):
        self.width, self.payload, self.keys = row["width"], row["payload"], row["keys"]
        self.starts = np.concatenate([[0], np.cumsum(np.asarray(row["lengths"], np.int64))]).astype(np.int64)
        cells = list(row["level_cells"])
        self.index = PerfectHash(cells, np.unpackbits(np.frombuffer(row["bits"], np.uint8))[: sum(cells)].astype(bool))
        self.prints, self.ordinals, self.runs = (np.frombuffer(row[c], "<u4") for c in ("prints", "ordinals", "runs"))

    def locate(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ordinal of each key's first document (-1: not held here) and how many documents carry it."""
        keys = np.asarray(keys, np.int64).view(np.uint64)
        at = self.index(keys)
        held = at >= 0
        held[held] = self.prints[at[held]] == prints_of(keys[held])
        ordinal, runs = np.full(len(keys), -1, np.int64), np.zeros(len(keys), np.int64)
        ordinal[held], runs[held] = self.ordinals[at[held]], self.runs[at[held]]
        return ordinal, runs

    def ids(self, ordinal: int) -> np.ndarray:
        """The ids of the document at an ordinal."""
        a, b = int(self.starts[ordinal]) * self.width, int(self.starts[ordinal + 1]) * self.width
        return np.frombuffer(self.payload[a:b], "<u2" if self.width == 2 else "<u4")


class LibraryEncoder:
    """The tokenizers library over whole texts; pieces met before come from a bounded cache.

    The vocabulary's splitter cuts a text into pieces that are encoded independently, so the ids of a
    text are those of its pieces. Texts with uncommon characters or the special token go to the
    library whole.
    """

    def __init__(self, path: str, cache_size: int = 1_000_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # tasks share the cores already
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.width = 2 if self.tokenizer.get_vocab_size() <= 1 << 16 else 4
        self.kind = f"<u{self.width}"
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.cache: dict[str, bytes] = {}
        self.cache_size = cache_size

    def _whole(self, texts: list[str]) -> list[bytes]:
        letter = "H" if self.width == 2 else "I"
        return [array(letter, e.ids).tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def __call__(self, texts: list[str]) -> Iterator[bytes]:
        """Raw ids of each text; pieces not met before are encoded for many texts at once."""
        group, size = [], 0
        for text in texts:
            group.append(text)
            size += len(text)
            if size > 1 << 18:
                yield from self._group(group)
                group, size = [], 0
        yield from self._group(group)

    def _pieces(self, pieces: list[str]) -> dict[str, bytes]:
        """Ids of single pieces. Words stay apart behind a blank or a line end, so many go through as one text."""
        found: dict[str, bytes] = {}
        behind, bare, rest = [], [], []
        for p in pieces:
            (bare if p.isalpha() else behind if p[0] == " " and p[1:].isalpha() else rest).append(p)
        found.update(zip(rest, self._whole(rest), strict=True))
        letter = "H" if self.width == 2 else "I"
        for words, seam in ((behind, ""), (bare, "\n")):
            for a in range(0, len(words), 256):
                some = words[a : a + 256]
                encoding = self.tokenizer.encode(seam.join(some), add_special_tokens=False)
                raw = array(letter, encoding.ids).tobytes()
                cuts = (np.flatnonzero(np.diff(np.array(encoding.word_ids, np.int32), prepend=-1, append=-1)) * self.width).tolist()
                step = 2 if seam else 1
                found.update(zip(some, [raw[x:y] for x, y in zip(cuts[::step], cuts[1::step])], strict=True))
        return found

    def _group(self, texts: list[str]) -> Iterator[bytes]:
        cache = self.cache
        if len(cache) > self.cache_size:
            cache.clear()
        split = [pretokens(t) if is_common(t) and not any(s in t for s in self.special) else None for t in texts]
        ids = [None if pieces is None else list(map(cache.get, pieces)) for pieces in split]
        gaps = []  # (text, place) of pieces that are new
        for i, row in enumerate(ids):
            at = -1
            for _ in range(row.count(None) if row else 0):
                at = row.index(None, at + 1)
                gaps.append((i, at))
        new = list({split[i][at] for i, at in gaps})
        cache.update(self._pieces(new))
        for i, at in gaps:
            ids[i][at] = cache[split[i][at]]
        for text, row in zip(texts, ids, strict=True):
            yield self._whole([text])[0] if row is None else b"".join(row)


_encoders: dict[str, LibraryEncoder] = {}


def worker_encoder(path: str) -> LibraryEncoder:
    """The encoder of this worker process; what it has met serves all its tasks."""
    if path not in _encoders:
        _encoders[path] = LibraryEncoder(path)
    return _encoders[path]


def write_shards(
    docs: DataFrame, path: str, tokenizer_path: str, end_id: int = 0, key: str = "doc_id", text: str = "text",
    shard_ids: int = 2_000_000, shard_docs: int = 50_000,
) -> None:
    """Encode documents and write shards in ascending key order.

    One range shuffle of the text by key; a partition streams through its sorted rows and closes a
    shard whenever it holds ``shard_ids`` ids or ``shard_docs`` documents, so memory does not depend
    on the partition's size.
    """

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = worker_encoder(tokenizer_path)
        end = np.array([end_id], encode.kind).tobytes()
        schema = pa.schema([
            ("first_key", pa.int64()), ("n_docs", pa.int64()), ("n_ids", pa.int64()), ("width", pa.int32()), ("keys", pa.list_(pa.int64())), ("lengths", pa.list_(pa.int32())),
            ("payload", pa.binary()), ("level_cells", pa.list_(pa.int32())), ("bits", pa.binary()), ("prints", pa.binary()), ("ordinals", pa.binary()), ("runs", pa.binary()),
        ])
        keys, parts, n = [], [], 0
        for batch in batches:
            for some in slices(batch, "text"):
                for k, ids in zip(some["key"].to_pylist(), encode([t or "" for t in some["text"].to_pylist()]), strict=True):
                    keys.append(k)
                    parts.append(ids + end)
                    n += len(parts[-1]) // encode.width
                    if n >= shard_ids or len(keys) >= shard_docs:
                        yield pa.RecordBatch.from_pylist([pack_shard(keys, parts, encode.width)], schema)
                        keys, parts, n = [], [], 0
        if keys:
            yield pa.RecordBatch.from_pylist([pack_shard(keys, parts, encode.width)], schema)

    rows = docs.select(F.col(key).cast("long").alias("key"), F.col(text).cast("string").alias("text"))
    ordered = rows.repartitionByRange("key").sortWithinPartitions("key", "text")
    ordered.mapInArrow(pack, SHARD_SCHEMA).write.mode("overwrite").parquet(path)


def read_shards(spark: SparkSession, path: str) -> DataFrame:
    """The shard table with ``start``: the ids of all shards before it, in key order."""
    shards = spark.read.parquet(path)
    order = Window.orderBy(F.col("first_key").asc_nulls_first(), "shard_id")
    sizes = shards.select("first_key", "n_docs", "n_ids", _shard_id().alias("shard_id"))
    starts = sizes.select("shard_id", (F.sum("n_ids").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("n_ids")).alias("start"))
    few = shards.count() <= MOST_BROADCAST  # a row of a few bytes each; payloads stay where they are
    return shards.withColumn("shard_id", _shard_id()).join(F.broadcast(starts) if few else starts, "shard_id")


def _shard_id():
    """Files keep the order of range partitions and rows inside a file the order of writing."""
    return F.concat_ws("/", F.col("_metadata.file_name"), F.lpad(F.col("_metadata.row_index").cast("string"), 12, "0"))


def _each_document(visit: Callable[[np.ndarray], int]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):  # one shard at a time
                row = batch.slice(i, 1).to_pylist()[0]
                shard = Shard(row)
                keys, starts, lengths, digests = [], [], [], []
                nulls = sum(k is None for k in shard.keys)
                known = np.unique(np.array([k for k in shard.keys if k is not None], np.int64))
                ordinal, runs = shard.locate(known)
                if (ordinal < 0).any():
                    raise ValueError("the index has lost a key")
                for k, o, r in [*((None, j, 1) for j in range(nulls)), *zip(known.tolist(), ordinal.tolist(), runs.tolist(), strict=True)]:
                    for j in range(o, o + r):
                        keys.append(k)
                        starts.append(row["start"] + int(shard.starts[j]))
                        lengths.append(int(shard.starts[j + 1] - shard.starts[j]))
                        digests.append(visit(shard.ids(j)))
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(starts, pa.int64()), pa.array(lengths, pa.int64()), pa.array(digests, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return run


def digest(spark: SparkSession, path: str) -> DataFrame:
    """Per document, read through the index: start, length and crc32 of its ids as 32-bit integers."""
    crc = lambda ids: zlib.crc32(ids.astype("<u4").tobytes())
    columns = ["start", "width", "keys", "lengths", "payload", "level_cells", "bits", "prints", "ordinals", "runs"]
    return read_shards(spark, path).select(*columns).mapInArrow(by_task(_each_document(crc)), "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_files(docs: DataFrame, tokenizer_path: str, folder: str | None = None, **options) -> DataFrame:
    """Write the shards, read them back, report per document (see ``digest``)."""
    spark = docs.sparkSession
    path = folder or own_folder(spark, "token-files")
    write_shards(docs, path, tokenizer_path, **options)
    return digest(spark, path)
