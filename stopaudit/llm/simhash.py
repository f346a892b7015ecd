"""SimHash fingerprints, links within a Hamming radius by bit-sliced comparison, and their components.

Fingerprint: over the shingles of a text (word n-grams, repeats included), a bit is one if more than
half of the shingles' 64-bit hashes have it. Wider fingerprints add words made from remixed hashes.

Candidates: the bits are split into blocks; fingerprints that agree on some blocks meet in a bucket.
For a radius r and r + 2 blocks, every pair within the radius agrees on two blocks at least, so the
pairs of blocks give tables that lose no link (10 tables of 25 or 26 bits for radius 3). Only distinct
fingerprints enter, each once a table, standing for its smallest document.

Comparison inside a bucket is bit-sliced: blocks of 64 fingerprints are stored as one machine word per
bit position. For a query, the words where it differs are added into carry-save counters, a bitwise
adder for 64 distances at once; as soon as all lanes of a block exceed the radius, the block is
abandoned. All small buckets of a batch go through together. Buckets with more than ``most``
fingerprints are split before, exactly: pairs in them agree on one of r + 1 further parts of the rest
of the bits, so that each part makes a smaller bucket.

What leaves a bucket is at most one link per member, to the smallest of its local component; never all
pairs. Components over the whole table follow from alternating star contraction.

Defined cases: texts without words have fingerprint zero and link like others; texts with fewer words
than a shingle are one shingle. Null keys take part, but never name a component unless all are null.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stopaudit.llm.common import by_task, cut, discard, drop_keys, row_number_of, slices, split_words, store, text_function
from stopaudit.operators.graph import connected_components as components

FULL = np.uint64(0xFFFFFFFFFFFFFFFF)


def shingle_hashes(text: str | None, words: int, seed: int = 42) -> np.ndarray:
    """XXH64 of every word shingle of the lower-cased text."""
    split = [w.lower() for w in split_words(text)]  # bytes: A-Z only
    if not split:
        return np.zeros(0, np.uint64)
    if len(split) <= words:
        shingles = [b" ".join(split)]
    else:
        joined = b" ".join(split)
        ends = np.cumsum([len(w) + 1 for w in split]) - 1
        starts = [0, *(ends[: len(split) - words] + 1).tolist()]
        shingles = [joined[a:b] for a, b in zip(starts, ends[words - 1 :].tolist(), strict=True)]
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(s, seed) for s in shingles), np.uint64, len(shingles))


_LANES = np.arange(8) * 256
_BITS_OF_BYTE = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").astype(np.int64)


def majority_bits(hashes: np.ndarray) -> int:
    """Word whose bits are set in over half of the hashes; bits are counted through a histogram of bytes."""
    if not len(hashes):
        return 0
    bytes_ = np.zeros(2048, np.int64)
    for a in range(0, len(hashes), 1 << 14):
        bytes_ += np.bincount((hashes[a : a + (1 << 14)].view(np.uint8).reshape(-1, 8) + _LANES).ravel(), minlength=2048)
    count = (bytes_.reshape(8, 256) @ _BITS_OF_BYTE).ravel()
    return int(np.packbits(2 * count > len(hashes), bitorder="little").view(np.uint64)[0])


def remix(hashes: np.ndarray, round_: int) -> np.ndarray:
    """Further independent hashes of the same shingles."""
    if not round_:
        return hashes
    with np.errstate(over="ignore"):
        x = (hashes ^ np.uint64(round_ * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF)) * np.uint64(0xFF51AFD7ED558CCD)
        x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(29))


def fingerprint(text: str | None, words: int = 3, width: int = 1) -> list[int]:
    """Fingerprint as signed 64-bit words."""
    hashes = shingle_hashes(text, words)
    return [int(np.uint64(majority_bits(remix(hashes, r))).astype(np.int64)) for r in range(width)]


def fingerprint_column(text: Column | str, words: int = 3, width: int = 1) -> Column:
    """Fingerprints of a text column as arrays of longs."""
    kind = pa.list_(pa.int64())
    return text_function("array<long>", kind, lambda: lambda texts: pa.array([fingerprint(t, words, width) for t in texts], kind))(text)


def planes_of(words: np.ndarray, block: np.ndarray, lane: np.ndarray, n_blocks: int, bit: int) -> np.ndarray:
    """Bit plane: for every block one word that holds this bit of its lanes."""
    out = np.zeros(n_blocks, np.uint64)
    value = ((words[:, bit // 64] >> np.uint64(bit % 64)) & np.uint64(1)) << lane
    np.bitwise_or.at(out, block, value)
    return out


def sliced_matches(planes: np.ndarray, lanes: np.ndarray, query: np.ndarray, block: np.ndarray, radius: int, step: int = 8) -> np.ndarray:
    """For each (query, block) task the lanes within the radius, as a word.

    ``planes`` is bits x blocks, ``lanes`` the occupied lanes of a block, ``query`` tasks x words.
    """
    n, digits = len(block), (radius + 1).bit_length()
    out = np.zeros(n, np.uint64)
    alive = np.arange(n)
    # counters start so that they overflow into the last digit just beyond the radius
    start = (1 << digits) - 1 - radius
    counters = [np.full(n, FULL if start >> d & 1 else 0, np.uint64) for d in range(digits)]
    over = np.zeros(n, np.uint64)
    for bit in range(len(planes)):
        ones = (query[alive, bit // 64] >> np.uint64(bit % 64)) & np.uint64(1)
        carry = planes[bit, block[alive]] ^ (np.uint64(0) - ones)
        for d in range(digits):
            carry, counters[d] = counters[d] & carry, counters[d] ^ carry
        over |= carry
        if bit % step == step - 1:
            live = (~over & lanes[block[alive]]) != 0
            if not live.all():
                alive, over, counters = alive[live], over[live], [c[live] for c in counters]
                if not len(alive):
                    return out
    out[alive] = ~over & lanes[block[alive]]
    return out


def alike(a: np.ndarray, b: np.ndarray, similarity: float) -> bool:
    """Whether two sorted sets reach a Jaccard similarity; empty sets are equal."""
    both = len(a) + len(b)
    if min(len(a), len(b)) < similarity * max(len(a), len(b)) - 1e-9:
        return False
    return len(np.intersect1d(a, b, assume_unique=True)) * (1 + similarity) >= similarity * both - 1e-9


def link_batch(bucket: np.ndarray, node: np.ndarray, words: np.ndarray, radius: int, sets: list[bytes] | None = None, similarity: float = 0.0) -> tuple[np.ndarray, np.ndarray]:
    """Links (node, smaller node) that connect the local components of all buckets; rows sorted by bucket.

    With ``sets``, pairs within the radius that are not connected yet are linked only if their sets are alike.
    """
    n = len(bucket)
    first = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])) if n else np.zeros(0, np.int64)
    size = np.diff(np.append(first, n))
    keep = np.repeat(size > 1, size)
    node, words = node[keep], words[keep]
    sets = None if sets is None else [np.frombuffer(sets[i], np.uint32) for i in np.flatnonzero(keep)]
    size = size[size > 1]
    if not len(size):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    start = np.concatenate([[0], np.cumsum(size)[:-1]])
    within = np.arange(len(node)) - np.repeat(start, size)
    n_blocks_of = -(-size // 64)
    first_block = np.concatenate([[0], np.cumsum(n_blocks_of)[:-1]])
    block = np.repeat(first_block, size) + within // 64
    lane = (within % 64).astype(np.uint64)
    n_blocks = int(n_blocks_of.sum())
    planes = np.stack([planes_of(words, block, lane, n_blocks, b) for b in range(64 * words.shape[1])])
    lanes = np.zeros(n_blocks, np.uint64)
    np.bitwise_or.at(lanes, block, np.uint64(1) << lane)
    block_start = np.repeat(start, n_blocks_of) + 64 * (np.arange(n_blocks) - np.repeat(first_block, n_blocks_of))
    # tasks: each member against the blocks from its own on
    blocks_left = np.repeat(first_block + n_blocks_of, size) - block
    parent = np.arange(len(node))

    def root(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    ends = np.cumsum(blocks_left)
    at = 0
    while at < len(node):
        to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + 400_000)))
        left = blocks_left[at:to]
        member = np.repeat(np.arange(at, to), left)
        target = block[member] + np.arange(len(member)) - np.repeat(np.cumsum(left) - left, left)
        found = sliced_matches(planes, lanes, words[member], target, radius)
        own = target == block[member]
        found[own] &= ~(np.uint64(1) << lane[member[own]])
        for t in np.flatnonzero(found):
            m, mask, base = int(member[t]), int(found[t]), int(block_start[target[t]])
            a = root(m)
            while mask:
                low = mask & -mask
                other = base + low.bit_length() - 1
                b = root(other)
                if a != b and (sets is None or alike(sets[m], sets[other], similarity)):  # the smaller node leads
                    if node[b] < node[a]:
                        a, b = b, a
                    parent[b] = a
                mask ^= low
        at = to
    roots = np.array([root(i) for i in np.flatnonzero(parent != np.arange(len(node)))], np.int64)
    moved = np.flatnonzero(parent != np.arange(len(node)))
    return node[moved], node[roots]


def _link_partition(radius: int, width: int, at_once: int = 200_000, similarity: float | None = None, most_bytes: int = 16 << 20):
    """Stream over rows sorted by bucket; a bucket is never cut. With a similarity, rows have sets to verify links."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = []

        def flush(last: bool) -> Iterator[pa.RecordBatch]:
            nonlocal held
            if not held:
                return
            bucket, node, words, sets = (np.concatenate(x) for x in zip(*held, strict=True))
            edge = len(bucket) if last else int(np.searchsorted(-(bucket != bucket[-1]).astype(np.int8), 0))
            held = [] if edge == len(bucket) else [(bucket[edge:], node[edge:], words[edge:], sets[edge:])]
            a, b = link_batch(bucket[:edge], node[:edge], words[:edge], radius, *(() if similarity is None else (sets[:edge].tolist(), similarity)))
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

        n = size = 0
        for batch in batches if similarity is None else (some for b in batches if b.num_rows for some in slices(b, "sets")):
            if not batch.num_rows:
                continue
            sets = np.zeros(batch.num_rows, np.int8) if similarity is None else batch["sets"].to_numpy(zero_copy_only=False)
            flat = batch["words"].flatten().to_numpy(zero_copy_only=False).view(np.uint64).reshape(-1, width)
            held.append((batch["bucket"].to_numpy(zero_copy_only=False), batch["node"].to_numpy(zero_copy_only=False), flat, sets))
            n += batch.num_rows
            size += 0 if similarity is None else batch["sets"].nbytes
            if n >= at_once or size >= most_bytes:
                yield from flush(False)
                n, size = sum(len(x[0]) for x in held), 0
        yield from flush(True)

    return run


def _bits(words: str, low: int, high: int) -> Column:
    """Bits low to high-1 of an array of longs as one number."""
    parts, shift = [], 0
    for w in range(low // 64, (high - 1) // 64 + 1):
        a, b = max(low, 64 * w) - 64 * w, min(high, 64 * w + 64) - 64 * w
        value = F.shiftrightunsigned(F.col(words)[w], a) if a else F.col(words)[w]
        value = value.bitwiseAND(F.lit((1 << (b - a)) - 1)) if b - a < 64 else value
        parts.append(F.shiftleft(value, shift) if shift else value)
        shift += b - a
    out = parts[0]
    for p in parts[1:]:
        out = out.bitwiseOR(p)
    return out


def _edges_of(total: int, n: int) -> list[int]:
    return [total * i // n for i in range(n + 1)]


def exact_tables(radius: int) -> list[Column]:
    """Bucket keys for 64-bit fingerprints that lose no pair within the radius."""
    edges = _edges_of(64, radius + 2)
    tables = list(combinations(range(radius + 2), 2))
    return [F.xxhash64(F.lit(t), _bits("words", edges[i], edges[i + 1]), _bits("words", edges[j], edges[j + 1])) for t, (i, j) in enumerate(tables)]


def exact_parts(radius: int) -> list[Column]:
    """Parts of 64 bits of which pairs within the radius share one at least."""
    edges = _edges_of(64, radius + 1)
    return [_bits("words", edges[i], edges[i + 1]) for i in range(radius + 1)]


#: Min-wise hashes: so many bands of so many rows, the same for any number of documents.
BANDS, ROWS = 16, 5
_RNG = np.random.default_rng(17)
_FLIP, _SPREAD = (_RNG.integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64) << np.uint64(1) | np.uint64(1) for _ in range(2))


def band_recall(similarity: float) -> float:
    """Share of the pairs of that similarity that agree on a band."""
    return 1 - (1 - similarity**ROWS) ** BANDS


def min_bands(hashes: np.ndarray) -> np.ndarray:
    """One value for each band of min-wise hashes of a set of shingles; the empty set has the largest."""
    low = np.full(BANDS * ROWS, FULL, np.uint64)
    with np.errstate(over="ignore"):
        for a in range(0, len(hashes), 2048):
            low = np.minimum(low, ((hashes[a : a + 2048, None] ^ _FLIP) * _SPREAD).min(0))
        low = low.reshape(BANDS, ROWS)
        out = np.arange(BANDS, dtype=np.uint64)
        for r in range(ROWS):
            out = (out ^ (out >> np.uint64(29)) ^ low[:, r]) * np.uint64(0xBF58476D1CE4E5B9)
    return out ^ (out >> np.uint64(31))


def similar_links(prints: DataFrame, tables: list[Column], parts: list[Column], radius: int, compared: int, most: int = 4096) -> DataFrame:
    """Links (a, b), b smaller, between nodes of distinct fingerprints (``node``, ``words``).

    Distances are taken over the first ``compared`` words of a fingerprint.
    """
    bucket = F.explode(F.array(*tables)).alias("bucket")
    crowded = cut(prints.select(bucket).groupBy("bucket").count().where(F.col("count") > most).select("bucket", F.lit(True).alias("crowded")))
    few = crowded.count() <= 200_000
    rows = prints.select("node", "words", bucket).join(F.broadcast(crowded) if few else crowded, "bucket", "left")
    split = F.array(*[F.xxhash64("bucket", F.lit(i), p) for i, p in enumerate(parts)])
    rows = rows.select("node", F.slice("words", 1, compared).alias("words"), F.explode(F.when(F.col("crowded"), split).otherwise(F.array("bucket"))).alias("bucket"))
    rows = rows.repartition("bucket").sortWithinPartitions("bucket", "node")
    return rows.mapInArrow(by_task(_link_partition(radius, compared)), "a long, b long").distinct()


def fingerprint_table(docs: DataFrame, words: int = 3, width: int = 1, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Fingerprint of every document (``doc_id``, ``words``)."""
    return docs.select(F.col(key).cast("long").alias("doc_id"), fingerprint_column(F.col(text).cast("string"), words, width).alias("words"))


def linked_prints(prints: DataFrame, radius: int = 3, most: int = 4096) -> DataFrame:
    """Add ``component_id`` to a table of 64-bit fingerprints (``doc_id``, ``words``): the smallest key that links reach.

    Nodes are the distinct fingerprints themselves, so documents without a key link and are linked like the others.
    """
    distinct = cut(prints.groupBy("words").agg(F.min("doc_id").alias("least")).withColumn("node", F.col("words")[0]))
    parts = components(similar_links(distinct, exact_tables(radius), exact_parts(radius), radius, 1, most))
    of = cut(distinct.join(parts, "node", "left").select("words", "least", F.coalesce("component", "node").alias("part")))
    named = of.groupBy("part").agg(F.min("least").alias("component_id"))
    return prints.join(of.join(named, "part").select("words", "component_id"), "words", "left")


PRINTS = "doc_id long, row long, supplier long, node long, check long, words array<long>, bands array<long>, sets binary"


def set_prints(docs: DataFrame, words: int, width: int) -> DataFrame:
    """Per row (``doc_id``, ``row``) its set of shingles as 32-bit hashes, the set's digest (``node``, ``check``), fingerprint and bands.

    ``supplier`` numbers the rows of the stored table.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [c.split()[0] for c in PRINTS.split(", ")]
        for batch in batches:
            for some in slices(batch, "text"):
                nodes, checks, prints, bands, sets = [], [], [], [], []
                for text in some["text"].to_pylist():
                    hashes = np.unique(shingle_hashes(text, words))
                    same = xxhash.xxh3_128_intdigest(hashes.tobytes())
                    nodes.append((same >> 64) - (1 << 63))
                    checks.append((same & ((1 << 64) - 1)) - (1 << 63))
                    prints.append(np.array([majority_bits(remix(hashes, r)) for r in range(width)], np.uint64).view(np.int64))
                    bands.append(min_bands(hashes).view(np.int64))
                    sets.append(np.unique((hashes >> np.uint64(32)).astype(np.uint32)).tobytes())
                long, lists = pa.int64(), pa.list_(pa.int64())
                made = [pa.array(nodes, long), pa.array(checks, long), pa.array(prints, lists), pa.array(bands, lists), pa.array(sets, pa.binary())]
                yield pa.RecordBatch.from_arrays([some["doc_id"], some["row"], some["supplier"], *made], names)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), row_number_of(docs).alias("row"), F.monotonically_increasing_id().alias("supplier"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(by_task(run), PRINTS)


def near_links(classes: DataFrame, prints: DataFrame, radius: int, width: int, most: int = 1024, similarity: float = 0.8) -> DataFrame:
    """Links (a, b) between classes (``node``, ``supplier``, ``words``, ``bands``) that share a band and whose sets are alike.

    Buckets with more than ``most`` nodes are dealt to blocks by node, and each pair of blocks is a bucket
    of its own; so every pair of nodes still meets in one task, and no task holds more than two blocks.
    The fingerprints' distance, over a radius that loses nothing, spares most comparisons of sets; what counts is the
    similarity of the sets. A link between parts of a bucket is always one of a pair that was verified, so components
    have no others. Sets are fetched from ``prints`` by supplier, once per class that meets another one.
    """
    met = classes.select("node", F.explode("bands").alias("bucket"))
    several = cut(met.groupBy("bucket").count().where(F.col("count") > 1).select("bucket", F.ceil(F.col("count") * 2 / most).cast("int").alias("blocks")))
    crowded = several.where(F.col("blocks") > 2)
    few = crowded.count() <= 200_000
    own = F.pmod(F.xxhash64("node", F.lit(5)), F.col("blocks")).cast("int")
    mates = F.filter(F.sequence(F.lit(0), F.col("blocks") - 1), lambda j: j != F.col("own"))
    pairs = F.transform(mates, lambda j: F.xxhash64("bucket", F.least(j, F.col("own")), F.greatest(j, F.col("own"))))
    rows = met.join(several.select("bucket"), "bucket", "left_semi").join(F.broadcast(crowded) if few else crowded, "bucket", "left")
    rows = rows.withColumn("own", own).select("node", F.explode(F.when(F.col("blocks").isNull(), F.array("bucket")).otherwise(pairs)).alias("bucket"))
    asked = rows.groupBy("node").agg(F.collect_set("bucket").alias("buckets"))  # a bounded number of buckets, or of blocks in them
    asked = cut(classes.select("node", "supplier", "words").join(asked, "node"))
    rows = prints.select("supplier", "sets").join(asked, "supplier").select("node", "words", "sets", F.explode("buckets").alias("bucket"))
    rows = rows.repartition("bucket").sortWithinPartitions("bucket", "node")
    return rows.mapInArrow(by_task(_link_partition(radius, width, similarity=similarity)), "a long, b long").distinct()


def near_copies(docs: DataFrame, words: int = 5, similarity: float = 0.8, width: int = 4, slack: float = 0.16) -> DataFrame:
    """Rows that a row of their group of near copies stands for (``doc_id``, ``row``), and how the group's rows are numbered.

    Every row takes part, whatever its key. Rows with equal sets of shingles are one class; classes are linked; the row
    with the smallest key of a group stays, rows without a key come last, and among equal keys the smallest ``row``.
    """
    prints = store(set_prints(docs, words, width), "prints")
    radius = int(64 * width * (math.acos(2 * similarity / (1 + similarity)) / math.pi + slack))
    key = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")
    classes = prints.groupBy("node").agg(F.min(key).alias("key"), F.min("supplier").alias("supplier"), F.first("words").alias("words"), F.first("bands").alias("bands"), F.min("check").alias("lo"), F.max("check").alias("hi"))
    clash = F.when(F.col("lo") == F.col("hi"), F.col("supplier")).otherwise(F.raise_error(F.lit("two sets of shingles share a number")).cast("long"))
    classes = store(classes.select("node", "key", clash.alias("supplier"), "words", "bands"), "classes")
    groups = classes.select("node", "key").join(components(near_links(classes, prints, radius, width, similarity=similarity)), "node", "left").withColumn("part", F.coalesce("component", "node"))
    first = groups.groupBy("part").agg(F.min("key").alias("first"))
    named = groups.join(first, "part").select("node", "first")
    rows = prints.select("doc_id", "row", "node").join(named, "node")
    found = cut(rows.where(~key.eqNullSafe(F.col("first"))).select("doc_id", "row").distinct())
    again = cut(prints.groupBy("doc_id", "row").count().where(F.col("count") > 1).select("doc_id", "row"))
    discard(prints)
    discard(classes)
    return found.withColumn("again", F.lit(False)).unionByName(again.withColumn("again", F.lit(True)))


def drop_near_duplicates(docs: DataFrame, words: int = 5, similarity: float = 0.8) -> DataFrame:
    """One document of each group of near copies, the one with the smallest key; rows and columns as they are.

    Candidates share one of 16 bands of five min-wise hashes of their shingle sets, whatever the number of
    documents: 0.998 of the pairs at similarity 0.8 do (``band_recall``), and more beyond.

    For shingle sets of that Jaccard similarity, a fingerprint's bit differs with probability
    acos(2s / (1 + s)) / pi. The radius is that share of the bits, and a slack of several deviations, so
    that it only spares comparisons: what counts is the similarity of the sets themselves.

    Defined cases: rows without a key, and rows that share one, are rows of their own: they go if they are near copies of
    a row that stays, and only then. Of rows equal in every column one stays. Texts without words are copies of each other.
    """
    found = near_copies(docs, words, similarity)
    rows = docs.withColumn("row_of_", row_number_of(docs))
    gone = found.where("not again").select(F.col("doc_id"), F.col("row").alias("row_of_"))
    kept = drop_keys(rows, gone, ("doc_id", "row_of_"))
    again = found.where("again").select("doc_id", F.col("row").alias("row_of_"))
    if again.isEmpty():
        return kept.select(*docs.columns)
    # rows that are equal in every column: one of them
    same = kept["doc_id"].eqNullSafe(again["doc_id"]) & (kept["row_of_"] == again["row_of_"])
    once = kept.join(F.broadcast(again) if again.count() <= 200_000 else again, same, "left_semi").dropDuplicates(["doc_id", "row_of_"])
    return drop_keys(kept, again, ("doc_id", "row_of_")).unionByName(once).select(*docs.columns)


def simhash_components(docs: DataFrame, words: int = 3, radius: int = 3) -> DataFrame:
    """Per document: fingerprint as 16 hexadecimal digits and its component."""
    found = linked_prints(cut(fingerprint_table(docs, words)), radius)
    return found.select("doc_id", F.lower(F.lpad(F.hex(F.col("words")[0]), 16, "0")).alias("fingerprint"), "component_id")
