"""The repair where stops stand so dense that pairs grow with the square of the map: every pair is scored, none is kept.

Identifiers that no similarity tells apart (same label, place, first cluster and kind of name) are a class. Classes go through
the tiles of ``pairs``; a task scores the pairs of a tile and hands on what a step needs of them: counts for the removal
test, a spanning forest of matching clusters, or the edges inside connected sets, packed. Steps so score the pairs
anew instead of reading them from a disk. Scores are those of ``features.score_rule``, on arrays.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stopaudit.config import UNIT, AuditConfig
from stopaudit.functions.geo import tile_of
from stopaudit.operators import recluster
from stopaudit.operators.graph import _joined, connected_components, discard, store
from stopaudit.operators.pairs import FORWARD, _spread

#: Cells of a block of classes against classes, classes of a block's side, and edges of a packed piece.
CELLS, ROWS, PIECE = 1 << 18, 512, 1 << 20
#: A connected set of matching clusters is merged in one task up to this many edges: about 400 MB.
MOST_EDGES = 16_000_000
#: Labels up to so many characters have their edit distance in the bits of a word.
WORD = 64

TEXT = ("label", "folded")
SAME = ("label", "x", "y", "k0", "is_alt")


def with_classes(idents: DataFrame) -> DataFrame:
    """Identifiers with ``rep``, the smallest identifier of their class."""
    return idents.withColumn("rep", F.min("ident_id").over(Window.partitionBy(*SAME)))


def class_points(idents: DataFrame, *more: str) -> DataFrame:
    """One row per class with its size ``n``; ``more`` are columns on which a class agrees."""
    rows = idents.where("x is not null and y is not null").groupBy("rep", *SAME, *more).agg(F.count(F.lit(1)).alias("n"))
    return rows.withColumn("folded", F.concat(F.lit("  "), F.lower(F.trim("label")), F.lit("  ")))


# ---- labels ----


def _codes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of texts, a row each, filled up with -1; and their lengths."""
    size = np.array([len(t) for t in texts], np.int64)
    out = np.full((len(texts), max(1, int(size.max(initial=0)))), -1, np.int64)
    out[np.arange(out.shape[1]) < size[:, None]] = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    return out, size


def _grams(folded: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct 3-grams of every text as numbers, a row each, the rest -1; and how many there are."""
    c, _ = _codes(folded)
    g = np.sort(np.where(c[:, 2:] >= 0, c[:, :-2] << 42 | c[:, 1:-1] << 21 | c[:, 2:], -1), axis=1)
    g[:, 1:][g[:, 1:] == g[:, :-1]] = -1
    return g, (g >= 0).sum(axis=1)


class Labels:
    """Labels of a tile, and the similarity of pairs of them."""

    def __init__(self, texts: list[str], folded: list[str]):
        self.codes, self.size = _codes(texts)
        letters, at = np.unique(self.codes, return_inverse=True)
        self.letters, self.at = len(letters), at.reshape(self.codes.shape)
        self.grams, self.n_grams = _grams(folded)

    def similarity(self, some: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Mean of both text similarities of the labels ``some[a]`` and ``b``."""
        shared, total = self._shared(some, a, b), self.n_grams[some[a]] + self.n_grams[b]
        dice = np.where(total > 0, 2.0 * shared / np.maximum(total, 1), 0.0)
        longest = np.maximum(self.size[some[a]], self.size[b])
        edit = np.where(longest > 0, 1.0 - self._distance(some, a, b) / np.maximum(longest, 1), 1.0)
        return (dice + edit) / 2.0

    def _shared(self, some: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        own = self.grams[some]
        words = np.unique(own[own >= 0])
        has = np.zeros((len(some), len(words) + 1), np.uint8)
        row, col = np.nonzero(own >= 0)
        has[row, np.searchsorted(words, own[row, col])] = 1
        at = np.minimum(np.searchsorted(words, self.grams), max(0, len(words) - 1))
        at = np.where(words[at] == self.grams, at, len(words)) if len(words) else np.zeros_like(self.grams)
        width, flat, start, at = has.shape[1], has.ravel(), a * has.shape[1], np.ascontiguousarray(at.T)
        shared = np.zeros(len(a), np.int64)
        for column in at[(at < width - 1).any(axis=1)]:
            shared += flat[start + column[b]]
        return shared

    def _distance(self, some: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        short = self.size[some[a]] <= WORD
        out = np.zeros(len(a), np.int64)
        if short.any():
            out[short] = self._by_bits(some, a[short], b[short])
        if not short.all():
            step = max(1, CELLS // self.codes.shape[1])
            far = np.nonzero(~short)[0]
            for i in range(0, len(far), step):
                out[far[i : i + step]] = self._by_rows(some[a[far[i : i + step]]], b[far[i : i + step]])
        return out

    def _by_bits(self, some: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """A column of differences of the edit table in the bits of two words, for all pairs at once."""
        one, width = np.uint64(1), self.letters
        where = np.zeros((len(some), width), np.uint64)
        for i in range(min(WORD, self.codes.shape[1])):
            has = np.nonzero(self.size[some] > i)[0]
            where[has, self.at[some[has], i]] |= one << np.uint64(i)
        where, start, last = where.ravel(), a * width, np.maximum(self.size[some[a]] - 1, 0).astype(np.uint64)
        up, down, score, sizes = np.full(len(a), ~np.uint64(0)), np.zeros(len(a), np.uint64), self.size[some[a]].copy(), self.size[b]
        for j, letter in enumerate(np.ascontiguousarray(self.at.T)[: int(sizes.max(initial=0))]):
            met = where[start + letter[b]]
            d = (((met & up) + up) ^ up) | met | down
            rise, fall = down | ~(d | up), d & up
            step = ((rise >> last) & one).astype(np.int64) - ((fall >> last) & one).astype(np.int64)
            score += step if j < sizes.min() else np.where(sizes > j, step, 0)
            rise, fall = (rise << one) | one, fall << one
            up, down = fall | ~(d | rise), rise & d
        return np.where(self.size[some[a]] > 0, score, sizes)

    def _by_rows(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The edit table row by row, for long labels."""
        width = int(self.size[b].max()) + 1
        ramp, text, out = np.arange(width), self.codes[b][:, : width - 1], self.size[b].copy()
        row = np.broadcast_to(ramp, (len(a), width)).copy()
        for i in range(int(self.size[a].max())):
            now = np.empty_like(row)
            now[:, 0] = i + 1
            now[:, 1:] = np.minimum(row[:, 1:] + 1, row[:, :-1] + (text != self.codes[a, i][:, None]))
            row = np.minimum.accumulate(now - ramp, axis=1) + ramp
            done = np.nonzero(self.size[a] == i + 1)[0]
            out[done] = row[done, self.size[b][done]]
        return out


# ---- pairs of a tile ----


def _whole_tiles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Tables of the rows of a tile each, from batches in which these stand together."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        tx, ty = batch["tx"].to_numpy(), batch["ty"].to_numpy()
        if held and len(tx) and (held[-1]["tx"][-1].as_py(), held[-1]["ty"][-1].as_py()) != (tx[0], ty[0]):
            yield pa.Table.from_batches(held)
            held = []
        edges = [0, *(np.nonzero((tx[1:] != tx[:-1]) | (ty[1:] != ty[:-1]))[0] + 1), len(tx)]
        for lo, hi in zip(edges[:-1], edges[1:], strict=True):
            if hi > lo:
                held.append(batch.slice(lo, hi - lo))
            if hi < len(tx):
                yield pa.Table.from_batches(held)
                held = []
    if held:
        yield pa.Table.from_batches(held)


Found = tuple[dict[str, np.ndarray], np.ndarray, np.ndarray, np.ndarray]


def _scored(tile: pa.Table, radius: float) -> Iterator[Found]:
    """Pairs (a, b, sim) of the classes of a tile and of those that came to it, in blocks; a class of several meets itself."""
    home = tile["home"].to_numpy()
    if not home.any():
        return
    if not home.all():  # those that live here first
        tile = tile.take(pa.array(np.argsort(~home, kind="stable")))
    cols = {c: tile[c].to_numpy() for c in tile.column_names if c not in TEXT}
    label = tile["label"].combine_chunks().dictionary_encode().indices.to_numpy()
    first = pa.array(np.unique(label, return_index=True)[1])
    labels = Labels(*(tile[c].take(first).to_pylist() for c in TEXT))
    x, y, several, n_home = cols["x"], cols["y"], cols["n"] > 1, int(home.sum())
    every = np.arange(len(x))
    step = max(1, min(ROWS, CELLS // len(x)))
    width = max(1, CELLS // step)
    for lo in range(0, n_home, step):
        i = every[lo : min(lo + step, n_home)]
        for left in range(0, len(x), width):
            j = every[left : left + width]
            if j[-1] < lo:
                continue
            dx, dy = x[i][:, None] - x[j], y[i][:, None] - y[j]
            dist = np.sqrt(dx * dx + dy * dy)
            near = (dist <= radius) & ((j > i[:, None]) | ((j == i[:, None]) & several[j]))
            p, q = np.nonzero(near)
            if not len(p):
                continue
            some, own = np.unique(label[i], return_inverse=True)
            others, other = np.unique(label[j], return_inverse=True)
            a, b = own[p], other[q]
            table = np.zeros((len(some), len(others)))
            table[a, b] = 1
            ua, ub = np.nonzero(table)  # kernels run once per distinct pair of labels
            table[ua, ub] = labels.similarity(some, ua, others[ub])
            sim = np.floor(table[a, b] * (1.0 - dist[p, q] / (4.0 * radius)) * float(UNIT) + 0.5).astype(np.int64)
            yield cols, i[p], j[q], sim


def over_pairs(points: DataFrame, radius: float, step: Callable[[Iterator[Found]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """What ``step`` makes of the scored pairs of classes that a task meets."""
    rows = points.withColumns({"tx": tile_of(F.col("x"), radius), "ty": tile_of(F.col("y"), radius)})
    dealt = _spread(rows, FORWARD).repartition("tx", "ty").sortWithinPartitions("tx", "ty")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return step(found for tile in _whole_tiles(batches) for found in _scored(tile, radius))

    return dealt.mapInArrow(run, schema)


# ---- removal test ----


def class_matches(points: DataFrame, cfg: AuditConfig) -> DataFrame:
    """``recluster.good_matches`` for the members of each class: (rep, good, good_alt)."""
    bound = int(cfg.threshold * UNIT)

    def count(blocks: Iterator[Found]) -> Iterator[pa.RecordBatch]:
        for cols, a, b, sim in blocks:
            keep = (sim >= bound) & (cols["k0"][a] == cols["k0"][b])
            a, b = a[keep], b[keep]
            if not len(a):
                continue
            n, alt, twin = cols["n"], cols["is_alt"], a == b
            ends, mates = np.concatenate([a, b[~twin]]), np.concatenate([b, a[~twin]])
            met = n[mates] - (ends == mates)  # a member does not meet itself
            some, at = np.unique(ends, return_inverse=True)
            sums = [np.bincount(at, w).astype(np.int64) for w in (met, met * alt[mates])]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in (cols["rep"][some], *sums)], ["rep", "good", "good_alt"])

    found = over_pairs(points.select("rep", *SAME, "n", "folded"), cfg.radius, count, "rep long, good long, good_alt long")
    return found.groupBy("rep").agg(F.sum("good").alias("good"), F.sum("good_alt").alias("good_alt"))


# ---- connected sets of matching clusters ----


def matching_parts(points: DataFrame, cfg: AuditConfig) -> DataFrame:
    """(node, component) of every node with a pair at the merge threshold outside its own cluster. ``node`` is a cluster, or a class whose members stand alone."""
    bound = int(cfg.merge_threshold * UNIT)

    def forest(blocks: Iterator[Found]) -> Iterator[pa.RecordBatch]:
        held, size, most = [], 0, PIECE
        shrunk = lambda: [np.stack(_joined(*np.concatenate(held, axis=1)))] if held else []
        for cols, a, b, sim in blocks:
            node, gone = cols["node"], cols["gone"]
            keep = (sim >= bound) & ((node[a] != node[b]) | ((a == b) & gone[a]))
            if keep.any():
                held.append(np.stack(_joined(node[a[keep]], node[b[keep]])))
                size += held[-1].shape[1]
            if size > most:
                held = shrunk()
                size = held[0].shape[1]
                most = max(PIECE, 2 * size)
        for rows in shrunk():
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in rows], ["a", "b"])

    links = store(over_pairs(points.select("rep", *SAME, "n", "folded", "gone", "node"), cfg.radius, forest, "a long, b long"), "links")
    joined = connected_components(links, recluster.MOST_EDGES)
    alone = links.select(F.col("a").alias("node")).distinct().join(joined, "node", "left_anti").select("node", F.col("node").alias("component"))
    parts = store(joined.unionByName(alone), "parts")
    discard(links)
    return parts


PACKED = "part long, edges long, size long, packed binary"


def _pack(columns: list[np.ndarray]) -> bytes:
    return zlib.compress(b"".join(c.tobytes() for c in columns), 1)


def _unpack(packed: bytes, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    raw = zlib.decompress(packed)
    return np.frombuffer(raw, np.int32, n), np.frombuffer(raw, np.int32, n, 4 * n), np.frombuffer(raw, np.int64, n, 8 * n)


def packed_edges(points: DataFrame, cfg: AuditConfig) -> DataFrame:
    """Edges inside connected sets in packed pieces; in each the numbers of both nodes in the set and the similarity summed over the pairs.

    Points know ``part`` and ``num``. An edge of a class stands for one of every member; sums of one edge may be in several pieces.
    """

    def pack(blocks: Iterator[Found]) -> Iterator[pa.RecordBatch]:
        for cols, a, b, sim in blocks:
            node, part, gone, n = cols["node"], cols["part"], cols["gone"], cols["n"]
            keep = (part[a] == part[b]) & (part[a] != NO_PART) & ((node[a] != node[b]) | ((a == b) & gone[a]))
            a, b, sim = a[keep], b[keep], sim[keep]
            stands = np.where(a == b, n[a] * (n[a] - 1) // 2, np.where(gone, n, 1)[a] * np.where(gone, n, 1)[b])
            total = sim * np.where(gone, 1, n)[a] * np.where(gone, 1, n)[b]
            for p in np.unique(part[a]):
                at = np.nonzero(part[a] == p)[0]
                blob = _pack([cols["num"][a[at]].astype(np.int32), cols["num"][b[at]].astype(np.int32), total[at]])
                yield pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in ((p, pa.int64()), (int(stands[at].sum()), pa.int64()), (len(at), pa.int64()), (blob, pa.binary()))], ["part", "edges", "size", "packed"])

    return over_pairs(points.select("rep", *SAME, "n", "folded", "gone", "node", "part", "num"), cfg.radius, pack, PACKED)


#: No set: no identifier's key is this one in its lowest bits.
NO_PART = -1


# ---- merges ----


def _in_slices(kind: type, n: int, make: Callable[[slice], np.ndarray]) -> np.ndarray:
    """An array made piece by piece, so that what is worked out on the way stays small."""
    out = np.empty(n, kind)
    for i in range(0, n, PIECE):
        s = slice(i, min(i + PIECE, n))
        out[s] = make(s)
    return out


def _sum_equal(edges: list[np.ndarray], n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Edges (x, y, total) in order of their ends, those of the same ends summed. The list is emptied, so that memory is free early."""
    x, y, total = edges
    edges.clear()
    base = int(total.max(initial=0)) + 1
    one_word = total.min(initial=0) >= 0 and n * n * base < 1 << 63
    key = _in_slices(np.int64, len(x), lambda s: np.minimum(x[s], y[s]).astype(np.int64) * n + np.maximum(x[s], y[s]))
    del x, y
    if one_word:  # ends and total in one number: sorted in place
        key *= base
        key += total
        key.sort()
        total = _in_slices(np.int64 if base > 1 << 31 else np.int32, len(key), lambda s: key[s] % base)
        key //= base
    else:
        order = np.argsort(key)
        key, total = key[order], total[order]
        del order
    if (key[1:] == key[:-1]).any():
        first = np.nonzero(np.concatenate([[True], key[1:] != key[:-1]]))[0]
        key, total = key[first], np.add.reduceat(total, first, dtype=np.int64)
    return _in_slices(np.int32, len(key), lambda s: key[s] // n), _in_slices(np.int32, len(key), lambda s: key[s] % n), total


def _walk(x: np.ndarray, y: np.ndarray, mean: np.ndarray, bound: int, n: int) -> list[tuple[int, int]]:
    """``recluster.walk_round`` over edges of numbers that rank like names: the list is sorted piece by piece, without edges whose ends have merged."""
    used, taken = np.zeros(n, bool), []
    some = mean[:: max(1, len(mean) // 100_000)]
    steps = np.unique(np.quantile(some, np.linspace(0, 1, 65)).astype(np.int64)) if len(some) else np.zeros(0, np.int64)
    lows = [*(int(s) for s in steps[::-1] if s > bound), bound]
    high = np.iinfo(np.int64).max
    for low in lows:
        at = np.nonzero((mean >= low) & (mean < high))[0]
        at = at[~(used[x[at]] | used[y[at]])]
        at = at[np.lexsort((y[at], x[at], -mean[at]))]
        for i in range(0, len(at), 1 << 16):
            piece = at[i : i + (1 << 16)]
            piece = piece[~(used[x[piece]] | used[y[piece]])]
            for a, b in zip(x[piece].tolist(), y[piece].tolist(), strict=True):
                if not (used[a] or used[b]):
                    used[a] = used[b] = True
                    taken.append((a, b))
        high = low
    return taken


def merge_arrays(names: list[str], size: np.ndarray, area: list[int | None], edges: list[np.ndarray], bound: int) -> list[tuple]:
    """``recluster.merge_in_memory`` over arrays: ``names`` are sorted, edges are [x, y, total] of their places."""
    n = len(names)
    x, y, total = _sum_equal(edges, n)
    size = size.astype(np.int64)
    now, last, absorbed, number = np.arange(n, dtype=np.int32), np.zeros(n, np.int64), [None] * n, 0
    while len(x):
        number += 1
        mean = _in_slices(np.int64, len(x), lambda s: np.floor(total[s] * 1000.0 / (size[x[s]] * size[y[s]]) + 0.5).astype(np.int64))  # noqa: B023 - used at once
        taken = _walk(x, y, mean, bound, n)
        del mean
        if not taken:
            break
        into = np.arange(n, dtype=np.int32)
        for a, b in taken:
            p, q = area[a] is not None, area[b] is not None
            first = p if p != q else (size[a] > size[b] if size[a] != size[b] else (area[a] <= area[b] if p else a <= b))
            old, new = (b, a) if first else (a, b)
            into[old], absorbed[old] = new, number
            size[new] += size[old]
        last[into[now] != now] = number
        now = into[now]
        apart = _in_slices(bool, len(x), lambda s: into[x[s]] != into[y[s]])  # noqa: B023
        rest = [into[x[apart]], into[y[apart]], total[apart]]
        del x, y, total
        x, y, total = _sum_equal(rest, n)
    return [(c, names[k], int(r), g) for c, k, r, g in zip(names, now.tolist(), last, absorbed, strict=True)]


def _expanded(a: np.ndarray, b: np.ndarray, total: np.ndarray, start: np.ndarray, count: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Edges of members from edges of nodes."""
    if (count[a] == 1).all() and (count[b] == 1).all():
        return rank[start[a]], rank[start[b]], total
    many = count[a] * count[b]
    at = np.repeat(np.arange(len(a)), many)
    k = np.arange(len(at)) - np.repeat(np.cumsum(many) - many, many)
    i, j = k // count[b[at]], k % count[b[at]]
    keep = (a[at] != b[at]) | (i < j)
    at, i, j = at[keep], i[keep], j[keep]
    return rank[start[a[at]] + i], rank[start[b[at]] + j], total[at]


def solve_packed(packed: DataFrame, nodes: DataFrame, cfg: AuditConfig) -> DataFrame:
    """``recluster.solve_parts`` from packed edges; ``nodes`` are (part, num, c, n, area), a row for every cluster."""
    bound = int(cfg.merge_threshold * UNIT) * 1000
    none = lambda kind, name: F.lit(None).cast(kind).alias(name)
    rows = nodes.select("part", F.lit(0).alias("later"), "num", "c", "n", "area", none("long", "size"), none("binary", "packed")).unionByName(
        packed.select("part", F.lit(1).alias("later"), none("int", "num"), none("string", "c"), none("long", "n"), none("long", "area"), "size", "packed")
    )

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, facts, found = None, [], None
        for batch in batches:
            plain = [batch[c].to_pylist() for c in ("part", "later", "num", "c", "n", "area", "size")]
            for i, (its, later, num, c, n, area, size) in enumerate(zip(*plain, strict=True)):
                if its != part:
                    if part is not None:
                        yield from _solved(facts, found, bound)
                    part, facts, found = its, [], None
                if later:
                    found = found or _Gathered(facts)
                    found.add(*_unpack(batch["packed"][i].as_py(), size))
                else:
                    facts.append((num, c, n, area))
        if part is not None:
            yield from _solved(facts, found, bound)

    return rows.repartition("part").sortWithinPartitions("part", "later").mapInArrow(solve, recluster.NAMES)


class _Gathered:
    """Edges of a set's clusters as they come in."""

    def __init__(self, facts: list[tuple]):
        facts.sort(key=lambda r: r[1])  # by name
        num = np.array([r[0] for r in facts], np.int64)
        self.rank = np.argsort(num, kind="stable").astype(np.int32)
        self.count = np.bincount(num)
        self.start = np.cumsum(self.count) - self.count
        self.pieces: list[list[np.ndarray]] = [[], [], []]

    def add(self, a: np.ndarray, b: np.ndarray, total: np.ndarray) -> None:
        small = 0 <= total.min(initial=0) and total.max(initial=0) < 1 << 31
        total = total.astype(np.int32) if small else total
        ends = np.cumsum(self.count[a] * self.count[b]) // PIECE
        for some in np.split(np.arange(len(a)), np.nonzero(ends[1:] != ends[:-1])[0] + 1):
            for kept, column in zip(self.pieces, _expanded(a[some], b[some], total[some], self.start, self.count, self.rank), strict=True):
                kept.append(column)

    def edges(self) -> list[np.ndarray]:
        out = []
        for column in self.pieces:
            out.append(np.concatenate(column))
            column.clear()
        return out


def _solved(facts: list[tuple], found: _Gathered | None, bound: int) -> Iterator[pa.RecordBatch]:
    out = merge_arrays([f[1] for f in facts], np.array([f[2] for f in facts]), [f[3] for f in facts], found.edges(), bound) if found else [(f[1], f[1], 0, None) for f in facts]
    for i in range(0, len(out), 10_000):
        yield recluster._name_rows(out[i : i + 10_000])


def _loose_edges(packed: DataFrame, nodes: DataFrame) -> DataFrame:
    """Packed edges as rows (x, y, total) of clusters."""

    def loosen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                a, b, total = _unpack(row["packed"], row["size"])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(a), row["part"])), pa.array(a), pa.array(b), pa.array(total)], ["part", "a", "b", "total"])

    of = lambda e: nodes.select("part", F.col("num").alias(e), F.col("k").alias(f"k{e}"))
    rows = packed.mapInArrow(loosen, "part long, a int, b int, total long").join(of("a"), ["part", "a"]).join(of("b"), ["part", "b"]).where("a <> b or ka < kb")
    return rows.groupBy(F.least("ka", "kb").alias("x"), F.greatest("ka", "kb").alias("y")).agg(F.sum("total").alias("total"))


def can_repair(idents: DataFrame, cfg: AuditConfig) -> bool:
    """Points in the plane, and sets merged in tasks."""
    return cfg.recluster and cfg.merge_policy == "component" and cfg.crs == "plane" and "geom" not in idents.columns


def recluster_crowd(idents: DataFrame, cfg: AuditConfig, log: list | None = None, most_edges: int = MOST_EDGES) -> DataFrame:
    """``recluster.recluster`` of points in the plane under the rule score, without a table of pairs."""
    classed = store(with_classes(idents), "classed")
    good = classed.select("ident_id", "rep").join(class_matches(class_points(classed), cfg), "rep").select("ident_id", "good", "good_alt")
    parted = store(recluster.split_outliers(classed, None, cfg, good), "parted")
    discard(classed)
    node = F.when(F.col("removed"), F.shiftleft("rep", 2).bitwiseOR(F.lit(2))).otherwise(F.col("k0"))
    points = class_points(parted, "removed").withColumnsRenamed({"removed": "gone"}).withColumn("node", F.when(F.col("gone"), F.shiftleft("rep", 2).bitwiseOR(F.lit(2))).otherwise(F.col("k0")))
    parts = matching_parts(points, cfg)
    numbered = store(parts.select("node", F.col("component").alias("part"), (F.row_number().over(Window.partitionBy("component").orderBy("node")) - 1).alias("num")), "numbered")
    placed = points.join(numbered, "node", "left").na.fill(NO_PART, ["part", "num"])
    packed = store(packed_edges(placed, cfg), "packed")
    named = recluster.cluster_table(parted).join(parted.select(F.col("k1").alias("k"), node.alias("node")).distinct(), "k")
    nodes = store(named.join(numbered, "node").select("part", "num", "k", "c", "n", "area"), "nodes")
    large = store(packed.groupBy("part").agg(F.sum("edges").alias("edges")).where(F.col("edges") > most_edges).select("part"), "large")
    if large.isEmpty():
        names = solve_packed(packed, nodes, cfg)
    else:
        names = solve_packed(packed.join(large, "part", "left_anti"), nodes.join(large, "part", "left_anti"), cfg)
        far = nodes.join(large, "part", "left_semi")
        names = names.unionByName(recluster.merge_rounds(recluster.named_edges(_loose_edges(packed.join(large, "part", "left_semi"), far), far), far, cfg))
    names = store(names, "names")
    for table in (packed, nodes, numbered, parts, large):
        discard(table)
    recluster.log_rounds(names, log)
    return recluster.with_names(parted.drop("rep"), names)
