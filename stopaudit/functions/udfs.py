"""Kernels that no built-in expresses, table functions, and their SQL names."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType


def jaro_winkler_text(a: str, b: str, scale: float = 0.1) -> float:
    """Jaro-Winkler similarity of two texts."""
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach = max(max(len(a), len(b)) // 2 - 1, 0)
    used = [False] * len(b)
    from_a = []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not used[j] and b[j] == c:
                used[j] = True
                from_a.append(c)
                break
    m = len(from_a)
    if not m:
        return 0.0
    from_b = [c for c, u in zip(b, used, strict=True) if u]
    moved = sum(x != y for x, y in zip(from_a, from_b, strict=True)) / 2
    jaro = (m / len(a) + m / len(b) + (m - moved) / m) / 3
    prefix = next((i for i in range(min(4, len(a), len(b))) if a[i] != b[i]), min(4, len(a), len(b)))
    return jaro + prefix * scale * (1 - jaro)


@F.pandas_udf(DoubleType())
def jaro_winkler(a: pd.Series, b: pd.Series) -> pd.Series:
    """Alternative label kernel, in Arrow batches."""
    return pd.Series([None if x is None or y is None else jaro_winkler_text(x, y) for x, y in zip(a, b, strict=True)], dtype="float64")


@F.pandas_udf(LongType())
def medoid(ident: pd.Series, sim: pd.Series) -> int:
    """The identifier of a group whose similarities sum to the most; ties go to the smaller one."""
    total = sim.groupby(ident).sum()
    return int(total.index[total == total.max()].min())


@F.pandas_udf(DoubleType())
def adjusted_rand(a: pd.Series, b: pd.Series) -> float:
    """Adjusted Rand index of two groupings of the rows of a group; ``report.agreement`` is the form without a group in memory."""
    two = lambda n: float((n * (n - 1) / 2).sum())
    both, in_a, in_b = two(pd.crosstab(a, b).to_numpy()), two(a.value_counts()), two(b.value_counts())
    pairs = len(a) * (len(a) - 1) / 2
    if not pairs:
        return 1.0
    expected = in_a * in_b / pairs
    return 1.0 if (in_a + in_b) / 2 == expected else (both - expected) / ((in_a + in_b) / 2 - expected)


def _edges(kind: str, pts) -> np.ndarray:
    at = np.array([(p["x"], p["y"]) for p in pts], float)
    if len(at) == 1:
        return np.concatenate([at, at], axis=1)
    return np.concatenate([at, np.roll(at, -1, axis=0)], axis=1) if kind == "polygon" else np.concatenate([at[:-1], at[1:]], axis=1)


def _reach(p: np.ndarray, e: np.ndarray) -> np.ndarray:
    """Distances of points (n x 2) from edges (m x 4)."""
    d = e[:, 2:] - e[:, :2]
    length = (d * d).sum(axis=1)
    t = ((p[:, None] - e[None, :, :2]) * d).sum(axis=2) / np.where(length > 0, length, 1)
    away = p[:, None] - (e[None, :, :2] + np.clip(t, 0, 1)[:, :, None] * d)
    return np.sqrt((away * away).sum(axis=2))


def shape_distance_of(kind_a: str, a, kind_b: str, b, block: int = 512) -> float:
    """Smallest distance of two shapes, a block of edges at a time; zero where they meet or one holds the other."""
    ea, eb = _edges(kind_a, a), _edges(kind_b, b)
    for ring, kind, (x, y) in ((ea, kind_a, eb[0, :2]), (eb, kind_b, ea[0, :2])):
        if kind == "polygon" and len(ring) > 2:
            crossed = (ring[:, 1] > y) != (ring[:, 3] > y)
            r = ring[crossed]
            if (x < (r[:, 2] - r[:, 0]) * (y - r[:, 1]) / (r[:, 3] - r[:, 1]) + r[:, 0]).sum() % 2:
                return 0.0
    best = np.inf
    turn = lambda e, p: (e[:, None, 2] - e[:, None, 0]) * (p[None, :, 1] - e[:, None, 1]) - (e[:, None, 3] - e[:, None, 1]) * (p[None, :, 0] - e[:, None, 0])
    for i in range(0, len(ea), block):
        for j in range(0, len(eb), block):
            p, q = ea[i : i + block], eb[j : j + block]
            if ((turn(p, q[:, :2]) * turn(p, q[:, 2:]) < 0) & (turn(q, p[:, :2]) * turn(q, p[:, 2:]) < 0).T).any():
                return 0.0
            best = min(best, *(_reach(x, y).min() for x, y in ((p[:, :2], q), (p[:, 2:], q), (q[:, :2], p), (q[:, 2:], p))))
    return float(best)


@F.pandas_udf(DoubleType())
def many_vertex_distance(kind_a: pd.Series, a: pd.Series, kind_b: pd.Series, b: pd.Series) -> pd.Series:
    """``geo.shape_distance`` for shapes of many vertices, in Arrow batches."""
    return pd.Series([shape_distance_of(*row) for row in zip(kind_a, a, kind_b, b, strict=True)], dtype="float64")


class ExplodeTiles:
    """Tiles within a distance of a point, as rows."""

    def eval(self, x: float, y: float, r: float):
        tx, ty = int(x // r), int(y // r)
        for dx in (-1, 0, 1):
            for dy in (-1, 0, 1):
                yield tx + dx, ty + dy


class PlatformTokens:
    """Words of a label with their place, as rows."""

    def eval(self, label: str):
        for i, token in enumerate((label or "").split()):
            yield i, token


def register(spark: SparkSession) -> None:
    """SQL names: jaro_winkler, explode_tiles, platform_tokens, dice_sim (inlined by the optimizer)."""
    spark.udf.register("jaro_winkler", jaro_winkler)
    spark.udtf.register("explode_tiles", F.udtf(ExplodeTiles, returnType="tx long, ty long"))
    spark.udtf.register("platform_tokens", F.udtf(PlatformTokens, returnType="place int, token string"))
    grams = "array_distinct(transform(sequence(1, length({0}) + 2), i -> substring(concat('  ', lower({0}), '  '), i, 3)))"
    a, b = grams.format("a"), grams.format("b")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION dice_sim(a STRING, b STRING) RETURNS DOUBLE RETURN 2.0D * size(array_intersect({a}, {b})) / (size({a}) + size({b}))")
