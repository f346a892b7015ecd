"""Fixed points, connected components and neighbour facts over edge tables."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder that every executor sees, as the cluster names it; one is made only where Spark runs in a single process."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    context = spark.sparkContext
    current = context.getCheckpointDir()
    if current is None:
        if not context.master.startswith("local[") and context.master != "local":
            raise RuntimeError("a cluster has to name a shared folder in spark.checkpoint.dir")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="stopaudit-"))
        current = context.getCheckpointDir()
    return current.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint: later steps neither recompute the table nor depend on an executor's disk."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def own_folder(spark: SparkSession, name: str) -> str:
    """A new folder's path below the shared one; it goes when the driver ends."""
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(folder)
    return path


def store(df: DataFrame, name: str) -> DataFrame:
    """Write an intermediate table to the shared folder and read it back; it goes when the driver ends.

    For tables too large for ``cut``: columns are compressed and pruned on reading.
    """
    path = own_folder(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.parquet(path)


def discard(df: DataFrame) -> None:
    """Delete a table of ``store`` that nothing reads any more."""
    files = df.inputFiles()
    if files:
        folder = df.sparkSession._jvm.org.apache.hadoop.fs.Path(files[0]).getParent()
        folder.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(folder, True)


def fixpoint(state: DataFrame, step: Callable[[DataFrame], DataFrame], measure: Callable[[DataFrame], object], most: int = 60) -> DataFrame:
    """Repeat a step until its measure settles; each round is cut by a checkpoint and only the measure reaches the driver."""
    seen = None
    for _ in range(most):
        state = cut(step(state))
        now = measure(state)
        if now == seen:
            return state
        seen = now
    raise RuntimeError("no fixed point within the allowed rounds")


def _joined(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes and the smallest node of each one's component, in memory: roots hook to smaller ones, paths are halved."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while (root[x] != root[y]).any():
        low, high = np.minimum(root[x], root[y]), np.maximum(root[x], root[y])
        np.minimum.at(root, high, low)
        while (root[root] != root).any():
            root = root[root]
    return nodes, nodes[root]


def _in_one_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    parts = [(np.zeros(0, np.int64),) * 2, *((x["a"].to_numpy(), x["b"].to_numpy()) for x in batches)]
    found = _joined(*(np.concatenate(x) for x in zip(*parts, strict=True)))
    yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], ["node", "component"])


def connected_components(edges: DataFrame, most_in_task: int = 0) -> DataFrame:
    """(node, component) of every node of the edges (a, b); a component is named by its smallest node.

    Large-star and small-star contraction: the number of rounds grows with the logarithm of the
    longest chain, and edges never multiply. Up to ``most_in_task`` edges (of longs), counted first, are joined in a single task
    instead, which spares the rounds.
    """

    def toward(rows: DataFrame) -> DataFrame:
        lowest = rows.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m")).withColumnRenamed("a", "k")
        return rows.join(lowest, rows.a == lowest.k).drop("k")

    def tidy(rows: DataFrame) -> DataFrame:
        return rows.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()

    def step(rows: DataFrame) -> DataFrame:
        both = rows.unionByName(rows.select(F.col("b").alias("a"), F.col("a").alias("b")))
        large = tidy(toward(both).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")))
        stars = toward(large)
        return tidy(stars.select("a", F.col("m").alias("b")).unionByName(stars.select(F.col("b").alias("a"), F.col("m").alias("b"))))

    def measure(rows: DataFrame):
        return rows.agg(F.count(F.lit(1)).alias("n"), F.sum(F.pmod(F.xxhash64("a", "b"), F.lit(1 << 40))).alias("s")).first()

    edges = cut(tidy(edges.select("a", "b")))  # a step reads its edges several times
    if most_in_task and edges.count() <= most_in_task:
        return cut(edges.repartition(1).mapInArrow(_in_one_task, "node long, component long"))
    stars = fixpoint(edges, step, measure)
    roots = stars.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
    return stars.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(roots)


def degrees(edges: DataFrame) -> DataFrame:
    """Number of neighbours of every node."""
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    return both.groupBy(F.col("a").alias("node")).agg(F.count_distinct("b").alias("degree"))
