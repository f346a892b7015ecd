"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator, Sequence
from functools import reduce

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import MapType, VariantType

from stopaudit.operators.graph import cut, discard, own_folder, shared_folder, store  # noqa: F401 - also for the operators here

#: Characters that separate words in every contract: blank and tab to carriage return.
WORD_SEPARATORS = r"[\x20\x09-\x0D]+"


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """One table, pruned to the columns asked for."""
    table = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return table.select(*columns) if columns else table


def crc_mod(column: str, modulus: int):
    """crc32 of the decimal text of a key, as the hold-out rules define it."""
    return F.pmod(F.crc32(F.col(column).cast("string").cast("binary")), F.lit(modulus))


def split_words(text: str | None) -> list[bytes]:
    """Words of a text as UTF-8 (null: none); bytes.split() parts at exactly WORD_SEPARATORS."""
    return text.encode("utf-8", "replace").split() if text else []


def slices(batch: pa.RecordBatch, column: str, most_bytes: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of bounded text size, so that very long texts do not pile up in Python."""
    sizes = pc.binary_length(batch.column(column)).fill_null(0).to_pylist()
    start = total = 0
    for i, size in enumerate(sizes):
        if total and total + size > most_bytes:
            yield batch.slice(start, i - start)
            start, total = i, 0
        total += size
    if start < batch.num_rows:
        yield batch.slice(start)


def text_slices(texts: pa.Array, most_bytes: int = 2 << 20) -> Iterator[pa.Array]:
    """``slices`` for a single column."""
    for some in slices(pa.RecordBatch.from_arrays([texts], ["t"]), "t", most_bytes):
        yield some["t"]


def tidy() -> None:
    """Give back to the system what a task's tables and batches held. Workers outlive their tasks, so it would stay with them."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    if _LIBC is not None:
        _LIBC.malloc_trim(0)


def _libc():
    try:
        libc = ctypes.CDLL(None)
        return libc if hasattr(libc, "malloc_trim") else None
    except OSError:
        return None


_LIBC = _libc()


def by_task(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A function for ``mapInArrow`` whose memory goes when its task ends."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            tidy()

    return task


def text_function(kind: str, arrow: pa.DataType, prepare: Callable[[], Callable[[list[str | None]], pa.Array]]) -> Callable[[Column | str], Column]:
    """A column function of texts. ``prepare`` builds a task's tables and returns what turns a list of texts into an array.

    Texts stay in Arrow's buffers; a slice of bounded size at a time becomes Python strings, so that a batch of very
    long texts costs no more than its bytes.
    """

    @F.arrow_udf(kind)
    def function(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        try:
            work = prepare()
            for texts in batches:
                found = [work(some.to_pylist()) for some in text_slices(texts)]
                yield pa.concat_arrays([pa.array([], arrow), *found])
            del work
        finally:
            tidy()

    return function


def drop_keys(docs: DataFrame, keys: DataFrame, on: Sequence[str] = ("doc_id",), most_broadcast: int = 1_000_000) -> DataFrame:
    """Rows whose key (columns ``on``; null equals null) is not among the keys. Up to ``most_broadcast`` keys go to the rows, else both are shuffled."""
    keys = cut(keys.select(*[F.col(c).alias(f"gone_{i}") for i, c in enumerate(on)]))
    few = keys.count() <= most_broadcast
    same = reduce(lambda a, b: a & b, [docs[c].eqNullSafe(keys[f"gone_{i}"]) for i, c in enumerate(on)])
    return docs.join(F.broadcast(keys) if few else keys, same, "left_anti")


def row_number_of(docs: DataFrame) -> Column:
    """A number that tells rows of one key apart: a hash of all columns that can be hashed. Rows that are equal share it."""
    return F.xxhash64(*[F.col(f"`{f.name}`") for f in docs.schema.fields if not isinstance(f.dataType, (MapType, VariantType))], F.lit(11))
