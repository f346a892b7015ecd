"""Python data source over the verdict store: one partition per file of the tiles asked for."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.dataset as ds
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "object_id long, verdict string, colour string, x double, y double, tile_z8 string"
COLUMNS = [c.split()[0] for c in SCHEMA.split(", ")]


class TileFile(InputPartition):
    """A file of the store."""

    def __init__(self, path: str, tile: str):
        self.path, self.tile = path, tile


class VerdictTiles(DataSource):
    """``spark.read.format("verdict_tiles").option("path", ...).option("tiles", "0_0,0_1").load()``.

    Paths are those that Arrow's file systems open (local, or a store given by URI). Without ``tiles`` all
    are read.
    """

    @classmethod
    def name(cls) -> str:
        return "verdict_tiles"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return TileReader(self.options)


class TileReader(DataSourceReader):
    """Lists files on the driver, reads each in a task."""

    def __init__(self, options):
        self.path = options["path"]
        self.tiles = {t for t in options.get("tiles", "").split(",") if t}

    def partitions(self) -> list[TileFile]:
        found = []
        for fragment in ds.dataset(self.path, format="parquet", partitioning="hive").get_fragments():
            tile = next(p.split("=", 1)[1] for p in fragment.path.split("/") if p.startswith("tile_z8="))
            if not self.tiles or tile in self.tiles:
                found.append(TileFile(fragment.path, tile))
        return found or [TileFile("", "")]

    def read(self, partition: TileFile) -> Iterator[pa.RecordBatch]:
        if not partition.path:
            return
        for batch in ds.dataset(partition.path, format="parquet").to_batches(columns=COLUMNS[:-1]):
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([partition.tile] * batch.num_rows, pa.string())], COLUMNS)
