"""The store as a Spark data source: ``spark.read.format("octmat").option("lo", "0,0,0").option("hi", "8,8,8").load(path)``.

A partition is a file of the store whose directory may meet the box, so a task holds batches of one file. Files are opened by
pyarrow's file systems; where only Spark's own readers can reach a store, ``box.read_box`` gives the same rows.
"""

from __future__ import annotations

import json

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.dataset as ds
from pyarrow import fs
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from octmat.functions import zcode
from octmat.functions.threshold import PROPS

COLUMNS = ("z", "level", *PROPS)


def opened(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path) if ":/" in path else (fs.LocalFileSystem(), path)


def meta_of(path: str) -> dict:
    files, at = opened(f"{path}.meta")
    text = "".join(files.open_input_stream(f.path).read().decode() for f in files.get_file_info(fs.FileSelector(at)) if f.base_name.startswith("part-"))
    return json.loads(text)


def corners(z: np.ndarray, depth: int) -> list[np.ndarray]:
    """The three coordinates of cells; x stands first in each group of three bits."""
    out = [np.zeros(len(z), np.int64) for _ in range(3)]
    for bit in range(depth):
        for axis in range(3):
            out[axis] |= (z >> (3 * bit + 2 - axis) & 1) << bit
    return out


def cell(point: tuple[int, ...], depth: int) -> int:
    return sum((x >> bit & 1) << (3 * bit + 2 - axis) for axis, x in enumerate(point) for bit in range(depth))


class StoreFile(InputPartition):
    def __init__(self, path: str, before: bool):
        self.path, self.before = path, before


class StoreReader(DataSourceReader):
    def __init__(self, path: str, lo: str | None, hi: str | None):
        self.path, meta = path, meta_of(path)
        self.depth, self.prefix_level = meta["depth"], meta["prefix_level"]
        side = 1 << self.depth
        self.lo = tuple(max(0, int(x)) for x in lo.split(",")) if lo else (0, 0, 0)
        self.hi = tuple(min(side, int(x)) for x in hi.split(",")) if hi else (side, side, side)
        if len(self.lo) != 3 or len(self.hi) != 3:
            raise ValueError("lo and hi are three whole numbers each")

    def partitions(self) -> list[StoreFile]:
        if any(a >= b for a, b in zip(self.lo, self.hi, strict=True)):
            return []
        files, at = opened(self.path)
        first, last = cell(self.lo, self.depth), cell(tuple(x - 1 for x in self.hi), self.depth)
        up = 3 * (self.depth - self.prefix_level)
        out = []
        for f in files.get_file_info(fs.FileSelector(at, recursive=True)):
            if f.base_name.startswith("part-") and f.base_name.endswith(".parquet"):
                prefix = int(f.path.rsplit("zprefix=", 1)[1].split("/")[0])
                if prefix <= last >> up:
                    out.append(StoreFile(f.path, prefix < first >> up))
        return out

    def read(self, partition: StoreFile | None):
        if partition is None:  # what Spark reads where there are no partitions
            return
        files, _ = opened(self.path)
        bits = zcode.level_bits(self.depth)
        keep = pc.field("code") <= (cell(tuple(x - 1 for x in self.hi), self.depth) << bits) + (1 << bits) - 1
        if partition.before:  # only octants coarser than a directory reach from one before the box into it
            keep &= pc.field("level") < self.prefix_level
        for b in ds.dataset(partition.path, filesystem=files, format="parquet").to_batches(columns=list(COLUMNS), filter=keep, batch_size=65536):
            edge = np.left_shift(1, self.depth - np.array(b.column(1), dtype=np.int64))
            at = corners(np.array(b.column(0), dtype=np.int64), self.depth)
            meets = np.all([(x < high) & (x + edge > low) for x, low, high in zip(at, self.lo, self.hi, strict=True)], axis=0)
            yield b.filter(pa.array(meets))


class StoreSource(DataSource):
    """Options: path, and lo and hi as ``i,j,k`` (the box [lo, hi) of cells; all of the store without them)."""

    @classmethod
    def name(cls) -> str:
        return "octmat"

    def schema(self) -> str:
        return "z long, level int, " + ", ".join(f"{p} double" for p in PROPS)

    def reader(self, schema) -> StoreReader:
        return StoreReader(self.options["path"], self.options.get("lo"), self.options.get("hi"))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(StoreSource)
