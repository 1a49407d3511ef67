"""Regions, lattices and how large they are."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Region:
    """A box with two geographic corners, the second exclusive, inside a cube of ``side`` metres."""

    north: float
    west: float
    south: float
    east: float
    side: float
    deep: float | None = None

    @property
    def depth_m(self) -> float:
        return self.side if self.deep is None else self.deep


def to_lattice(lat: Column, lon: Column, depth_m: Column, region: Region, depth: int) -> list[Column]:
    """Cell coordinates (i from north to south, j from west to east, k downwards), linear between the corners."""
    n = 1 << depth
    i = F.floor((F.lit(region.north) - lat) / (region.north - region.south) * n)
    j = F.floor((lon - F.lit(region.west)) / (region.east - region.west) * n)
    return [i.cast("long"), j.cast("long"), F.floor(depth_m / region.side * n).cast("long")]


def to_geo(i: Column, j: Column, k: Column, region: Region, depth: int) -> list[Column]:
    """Latitude, longitude and depth in metres of a cell's lower corner."""
    n = float(1 << depth)
    return [F.lit(region.north) - i / n * (region.north - region.south), F.lit(region.west) + j / n * (region.east - region.west), k / n * region.side]


def depth_for(side_m: float, spacing_m: float) -> int:
    """The least depth whose finest cells are no wider than ``spacing_m``."""
    return max(0, math.ceil(math.log2(side_m / spacing_m)))


def edge_m(level: Column, region: Region) -> Column:
    return F.lit(region.side) / F.pow(F.lit(2.0), level)


def estimate_raw(extent_m: tuple[float, float, float], spacing_m: float, bytes_a_sample: int = 55) -> dict:
    """Samples and bytes of a box without relaxed sampling."""
    samples = math.prod(round(x / spacing_m) for x in extent_m)
    return {"samples": samples, "bytes": samples * bytes_a_sample, "cubes": -(-samples // 64**3)}
