"""Sampling a model on the finest grid, in Z-order, by cubes."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from octmat.functions import zcode


def subregions(spark: SparkSession, cube_level: int, dims: int = 3, parts: int | None = None) -> DataFrame:
    """One row for each cube of the octree's level ``cube_level``, ranges of cubes to each task."""
    n = 1 << dims * cube_level
    return (spark.range(0, n, 1, parts) if parts else spark.range(0, n)).withColumnRenamed("id", "sub")


def lattice(spark: SparkSession, depth: int, cube_level: int, dims: int = 3, parts: int | None = None) -> DataFrame:
    """(sub, z, level, i, j, k) of every finest cell; cells of a cube stand together, in Z-order, and partitioning by ``sub`` is kept."""
    zcode.check_depth(depth, dims)
    size = 1 << dims * (depth - cube_level)
    cubes = subregions(spark, cube_level, dims, parts)
    df = cubes.select("sub", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(size - 1).cast("long"))).alias("o"))
    df = df.select("sub", (F.col("sub") * size + F.col("o")).alias("z"))
    return df.select("sub", "z", F.lit(depth).alias("level"), *[c.alias(n) for n, c in zip("ijk", zcode.coordinates(F.col("z"), dims), strict=False)])


def oversample(spark: SparkSession, model: Callable[[DataFrame, int], DataFrame], depth: int, cube_level: int, parts: int | None = None) -> DataFrame:
    """(sub, z, level, vp, vs, rho): ``model(cells, depth)`` adds the properties to the cells of the whole cube."""
    return model(lattice(spark, depth, cube_level, parts=parts), depth).select("sub", "z", "level", "vp", "vs", "rho")


def relaxed_lattice(spark: SparkSession, depth: int, cube_level: int, schedule: list[tuple[int, int]], parts: int | None = None) -> DataFrame:
    """(sub, z, level, i, j, k) of the octants to sample, in Z-order within cubes and partitioned by ``sub``, as ``lattice`` gives its cells.

    ``schedule`` lists (first row k, level), downwards from row 0, and levels only fall. A band's border must lie on the grid of its coarser level. Coarse octants
    are divided until they have the level of their first row, so no finer cell is made than is sampled.
    """
    zcode.check_depth(depth, 3)
    n = 1 << depth
    if schedule[0][0] != 0 or any(b[0] <= a[0] or b[1] > a[1] for a, b in zip(schedule, schedule[1:])):
        raise ValueError("a schedule begins at row 0, and goes down with levels that don't rise")
    for (top, level), (bottom, _) in zip(schedule, [*schedule[1:], (n, 0)], strict=True):
        edge = 1 << depth - level
        if top % edge or bottom % edge or not cube_level <= level <= depth:
            raise ValueError(f"rows {top} to {bottom} aren't whole octants of level {level} within a cube")
    coarsest = schedule[-1][1]
    size = 1 << 3 * (coarsest - cube_level)
    first = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(size - 1).cast("long"))).alias("o")
    df = subregions(spark, cube_level, 3, parts).select("sub", first)
    df = df.select("sub", F.shiftleft(F.col("sub") * size + F.col("o"), 3 * (depth - coarsest)).alias("z"), F.lit(coarsest).alias("level"))
    for level in range(coarsest, schedule[0][1]):
        k = zcode.coordinates(F.col("z"))[2]
        ends = next((top for top, wanted in schedule if wanted <= level), n)  # rows above want finer samples
        divided = (F.col("level") == level) & (k < ends)
        step = 8 ** (depth - level - 1)
        kids = F.array(*[F.col("z") + c * step for c in range(8)])
        df = df.select("sub", F.explode(F.when(divided, kids).otherwise(F.array("z"))).alias("z2"), F.when(divided, level + 1).otherwise(F.col("level")).alias("level"))
        df = df.select("sub", F.col("z2").alias("z"), "level")
    return df.select("sub", "z", F.col("level").cast("int").alias("level"), *[c.alias(x) for x, c in zip("ijk", zcode.coordinates(F.col("z")), strict=True)])


def relaxed_oversample(spark: SparkSession, model, depth: int, cube_level: int, schedule: list[tuple[int, int]], parts: int | None = None) -> DataFrame:
    """Coarser samples below some depths (see ``relaxed_lattice``). A coarse sample is the model at the octant's lower corner."""
    return model(relaxed_lattice(spark, depth, cube_level, schedule, parts), depth).select("sub", "z", "level", "vp", "vs", "rho")
