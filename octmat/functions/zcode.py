"""Locational codes as column expressions.

``z`` is the interleaving of a cell's coordinates at the finest level, first coordinate
first; an octant's ``z`` is that of its lower corner. A code is ``z`` with the level appended, so codes in order are the
tree in pre-order. All functions are built from shifts and masks and stay in generated code.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Shift and mask of each step that spreads bits for two and three dimensions: fixed values.
SPREAD = {
    2: ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)),
    3: ((32, 0x001F00000000FFFF), (16, 0x001F0000FF0000FF), (8, 0x100F00F00F00F00F), (4, 0x10C30C30C30C30C3), (2, 0x1249249249249249)),
}
WIDTH = {1: 62, 2: 31, 3: 21}


def level_bits(depth: int) -> int:
    return max(1, depth.bit_length())


def check_depth(depth: int, dims: int) -> None:
    if depth > WIDTH[dims] or dims * depth + level_bits(depth) > 63:
        raise ValueError(f"{dims} dimensions of depth {depth} need more than 63 bits; keep z and level apart or use fewer levels")


def _spread(c: Column, dims: int) -> Column:
    x = c.cast("long")
    for shift, mask in SPREAD.get(dims, ()):
        x = x.bitwiseOR(F.shiftleft(x, shift)).bitwiseAND(F.lit(mask))
    return x


def _gather(z: Column, dims: int) -> Column:
    if dims == 1:
        return z
    steps = SPREAD[dims]
    x = z.bitwiseAND(F.lit(steps[-1][1]))
    masks = [m for _, m in steps]
    full = (1 << WIDTH[dims]) - 1
    for (shift, _), wider in zip(reversed(steps), [*reversed(masks[:-1]), full], strict=True):
        x = x.bitwiseOR(F.shiftrightunsigned(x, shift)).bitwiseAND(F.lit(wider))
    return x


def interleave(coords: list[Column], depth: int) -> Column:
    """z of a cell at the finest level."""
    dims = len(coords)
    check_depth(depth, dims)
    z = F.lit(0).cast("long")
    for i, c in enumerate(coords):
        z = z.bitwiseOR(F.shiftleft(_spread(c, dims), dims - 1 - i))
    return z


def coordinates(z: Column, dims: int = 3) -> list[Column]:
    return [_gather(F.shiftrightunsigned(z, dims - 1 - i), dims) for i in range(dims)]


def encode(z: Column, level: Column | int, depth: int) -> Column:
    """The code of the octant at ``z`` and ``level``."""
    return F.shiftleft(z.cast("long"), level_bits(depth)).bitwiseOR((F.lit(level) if isinstance(level, int) else level).cast("long"))


def z_of(code: Column, depth: int) -> Column:
    return F.shiftrightunsigned(code, level_bits(depth))


def level_of(code: Column, depth: int) -> Column:
    return code.bitwiseAND(F.lit((1 << level_bits(depth)) - 1)).cast("int")


def decode(code: Column, depth: int, dims: int = 3) -> Column:
    """A code's address: lower corner and level."""
    names = "ijk"[:dims]
    return F.struct(*[c.cast("int").alias(n) for n, c in zip(names, coordinates(z_of(code, depth), dims), strict=True)], level_of(code, depth).alias("level"))


def clear_below(z: Column, level: Column | int, depth: int, dims: int = 3) -> Column:
    """z with the coordinate bits below ``level`` cleared."""
    if isinstance(level, int):
        return F.shiftleft(F.shiftright(z, dims * (depth - level)), dims * (depth - level))
    keep = F.expr("0") + (F.lit(depth) - level) * dims
    return F.call_function("shiftleft", F.call_function("shiftright", z, keep.cast("int")), keep.cast("int"))


def sibling_key(z: Column, level: Column | int, depth: int, dims: int = 3) -> Column:
    """What the 2**dims siblings of an octant have in common, with the level: z with its own digit cleared too."""
    return clear_below(z, level - 1, depth, dims)


def parent(z: Column, level: Column, depth: int, dims: int = 3) -> Column:
    return F.struct(sibling_key(z, level, depth, dims).alias("z"), (level - 1).cast("int").alias("level"))


def ancestors(z: Column, depth: int, dims: int = 3, levels: list[int] | None = None) -> Column:
    """Addresses of the octants that contain the cell ``z``, at ``levels`` (all by default), root first."""
    return F.array(*[F.struct(clear_below(z, n, depth, dims).alias("z"), F.lit(n).alias("level")) for n in (range(depth + 1) if levels is None else levels)])


def children(z: Column, level: Column, depth: int, dims: int = 3) -> Column:
    step = F.call_function("shiftleft", F.lit(1).cast("long"), ((F.lit(depth - 1) - level) * dims).cast("int"))
    return F.transform(F.sequence(F.lit(0), F.lit(2**dims - 1)), lambda c: F.struct((z + c * step).alias("z"), (level + 1).cast("int").alias("level")))


def siblings(z: Column, level: Column, depth: int, dims: int = 3) -> Column:
    return children(sibling_key(z, level, depth, dims), level - 1, depth, dims)


def edge_cells(level: Column, depth: int) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), (F.lit(depth) - level).cast("int"))


def cells(level: Column, depth: int, dims: int = 3) -> Column:
    """How many finest cells an octant of ``level`` covers."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), ((F.lit(depth) - level) * dims).cast("int"))


def z_end(z: Column, level: Column, depth: int, dims: int = 3) -> Column:
    """One past the last finest cell of an octant: it covers [z, z_end)."""
    return z + cells(level, depth, dims)


def contains(z: Column, level: Column, other_z: Column, other_level: Column, depth: int, dims: int = 3) -> Column:
    """Whether the octant (z, level) is the other one or an ancestor of it."""
    return (level <= other_level) & (other_z >= z) & (other_z < z_end(z, level, depth, dims))


def z_walk(spark: SparkSession, start: int, n: int, dims: int = 3, parts: int | None = None) -> DataFrame:
    """The next ``n`` cells from ``start`` along the Z-order, with their coordinates."""
    df = spark.range(start, start + n, 1, parts) if parts else spark.range(start, start + n)
    return df.select(F.col("id").alias("z"), *[c.cast("int").alias(name) for name, c in zip("ijk", coordinates(F.col("id"), dims), strict=False)])
