"""Reading a written store by a box of cells, with pruning by directory and by code."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from octmat.operators import store


def read_box(spark: SparkSession, path: str, lo: tuple[int, int, int], hi: tuple[int, int, int]) -> DataFrame:
    """Octants of a written store that meet a box; directories of other prefixes and row groups of other codes are not read.

    Octants coarser than the prefix stand in the directory of their corner, so they are looked for by their few levels.
    """
    from pyspark.sql import functions as F

    from octmat.functions import zcode

    meta = store.read_meta(spark, path)
    depth, up = meta["depth"], 3 * (meta["depth"] - meta["prefix_level"])
    first, last = store._z(lo, depth), store._z(tuple(x - 1 for x in hi), depth)
    bits = zcode.level_bits(depth)
    if any(a >= b for a, b in zip(lo, hi, strict=True)):
        return store.open_store(spark, path).select(*store.COLUMNS).limit(0)
    rows = store.open_store(spark, path)
    fine = rows.where((F.col("zprefix") >= first >> up) & (F.col("zprefix") <= last >> up))
    coarse = rows.where((F.col("zprefix") < first >> up) & (F.col("level") < meta["prefix_level"]))
    both = fine.unionByName(coarse).where(F.col("code") <= (last << bits) + (1 << bits) - 1)
    return store.box(both, lo, hi, depth).select(*store.COLUMNS)
