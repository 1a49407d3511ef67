"""The octree store: octants in Z-order in Parquet, read by ranges of z, and the edits on it."""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from octmat.functions import zcode
from octmat.functions.prefix import prefix_sum
from octmat.functions.threshold import PROPS, Thresholds
from octmat.operators.rounds import build_rounds
from octmat.sources.shared import written

COLUMNS = ("z", "level", *PROPS)


def coded(octants: DataFrame, depth: int) -> DataFrame:
    return octants.withColumn("code", zcode.encode(F.col("z"), F.col("level"), depth))


def prefix_for(rows: int, depth: int, rows_a_prefix: int) -> int:
    """The least level whose octants hold about ``rows_a_prefix`` of so many rows each; 1 at least."""
    level = 1
    while level < depth and rows > rows_a_prefix * 8**level:
        level += 1
    return level


#: Directories of a store at most: those of level 4.
MOST_PREFIX = 4


def write_store(octants: DataFrame, path: str, depth: int, prefix_level: int | None = None, files: int | None = None, rows_a_file: int = 4_000_000, mode: str = "overwrite", **meta) -> dict:
    """Sorted by code within files and files in Z-order; a directory for each octant of ``prefix_level``, by default as many as files are wanted. Gives the metadata, which stands beside the store as JSON.

    The octants are written as they come before anything is asked of them: the counts of levels and the ranges of files are taken from that table, so what makes them runs once.
    """
    spark = octants.sparkSession
    octants = written(octants.select(*COLUMNS), "octants")
    levels = {str(r.level): r.n for r in octants.groupBy("level").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most depth + 1 rows
    total = sum(levels.values())
    prefix_level = min(depth, MOST_PREFIX, prefix_for(total, depth, rows_a_file)) if prefix_level is None else prefix_level
    df = coded(octants, depth).withColumn("zprefix", F.shiftright("z", 3 * (depth - prefix_level)))
    df = df.repartitionByRange(files, "z") if files else df.repartitionByRange("z")
    df.sortWithinPartitions("code").write.mode(mode).option("maxRecordsPerFile", rows_a_file).partitionBy("zprefix").parquet(path)
    note = {"depth": depth, "prefix_level": prefix_level, "levels": levels, **meta}
    spark.createDataFrame([(json.dumps(note, sort_keys=True),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}.meta")
    return note


def read_meta(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(f"{path}.meta").first()[0])


def open_store(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def scan(store: DataFrame, depth: int, lo: int | None = None, hi: int | None = None, ordered: bool = False) -> DataFrame:
    """Octants whose corner lies in [lo, hi), by a range of codes that Parquet's statistics prune; pre-order if asked."""
    bits = zcode.level_bits(depth)
    if lo is not None:
        store = store.where(F.col("code") >= lo << bits)
    if hi is not None:
        store = store.where(F.col("code") < hi << bits)
    return store.orderBy("code") if ordered else store


def overlapping(octants: DataFrame, others: DataFrame, depth: int, dims: int = 3) -> DataFrame:
    """Those of ``others`` that contain, equal or lie inside some of ``octants``: equality on ancestors both ways, no range join."""
    up = lambda df: df.select(F.col("z").alias("oz"), F.col("level").alias("ol"), F.explode(zcode.ancestors(F.col("z"), depth, dims)).alias("a")).where("a.level <= ol").select("oz", "ol", "a.z", "a.level")
    inside = up(others).join(octants.select("z", "level"), ["z", "level"], "left_semi").select("oz", "ol")
    above = others.select(F.col("z").alias("oz"), F.col("level").alias("ol")).join(up(octants).select(F.col("z").alias("oz"), F.col("level").alias("ol")), ["oz", "ol"], "left_semi")
    return inside.unionByName(above).distinct().select(F.col("oz").alias("z"), F.col("ol").alias("level"))


def insert(store: DataFrame, octants: DataFrame, depth: int, dims: int = 3) -> DataFrame:
    """Both, if none of the new ones overlaps; else ValueError."""
    if not overlapping(store, octants, depth, dims).isEmpty():
        raise ValueError("an octant to insert overlaps one in the store")
    return store.select(*COLUMNS).unionByName(octants.select(*COLUMNS))


def delete(store: DataFrame, keys: DataFrame, depth: int, subtree: bool = False, dims: int = 3) -> DataFrame:
    """Without the octants of ``keys`` (z, level); with ``subtree`` without all below them too."""
    if not subtree:
        return store.join(keys, ["z", "level"], "left_anti")
    gone = overlapping(keys, store, depth, dims).join(keys.select(F.col("z").alias("kz"), F.col("level").alias("kl")), (F.col("kl") <= F.col("level")) & (zcode.clear_below(F.col("z"), F.col("kl"), depth, dims) == F.col("kz")), "left_semi")
    return store.join(gone, ["z", "level"], "left_anti")


def append(store: DataFrame, octants: DataFrame, depth: int, dims: int = 3) -> DataFrame:
    """Octants behind the last one of the store; ValueError if any stands before its end."""
    end = store.agg(F.max(zcode.z_end(F.col("z"), F.col("level"), depth, dims))).first()[0]
    least = octants.agg(F.min("z")).first()[0]
    if end is not None and least is not None and least < end:
        raise ValueError(f"cell {least} stands before the store's end {end}")
    return store.select(*COLUMNS).unionByName(octants.select(*COLUMNS))


def update(store: DataFrame, changes: DataFrame) -> DataFrame:
    """New values for octants that the store has; others of ``changes`` are left out."""
    new = changes.select("z", "level", F.lit(True).alias("__new"), *[F.col(p).alias(f"__{p}") for p in PROPS])
    joined = store.join(new, ["z", "level"], "left")
    return joined.select("z", "level", *[F.when(F.col("__new"), F.col(f"__{p}")).otherwise(F.col(p)).alias(p) for p in PROPS])


def split(store: DataFrame, keys: DataFrame, depth: int, dims: int = 3) -> DataFrame:
    """The octants of ``keys`` replaced by their children, which take their values."""
    hit = store.join(keys.select("z", "level"), ["z", "level"], "left_semi").where(F.col("level") < depth)
    kids = hit.select(F.explode(zcode.children(F.col("z"), F.col("level"), depth, dims)).alias("c"), *PROPS).select("c.z", "c.level", *PROPS)
    rest = store.join(keys.select("z", "level").where(F.col("level") < depth), ["z", "level"], "left_anti")
    return rest.select(*COLUMNS).unionByName(kids)


def recoalesce(store: DataFrame, th: Thresholds, depth: int, dims: int = 3) -> DataFrame:
    """Merges whatever is alike now, from the leaves as they stand."""
    return build_rounds(store.select(F.lit(0).cast("long").alias("sub"), *COLUMNS), th, depth, dims=dims, retire=True)


#: Octants of a block that one task puts in order.
ROWS_A_BLOCK = 1_000_000


def validate(store: DataFrame, depth: int, dims: int = 3, block_level: int | None = None) -> DataFrame:
    """One row: octants, overlaps, cells covered, and whether they cover the root, without overlaps, and lie on their grid.

    An octant overlaps if some octant before it in Z-order (by z, then level) ends behind its begin. That is the running maximum of ends: along each block of
    ``block_level`` (by default one for each million octants) by itself, and over the blocks by their greatest ends, one row each.
    """
    if block_level is None:
        block_level = min(depth, prefix_for(store.count(), depth, ROWS_A_BLOCK))
    end = zcode.z_end(F.col("z"), F.col("level"), depth, dims)
    rows = store.select("z", "level", end.alias("end"), F.shiftright("z", dims * (depth - block_level)).alias("block"))
    before = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    blocks = rows.groupBy("block").agg(F.max("end").alias("reached")).select("block", F.max("reached").over(before).alias("carried"))
    here = Window.partitionBy("block").orderBy("z", "level").rowsBetween(Window.unboundedPreceding, -1)
    seen = rows.join(blocks, "block").withColumn("reached", F.greatest("carried", F.max("end").over(here)))
    volume, overlaps = F.sum(F.col("end") - F.col("z")), F.coalesce(F.sum((F.col("reached") > F.col("z")).cast("int")), F.lit(0)).cast("long")
    return seen.agg(
        F.count(F.lit(1)).alias("octants"),
        overlaps.alias("overlaps"),
        volume.cast("long").alias("covered"),
        F.coalesce((volume == 1 << dims * depth) & (overlaps == 0), F.lit(False)).alias("covers"),
        F.coalesce(F.bool_and(zcode.clear_below(F.col("z"), F.col("level"), depth, dims) == F.col("z")), F.lit(True)).alias("aligned"),
    )


def box(store: DataFrame, lo: tuple[int, int, int], hi: tuple[int, int, int], depth: int) -> DataFrame:
    """Octants that meet the box [lo, hi) of cells: a range of z for pruning, then the exact test.

    The z of a cell grows with each coordinate, so an octant of the box begins no later than its last cell, and either no earlier than its first or around that one:
    at one of the corners of its ancestors. Both are plain tests of z, which a scan can push down.
    """
    first = _z(lo, depth)
    last = _z(tuple(x - 1 for x in hi), depth)
    corners = sorted({first >> 3 * up << 3 * up for up in range(depth + 1)})
    bounds = (F.col("z") <= last) & ((F.col("z") >= first) | F.col("z").isin(corners))
    edge = zcode.edge_cells(F.col("level"), depth)
    inside = None
    for c, a, b in zip(zcode.coordinates(F.col("z")), lo, hi, strict=True):
        test = (c < b) & (c + edge > a)
        inside = test if inside is None else inside & test
    return store.where(bounds & inside)


def _z(cell: tuple[int, ...], depth: int) -> int:
    z = 0
    for bit in range(depth - 1, -1, -1):
        for c in cell:
            z = z << 1 | (c >> bit & 1)
    return z


def slice_k(store: DataFrame, k: int, depth: int) -> DataFrame:
    n = 1 << depth
    return box(store, (0, 0, k), (n, n, k + 1), depth)


def profile(store: DataFrame, i: int, j: int, depth: int) -> DataFrame:
    """The column of octants below a point of the surface, from the top."""
    return box(store, (i, j, 0), (i + 1, j + 1, 1 << depth), depth).withColumn("k", zcode.coordinates(F.col("z"))[2])


def surface(store: DataFrame) -> DataFrame:
    """Octants that touch k = 0."""
    return store.where(zcode.coordinates(F.col("z"))[2] == 0)


def stiffness(vs: Column) -> Column:
    """Classes of a surface map: water where vs is 0, then softer and harder soils and rock."""
    return F.when(vs == 0, "water").when(vs < 500, "soft").when(vs < 1000, "firm").when(vs < 2000, "hard").otherwise("rock")


def segment(store: DataFrame, condition: Column) -> DataFrame:
    return store.where(condition)


def traverse(store: DataFrame, depth: int) -> DataFrame:
    """Every octant in pre-order with its place in the walk, from 0: ranges of codes are numbered where they are read, behind the sizes of those before."""
    dealt = coded(store.select(*COLUMNS), depth).repartitionByRange("code").withColumns({"range": F.spark_partition_id().cast("long"), "one": F.lit(1).cast("long"), "all": F.lit(0)})
    walk = prefix_sum(written(dealt, "walk"), ["all"], ["range"], [F.col("code")], "one", "place")
    return walk.withColumn("place", F.col("place") - 1).drop("range", "one", "all")


def warm(store: DataFrame) -> DataFrame:
    """The store in memory, filled at once."""
    kept = store.persist()
    kept.count()
    return kept


def overlay(a: DataFrame, b: DataFrame, depth: int, dims: int = 3) -> DataFrame:
    """The common refinement of two octrees: (z, level, a_*, b_*) of the finer leaf wherever both have one.

    A leaf meets the leaf of the other that contains it by equality on its ancestors; leaves equal in both come once.
    """

    def inside(fine: DataFrame, coarse: DataFrame, names: tuple[str, str], strict: bool) -> DataFrame:
        up = fine.select("z", "level", *[F.col(p).alias(f"{names[0]}_{p}") for p in PROPS], F.explode(zcode.ancestors(F.col("z"), depth, dims)).alias("u"))
        up = up.where(F.col("u.level") < F.col("level") if strict else F.col("u.level") <= F.col("level"))
        other = coarse.select(F.col("z").alias("oz"), F.col("level").alias("ol"), *[F.col(p).alias(f"{names[1]}_{p}") for p in PROPS])
        return up.join(other, (F.col("u.z") == F.col("oz")) & (F.col("u.level") == F.col("ol"))).select("z", "level", *[f"{n}_{p}" for n in ("a", "b") for p in PROPS])

    return inside(a, b, ("a", "b"), False).unionByName(inside(b, a, ("b", "a"), True))


def export(store: DataFrame, path: str, depth: int, form: str = "csv") -> None:
    """Addresses and values as CSV or JSON lines for tools outside, in Z-order within files."""
    i, j, k = zcode.coordinates(F.col("z"))
    df = store.select(i.alias("i"), j.alias("j"), k.alias("k"), "level", zcode.edge_cells(F.col("level"), depth).alias("edge"), *PROPS, "z").sortWithinPartitions("z", "level").drop("z")
    (df.write.mode("overwrite").option("header", True).csv if form == "csv" else df.write.mode("overwrite").json)(path)


def common(a: DataFrame, b: DataFrame) -> DataFrame:
    """Octants that both stores have, values and all."""
    return a.select(*COLUMNS).intersect(b.select(*COLUMNS))


def changed(a: DataFrame, b: DataFrame) -> DataFrame:
    """Octants of ``a`` that ``b`` hasn't, values compared."""
    return a.select(*COLUMNS).exceptAll(b.select(*COLUMNS))
