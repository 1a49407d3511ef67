"""Mixing sources to target weights by systematic sampling. DataFrame functions only.

Each source gets a target in words; a document's expected copies are its source's
target over its source's size. The expected copies are summed along the documents of
a source, largest first and then by doc_id, one random offset is added, and a document
is emitted once for each integer that the sum crosses.

Because the expected copies of a source are equal and the order runs down in size, the
words taken differ from the target by at most the size of the source's largest document.
"""

from __future__ import annotations

import math
import random

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from octmat.functions.prefix import prefix_sum
from octmat.sources.shared import table, written

#: One expected copy in the integer units in which copies are summed.
UNIT = 1 << 24
WEIGHTS = (5, 2, 1)
WORD = r"[^\x20\x09-\x0D]+"
#: Rows of one source and size that one task may order; more are dealt by ranges of doc_id.
ROWS_A_BUCKET = 1_000_000
#: Ranges of doc_id at most in which one source and size are dealt.
MOST_RANGES = 1000
#: Sources up to which one task orders them and their targets are broadcast; beyond it both go by shuffles.
MOST_BROADCAST = 50_000
MADE = ("size", "source_size", "target", "copies", "taken")


def offset_units(seed: int) -> int:
    return int(random.Random(seed).random() * UNIT)


def source_key(source: Column) -> Column:
    """Sorts sources by code point with null last, and is never null."""
    return F.coalesce(F.concat(F.lit("0"), source), F.lit("1"))


def _running(df: DataFrame, order: list[str], value: Column, out: str, wide: bool) -> DataFrame:
    """Adds the sum of ``value`` along ``order``, which has no ties: in one task, or by ranges that one task each adds up."""
    if not wide:
        return df.withColumn(out, F.sum(value).over(Window.orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)))
    dealt = written(df.repartitionByRange(*order).withColumns({"range": F.spark_partition_id().cast("long"), "one": F.lit(1), "value": value}), "ranges")
    return prefix_sum(dealt, ["one"], ["range"], [F.col(c) for c in order], "value", out).drop("range", "one", "value")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: tuple[int, int] = (3, 2), cap: int = 2, wide: bool = False) -> DataFrame:
    """(key, source_size) to (key, source_size, target), one row a source.

    ``share`` (a fraction) of all sizes is dealt by weight; no target is above ``cap`` times its
    source's size, and what is cut off goes to the others by weight. In the order of
    cap over weight, the sources at their cap are a prefix, so the level of the
    rest is the first, and so the largest, that does not exceed the next source's own ratio. ``wide`` is for more sources than one task should order.
    """
    up, down = share
    one = F.lit(1).cast("long")
    most = F.lit(cap) * F.col("source_size")
    ranked = _running(sizes, ["key"], one, "place", wide)
    ranked = ranked.withColumn("w", F.element_at(F.array(*map(F.lit, weights)), ((F.col("place") - 1) % len(weights) + 1).cast("int")).cast("long"))
    ranked = ranked.withColumn("ratio", most.cast("double") / F.col("w"))
    ranked = _running(_running(ranked, ["ratio", "key"], most, "up_to", wide), ["ratio", "key"], F.col("w"), "w_up_to", wide)
    ranked = ranked.crossJoin(F.broadcast(ranked.agg(F.sum("source_size").alias("all_size"), F.sum("w").alias("all_w"))))  # one row
    capped, left_w = F.col("up_to") - most, F.col("all_w") - F.col("w_up_to") + F.col("w")
    ranked = ranked.withColumn("level", (F.lit(up) * F.col("all_size") - F.lit(down) * capped).cast("double") / (F.lit(down) * left_w).cast("double"))
    level = ranked.agg(F.max(F.when(F.col("level") <= F.col("ratio"), F.col("level"))).alias("at"))  # one row
    ranked = ranked.crossJoin(F.broadcast(level))
    return ranked.select("key", "source_size", F.least(most.cast("double"), F.coalesce(F.col("w") * F.col("at"), F.lit(float("inf")))).alias("target"))


def _ranges(base: DataFrame, counts: DataFrame, most: int, rows_a_bucket: int) -> DataFrame:
    """``base`` with ``range`` and ``part``, by which one source and size are dealt; both are 0 unless they are too many for a task.

    Ranges end at quantiles of the ids there, so they suit ids of any spread; an id that is a quantile, as one on very
    many rows is, has a range of its own, and so has null. Rows there are dealt by the hash of their texts.
    """
    if most <= rows_a_bucket:
        return base.withColumns({"range": F.lit(0).cast("long"), "part": F.lit(0).cast("long")})
    hot = counts.where(F.col("n") > rows_a_bucket).withColumn("k", F.least(F.lit(MOST_RANGES), F.ceil(2 * F.col("n") / rows_a_bucket)))
    points = min(MOST_RANGES, math.ceil(2 * most / rows_a_bucket))
    cuts = base.join(F.broadcast(hot), ["key", "size"]).groupBy("key", "size", "k").agg(F.percentile_approx("doc_id", [i / points for i in range(1, points)]).alias("cuts"))
    thinned = F.array_distinct(F.transform(F.sequence(F.lit(1), (F.col("k") - 1).cast("int")), lambda i: F.get("cuts", F.floor(i * (points - 1) / F.col("k")).cast("int"))))
    # hot groups and their cuts are at most a few for each ``rows_a_bucket`` rows
    cuts = cuts.select("key", "size", F.filter(thinned, lambda c: c.isNotNull()).alias("cuts"), "k")
    rows = base.join(F.broadcast(cuts), ["key", "size"], "left")
    below = F.size(F.filter("cuts", lambda c: c < F.col("doc_id"))).cast("long")
    on = F.array_contains("cuts", F.col("doc_id"))
    rows = rows.withColumn("range", F.when(F.col("cuts").isNull(), 0).when(F.col("doc_id").isNull(), -1).otherwise(below * 2 + on.cast("long")))
    alike = F.col("doc_id").isNull() | on
    return rows.withColumn("part", F.when(F.col("cuts").isNotNull() & alike, F.pmod("tie", F.col("k"))).otherwise(0)).drop("cuts", "k")


def copied(base: DataFrame, weights: tuple[int, ...], share: tuple[int, int], cap: int, seed: int, rows_a_bucket: int) -> DataFrame:
    """``base`` (doc_id, key, size, tie and any others) with source_size, target and copies."""
    counts = written(base.groupBy("key", "size").agg(F.count(F.lit(1)).alias("n")), "counts")
    most, n_sources = counts.agg(F.coalesce(F.max("n"), F.lit(0)), F.count_distinct("key")).first()
    wide = n_sources > MOST_BROADCAST
    targets = source_targets(counts.groupBy("key").agg(F.sum(F.col("size") * F.col("n")).alias("source_size")), weights, share, cap, wide)
    per_word = F.col("target") / F.when(F.col("source_size") > 0, F.col("source_size").cast("double"))
    targets = targets.withColumn("each", F.coalesce(F.floor(per_word * UNIT), F.lit(0)).cast("long"))
    rows = _ranges(base, counts, most, rows_a_bucket).withColumn("down", -F.col("size"))
    rows = rows.join(targets if wide else F.broadcast(targets), "key")
    rows = prefix_sum(rows, ["key"], ["down", "range", "part"], [F.col("doc_id").asc_nulls_first(), F.col("tie")], "each", "upto")
    shift = offset_units(seed)
    crossed = F.expr(f"(upto + {shift}L) div {UNIT}L - (upto - each + {shift}L) div {UNIT}L")
    return rows.withColumn("copies", crossed).drop("key", "tie", "range", "part", "down", "each", "upto")


def _sized(docs: DataFrame, *others: Column) -> DataFrame:
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)).cast("long"), F.lit(0))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), source_key(F.col("source")).alias("key"), size.alias("size"), F.xxhash64("text").alias("tie"), *others)


def measures(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: tuple[int, int] = (3, 2), cap: int = 2, seed: int = 20, rows_a_bucket: int = ROWS_A_BUCKET) -> DataFrame:
    """(doc_id, size, source_size, target, copies, taken) of each row of ``docs`` (doc_id, text, source); texts are read once and not shuffled.

    Every row stays, with how often the mix takes it (0 up to ``cap``); ``taken`` is size times
    copies. Null texts have size 0; null sources are one source, the last; repeated rows
    count as separate documents, and those with one doc_id and size are ordered by a hash of their texts; a null doc_id stands first. An empty
    table gives an empty result. Reruns agree: the order and the offset depend on the rows and ``seed`` only.
    """
    out = copied(written(_sized(docs), "sizes"), weights, share, cap, seed, rows_a_bucket)
    return out.select("doc_id", "size", "source_size", "target", "copies", (F.col("size") * F.col("copies")).alias("taken"))


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: tuple[int, int] = (3, 2), cap: int = 2, seed: int = 20, rows_a_bucket: int = ROWS_A_BUCKET) -> DataFrame:
    """``docs`` (doc_id, text, source and any others) with what ``measures`` gives. Columns of the input that bear an output's name are replaced; all others stay."""
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns if c.lower() not in MADE])
    out = copied(_sized(docs, row.alias("row")), weights, share, cap, seed, rows_a_bucket)
    return out.select("row.*", "size", "source_size", "target", "copies", (F.col("size") * F.col("copies")).alias("taken"))


def emit(mixed: DataFrame) -> DataFrame:
    """One row for each copy that the mix takes, without the measures."""
    row = F.struct(*[F.col(f"`{c}`") for c in mixed.columns if c not in MADE])
    rows = mixed.where(F.col("copies") > 0).select(row.alias("row"), F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("copy"))
    return rows.select("row.*")


def oracle(seed: int = 20) -> str:
    return rf"""
WITH d AS (
  SELECT doc_id, coalesce('0' || source, '1') AS key,
         CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size
  FROM documents),
s AS (SELECT key, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY key),
w AS (SELECT key, source_size, [5, 2, 1][CAST((row_number() OVER (ORDER BY key) - 1) % 3 + 1 AS INT)] AS w FROM s),
r AS (SELECT *, CAST(2 * source_size AS DOUBLE) / w AS ratio, CAST(sum(source_size) OVER () AS BIGINT) AS all_size FROM w),
l AS (
  SELECT *, CAST(coalesce(sum(2 * source_size) OVER (ORDER BY ratio, key ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS capped,
         CAST(sum(w) OVER (ORDER BY ratio, key ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS BIGINT) AS left_w
  FROM r),
v AS (SELECT *, CAST(3 * all_size - 2 * capped AS DOUBLE) / CAST(2 * left_w AS DOUBLE) AS lev FROM l),
t AS (
  SELECT key, source_size, least(CAST(2 * source_size AS DOUBLE), coalesce(w * (SELECT max(lev) FROM v WHERE lev <= ratio), CAST('inf' AS DOUBLE))) AS target
  FROM v),
e AS (
  SELECT doc_id, size, source_size, target,
         CASE WHEN source_size > 0 THEN CAST(floor(target / source_size * {UNIT}) AS BIGINT) ELSE 0 END AS each,
         row_number() OVER (PARTITION BY d.key ORDER BY size DESC, doc_id NULLS FIRST) AS k
  FROM d JOIN t ON d.key = t.key)
SELECT doc_id, size, source_size, target,
       CAST(size * ((each * k + {offset_units(seed)}) // {UNIT} - (each * (k - 1) + {offset_units(seed)}) // {UNIT}) AS BIGINT) AS taken
FROM e"""


def op2(spark, sf_dir):
    return measures(table(spark, sf_dir, "documents").select("doc_id", "text", "source")).drop("copies")
