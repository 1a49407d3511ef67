"""Accuracy and cost measures."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from octmat.functions import zcode
from octmat.functions.threshold import PROPS
from octmat.operators.lookup import lookup_ancestors

#: SNR from which lossy images count as good.
GOOD_DB = 25.0


def decibels(ratio: Column) -> Column:
    return F.round(10 * F.log10(ratio), 6)


def rates() -> list[Column]:
    """samples, and mse, snr_db and psnr_db of each property, from n, the weight w and sums of squared errors e_*, of squares q_* and the largest square m_*."""
    out = [F.col("n").alias("samples")]
    for p in PROPS:
        mse = F.col(f"e_{p}") / F.col("w")
        wrong = F.when(mse > 0, mse)
        out += [F.round(mse, 6).alias(f"mse_{p}"), decibels(F.col(f"q_{p}") / F.col("w") / wrong).alias(f"snr_{p}"), decibels(F.col(f"m_{p}") / wrong).alias(f"psnr_{p}")]
    return out


def errors(samples: DataFrame, store: DataFrame, depth: int, weight: str = "octant", levels: list[int] | None = None) -> DataFrame:
    """One row: samples, and for each property mse, snr_db and psnr_db of stored against sampled values.

    For samples and a store from anywhere; a store that is being built has them from ``local.build_errors`` without a join. The mean is over
    sampled octants (``octant``) or over finest cells (``volume``, for relaxed sampling). Decibels are null for an error of zero. ``levels``, those that the store has,
    spare the others' ancestors.
    """
    w = F.lit(1.0) if weight == "octant" else zcode.cells(F.col("sl"), depth).cast("double")
    ref = samples.select("z", F.col("level").alias("sl"), *[F.col(p).alias(f"s_{p}") for p in PROPS])
    both = lookup_ancestors(ref, store, depth, levels)
    aggs = [F.count(F.lit(1)).alias("n"), F.sum(w).alias("w")]
    for p in PROPS:
        s, d = F.col(f"s_{p}"), F.col(p) - F.col(f"s_{p}")
        aggs += [F.sum(w * d * d).alias(f"e_{p}"), F.sum(w * s * s).alias(f"q_{p}"), F.max(s * s).alias(f"m_{p}")]
    return both.agg(*aggs).select(*rates())


def quality_ok(snr: Column, least: float = GOOD_DB) -> Column:
    """Null (no error at all) is good."""
    return F.coalesce(snr >= least, F.lit(True))


def compression(n_samples: int | Column, store: DataFrame) -> DataFrame:
    n = F.lit(n_samples) if isinstance(n_samples, int) else n_samples
    return store.agg(F.count(F.lit(1)).alias("stored")).select(n.cast("long").alias("sampled"), "stored", F.round(n / F.col("stored"), 6).alias("ratio"))


def histogram(store: DataFrame) -> DataFrame:
    return store.groupBy("level").agg(F.count(F.lit(1)).alias("n"))


def time_build(build: Callable[[], DataFrame], runs: int = 3) -> dict:
    """Wall-clock seconds of ``runs`` runs into the noop sink, and their mean."""
    took = []
    for _ in range(runs):
        began = time.monotonic()
        build().write.format("noop").mode("overwrite").save()
        took.append(time.monotonic() - began)
    return {"runs": took, "mean": sum(took) / len(took)}


def speedup(model_s: float, wall_s: float, cores: int) -> dict:
    """Model time over wall-clock, and that a core."""
    return {"speedup": model_s / wall_s, "efficiency": model_s / wall_s / cores}


def latency(answers: DataFrame, seconds: str = "model_s") -> DataFrame:
    """Mean and percentiles of the seconds a query took."""
    q = F.percentile_approx(seconds, [0.5, 0.9, 0.99])
    return answers.agg(F.count(F.lit(1)).alias("queries"), F.avg(seconds).alias("mean_s"), q[0].alias("p50_s"), q[1].alias("p90_s"), q[2].alias("p99_s"), F.max(seconds).alias("max_s"))


def shuffled_bytes(spark: SparkSession) -> int:
    """Bytes that the tasks of this application have written to shuffles so far: the difference around a run is what it moved."""
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty(30_000)
    executors = sc.statusStore().executorList(False)
    return sum(executors.apply(i).totalShuffleWrite() for i in range(executors.size()))


def cost_model(samples: int, depth: int, merges_by_level: dict[int, int] | None = None) -> dict:
    """Rows moved and reduce calls of the iterated group-by against the stack's, from the counts of merges a level."""
    merges = merges_by_level or {}
    rows, moved, calls = samples, 0, 0
    for level in range(depth, 0, -1):
        moved += rows
        calls += math.ceil(rows / 8)
        rows -= 7 * merges.get(level - 1, 0)
    return {"rounds": {"passes": depth, "rows_moved": moved, "reduce_calls": calls}, "stack": {"passes": 1, "rows_moved": 0, "pushes_at_most": samples + samples // 7}}
