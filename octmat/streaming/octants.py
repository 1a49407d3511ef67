"""The stack as a stateful stream, and windows over events."""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from octmat.functions.threshold import PROPS, Thresholds
from octmat.operators.rounds import build_seam
from octmat.operators.stack import SCHEMA, Stack, _frame
from octmat.sources.shared import shared_dir, table, written

SAMPLE = "sub long, z long, level int, vp double, vs double, rho double"


def build_stream(samples: DataFrame, th: Thresholds, cube_level: int, depth: int) -> DataFrame:
    """Octants within cubes from a stream of samples (a cube's samples come in Z-order of batches, in any order within a batch).

    The state of a cube is its stack, at most seven entries a level and those of the last group, and the next cell; a cube that is
    complete leaves no state. Samples of cells already passed are late and dropped.
    """
    size = 8 ** (depth - cube_level)

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState):
        stack = Stack(th, depth, cube_level)
        at = key[0] * size
        if state.exists:
            wait, at = json.loads(state.get[0])
            stack.wait = [(z, level, tuple(v)) for z, level, v in wait]
        rows = pd.concat(list(frames)).sort_values("z")
        out = []
        for z, level, *values in rows[["z", "level", *PROPS]].itertuples(index=False, name=None):
            if z >= at:
                out += stack.push(z, level, tuple(None if v != v else v for v in values))
                at = z + 8 ** (depth - level)
        if at == (key[0] + 1) * size:
            out += stack.flush()
            state.remove() if state.exists else None
        else:
            state.update((json.dumps([stack.wait, at]),))
        yield _frame(out)

    return samples.groupBy("sub").applyInPandasWithState(step, SCHEMA, "state string", "append", GroupStateTimeout.NoTimeout)


def _in_batches(df: DataFrame, batch: str, batches: int, path: str, by: str | None = None) -> int:
    """Writes ``df`` as files, those of each batch behind those of the batch before, as a stream reads them. Gives the files of a batch at most."""
    df = written(df, "replay")
    files = df.sparkSession.sparkContext.defaultParallelism
    for p in range(batches):
        part = df.where(F.col(batch) == p).drop(batch)
        part = part.repartition(files, by) if by else part.repartition(files)
        part.write.mode("append").parquet(f"{path}/batch={p}")
    return files


def replay(samples: DataFrame, th: Thresholds, cube_level: int, depth: int, parts: int = 2) -> DataFrame:
    """The samples as a stream of files in the shared folder, in ``parts`` batches in Z-order, run to its end; a file holds whole cubes' shares of a batch."""
    spark = samples.sparkSession
    base = f"{shared_dir(spark)}/octmat-stream-{uuid.uuid4().hex}"
    size = 8 ** (depth - cube_level)
    batch = F.call_function("div", (F.col("z") - F.col("sub") * size) * parts, F.lit(size))
    files = _in_batches(samples.select("sub", "z", "level", *PROPS, batch.alias("part")), "part", parts, f"{base}/in", "sub")
    stream = spark.readStream.schema(SAMPLE + ", batch int").option("maxFilesPerTrigger", files).parquet(f"{base}/in").drop("batch")
    out = build_stream(stream, th, cube_level, depth)
    q = out.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return build_seam(spark.read.schema(SCHEMA).parquet(f"{base}/out"), th, cube_level, depth)


def windows(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Counts and sums by window and type; rows behind the watermark are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def distinct_events(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def lookups(points: DataFrame, store: DataFrame, depth: int) -> DataFrame:
    """A stream of points against a store that stands still."""
    from octmat.operators.lookup import lookup_ancestors

    return lookup_ancestors(points, store, depth)


#: Batches in time order in which events are replayed, and of how many events one comes late.
BATCHES = 3
ONE_LATE_IN = 50


def event_windows(spark: SparkSession, sf_dir: str, late: bool = False) -> DataFrame:
    """Hourly windows over the events as a stream, run to its end; updates of a window replace each other by their count.

    The events come in BATCHES thirds of their time, so none is behind the watermark. With ``late`` those whose event_id ONE_LATE_IN divides come in one more batch
    at the end: of these the ones in windows that end at or before the watermark are dropped, that is ten minutes before the last event of the second third,
    as a batch drops by what the one before it knew.
    """
    base = f"{shared_dir(spark)}/octmat-stream-{uuid.uuid4().hex}"
    events = table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    ends = events.agg(F.min(F.unix_micros("ts")).alias("lo"), F.max(F.unix_micros("ts")).alias("hi"))
    part = F.call_function("div", (F.unix_micros("ts") - F.col("lo")) * BATCHES, F.col("hi") - F.col("lo") + 1)
    part = F.when(F.col("event_id") % ONE_LATE_IN == 0, BATCHES).otherwise(part) if late else part
    dealt = events.crossJoin(F.broadcast(ends)).withColumn("part", part).drop("lo", "hi")  # one row
    files = _in_batches(dealt, "part", BATCHES + late, f"{base}/in")
    stream = spark.readStream.schema(T.StructType([*events.schema.fields, T.StructField("batch", T.IntegerType())])).option("maxFilesPerTrigger", files).parquet(f"{base}/in").drop("batch")
    out = windows(stream).select(F.col("w.start").alias("start"), "event_type", "n", "cents")

    def keep(df: DataFrame, batch: int) -> None:
        df.write.mode("append").parquet(f"{base}/out")

    q = out.writeStream.foreachBatch(keep).option("checkpointLocation", f"{base}/state").outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination()
    got = spark.read.schema(out.schema).parquet(f"{base}/out")
    last = got.groupBy("start", "event_type").agg(F.max_by(F.struct("n", "cents"), "n").alias("x"))
    return last.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "x.n", "x.cents")
