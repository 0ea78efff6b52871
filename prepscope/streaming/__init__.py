"""Drift of group ratios on a stream.  Every function takes and gives streaming DataFrames; ``finish`` runs one over the files there are."""

from __future__ import annotations

import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import shared_dir


def read(spark: SparkSession, folder: str, pattern: str, ts: str = "ts", schema=None, files_per_trigger: int = 64) -> DataFrame:
    """Parquet files of a folder as a stream; the event time becomes a TIMESTAMP, as watermarks want it."""
    schema = schema or spark.read.parquet(f"{folder}/{pattern}").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", pattern).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return raw.withColumn(ts, F.col(ts).cast("timestamp"))


def with_watermark(stream: DataFrame, ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    return stream.withWatermark(ts, delay)


def histogram(stream: DataFrame, column: str, window: str = "1 day", slide: str | None = None, ts: str = "ts") -> DataFrame:
    """(start, value, cnt) by tumbling or sliding windows."""
    w = F.window(ts, window, slide) if slide else F.window(ts, window)
    return stream.groupBy(w.alias("w"), F.col(column).alias("value")).agg(F.count("*").alias("cnt")).select(F.col("w.start").alias("start"), "value", "cnt")


def sessions(stream: DataFrame, gap: str, by: str, ts: str = "ts") -> DataFrame:
    """(by, start, cnt) by sessions that a gap ends."""
    return stream.groupBy(F.session_window(ts, gap).alias("w"), F.col(by)).agg(F.count("*").alias("cnt")).select(by, F.col("w.start").alias("start"), "cnt")


def step_bias(stream: DataFrame, column: str, predicate: str, window: str = "1 day", ts: str = "ts") -> DataFrame:
    """Counts before and after a filter in one aggregate, so that no two streams need joining."""
    return stream.groupBy(F.window(ts, window).alias("w"), F.col(column).alias("value")).agg(F.count("*").alias("before"), F.count_if(F.coalesce(F.expr(predicate), F.lit(False))).alias("after")).select(F.col("w.start").alias("start"), "value", "before", "after")


def dedup(stream: DataFrame, key: str, ts: str = "ts", within: str = "1 hour") -> DataFrame:
    return stream.withWatermark(ts, within).dropDuplicatesWithinWatermark([key])


def restore(stream: DataFrame, static: DataFrame, on: str, static_key: str, column: str) -> DataFrame:
    """A sensitive column back from a batch table, by its key."""
    right = static.select(F.col(static_key).alias("__k"), F.col(column))
    return stream.join(right, F.col(on) == F.col("__k")).drop("__k")


def follow_ups(stream: DataFrame, by: str, kind: str, first: str, then: str, within: str = "1 hour", ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    """Pairs of an event and a later one of the same key, by two watermarked streams."""
    a = stream.where(F.col(kind) == first).select(F.col(by).alias("k"), F.col(ts).alias("t1"), F.col("event_id").alias("id1")).withWatermark("t1", delay)
    b = stream.where(F.col(kind) == then).select(F.col(by).alias("k2"), F.col(ts).alias("t2"), F.col("event_id").alias("id2")).withWatermark("t2", delay)
    return a.join(b, F.expr(f"k = k2 AND t2 >= t1 AND t2 <= t1 + INTERVAL {within}")).select("k", "id1", "id2")


def running_counts(stream: DataFrame, key: str, value: str, timeout_ms: int = 0) -> DataFrame:
    """(key, value, cnt) since the start of the stream: state of our own per key, one entry for each value.

    With ``timeout_ms``, a key that has had no rows for so long loses its state, and starts anew; for streams that go on, as ``finish`` would wait for the timers.
    """
    import json

    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def fn(k, pdfs, state):
        if state.hasTimedOut:
            state.remove()
            return
        seen = json.loads(state.get[0]) if state.exists else {}
        for pdf in pdfs:
            for v, n in pdf["value"].value_counts().items():
                seen[v] = seen.get(v, 0) + int(n)
        state.update((json.dumps(seen),))
        if timeout_ms:
            state.setTimeoutDuration(timeout_ms)
        yield pd.DataFrame({"key": [k[0]] * len(seen), "value": list(seen), "cnt": list(seen.values())})

    flat = stream.select(F.col(key).cast("long").alias("key"), F.col(value).cast("string").alias("value"))
    return flat.groupBy("key").applyInPandasWithState(fn, "key long, value string, cnt long", "seen string", "update", GroupStateTimeout.ProcessingTimeTimeout if timeout_ms else GroupStateTimeout.NoTimeout)


def drift(batch: DataFrame, reference: DataFrame, threshold: float) -> DataFrame:
    """(start, value, ratio, reference, change, drifted) of windowed counts against reference ratios (value, ratio); both are compact."""
    from pyspark.sql import Window

    total = F.sum("cnt").over(Window.partitionBy("start"))
    now = batch.withColumn("ratio", F.col("cnt").cast("double") / total)
    ref = F.broadcast(reference.select(F.col("value").alias("__v"), F.col("ratio").alias("reference")))
    out = now.join(ref, F.col("value").eqNullSafe(F.col("__v")), "left").drop("__v", "cnt")
    change = F.col("ratio") - F.coalesce("reference", F.lit(0.0))
    return out.withColumn("change", change).withColumn("drifted", F.abs(change) >= threshold)


def finish(stream: DataFrame, mode: str = "complete", label: str = "stream", each=None) -> DataFrame:
    """Run over all files there are, in small batches, and return the result table.

    'complete' keeps the last batch's table; 'append' and 'update' collect all batches.  A batch that is run again replaces what it wrote.
    """
    spark = stream.sparkSession
    root = f"{shared_dir(spark)}/prepscope/{label}-{uuid.uuid4().hex}"
    seen: list[int] = []

    def write(df: DataFrame, batch: int) -> None:
        (each(df) if each else df).write.mode("overwrite").parquet(f"{root}/out/batch={batch}")
        seen.append(batch)

    stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start().awaitTermination()
    if not seen:
        return spark.createDataFrame([], stream.schema)
    paths = [f"{root}/out/batch={b}" for b in ([max(seen)] if mode == "complete" else sorted(set(seen)))]
    return spark.read.parquet(*paths)


def kinds(spark: SparkSession, sequence: Sequence[str]) -> DataFrame:
    return spark.createDataFrame([(s,) for s in sequence], "value string")
