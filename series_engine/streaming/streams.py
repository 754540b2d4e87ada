"""Streams of points: windows, clean-up, sliding subsequences and monitoring against an index."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.scratch import scratch_root

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Parquet files that arrive in a folder."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def windowed(events: DataFrame, length: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts and sums per user in tumbling or sliding windows."""
    span = F.window("ts", length, slide) if slide else F.window("ts", length)
    agg = events.withWatermark("ts", late).groupBy(span, "user_id").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return agg.select(F.col("window.start").alias("window_start"), F.col("window.end").alias("window_end"), "user_id", "n", F.round("total", 4).alias("total"))


def sessions(events: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    agg = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return agg.select(F.col("session_window.start").alias("window_start"), F.col("session_window.end").alias("window_end"), "user_id", "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def subsequences(events: DataFrame, n: int) -> DataFrame:
    """Every full window of ``n`` consecutive values per user: a ring of the last ``n - 1`` points is the state."""

    def push(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen, ring = state.get if state.exists else (0, [])
        ts, ids, new = (np.concatenate(x) for x in zip(*((f["ts"].to_numpy(), f["event_id"].to_numpy(), f["value"].to_numpy(float)) for f in frames)))
        new = new[np.lexsort((ids, ts))]
        held = np.concatenate([np.array(ring, float), new])
        seen += len(new)
        full = max(0, len(held) - n + 1)
        state.update((seen, held[len(held) - min(n - 1, len(held)) :].tolist()))
        if full:
            first = seen - len(held)
            rows = np.lib.stride_tricks.sliding_window_view(held, n)
            for lo in range(0, full, 4096):  # a bounded number of windows at a time
                part = rows[lo : lo + 4096]
                yield pd.DataFrame({"user_id": np.full(len(part), key[0]), "offset": np.arange(first + lo, first + lo + len(part)), "values": list(part)}, copy=False)

    # a group costs what its columns do
    return events.select("user_id", "ts", "event_id", "value").groupBy("user_id").applyInPandasWithState(push, "user_id long, offset long, values array<double>", "seen long, ring array<double>", "append", GroupStateTimeout.NoTimeout)


def interval_join(left: DataFrame, right: DataFrame, within: str) -> DataFrame:
    """Pairs of events of one user, the right one at most ``within`` after the left one."""
    a = left.withWatermark("ts", "1 hour").select(F.col("event_id").alias("left_id"), F.col("user_id").alias("left_user"), F.col("ts").alias("left_ts"))
    b = right.withWatermark("ts", "1 hour").select(F.col("event_id").alias("right_id"), F.col("user_id").alias("right_user"), F.col("ts").alias("right_ts"))
    return a.join(b, F.expr(f"left_user = right_user AND right_ts > left_ts AND right_ts <= left_ts + INTERVAL {within}")).select("left_id", "right_id")


def stage_in_order(events: DataFrame, slices: int = 4, files: int = 2, late: DataFrame | None = None) -> DataFrame:
    """A stream that gets ``events`` in ``slices`` of time, one per micro-batch, and ``late`` rows after all of them."""
    import uuid

    spark = events.sparkSession
    root = f"{scratch_root(spark)}/arrivals-{uuid.uuid4().hex}"
    at = F.col("ts").cast("timestamp").cast("double")
    cuts = events.select(at.alias("at")).stat.approxQuantile("at", [i / slices for i in range(1, slices)], 0.01)
    slice_of = sum((F.when(at >= c, 1).otherwise(0) for c in sorted(cuts)), F.lit(0))
    for k in range(slices):
        events.where(slice_of == k).repartition(files).write.mode("append").parquet(root)
    if late is not None:
        late.repartition(files).write.mode("append").parquet(root)
    return event_stream(spark, root, files)


def _nearest_of(q, n: int, w: int):
    """Kernel over windows: a task's nearest one of every query; windows with a point that is not finite are near to none."""
    import pyarrow as pa

    from ..functions.summarize import matrix, z_batch
    from ..plans.queues import PAIRS, stretches
    from ..plans.search import Nearest
    from ..plans.tiles import TILE, Held

    def kernel(batches):
        near, held = Nearest(1, np.full(len(q), np.inf)), Held(q.z, q.paa, n, w)
        for batch in stretches(batches, PAIRS // TILE):
            x = matrix(batch.column("values"), n)
            ok = np.isfinite(x).all(axis=1)
            z, ids = z_batch(x[ok]), batch.column("series_id").to_numpy()[ok]
            held.tighten(z, near.upto, 1)
            for i, j, d2 in held.near(z, near.upto):
                near.take_pairs(i, ids[j], d2)
        out = near.batch()
        yield pa.record_batch([pa.array(q.ids[out.column("qi").to_numpy()]), out.column("series_id"), out.column("d2")], names=["query_id", "series_id", "d2"])

    return kernel


def best_so_far(windows: DataFrame, queries: DataFrame, name: str = "best-so-far") -> DataFrame:
    """Nearest window yet of every query of a stated set, after each micro-batch of ``windows(user_id, offset, values)``.

    A batch's windows are written once and compared with a block of queries at a time, held in the tasks; every task
    gives its nearest one of each query, which the row of the batch before joins.
    -> ``query_id, series_id, distance`` after the last batch.
    """
    import uuid

    from ..plans.search import Queries
    from ..sources.scratch import materialize

    spark = windows.sparkSession
    root = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
    asked = materialize(queries.select("query_id", "values"), "asked")
    first = asked.select("values").first()
    n = len(first["values"]) if first else 0
    w = next((x for x in (8, 4, 2) if n % x == 0), 1)
    held: list[str] = []
    least = F.min(F.struct(F.round("d2", 9).alias("r"), "series_id", "d2")).alias("b")

    def update(batch: DataFrame, epoch: int) -> None:
        own = materialize(batch.select((F.col("user_id") * 1_000_000 + F.col("offset")).alias("series_id"), "values"), "arrived")
        path = f"{root}/epoch={epoch}"
        near = spark.read.parquet(held[-1]) if held else None
        for q in Queries.blocks(asked, n, w, True) if n else ():
            found = own.mapInArrow(_nearest_of(q, n, w), "query_id long, series_id long, d2 double")
            near = found if near is None else near.unionByName(found)
        if near is None:
            near = spark.createDataFrame([], "query_id long, series_id long, d2 double")
        near.groupBy("query_id").agg(least).select("query_id", "b.series_id", "b.d2").write.mode("overwrite").parquet(path)
        held.append(path)

    windows.writeStream.foreachBatch(update).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(held[-1]).select("query_id", "series_id", F.sqrt("d2").alias("distance"))


def run_to_table(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there now and returns its rows, written in the shared folder."""
    import uuid

    spark = stream.sparkSession
    root = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/state").outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{root}/out")

    def replace(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{root}/out/epoch={epoch}")

    q = stream.writeStream.foreachBatch(replace).option("checkpointLocation", f"{root}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.read.parquet(f"{root}/out")
    last = rows.agg(F.max("epoch")).first()[0]
    return rows.where(F.col("epoch") == last).drop("epoch")


def monitor(windows: DataFrame, index, k: int = 1, method: str = "hybrid", name: str = "monitor") -> DataFrame:
    """Every emitted window is a query against the index; ``user_id, offset, rnk, series_id, distance``."""
    import uuid

    from ..plans.search import knn
    from ..sources.scratch import materialize

    spark = windows.sparkSession
    root = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"

    def answer(batch: DataFrame, epoch: int) -> None:
        # written once: every job of a search would run the stream's state anew
        asked = materialize(batch.withColumn("query_id", F.col("user_id") * 1_000_000 + F.col("offset")), "arrived")
        near = knn(index, asked.select("query_id", "values"), k, method)
        near.join(asked.select("query_id", "user_id", "offset"), "query_id").drop("query_id").write.mode("overwrite").parquet(f"{root}/out/epoch={epoch}")

    q = windows.writeStream.foreachBatch(answer).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{root}/out").drop("epoch")
