"""Around the methods: succession edges as streams, windows, state, live scores, re-alignment by window."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def read_events(spark: SparkSession, path: str, schema: T.StructType | None = None, files: int | None = None) -> DataFrame:
    """Events as a stream from Parquet files, ts as a timestamp."""
    r = spark.readStream.schema(schema or spark.read.parquet(path).schema)
    if files:
        r = r.option("maxFilesPerTrigger", files)
    return r.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, size: str = "1 day", late: str | None = None) -> DataFrame:
    """Events and value by window and type; late: how long a window waits (streams)."""
    e = events.withWatermark("ts", late) if late else events
    return e.groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(events: DataFrame, size: str = "2 days", every: str = "1 day", late: str | None = None) -> DataFrame:
    e = events.withWatermark("ts", late) if late else events
    return e.groupBy(F.window("ts", size, every).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "1 hour", late: str | None = None) -> DataFrame:
    e = events.withWatermark("ts", late) if late else events
    return e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def user_gaps(events: DataFrame) -> DataFrame:
    """user_id, event_id, gap_s since the user's event before; the state holds one timestamp a user."""

    def run(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        out = []
        for e, t in zip(rows["event_id"], rows["ts"], strict=True):
            now = t.timestamp()
            out.append((key[0], e, None if last is None else now - last))
            last = now if last is None else max(last, now)
        state.update((last,))
        yield pd.DataFrame(out, columns=["user_id", "event_id", "gap_s"])

    return events.select("user_id", "event_id", "ts").groupBy("user_id").applyInPandasWithState(run, "user_id long, event_id long, gap_s double", "last double", "append", "NoTimeout")


def live_conserved(edges: DataFrame, mapping: DataFrame, b: DataFrame) -> DataFrame:
    """A stream of edges (src, dst) with the ends' images and whether they are an edge of B."""
    m = mapping.select("u", "v")
    moved = edges.join(m.toDF("src", "p"), "src").join(m.toDF("dst", "q"), "dst").select("src", "dst", F.least("p", "q").alias("src_b"), F.greatest("p", "q").alias("dst_b"))
    known = b.select(F.col("src").alias("src_b"), F.col("dst").alias("dst_b"), F.lit(True).alias("kept"))
    return moved.join(known, ["src_b", "dst_b"], "left").withColumn("kept", F.coalesce("kept", F.lit(False)))


def realigned(stream: DataFrame, step: Callable[[DataFrame, int], None], checkpoint: str):
    """Calls step with each micro-batch, in order; step may align it with the batch before, starting from its mapping."""
    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def realignment(folder: str, cfg=None) -> Callable[[DataFrame, int], None]:
    """A step for realigned(): aligns the edges (src, dst) of each micro-batch with those of the batch before.

    Under folder, which all executors must share, edges/k holds the batch and mapping/k the map
    from batch k - 1 to k.  The map before is put among the candidates (a warm start) where both ends
    are still there.  A batch that is run again reads and writes the same folders.
    """

    def step(batch: DataFrame, k: int) -> None:
        from ..plans import alignment
        from ..sources.tables import canonical

        read = batch.sparkSession.read.parquet
        canonical(batch).write.mode("overwrite").parquet(f"{folder}/edges/{k}")
        if k == 0:
            return
        a, b = read(f"{folder}/edges/{k - 1}"), read(f"{folder}/edges/{k}")
        va, vb = alignment.vertices_of(a), alignment.vertices_of(b)
        prior = None
        if k > 1:
            prior = read(f"{folder}/mapping/{k - 1}").join(va.toDF("u"), "u", "left_semi").join(vb.toDF("v"), "v", "left_semi")
        alignment.align(a, b, cfg, va, vb, prior=prior).mapping.write.mode("overwrite").parquet(f"{folder}/mapping/{k}")

    return step


def late_rows(query) -> int:
    """Rows that a stream's state operators have dropped behind the watermark; a window's rows are counted after each
    task has summed its own."""
    return sum(s.numRowsDroppedByWatermark for p in query.recentProgress for s in p.stateOperators)
