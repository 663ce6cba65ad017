"""Constrained rank joins over streams of events.

The streaming answer for a window equals the batch answer on the window's rows,
late ones left out; replaying a table in slices is how that is tested.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

EVENT = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def slices(df: DataFrame, path: str, parts: int = 4) -> None:
    """A table as files that a file source replays one by one, in time order."""
    df.repartitionByRange(parts, "ts").sortWithinPartitions("ts").write.mode("overwrite").parquet(path)


def replay(spark: SparkSession, path: str, schema: str = EVENT) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("latestFirst", False).parquet(path)


def windowed_counts(events: DataFrame, late: str = "1 hour", size: str = "1 day", slide: str | None = None) -> DataFrame:
    """Events, value sum and largest value per tumbling or sliding window and type."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    grouped = events.withWatermark("ts", late).groupBy(window.alias("w"), "event_type")
    return grouped.agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"), F.max("value").alias("top")).select(
        F.col("w.start").alias("start"), "event_type", "n", "cents", "top"
    )


def fed(spark: SparkSession, parts: list[DataFrame], make: Callable[[DataFrame], DataFrame], path: str, schema: str = EVENT) -> DataFrame:
    """The rows that the stream ``make(source)`` appends when ``parts`` arrive one after the other.

    Each part is a file of the source and is drained before the next one comes,
    so that the watermark of one part decides what is late in the next.
    """
    kind = None
    spark.createDataFrame([], schema).write.parquet(f"{path}/in")
    for part in parts:
        part.coalesce(1).write.mode("append").parquet(f"{path}/in")
        stream = make(spark.readStream.schema(schema).parquet(f"{path}/in"))
        kind = stream.schema
        writer = stream.writeStream.outputMode("append").trigger(availableNow=True).option("checkpointLocation", f"{path}/checkpoint")
        writer.foreachBatch(lambda df, k: df.write.mode("append").parquet(f"{path}/out")).start().awaitTermination()
    return spark.read.schema(kind).parquet(f"{path}/out")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    grouped = events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("s"))
    return grouped.agg(F.count("*").alias("n")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def pairs_within(clicks: DataFrame, views: DataFrame, hours: int, most_cents: int, late: str = "1 hour") -> DataFrame:
    """Click and view of one user, the view at most ``hours`` later, value sum bounded.

    Works on streams and on tables: both sides are watermarked and the time
    condition lets old state go.
    """
    cents = F.round(F.col("value") * 100).cast("long")
    left = clicks.select("user_id", F.col("event_id").alias("tid_1"), F.col("ts").alias("ts_1"), cents.alias("a_1")).where(F.col("a_1") <= most_cents)
    right = views.select(F.col("user_id").alias("user_2"), F.col("event_id").alias("tid_2"), F.col("ts").alias("ts_2"), cents.alias("a_2")).where(F.col("a_2") <= most_cents)
    if clicks.isStreaming:
        left, right = left.withWatermark("ts_1", late), right.withWatermark("ts_2", late)
    near = (F.col("user_id") == F.col("user_2")) & (F.col("ts_2") >= F.col("ts_1")) & (F.col("ts_2") <= F.col("ts_1") + F.make_interval(hours=F.lit(hours)))
    return left.join(right, near).where(F.col("a_1") + F.col("a_2") <= most_cents).select("tid_1", "tid_2", (F.col("a_1") + F.col("a_2")).alias("cents"))


class BestPairs(StatefulProcessor):
    """Per key, the k best click and view pairs whose value sum stays in bounds.

    State is the k-skyband of each side in (value of the second, cents), so it
    stays small however long the stream runs.
    """

    def __init__(self, k: int, most_cents: int):
        self.k, self.most = k, most_cents

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.rows = handle.getListState("rows", "side int, tid long, v long, a long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer) -> Iterator[pd.DataFrame]:
        held = [tuple(r) for r in self.rows.get()]
        for pdf in rows:
            held += [(int(s), int(t), int(v), int(a)) for s, t, v, a in zip(pdf["side"], pdf["tid"], pdf["v"], pdf["a"]) if a <= self.most]
        kept = [r for side in (0, 1) for r in self._skyband(sorted((x for x in held if x[0] == side), key=lambda x: (-x[2], x[1])))]
        if kept:
            self.rows.put(kept)
        else:
            self.rows.clear()
        left, right = ([r for r in kept if r[0] == s] for s in (0, 1))
        pairs = [(x[2] + y[2], x[1], y[1]) for x in left for y in right if x[3] + y[3] <= self.most]
        top = sorted(pairs, key=lambda p: (-p[0], *p[1:]))[: self.k]
        yield pd.DataFrame({"j": [key[0]] * len(top), "score": [p[0] for p in top], "tid_1": [p[1] for p in top], "tid_2": [p[2] for p in top]})

    def _skyband(self, rows: list[tuple]) -> list[tuple]:
        kept: list[tuple] = []
        for r in rows:
            if sum(x[3] <= r[3] for x in kept) < self.k:
                kept.append(r)
        return kept

    def close(self) -> None:
        pass


def best_pairs(rows: DataFrame, k: int, most_cents: int) -> DataFrame:
    """``rows``: j, side (0 or 1), tid, v, a.  Emits a key's current best pairs on each change."""
    return rows.groupBy("j").transformWithStateInPandas(BestPairs(k, most_cents), "j long, score long, tid_1 long, tid_2 long", "Update", "none")
