"""Event-time operators for user queries on streams."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery, StreamingQueryListener


def with_event_time(df: DataFrame, col: str = "ts", delay: str = "1 hour") -> DataFrame:
    """The column as a timestamp, with a watermark."""
    return df.withColumn(col, F.col(col).cast("timestamp")).withWatermark(col, delay)


def tumbling(df: DataFrame, size: str, by: Sequence[str] = (), col: str = "ts") -> DataFrame:
    return df.groupBy(F.window(col, size).alias("w"), *by).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), *by, "n")


def sliding(df: DataFrame, size: str, slide: str, by: Sequence[str] = (), col: str = "ts") -> DataFrame:
    return df.groupBy(F.window(col, size, slide).alias("w"), *by).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), *by, "n")


def sessions(df: DataFrame, gap: str, by: Sequence[str], col: str = "ts") -> DataFrame:
    return df.groupBy(F.session_window(col, gap).alias("w"), *by).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), *by, "n")


def enrich(stream: DataFrame, dim: DataFrame, on: str) -> DataFrame:
    """Stream-static join."""
    return stream.join(dim, F.expr(on))


def interval_join(a: DataFrame, b: DataFrame, key: str, within: str, col: str = "ts") -> DataFrame:
    """Rows of b at most ``within`` after a row of a with the same key; both sides need watermarks."""
    x, y = a.alias("a"), b.alias("b")
    return x.join(y, F.expr(f"a.{key} = b.{key} and b.{col} >= a.{col} and b.{col} <= a.{col} + interval {within}"))


def dedupe(stream: DataFrame, key: Sequence[str]) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(list(key))


def drain(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there, into a memory table, and return the table."""
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return df.sparkSession.table(name)


def dropped_late(query: StreamingQuery) -> int:
    """Rows dropped behind the watermark so far."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p["stateOperators"])


class ProgressListener(StreamingQueryListener):
    """Rows and seconds of every refresh."""

    def __init__(self) -> None:
        self.refreshes: list[tuple[int, int, float]] = []

    def onQueryStarted(self, event) -> None:
        pass

    def onQueryProgress(self, event) -> None:
        p = event.progress
        self.refreshes.append((p.batchId, p.numInputRows, p.durationMs.get("triggerExecution", 0) / 1000))

    def onQueryIdle(self, event) -> None:
        pass

    def onQueryTerminated(self, event) -> None:
        pass
