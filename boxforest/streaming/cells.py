"""Cell tables over streams of points: windowed counts, late rows, upkeep of a stored table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.cells import cell_number, cell_table
from ..operators.kernel import Grid
from ..sources.catalog import merge_cells

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, schema: str = EVENTS) -> DataFrame:
    """New files of a folder as a stream of (ts, event_id, user_id, value)."""
    raw = spark.readStream.schema(schema).parquet(path)
    return raw.select(F.col("ts").cast("timestamp").alias("ts"), "event_id", "user_id", F.col("value").cast("double").alias("x0"))


def cell_counts(stream: DataFrame, lo: float, hi: float, g: int, window: str, slide: str | None = None, session_gap: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """(window, c0, cnt): counts per cell of x0 in tumbling, sliding or session windows; rows later than
    ``delay`` behind the newest are dropped by the watermark."""
    w = F.session_window("ts", session_gap) if session_gap else F.window("ts", window, slide) if slide else F.window("ts", window)
    return stream.withWatermark("ts", delay).groupBy(w.alias("w"), cell_number(F.col("x0"), lo, hi, g).alias("c0")).agg(F.count("*").alias("cnt"))


def run_to_memory(df: DataFrame, name: str, checkpoint: str, mode: str = "complete") -> DataFrame:
    """Runs the stream over what is there and gives the result."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def maintain(stream: DataFrame, d: int, grid: Grid, path: str, checkpoint: str) -> int:
    """Keeps the cell table at ``path`` (one version per batch, the last is current); returns that version.

    Counts are additive and extremes monotone, so a batch is merged without the old points; repeating a
    batch after a failure writes the same version again.
    """
    seen = [0]

    def batch(df: DataFrame, number: int) -> None:
        new = cell_table(df, d, grid)
        if number > 0:
            new = merge_cells(df.sparkSession.read.parquet(f"{path}/v{number}"), new, d)
        new.write.mode("overwrite").parquet(f"{path}/v{number + 1}")
        seen[0] = number + 1

    q = stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return seen[0]


def drifted(e_rel_now: float, e_rel_built: float, factor: float = 2.0) -> bool:
    """Whether the error on a probe set has grown so far that the histogram should be built anew."""
    return e_rel_now > factor * max(e_rel_built, 1e-3)
