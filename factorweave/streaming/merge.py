"""Incremental integration: each micro-batch is a source, merged with the stored model factor-first."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..combine.factor_first import merged
from ..decompose.als import cp_als
from ..io.catalog import Catalog
from ..io.session import settle
from ..model.tensor import occurrence_tensor


class StreamingUnion:
    """foreachBatch target. The model of batch b is stored under "<name>@<b>": a repeated batch finds its
    result and does nothing, so replacing the current model is idempotent."""

    def __init__(self, spark: SparkSession, root: str, name: str, modes: dict, rank: int = 10, side: str = "left", **als):
        self.catalog, self.name, self.modes, self.rank, self.side, self.als = Catalog(spark, root), name, modes, rank, side, als

    def current(self):
        mine = self.catalog.list().filter(F.col("fingerprint").startswith(f"{self.name}@"))
        last = mine.agg(F.max(F.substring_index("fingerprint", "@", -1).cast("long"))).first()[0]
        return (last, None if last is None else self.catalog.get(f"{self.name}@{last}"))

    def process(self, batch: DataFrame, batch_id: int) -> None:
        last, model = self.current()
        if last is not None and batch_id <= last:
            return
        t = occurrence_tensor(batch, self.modes)
        t = t.with_cells(settle(t.cells))
        if t.cells.isEmpty():
            return
        own = cp_als(t, self.rank, **self.als)
        if model is not None:
            own = merged(model, own, self.side)[0]
        self.catalog.put(f"{self.name}@{batch_id}", own, t.names)


def daily_source(spark: SparkSession, path: str, schema, watermark: str = "1 day") -> DataFrame:
    """Events as a stream with event time; timestamp_ntz has no watermark, so it is cast."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def windowed_counts(events: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """(window start, user, type) cells of tumbling or sliding windows; late rows beyond the watermark are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.groupBy(w.alias("w"), "user_id", "event_type").count().select(F.col("w.start").alias("start"), "user_id", "event_type", "count")


def session_cells(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").count().select(F.col("w.start").alias("start"), "user_id", "count")


def without_repeats(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"])
