"""File feeds: slices of a table land one after another, and a stream takes up what has landed."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter

from ..sources.tables import scratch_dir


class Feed:
    """A Parquet folder read as a stream. Every play() restarts the query from its checkpoint."""

    def __init__(self, spark: SparkSession, schema, path: str | None = None):
        self.spark, self.schema = spark, schema
        self.path = path or scratch_dir(spark, "feed")
        self.checkpoint = scratch_dir(spark, "stream-checkpoint")

    def land(self, rows: DataFrame) -> None:
        rows.write.mode("append").parquet(self.path)

    def stream(self, files_per_trigger: int | None = None) -> DataFrame:
        reader = self.spark.readStream.schema(self.schema)
        if files_per_trigger:
            reader = reader.option("maxFilesPerTrigger", files_per_trigger)
        return reader.parquet(self.path)

    def play(self, slices: list[DataFrame], sink: Callable[[DataFrame], DataStreamWriter]) -> None:
        """Lands each slice and runs the stream until it has taken everything that is there."""
        for rows in slices:
            self.land(rows)
            query = sink(self.stream()).option("checkpointLocation", self.checkpoint).trigger(availableNow=True).start()
            query.awaitTermination()


def in_slices(df: DataFrame, key: Column, n: int) -> list[DataFrame]:
    """n slices of equal width in an integer key; they cover all rows (null keys: the first slice)."""
    lo, hi = df.agg(F.min(key), F.max(key)).first()
    if lo is None:
        return [df]
    cut = [lo + (hi - lo + 1) * i // n for i in range(n + 1)]
    place = F.coalesce(key, F.lit(lo))
    return [df.where((place >= cut[i]) & (place < cut[i + 1])) for i in range(n)]
