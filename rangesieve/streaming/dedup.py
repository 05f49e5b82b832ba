"""Removal of redundant records from a stream.

A micro-batch is a batch of the one-set method: a slot was marked before a record if an earlier
batch marked it or if its first arrival inside the batch is earlier. Marking is idempotent, and a
batch only writes folders of its own number, so a replayed batch gives the same files.

Records are read once, in order of arrival: batch number, then the order column. Empty batches write
nothing. Slots must not be null; rows with null slots have no lanes and get no verdict.
"""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.hashing import slot_rows
from ..operators.redundancy import first_arrivals
from ..sources.tables import scratch_dir

BITMAP = 1 << 15


class MicroBatchDedup:
    """foreachBatch function: verdicts/batch=b, and the newly marked slots as state/delta=b.

    Every `compact_every` batches the deltas are merged into state/base=b, so a batch reads one base
    and a bounded number of deltas. Files of later or equal numbers are never read by a batch.
    """

    def __init__(self, spark: SparkSession, id_col: str, order: str, need: int, path: str | None = None, compact_every: int = 16):
        self.id_col, self.order, self.need, self.compact_every = id_col, order, need, compact_every
        self.path = path or scratch_dir(spark, "stream-dedup")
        self.kind = None

    def _versions(self, spark: SparkSession) -> dict[str, list[int]]:
        """Complete folders of each kind; a folder without Spark's success mark was cut off."""
        at = spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/state/*/_SUCCESS")
        found: dict[str, list[int]] = {"base": [], "delta": []}
        for f in at.getFileSystem(spark._jsc.hadoopConfiguration()).globStatus(at) or []:
            kind, number = re.fullmatch(r"(base|delta)=(\d+)", f.getPath().getParent().getName()).groups()
            found[kind].append(int(number))
        return found

    def marked(self, spark: SparkSession, before: int, base_before: int | None = None) -> DataFrame:
        """(lane, slot) marked by batches below `before`, from a base below `base_before`."""
        have = self._versions(spark)
        base = max((v for v in have["base"] if v < (before if base_before is None else base_before)), default=-1)
        paths = [f"{self.path}/state/base={base}"] if base >= 0 else []
        paths += [f"{self.path}/state/delta={v}" for v in sorted(have["delta"]) if base < v < before]
        if not paths:
            return spark.createDataFrame([], "lane int, slot long")
        return spark.read.schema("lane int, slot long").parquet(*paths)

    def __call__(self, batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        seen = self.marked(spark, number).withColumn("old", F.lit(True))
        rows = slot_rows(batch.withColumn("o", F.col(self.order)), self.id_col, "o")
        first = first_arrivals(rows, "o").join(seen, ["lane", "slot"], "left")
        new = f"{self.path}/state/delta={number}"
        first.where("old is null").select("lane", "slot").write.mode("overwrite").parquet(new)
        hit = (F.col("old").isNotNull() | (F.col("first") < F.col("o"))).cast("int")
        hits = rows.join(first, ["lane", "slot"]).groupBy(self.id_col).agg(F.sum(hit).cast("int").alias("hits"))
        hits.withColumn("redundant", F.col("hits") >= self.need).write.mode("overwrite").parquet(f"{self.path}/verdicts/batch={number}")
        if self.compact_every and number % self.compact_every == self.compact_every - 1:
            # a replay must not read the base that it writes
            self.marked(spark, number + 1, number).write.mode("overwrite").parquet(f"{self.path}/state/base={number}")

    def verdicts(self, spark: SparkSession, id_type: str = "bigint") -> DataFrame:
        kind = f"`{self.id_col}` {id_type}, hits int, redundant boolean"
        return spark.read.schema(kind).parquet(f"{self.path}/verdicts/*")


def lane_hits(stream: DataFrame, id_col: str, order: str) -> DataFrame:
    """(id, lane, hit) from bitmaps kept as streaming state, one of 32,768 bits for each (lane, bucket).

    The rows that one micro-batch sends to one bucket are held together; the trigger bounds them.
    Bits are one state value of 4,096 bytes, whatever the number of records behind them.
    """
    id_type, order_type = (stream.schema[c].dataType.simpleString() for c in (id_col, order))

    def run(key, batches, state: GroupState):
        bits = np.unpackbits(np.frombuffer(state.get[0], np.uint8)) if state.exists else np.zeros(BITMAP, np.uint8)
        rows = pd.concat(list(batches), ignore_index=True)
        first = rows.groupby("place")["o"].transform("min")
        hit = (bits[rows["place"].to_numpy()] == 1) | (first < rows["o"]).to_numpy()
        bits[rows["place"].to_numpy()] = 1
        state.update((np.packbits(bits).tobytes(),))
        yield pd.DataFrame({id_col: rows["id"], "lane": np.int32(key[0]), "hit": hit.astype(np.int32)})

    rows = slot_rows(stream.select(F.col(id_col).alias("id"), F.col(order).alias("o"), "slots"), "id", "o").select(
        "id", F.col("o").cast(order_type).alias("o"), "lane",
        F.floor(F.col("slot") / BITMAP).alias("bucket"), F.pmod("slot", F.lit(BITMAP)).cast("int").alias("place"),
    )
    return rows.groupBy("lane", "bucket").applyInPandasWithState(
        run, f"`{id_col}` {id_type}, lane int, hit int", "bits binary", "append", GroupStateTimeout.NoTimeout
    )


def exact_stream(stream: DataFrame, keys: list[str], ts: str | None = None, within: str | None = None) -> DataFrame:
    """Baseline: the first row of each key; with `within`, keys are forgotten after that time."""
    if within is None:
        return stream.dropDuplicates(keys)
    return stream.withWatermark(ts, within).dropDuplicatesWithinWatermark(keys)


def windowed_counts(stream: DataFrame, ts: str, delay: str, width: str) -> DataFrame:
    """(start, n) of event-time windows; rows of windows that ended before the watermark are left out."""
    counts = stream.withWatermark(ts, delay).groupBy(F.window(ts, width)).agg(F.count("*").alias("n"))
    return counts.select(F.col("window.start").alias("start"), "n")
