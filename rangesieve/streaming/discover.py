"""Range motifs over a stream.

A micro-batch goes through the three stages of the batched mode: copies inside it collapse, the slots
are looked up in the state of its start, the counts choose a set and its marks are added. Spark runs one
micro-batch of a query at a time, so a batch waits until the one before has written its marks. Every
folder has the number of its batch and none of its own or a later number is read, so a replayed batch
writes equal files.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.filters import membership_state, merge_states
from ..operators.motifs import ASSIGNED, EMPTY_STATE, batch_step
from ..sources.tables import scratch_dir
from ..spec import FilterSpec


class MicroBatchMotifs:
    """foreachBatch function over (record_id, o, slots): answers/batch=b, and the whole state as state/v=b.

    Null slots mark nothing and give no answer. An empty batch repeats the state.
    """

    def __init__(self, spark: SparkSession, spec: FilterSpec, exemplars: DataFrame | None = None, pp: bool = True, path: str | None = None):
        self.spec, self.pp = spec, pp
        self.path = path or scratch_dir(spark, "stream-motifs")
        first = spark.createDataFrame([], EMPTY_STATE) if exemplars is None else membership_state(exemplars)
        first.write.mode("overwrite").parquet(f"{self.path}/state/v=-1")

    def state(self, spark: SparkSession, number: int) -> DataFrame:
        return spark.read.schema(EMPTY_STATE).parquet(f"{self.path}/state/v={number}")

    def __call__(self, batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        state = self.state(spark, number - 1)
        # every set that was opened has marks, so the state tells how many there are
        opened = int(state.agg(F.bit_or("members")).first()[0] or 0).bit_length()
        part = batch.select("record_id", "o", "slots").where("slots is not null")
        answers, delta, _ = batch_step(part, state, opened, self.spec, self.pp)
        answers.write.mode("overwrite").parquet(f"{self.path}/answers/batch={number}")
        merge_states(state, delta).write.mode("overwrite").parquet(f"{self.path}/state/v={number}")

    def answers(self, spark: SparkSession) -> DataFrame:
        return spark.read.schema(ASSIGNED).parquet(f"{self.path}/answers/*")
