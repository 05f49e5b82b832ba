"""One object for users: removal of redundant records, known sets, discovery of sets, membership probes."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession

from .functions.hashing import sampled_slots
from .operators import filters, motifs, redundancy
from .spec import FilterSpec
from .streaming.dedup import MicroBatchDedup


class Sieve:
    """bit_at(p) gives bit p of a record as a boolean column, for example hashing.vector_bit("embedding")."""

    def __init__(self, spark: SparkSession, spec: FilterSpec, id_col: str, bit_at: Callable[[int], Column]):
        self.spark, self.spec, self.id_col, self.bit_at = spark, spec, id_col, bit_at

    def slots(self, df: DataFrame, *keep: str) -> DataFrame:
        return df.select(self.id_col, *keep, sampled_slots(self.spec, self.bit_at).alias("slots"))

    def dedup(self, df: DataFrame) -> DataFrame:
        """df without redundant records; the id is the order of arrival."""
        verdict = redundancy.near_dedup(self.slots(df), self.id_col, self.id_col, self.spec.need)
        return redundancy.survivors(df, verdict, self.id_col)

    def probe(self, known: DataFrame, df: DataFrame) -> DataFrame:
        """id, hits, near: whether each record of df is like a record of known."""
        return filters.near_query(filters.near_build(self.slots(known)), self.slots(df), self.id_col, self.spec.need)

    def assign(self, df: DataFrame, exemplars: DataFrame) -> DataFrame:
        """Set of each record, from exemplars with set_id."""
        return motifs.frozen(self._records(df), self.slots(exemplars, "set_id").select("set_id", "slots"), self.spec)

    def discover(self, df: DataFrame) -> DataFrame:
        """Sets found in strict order of the id, in one task."""
        return motifs.sequential(self._records(df), self.spec)

    def stream_dedup(self, path: str | None = None) -> MicroBatchDedup:
        """A foreachBatch function for streams of slots()."""
        return MicroBatchDedup(self.spark, self.id_col, self.id_col, self.spec.need, path)

    def _records(self, df: DataFrame) -> DataFrame:
        return self.slots(df).withColumnRenamed(self.id_col, "record_id")
