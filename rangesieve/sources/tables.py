"""Reading and writing tables, and versioned filter state."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_all(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def scratch_dir(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder the cluster names; a local one only where none is set."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        root = "file:///tmp/checkpoints"
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def committed(df: DataFrame, name: str) -> DataFrame:
    """Writes df as Parquet in the shared folder and reads it again: the lineage ends here."""
    path = scratch_dir(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """df after writing and reading it in a file format, with its own schema."""
    path = scratch_dir(df.sparkSession, f"round-{kind}")
    writer, reader = df.write, df.sparkSession.read.schema(df.schema)
    if kind == "csv":
        writer, reader = writer.option("header", True), reader.option("header", True)
    writer.format(kind).save(path)
    return reader.format(kind).load(path)


class StateStore:
    """Filter state in versions, each a Parquet folder partitioned by lane; re-writing a version is idempotent."""

    def __init__(self, spark: SparkSession, path: str | None = None):
        self.spark, self.path = spark, path or scratch_dir(spark, "state")

    def commit(self, state: DataFrame, version: int) -> None:
        state.write.mode("overwrite").partitionBy("lane").parquet(f"{self.path}/v={version}")

    def read(self, version: int) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/v={version}")
