"""Order-exact removal of redundant records without iteration.

With one set and unconditional marking, a slot is marked before a record exactly if its first
arrival is earlier. So the hits of all records are one aggregation (first arrival of each slot, with
map-side combine) and one join, whatever the partitioning. Exact copies (equal slots) collapse to
their first arrival before the slots are exploded.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import bloom_slots, slot_rows


def first_arrivals(rows: DataFrame, order: str) -> DataFrame:
    """(lane, slot, first): the least arrival of each slot."""
    return rows.groupBy("lane", "slot").agg(F.min(order).alias("first"))


def near_dedup(df: DataFrame, id_col: str, order: str, need: int, collapse: bool = True) -> DataFrame:
    """id, hits, redundant. df: id, a total order key (any orderable column), slots."""
    if collapse:
        kinds = df.groupBy("slots").agg(F.min(F.col(order)).alias("head"))
        heads = kinds.select(F.col("head").alias("o"), "slots")
        hits = _hits(heads.withColumn("rid", F.col("o")), "o").withColumnRenamed("rid", "ho")
        # later copies of a record find all its slots marked
        joined = df.join(kinds, "slots").select(F.col(id_col), F.col(order).alias("o"), F.col("head").alias("ho"), F.size("slots").alias("k"))
        out = joined.join(hits, "ho").select(id_col, F.when(F.col("o") > F.col("ho"), F.col("k")).otherwise(F.col("hits")).cast("int").alias("hits"))
    else:
        out = _hits(df.withColumn("rid", F.col(id_col)).withColumn("o", F.col(order)), "o").withColumnRenamed("rid", id_col)
    return out.withColumn("redundant", F.col("hits") >= need)


def _hits(df: DataFrame, order: str) -> DataFrame:
    rows = slot_rows(df, "rid", order)
    first = first_arrivals(rows, order)
    return rows.join(first, ["lane", "slot"]).groupBy("rid").agg(F.sum((F.col("first") < F.col(order)).cast("int")).cast("int").alias("hits"))


def near_dedup_window(df: DataFrame, id_col: str, order: str, need: int) -> DataFrame:
    """The same by a prefix frame; a check for small tables, since a hot slot is one task here."""
    w = Window.partitionBy("lane", "slot").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    rows = slot_rows(df, id_col, order).withColumn("hit", (F.count("*").over(w) > 0).cast("int"))
    return rows.groupBy(id_col).agg(F.sum("hit").cast("int").alias("hits")).withColumn("redundant", F.col("hits") >= need)


def near_dedup_if_new(rows: list[tuple], need: int, marked: set | None = None) -> list[tuple]:
    """Serial variant whose redundant records mark nothing: (id, slots) in order -> (id, hits, redundant)."""
    marked = set() if marked is None else marked
    out = []
    for rid, slots in rows:
        hits = sum((q, s) in marked for q, s in enumerate(slots))
        out.append((rid, hits, hits >= need))
        if hits < need:
            marked.update(enumerate(slots))
    return out


def if_new_frame(df: DataFrame, id_col: str, order: str, need: int) -> DataFrame:
    """Order-dependent variant: records stream in order through one task, whose memory is the marks."""

    def run(frames):
        import pandas as pd

        marked: set = set()
        for pdf in frames:
            yield pd.DataFrame(near_dedup_if_new(list(zip(pdf[id_col], pdf["slots"])), need, marked), columns=[id_col, "hits", "redundant"])

    kind = df.schema[id_col].dataType.simpleString()
    rows = df.select(F.col(id_col), F.col(order).alias("o"), "slots").repartition(1).sortWithinPartitions("o")
    return rows.mapInPandas(run, f"{id_col} {kind}, hits int, redundant boolean")


def bloom_dedup(df: DataFrame, id_col: str, key: Column, order: str, m: int, k: int, seed: int = 0) -> DataFrame:
    """Stream dedup with a standard filter: redundant if all k slots were marked before."""
    slots = df.select(id_col, F.col(order).alias("o"), bloom_slots(key, m, k, seed).alias("slots"))
    rows = slots.select(id_col, "o", F.explode(F.array_distinct("slots")).alias("slot"))
    first = rows.groupBy("slot").agg(F.min("o").alias("first"))
    done = rows.join(first, "slot").groupBy(id_col).agg(F.min((F.col("first") < F.col("o")).cast("int")).alias("all_seen"))
    return done.select(id_col, (F.col("all_seen") == 1).alias("redundant"))


def bloom_dedup_blocked(df: DataFrame, id_col: str, key: Column, order: str, blocks: int, k: int, seed: int = 0) -> DataFrame:
    """The same with all k bits of a record in one 64-bit block: one shuffled row for each record."""
    b = df.select(id_col, F.col(order).alias("o"), bloom_slots(key, blocks, 1, seed)[0].alias("block"), bloom_slots(key, 64, k, seed + 1).alias("bits"))
    w = Window.partitionBy("block").orderBy("o").rowsBetween(Window.unboundedPreceding, -1)
    mask = F.aggregate("bits", F.lit(0).cast("long"), lambda a, x: a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), x.cast("int"))))
    seen = b.withColumn("mask", mask).withColumn("before", F.coalesce(F.bit_or("mask").over(w), F.lit(0).cast("long")))
    return seen.select(id_col, (F.col("before").bitwiseAND(F.col("mask")) == F.col("mask")).alias("redundant"))


def exact_dedup(df: DataFrame, id_col: str, uid: Column, order: str) -> DataFrame:
    """id, redundant: an earlier record has the same digest."""
    tagged = df.select(id_col, F.col(order).alias("o"), uid.alias("uid"))
    first = tagged.groupBy("uid").agg(F.min("o").alias("first"))
    return tagged.join(first, "uid").select(id_col, (F.col("first") < F.col("o")).alias("redundant"))


def predup_batches(df: DataFrame, id_col: str, uid: Column, order: str, batch: Column) -> DataFrame:
    """id, batch, keep, first: exact copies inside a batch keep their first arrival."""
    tagged = df.select(id_col, F.col(order).alias("o"), uid.alias("uid"), batch.alias("batch"))
    first = tagged.groupBy("batch", "uid").agg(F.min(F.struct("o", F.col(id_col).alias("i"))).alias("head"))
    out = tagged.join(first, ["batch", "uid"])
    return out.select(id_col, "batch", (F.col("o") == F.col("head.o")).alias("keep"), F.col("head.i").alias("first_id"))


def survivors(df: DataFrame, verdict: DataFrame, id_col: str) -> DataFrame:
    return df.join(verdict.where("redundant").select(id_col), id_col, "left_anti")
