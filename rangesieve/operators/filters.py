"""Standard and distance-sensitive Bloom filters as sparse tables (lane, slot)."""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import SKETCH_BITS, bloom_slots, long_bit, sampled_slots, slot_rows, text_sketches
from ..spec import FilterSpec

BROADCAST_ROWS = 2_000_000


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df marked for broadcast where a bounded count shows that it is small; the shuffle join else."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def bloom_build(df: DataFrame, key: Column, m: int, k: int, seed: int = 0) -> DataFrame:
    """Marked slots of a standard filter."""
    return df.select(F.explode(bloom_slots(key, m, k, seed)).alias("slot")).distinct()


def bloom_contains(state: DataFrame, probes: DataFrame, probe_id: str, key: Column, m: int, k: int, seed: int = 0) -> DataFrame:
    """probe id, maybe_present: all k slots marked. Never false for a member."""
    rows = probes.select(probe_id, F.explode(bloom_slots(key, m, k, seed)).alias("slot"))
    hit = rows.join(state.withColumn("marked", F.lit(1)), "slot", "left")
    return hit.groupBy(probe_id).agg((F.count("marked") == F.count("*")).alias("maybe_present"))


def bloom_bitmap(state: DataFrame) -> DataFrame:
    """The same state packed: 32,768 slots in a bitmap of 4,096 bytes."""
    return state.groupBy(F.bitmap_bucket_number(F.col("slot") + 1).alias("bucket")).agg(
        F.bitmap_construct_agg(F.bitmap_bit_position(F.col("slot") + 1)).alias("bits")
    )


def near_build(df: DataFrame) -> DataFrame:
    """Marked (lane, slot) of a distance-sensitive filter; df has slots."""
    return slot_rows(df).distinct()


def near_query(state: DataFrame, probes: DataFrame, probe_id: str, need: int) -> DataFrame:
    """probe id, hits, near: at least `need` lanes hit."""
    rows = slot_rows(probes, probe_id).join(state.withColumn("marked", F.lit(1)), ["lane", "slot"], "left")
    hits = rows.groupBy(probe_id).agg(F.count("marked").cast("int").alias("hits"))
    return hits.withColumn("near", F.col("hits") >= need)


def near_windows(items: DataFrame, item_id: str, docs: DataFrame, doc_id: str, spec: FilterSpec) -> DataFrame:
    """doc id, hits, near: the best window of each document. The windows of n words, at every place of the
    text, meet the marks of the items of n words (a shorter text is one window; without words: 0 hits); null texts have no row."""
    sketches = text_sketches(items, item_id).where("sketch is not null")
    size = F.size(F.filter(F.split(F.lower("text"), "[ \n]+", -1), lambda w: w != ""))
    slots = sketches.select(item_id, sampled_slots(spec, long_bit("sketch")).alias("slots"))
    marks = slot_rows(slots.join(items.select(item_id, size.alias("n")).where("n > 0"), item_id), "n").distinct()
    places = spec.positions()
    tables: dict = {}
    for r in marks.collect():  # at most k * 2^slot_bits for each length of an item
        tables.setdefault(r["n"], np.zeros((len(places), 1 << spec.slot_bits), bool))[r["lane"], r["slot"]] = True
    shared = docs.sparkSession.sparkContext.broadcast(tables)
    kind = docs.schema[doc_id].dataType.simpleString()

    def run(batches):
        known: dict = {}
        for batch in batches:
            best, keep = [], []
            for i, text in enumerate(batch.column(1).to_pylist()):
                words = [w for w in re.split("[ \n]+", text.lower()) if w] if text else []
                if text is None:
                    continue
                if len(known) > 200_000:
                    known.clear()
                for w in words:
                    if w not in known:
                        known[w] = int(hashlib.md5(w.encode()).hexdigest()[:15], 16)
                h = np.array([known[w] for w in words], np.int64)
                votes = np.zeros((len(h) + 1, SKETCH_BITS), np.int32)
                np.cumsum(2 * (h[:, None] >> np.arange(SKETCH_BITS) & 1) - 1, 0, out=votes[1:])
                top = 0
                for n, table in shared.value.items() if words else ():
                    m = min(n, len(h))
                    bits = votes[m:] - votes[:-m] > 0
                    hits = np.zeros(len(bits), np.int64)
                    for lane, at in enumerate(places):
                        hits += table[lane][bits[:, at] @ (1 << np.arange(len(at)))]
                    top = max(top, int(hits.max()))
                keep.append(i)
                best.append(top)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(keep, pa.int64())), pa.array(best, pa.int32())], names=[doc_id, "hits"])

    found = docs.select(doc_id, "text").mapInArrow(run, f"`{doc_id}` {kind}, hits int")
    return found.withColumn("near", F.col("hits") >= spec.need)


def membership_state(df: DataFrame, set_col: str = "set_id") -> DataFrame:
    """(lane, slot, members): the bit of every set that marks the slot."""
    return slot_rows(df, set_col).groupBy("lane", "slot").agg(F.bit_or(F.expr(f"shiftleft(1L, {set_col})")).alias("members"))


def merge_states(*states: DataFrame) -> DataFrame:
    """Union of states; order and repetition do not matter."""
    out = states[0]
    for s in states[1:]:
        out = out.unionByName(s)
    return out.groupBy("lane", "slot").agg(F.bit_or("members").alias("members"))


def state_bitmaps(state: DataFrame, n_sets: int) -> DataFrame:
    """(lane, set_id, bucket, bits) form of a membership state."""
    rows = state.withColumn("set_id", F.explode(F.sequence(F.lit(0), F.lit(n_sets - 1)))).where("getbit(members, set_id) = 1")
    return rows.groupBy("lane", "set_id", F.bitmap_bucket_number(F.col("slot") + 1).alias("bucket")).agg(
        F.bitmap_construct_agg(F.bitmap_bit_position(F.col("slot") + 1)).alias("bits")
    )


def occupancy(state: DataFrame, slots_per_lane: int) -> DataFrame:
    """Share of marked slots by lane."""
    return state.groupBy("lane").agg((F.count("*") / F.lit(float(slots_per_lane))).alias("occupancy"))
