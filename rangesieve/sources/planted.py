"""Records with hidden sets, made from the keys of a given table; only asked-for bits are computed.

The centre of set j is a common base with its own block of bits flipped, so any two centres are
exactly delta apart; members flip each bit of their centre with chance of about eps / 2.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import sampled_slots
from ..spec import FilterSpec


@dataclass(frozen=True)
class Plant:
    record_bits: int
    n_sets: int
    delta: float
    eps: float
    seed: int = 1
    mixed: bool = False  # noise by a 64-bit mixer of (record, bit) in place of md5: no SQL twin, but fast for long records

    @property
    def block(self) -> int:
        return round(self.record_bits * self.delta / 2)

    @property
    def flip(self) -> int:
        """Bytes below this flip a bit: the chance in 256ths."""
        return round(128 * self.eps)

    def __post_init__(self):
        if self.n_sets * self.block > self.record_bits:
            raise ValueError("blocks of the centres do not fit into a record")

    def base(self, p: int) -> bool:
        return hashlib.md5(f"base:{self.seed}:{p // 16}".encode()).digest()[p % 16] % 2 == 1

    def centre_bit(self, group: Column):
        def bit(p):
            own = group == p // self.block if p // self.block < self.n_sets else F.lit(False)
            return ~own if self.base(p) else own

        return bit

    def noise(self, rid: Column) -> Column:
        """Two hex digits for each bit of a record."""
        blocks = range((self.record_bits + 15) // 16)
        return F.concat(*[F.md5(F.concat(rid.cast("string"), F.lit(f":{self.seed}:{b}")).cast("binary")) for b in blocks])

    def member_bit(self, group: Column, noise: Column):
        """Bits from the noise column: hex pairs order as their numbers do."""
        return lambda p: self.centre_bit(group)(p) != (F.substring(noise, 2 * p + 1, 2) < f"{self.flip:02x}")


LAZY_PICKS = 64


def plant(df: DataFrame, id_col: str, group: Column, plan: Plant, spec: FilterSpec) -> DataFrame:
    """record_id, true_set, slots of a planted record for each row.

    Up to LAZY_PICKS sampled bits stay SQL expressions; more would overgrow generated code, and an
    Arrow kernel makes the slots.
    """
    rows = df.select(F.col(id_col).cast("long").alias("record_id"), group.cast("int").alias("true_set"))
    if spec.k * spec.slot_bits <= LAZY_PICKS:
        rows = rows.withColumn("noise", plan.noise(F.col("record_id")))
        return rows.select("record_id", "true_set", sampled_slots(spec, plan.member_bit(F.col("true_set"), F.col("noise"))).alias("slots"))
    places = np.array(spec.positions())
    base = np.array([plan.base(p) for p in range(plan.record_bits)])
    n_blocks = (plan.record_bits + 15) // 16

    def run(batches):
        for batch in batches:
            ids, groups = batch.column(0).to_pylist(), np.array(batch.column(1).to_pylist(), np.int64)
            if plan.mixed:
                noise = None
            else:
                raw = b"".join(hashlib.md5(f"{i}:{plan.seed}:{b}".encode()).digest() for i in ids for b in range(n_blocks))
                noise = np.frombuffer(raw, np.uint8).reshape(len(ids), -1)
            slots = planted_slots(plan, places, base, np.array(ids, np.int64), groups, noise)
            flat = pa.ListArray.from_arrays(pa.array(np.arange(len(ids) + 1, dtype=np.int32) * len(places)), pa.array(slots.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), flat], names=["record_id", "true_set", "slots"])

    return rows.mapInArrow(run, "record_id long, true_set int, slots array<long>")


def mixed_noise(ids: np.ndarray, places: np.ndarray, seed: int) -> np.ndarray:
    """A byte for each record and bit position."""
    x = ids.astype(np.uint64)[:, None] * np.uint64(0x9E3779B97F4A7C15) + (places.astype(np.uint64) * np.uint64(0xD1B54A32D192ED03) + np.uint64(seed))[None]
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    return (x >> np.uint64(56)).astype(np.uint8)


def planted_slots(plan: Plant, places: np.ndarray, base: np.ndarray, ids: np.ndarray, groups: np.ndarray, noise: np.ndarray | None = None) -> np.ndarray:
    """(records, lanes): slots of members of the sets `groups`; noise: a byte for each bit, or None for the mixer."""
    if noise is None:
        at, number = np.unique(places, return_inverse=True)
        return turned_slots(plan, places, base, groups, mixed_turns(plan, at, ids), number.reshape(places.shape))
    weight = 1 << np.arange(places.shape[1], dtype=np.int64)
    slots = np.zeros((len(ids), len(places)), np.int64)
    for q, lane in enumerate(places):
        own = (groups[:, None] == lane // plan.block) & (lane // plan.block < plan.n_sets)
        turned = noise[:, lane] < plan.flip
        slots[:, q] = ((base[lane] ^ own) ^ turned) @ weight
    return slots


def mixed_turns(plan: Plant, at: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """(bits, records): which of the bit positions `at` the noise of mixed_noise turns, one bit of all records at a time."""
    key, limit = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15), np.uint64(plan.flip << 56)
    x, y = np.empty_like(key), np.empty_like(key)
    turns = np.empty((len(at), len(ids)), bool)
    for i, step in enumerate(at.astype(np.uint64) * np.uint64(0xD1B54A32D192ED03) + np.uint64(plan.seed)):
        np.add(key, step, out=x)
        np.right_shift(x, np.uint64(30), out=y)
        np.bitwise_xor(x, y, out=x)
        np.multiply(x, np.uint64(0xBF58476D1CE4E5B9), out=x)
        np.right_shift(x, np.uint64(27), out=y)
        np.bitwise_xor(x, y, out=x)
        np.multiply(x, np.uint64(0x94D049BB133111EB), out=x)
        np.less(x, limit, out=turns[i])
    return turns


def turned_slots(plan: Plant, places: np.ndarray, base: np.ndarray, groups: np.ndarray, turns: np.ndarray, number: np.ndarray) -> np.ndarray:
    """(records, lanes): the centres' slots with turned bits; number: the row of `turns` for every one of the places."""
    own = np.arange(-1, plan.n_sets)[:, None] == places.ravel() // plan.block  # row 0: a record of no set
    weight = np.tile(1 << np.arange(places.shape[1], dtype=np.int64), len(places))
    centre = ((base[places.ravel()] ^ own) * weight).reshape(plan.n_sets + 1, *places.shape).sum(2)
    slots = np.ascontiguousarray(centre[np.where((groups >= 0) & (groups < plan.n_sets), groups + 1, 0)].T)
    bit = np.empty(len(groups), np.int64)
    for q, lane in enumerate(number):
        for b, i in enumerate(lane):
            np.left_shift(turns[i], b, out=bit, dtype=np.int64)
            slots[q] ^= bit
    return slots.T


def centre_slots(plan: Plant, spec: FilterSpec) -> list[list[int]]:
    """Slots of each centre: constants, so no expression is made for them."""
    bit = lambda j, p: plan.base(p) != (p // plan.block == j)
    return [[sum(1 << b for b, p in enumerate(places) if bit(j, p)) for places in spec.positions()] for j in range(plan.n_sets)]


def centres(spark, plan: Plant, spec: FilterSpec) -> DataFrame:
    """set_id, slots of each set's centre."""
    return spark.createDataFrame(list(enumerate(centre_slots(plan, spec))), "set_id int, slots array<long>")


CONFIG_A = Plant(512, 4, 0.25, 0.1)
CONFIG_B = Plant(512, 8, 0.125, 0.05)
CONFIG_ZERO = Plant(4096, 4, 0.25, 0.1, mixed=True)
