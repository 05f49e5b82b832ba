"""Hashes, bit records and locality-sensitive slots as column expressions."""

from __future__ import annotations

import random
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import FilterSpec


def md5_int(text: Column, part: int = 0) -> Column:
    """15 hex digits of the md5 (the first or the second 15) as a long."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1 + 15 * part, 15), 16, 10).cast("long")


def md5_byte(text: Column, k: int) -> Column:
    return F.conv(F.substring(F.md5(text.cast("binary")), 2 * k + 1, 2), 16, 10).cast("int")


def bloom_slots(key: Column, m: int, k: int, seed: int = 0) -> Column:
    """k independent slots of m by double hashing of one digest."""
    text = F.concat(F.lit(f"{seed}:"), key.cast("string"))
    a, b = F.pmod(md5_int(text), F.lit(m)), F.pmod(md5_int(text, 1), F.lit(m))
    return F.array(*[F.pmod(a + F.lit(i) * b, F.lit(m)) for i in range(k)])


def sampled_slots(spec: FilterSpec, bit_at: Callable[[int], Column]) -> Column:
    """One slot for each lane: sampled bits put together to an integer; only sampled bits are made."""
    lanes = []
    for q, places in enumerate(spec.positions()):
        slot = F.lit(0).cast("long")
        for j, p in enumerate(places):
            slot = slot + F.when(bit_at(p), F.lit(1 << j).cast("long")).otherwise(F.lit(0).cast("long"))
        if spec.fold_to:
            slot = F.pmod(md5_int(F.concat(F.lit(f"{spec.seed}:{q}:"), slot.cast("string"))), F.lit(spec.fold_to))
        lanes.append(slot)
    return F.array(*lanes)


def vector_bit(col: str) -> Callable[[int], Column]:
    """Bit p of a vector is the sign of its component."""
    return lambda p: F.try_element_at(F.col(col), F.lit(p + 1)) > 0


def long_bit(col: str) -> Callable[[int], Column]:
    return lambda p: F.getbit(F.col(col), F.lit(p)) == 1


def slot_rows(df: DataFrame, *keep: str) -> DataFrame:
    """One row for each record and lane: kept columns, lane, slot."""
    return df.select(*keep, F.posexplode("slots").alias("lane", "slot"))


def word_slots(spec: FilterSpec, word: Column) -> Column:
    """The slots of a record that is one long: the same as sampled_slots with its bits, as one small
    expression however many bits are sampled (hundreds of terms would overgrow generated code)."""
    lanes = F.array(*[F.array(*[F.lit(p) for p in reversed(places)]) for places in spec.positions()])
    bit = lambda w, p: F.call_function("shiftrightunsigned", w, p).bitwiseAND(F.lit(1).cast("long"))
    slots = lambda w: F.transform(lanes, lambda lane: F.aggregate(lane, F.lit(0).cast("long"), lambda acc, p: acc * 2 + bit(w, p)))
    # a variable, so the word is made once for a record
    return F.transform(F.array(word), slots)[0]


def hamming(a: Column, b: Column, bits: int) -> Column:
    """Relative Hamming distance of two longs."""
    return F.bit_count(a.bitwiseXOR(b)) / F.lit(float(bits))


def hyperplanes(dim: int, bits: int, seed: int = 3) -> list[list[int]]:
    r = random.Random(seed)
    return [[r.choice((-1, 1)) for _ in range(dim)] for _ in range(bits)]


def hyperplane_slot(vec: str, dim: int, bits: int, seed: int = 3) -> Column:
    """Signs of projections on random sign vectors, put together to an integer."""
    out = F.lit(0).cast("long")
    for j, plane in enumerate(hyperplanes(dim, bits, seed)):
        dot = F.lit(0.0)
        for p, s in enumerate(plane):
            x = F.round(F.element_at(F.col(vec), p + 1).cast("double") * 1_000_000).cast("long")
            dot = dot + (x if s > 0 else -x)
        out = out + F.when(dot > 0, F.lit(1 << j).cast("long")).otherwise(F.lit(0).cast("long"))
    return out


def shingles(text: Column, width: int = 3) -> Column:
    """Distinct runs of `width` lower-cased words; a shorter text is one run."""
    words = F.filter(F.split(F.lower(text), "[^a-z0-9À-￿]+", -1), lambda w: w != "")
    return F.when(F.size(words) < width, F.array(F.array_join(words, " "))).otherwise(
        F.array_distinct(
            F.transform(F.sequence(F.lit(1), F.size(words) - width + 1), lambda i: F.array_join(F.slice(words, i, width), " "))
        )
    )


def minhash_bands(tokens: Column, hashes: int, seed: int = 5) -> Column:
    """Least digest of each of several seeded hashes over an array of tokens."""
    least = lambda i: F.array_min(F.transform(tokens, lambda t: md5_int(F.concat(F.lit(f"{seed}:{i}:"), t))))
    return F.array(*[least(i) for i in range(hashes)])


SKETCH_BITS = 60


def text_sketches(df: DataFrame, id_col: str, text_col: str = "text") -> DataFrame:
    """(id, sketch): 60-bit sign sketch of the words of each text; sums combine before the shuffle."""
    words = df.select(F.col(id_col), F.explode_outer(F.filter(F.split(F.lower(F.col(text_col)), "[ \n]+", -1), lambda w: w != "")).alias("w"))
    h = words.withColumn("h", md5_int(F.col("w")))
    votes = h.groupBy(id_col).agg(*[F.sum(2 * F.shiftright("h", p).bitwiseAND(F.lit(1).cast("long")) - 1).alias(f"v{p}") for p in range(SKETCH_BITS)])
    bits = F.lit(0).cast("long")
    for p in range(SKETCH_BITS):
        bits = bits + F.when(F.col(f"v{p}") > 0, F.lit(1 << p).cast("long")).otherwise(F.lit(0).cast("long"))
    return votes.select(id_col, bits.alias("sketch"))
