"""Functions for SQL users. All but lane_or are SQL functions, which the optimizer inlines.

hamming_words(a, b): differing bits of two longs. near_sign(h, need): whether hits reach the need.
bloom_fpr(n, m, k), fnr_bound(eps, delta, slot_bits, k, r): the formulae of functions.theory.
slots_of(slots): table function of (lane, slot). lane_or(members): union of memberships as an Arrow
aggregate, the twin of the built-in bit_or, which is the faster one. Nulls give null; slots_of
of null has no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

DEFINITIONS = (
    "hamming_words(a BIGINT, b BIGINT) RETURNS INT RETURN CAST(bit_count(a ^ b) AS INT)",
    "near_sign(h INT, need INT) RETURNS BOOLEAN RETURN h >= need",
    "bloom_fpr(n DOUBLE, m DOUBLE, k DOUBLE) RETURNS DOUBLE RETURN pow(1 - exp(-k * n / m), k)",
    "fnr_bound(eps DOUBLE, delta DOUBLE, slot_bits DOUBLE, k DOUBLE, r DOUBLE) RETURNS DOUBLE "
    "RETURN least(1.0D, (r - 1) * exp(-pow(pow(1 - eps, slot_bits) - pow(1 - delta, slot_bits), 2) * k / 2))",
    "slots_of(slots ARRAY<BIGINT>) RETURNS TABLE (lane INT, slot BIGINT) RETURN SELECT pos, col FROM posexplode(slots)",
)


@F.pandas_udf(LongType())
def lane_or(members: pd.Series) -> int:
    return int(np.bitwise_or.reduce(members.dropna().to_numpy(np.int64))) if members.notna().any() else None


def register(spark: SparkSession) -> None:
    """Makes the functions known to this session; again is harmless."""
    for text in DEFINITIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
    spark.udf.register("lane_or", lane_or)
