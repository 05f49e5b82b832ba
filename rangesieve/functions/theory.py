"""Error bounds, sizing rules and cost models in closed form, as columns and as plain numbers."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _c(x) -> Column:
    return x if isinstance(x, Column) else F.lit(x)


def bloom_fpr(n, m, k) -> Column:
    """False-positive rate of a standard filter."""
    return F.pow(1 - F.exp(-_c(k) * _c(n) / _c(m)), _c(k))


def bloom_best_k(n, m) -> Column:
    return F.greatest(F.lit(1), F.round(F.lit(math.log(2)) * _c(m) / _c(n)).cast("int"))


def size_filter(n0: int, fpr: float) -> tuple[int, int]:
    """(bits, hashes) of a standard filter for n0 records."""
    m = math.ceil(-n0 * math.log(fpr) / math.log(2) ** 2)
    return m, max(1, round(math.log(2) * m / n0))


def collide(z, slot_bits) -> Column:
    """Chance that one lane gives two records at relative distance z the same slot."""
    return F.pow(1 - _c(z), _c(slot_bits))


def step_family(z, r1, r2, p1, p2) -> tuple[Column, Column]:
    """Lower and upper collision chance of an (r1, r2, p1, p2)-sensitive family."""
    return F.when(_c(z) <= r1, p1).otherwise(0.0), F.when(_c(z) >= r2, p2).otherwise(1.0)


def hoeffding_gap(p, q, k) -> Column:
    """Bound on the chance that k trials at q reach those at p > q."""
    return F.exp(-F.pow(_c(p) - _c(q), F.lit(2)) * _c(k) / 2)


def two_level(eps, delta, slot_bits, k, form: str = "linear") -> Column:
    """Bound on a wrong winner: linear (first order), exact_power (valid), printed (a slip kept for comparison)."""
    if form == "exact_power":
        return hoeffding_gap(collide(eps, slot_bits), collide(delta, slot_bits), k)
    lead = _c(slot_bits) * _c(eps) if form == "linear" else _c(slot_bits)
    return F.exp(-F.pow(lead - _c(slot_bits) * _c(delta), F.lit(2)) * _c(k) / 2)


def fnr_bound(eps, delta, slot_bits, k, r, form: str = "linear") -> Column:
    return F.least(F.lit(1.0), (_c(r) - 1) * two_level(eps, delta, slot_bits, k, form))


def fnr_exact_product(alpha, r) -> Column:
    return 1 - F.pow(1 - _c(alpha), _c(r) - 1)


def fpr_general(distances: str, eps, slot_bits, k) -> Column:
    """Product over the other sets, each at its own distance (array column)."""
    return F.aggregate(distances, F.lit(1.0), lambda a, z: a * F.exp(-F.pow(_c(slot_bits) * _c(eps) - _c(slot_bits) * z, F.lit(2)) * _c(k) / 2))


def pp_cost(n, x, d, c, ke, tp) -> Column:
    return _c(n) * x / tp + (_c(n) / d) * (F.log(_c(c).cast("double")) * ke / tp + _c(c) * ke)


def fe_cost(n, k, slot_bits, tf) -> Column:
    return _c(n) * k * slot_bits / tf


def be_cost(n, r, k, tb, form: str = "paper") -> Column:
    base = _c(n) * r * k / tb
    return base if form == "paper" else base + _c(n) * r + _c(n) * k / tb


def pipeline_cost(pp: Column, fe: Column, be: Column, form: str = "max") -> Column:
    """Stages that overlap cost their maximum; stages in one batch job cost their sum."""
    return F.greatest(pp, fe, be) if form == "max" else pp + fe + be


def thread_splits(counts: DataFrame, total: int) -> DataFrame:
    """Every way to deal `total` threads to three stages, one at least each; counts (id): 1 to total - 1."""
    g, f = counts.select(F.col("id").alias("tp")), counts.select(F.col("id").alias("tf"))
    return g.crossJoin(f).where(f"tp + tf < {total}").withColumn("tb", F.lit(total) - F.col("tp") - F.col("tf"))


def binomial_tail(k: int, p: float, least: int) -> float:
    return sum(math.comb(k, j) * p**j * (1 - p) ** (k - j) for j in range(least, k + 1))


def hits_bounds(k: int, d_min: float, distances: list[float], slot_bits: int, n: int, m: int, folded: bool) -> tuple[float, float]:
    """Means of the lower and upper binomial of the hits of a probe."""
    low = (1 - d_min) ** slot_bits
    high = min(1.0, sum((1 - d) ** slot_bits for d in distances) + (n * k / m if folded else 0))
    return k * low, k * high


def hits_bounds_columns(k: int, d_min: Column, distances: list[Column], slot_bits: int) -> tuple[Column, Column]:
    """hits_bounds of unfolded slots as columns."""
    return k * collide(d_min, slot_bits), k * F.least(F.lit(1.0), sum((collide(z, slot_bits) for z in distances), F.lit(0.0)))
