"""Accuracy of assignments and of redundancy verdicts."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def confusion(assigned: DataFrame, truth: DataFrame) -> DataFrame:
    """(set_id, true_set, n)."""
    return assigned.select("record_id", "set_id").join(truth.select("record_id", "true_set"), "record_id").groupBy("set_id", "true_set").agg(F.count("*").alias("n"))


def best_matching(table: DataFrame | list, n_sets: int) -> dict[int, int]:
    """One-to-one names of found sets that agree most with the truth; the table, or its rows, has n_sets squared rows."""
    gain = np.zeros((n_sets, n_sets), np.int64)
    for r in table if isinstance(table, list) else table.collect():
        if 0 <= r["set_id"] < n_sets and 0 <= r["true_set"] < n_sets:
            gain[r["set_id"], r["true_set"]] += r["n"]
    return assign(gain)


def assign(gain: np.ndarray) -> dict[int, int]:
    """Row -> column of an assignment of greatest sum, by shortest augmenting paths (cubic in the rows)."""
    n = len(gain)
    cost = gain.max(initial=0) - gain.astype(np.float64)
    row_price, col_price = np.zeros(n), np.zeros(n)
    owner = np.full(n, -1)
    for start in range(n):
        reach, via, done = np.full(n, np.inf), np.full(n, -1), np.zeros(n, bool)
        row, col, far = start, -1, 0.0
        while True:
            step = far + cost[row] - row_price[row] - col_price
            better = ~done & (step < reach)
            reach[better], via[better] = step[better], col
            col = int(np.where(done, np.inf, reach).argmin())
            far, done[col] = reach[col], True
            if owner[col] < 0:
                break
            row = owner[col]
        closed = np.flatnonzero(done & (owner >= 0))
        row_price[start] += far
        row_price[owner[closed]] += far - reach[closed]
        col_price[closed] -= far - reach[closed]
        while True:
            before = via[col]
            owner[col] = start if before < 0 else owner[before]
            if before < 0:
                break
            col = before
    return {int(r): c for c, r in enumerate(owner)}


def per_set_errors(table: DataFrame, n_sets: int, match: dict[int, int] | None = None, base: str = "all") -> DataFrame:
    """set_id (true name), n_true, n_found, fp, fn, fpr, fnr.

    base "all": both rates over all records, so their sums over the sets are the shares of misplaced
    records and equal each other (the published totals do, up to rounding). base "set": fpr over
    the records of other sets, fnr over those of the set.
    """
    if match:
        table = table.withColumn("set_id", F.create_map(*[F.lit(x) for p in match.items() for x in p])[F.col("set_id")])
    sets = table.sparkSession.range(n_sets).select(F.col("id").cast("int").alias("j"))
    wrong = F.col("set_id") != F.col("true_set")
    found = table.groupBy(F.col("set_id").alias("j")).agg(F.sum("n").alias("n_found"), F.sum(F.when(wrong, F.col("n")).otherwise(0)).alias("fp"))
    true = table.groupBy(F.col("true_set").alias("j")).agg(F.sum("n").alias("n_true"), F.sum(F.when(wrong, F.col("n")).otherwise(0)).alias("fn"))
    total = table.agg(F.sum("n").alias("total"))
    out = sets.join(found, "j", "left").join(true, "j", "left").crossJoin(F.broadcast(total)).na.fill(0)
    fp_base = F.col("total") if base == "all" else F.col("total") - F.col("n_true")
    fn_base = F.col("total") if base == "all" else F.col("n_true")
    return out.select(
        F.col("j").alias("set_id"), "n_true", "n_found", "fp", "fn",
        F.round(F.col("fp") / F.nullif(fp_base, F.lit(0)), 9).alias("fpr"), F.round(F.col("fn") / F.nullif(fn_base, F.lit(0)), 9).alias("fnr"),
    )


def error_summary(errors: DataFrame) -> DataFrame:
    return errors.agg(*[f(x).alias(f"{n}_{x}") for x in ("fpr", "fnr") for n, f in (("total", lambda c: F.round(F.sum(c), 9)), ("max", F.max), ("min", F.min))])


def merge_and_stray(table: DataFrame) -> DataFrame:
    """Errors of true sets that share their best found set with a larger one (merge), and the rest (stray)."""
    top = table.groupBy("true_set").agg(F.max_by("set_id", F.struct("n", -F.col("set_id"))).alias("home"), F.max("n").alias("n"), F.sum("n").alias("size"))
    owner = top.groupBy("home").agg(F.max_by("true_set", F.struct("n", -F.col("true_set"))).alias("owner"))
    both = top.join(owner, "home")
    merged = F.col("true_set") != F.col("owner")
    return both.agg(
        F.sum(F.when(merged, F.col("size")).otherwise(0)).alias("merge_errors"),
        F.sum(F.when(merged, 0).otherwise(F.col("size") - F.col("n"))).alias("stray_errors"),
        F.sum("size").alias("records"),
    )


def dedup_errors(verdict: DataFrame, truth: DataFrame, id_col: str) -> DataFrame:
    """Counts and rates of a redundancy verdict against the truth (both: id, redundant)."""
    both = verdict.select(id_col, F.col("redundant").alias("said")).join(truth.select(id_col, F.col("redundant").alias("is")), id_col)
    return both.agg(
        F.count_if(F.col("said") & F.col("is")).alias("tp"), F.count_if(F.col("said") & ~F.col("is")).alias("fp"),
        F.count_if(~F.col("said") & F.col("is")).alias("fn"), F.count_if(~F.col("said") & ~F.col("is")).alias("tn"),
    ).select("*", F.round(F.col("fp") / F.nullif(F.col("fp") + F.col("tn"), F.lit(0)), 9).alias("fpr"), F.round(F.col("fn") / F.nullif(F.col("fn") + F.col("tp"), F.lit(0)), 9).alias("fnr"))


def agreement(a: DataFrame, b: DataFrame, n_sets: int) -> float:
    """Share of records that two assignments place alike, names matched best."""
    table = a.select("record_id", "set_id").join(b.select("record_id", F.col("set_id").alias("true_set")), "record_id").groupBy("set_id", "true_set").agg(F.count("*").alias("n"))
    rows = table.collect()
    match = best_matching(rows, n_sets)
    return sum(r["n"] for r in rows if match[r["set_id"]] == r["true_set"]) / max(1, sum(r["n"] for r in rows))


def throughput(records: int, seconds: float, record_bits: int) -> tuple[float, float]:
    """(records a second, megabits a second)."""
    return records / seconds, records * record_bits / seconds / 1e6
