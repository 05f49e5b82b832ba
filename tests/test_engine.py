"""Filters, redundancy, motifs and measures against plain loops, hand values and invariants."""

import hashlib
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from rangesieve.functions import hashing as H
from rangesieve.functions import theory as T
from rangesieve.operators import filters, measure, motifs, redundancy
from rangesieve.plans import core
from rangesieve.sources.planted import CONFIG_A, Plant, centre_slots, centres, plant
from rangesieve.sources.tables import committed
from rangesieve.spec import FilterSpec

TINY = Plant(128, 3, 0.25, 0.1)
SPEC = FilterSpec(k=4, slot_bits=8, record_bits=128, n_sets=3)


def slot_table(spark, n=300, k=4, seed=2):
    r = random.Random(seed)
    rows = [(i, [r.randrange(12) for _ in range(k)]) for i in range(n)]
    rows += [(n + i, rows[i * 3][1]) for i in range(40)]
    return rows, spark.createDataFrame(rows, "rid long, slots array<long>")


def serial(rows, need):
    seen, out = set(), {}
    for i, slots in rows:
        hits = sum((q, s) in seen for q, s in enumerate(slots))
        out[i] = (hits, hits >= need)
        seen.update(enumerate(slots))
    return out


@pytest.mark.parametrize("parts", [1, 7])
def test_near_dedup_is_the_serial_scan(spark, parts):
    rows, df = slot_table(spark)
    want = serial(rows, 3)
    for got in (
        redundancy.near_dedup(df.repartition(parts), "rid", "rid", 3),
        redundancy.near_dedup(df, "rid", "rid", 3, collapse=False),
        redundancy.near_dedup_window(df, "rid", "rid", 3),
    ):
        assert {r["rid"]: (r["hits"], r["redundant"]) for r in got.collect()} == want
    assert redundancy.near_dedup(df.where("false"), "rid", "rid", 3).count() == 0


def test_standard_filter_has_no_false_negatives(spark):
    df = spark.range(500).select(F.col("id"), F.concat(F.lit("k"), F.col("id")).alias("key"))
    state = filters.bloom_build(df, F.col("key"), 4096, 4)
    assert filters.bloom_contains(state, df, "id", F.col("key"), 4096, 4).where("not maybe_present").count() == 0


def plain_rule(rows, spec):
    """The serial rule written apart from the kernel: sets of slots."""
    marks, opened, out = [set() for _ in range(spec.n_sets)], 0, []
    for rid, slots in rows:
        h = [sum((q, s) in m for q, s in enumerate(slots)) for m in marks]
        best = max(h)
        win = [j for j in range(spec.n_sets) if h[j] == best]
        new = (len(win) > 1 or opened == 0) and best < spec.need
        if new and opened < spec.n_sets:
            j, opened = opened, opened + 1
        else:
            pool = [x for x in win if x < opened] or list(range(opened))
            j = min(pool, key=lambda x: hashlib.md5(f"{rid}:{spec.seed}:{x}".encode()).hexdigest()) if len(pool) > 1 else pool[0]
        marks[j].update(enumerate(slots))
        out.append((rid, j, best))
    return out


def planted(spark, n=200):
    return plant(spark.range(n), "id", F.pmod("id", F.lit(3)), TINY, SPEC)


def test_sequential_equals_plain_loop(spark):
    rows = [(r["record_id"], r["slots"]) for r in planted(spark).orderBy("record_id").collect()]
    got = motifs.sequential(planted(spark).repartition(5), SPEC).orderBy("record_id").collect()
    assert [(r["record_id"], r["set_id"], r["hits"]) for r in got] == plain_rule(rows, SPEC)


def test_planted_kernel_equals_expressions(spark):
    small = FilterSpec(k=4, slot_bits=12, record_bits=128, n_sets=3)
    wide = FilterSpec(k=8, slot_bits=12, record_bits=128, n_sets=3, seed=small.seed)
    a = plant(spark.range(50), "id", F.pmod("id", F.lit(3)), TINY, small)
    noise = TINY.noise(F.col("id"))
    b = spark.range(50).select(F.pmod("id", F.lit(3)).alias("g"), "id").select(
        "id", H.sampled_slots(wide, TINY.member_bit(F.col("g"), noise)).alias("slots"))
    c = plant(spark.range(50), "id", F.pmod("id", F.lit(3)), TINY, wide)
    assert {r[0]: r[1] for r in b.collect()} == {r[0]: r[2] for r in c.collect()} and a.count() == 50


def test_frozen_assigns_planted_records(spark):
    spec = FilterSpec(k=16, slot_bits=12, n_sets=4)
    rows = plant(spark.range(400), "id", F.pmod("id", F.lit(4)), CONFIG_A, spec)
    got = motifs.frozen(rows, centres(spark, CONFIG_A, spec), spec)
    errors = measure.error_summary(measure.per_set_errors(measure.confusion(got, rows), 4)).first()
    assert errors["total_fpr"] == errors["total_fnr"] < 0.02


def test_batched_is_deterministic_and_agrees(spark):
    ex = centres(spark, TINY, SPEC)
    a = motifs.batched(planted(spark), SPEC, 70, exemplars=ex).orderBy("record_id").collect()
    b = motifs.batched(planted(spark).repartition(9), SPEC, 70, exemplars=ex).orderBy("record_id").collect()
    assert a == b and len(a) == 200
    cold = motifs.batched(planted(spark), SPEC, 100, warmup_rows=50)
    assert cold.count() == 200 and cold.agg(F.max("set_id")).first()[0] <= 2


def test_state_merge_laws(spark):
    _, df = slot_table(spark)
    s = filters.membership_state(df.withColumn("set_id", (F.col("rid") % 5).cast("int")))
    parts = [filters.membership_state(df.where(f"rid % 3 = {k}").withColumn("set_id", (F.col("rid") % 5).cast("int"))) for k in range(3)]
    key = lambda x: sorted(map(tuple, x.collect()))
    assert key(filters.merge_states(*parts)) == key(filters.merge_states(*parts[::-1], s, s)) == key(s)


def test_formulae():
    assert core.FilterSpec(k=7).need == 4
    assert math.isclose((1 - math.exp(-0.7)) ** 7, 0.00819, rel_tol=1e-3)
    assert T.size_filter(1000, 0.01) == (9586, 7)
    assert T.hits_bounds(8, 0.0, [0.0], 12, 1, 1, False) == (8.0, 8.0)
    assert math.isclose(T.binomial_tail(4, 0.5, 0), 1.0)


def test_bound_values(spark):
    row = spark.range(1).select(
        T.two_level(0.1, 0.25, 12, 8).alias("linear"), T.two_level(0.1, 0.25, 12, 8, "exact_power").alias("power")
    ).first()
    assert math.isclose(row["linear"], 2.35e-6, rel_tol=0.01) and math.isclose(row["power"], 0.7776, rel_tol=1e-3)


def test_spec_rejects_nonsense():
    for bad in ({"k": 0}, {"n_sets": 64}, {"replacement": False, "slot_bits": 70, "record_bits": 64}, {"tie": "no"}):
        with pytest.raises(ValueError):
            FilterSpec(**bad)
    with pytest.raises(ValueError):
        FilterSpec(capacity=5).check_capacity(6)
    with pytest.warns(UserWarning):
        FilterSpec(k=8, slot_bits=12).advise(0.1, 0.25)


def test_centres_are_delta_apart():
    spec = FilterSpec(k=1, slot_bits=20, record_bits=128, replacement=False)
    assert len({tuple(x) for x in centre_slots(TINY, spec)}) == 3
    bits = np.array([[TINY.base(p) != (p // TINY.block == j) for p in range(128)] for j in range(3)])
    assert all((bits[a] != bits[b]).mean() == TINY.delta for a in range(3) for b in range(a))


def test_queries_run(spark):
    for name in ("q_near_dedup_embeddings", "q_local_order_example", "q_bound_grid", "q_best_thread_split"):
        assert core.QUERIES[name](spark, "/root/testdata/sf0.001").count() > 0


def test_leak_inside_long_documents(spark, tmp_path):
    """A passage of the benchmark is found wherever it stands in a longer document."""
    r = random.Random(6)
    say = lambda n: " ".join(f"w{r.randrange(5000)}" for _ in range(n))
    items = [(k, say(20 + k)) for k in range(8)] + [(90, ""), (91, None)]
    docs = [(k, f"{say(40 * k)} {items[k][1].upper()}\n{say(300)}") for k in range(8)]
    docs += [(50 + k, say(300)) for k in range(20)] + [(80, items[3][1]), (81, ""), (82, None), (83, "one")]
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {x["doc_id"]: x for x in core.QUERIES["q_benchmark_leak"](spark, str(tmp_path)).collect()}
    assert set(got) == {x[0] for x in docs} - {82}
    assert all(got[k]["hits"] == core.LEAK.k and got[k]["near"] for k in [*range(8), 80])
    assert sum(got[50 + k]["near"] for k in range(20)) <= 4


def test_full_sweeps_are_registered():
    """The far ends of the experiments' ranges belong to the frozen sweeps."""
    want = {"slots_a": ([8], range(12, 20)), "slots_b": ([12], range(16, 27, 2)), "hashes_a": (range(12, 25, 2), [12]), "hashes_b": (range(14, 31, 4), [16])}
    for name, (ks, bits) in want.items():
        assert f"q_sweep_{name}_full" in core.QUERIES
        assert [list(x) for x in core.FULL_RANGES[name][1:]] == [list(ks), list(bits)]


def test_whole_tables(spark):
    """The collision curve and the Jaccard table cover every row of their tables."""
    from rangesieve.plans import relational

    sf = "/root/testdata/sf0.001"
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").collect()
    spots, dist = core.CURVE.positions(), {}
    bits = [[x > 0 for x in r["embedding"]] for r in rows]
    for i, a in enumerate(bits):
        for b in bits[:i]:
            d = sum(x != y for x, y in zip(a, b))
            dist.setdefault(d, []).append(sum(all(a[p] == b[p] for p in at) for at in spots))
    got = {r["dist"]: (r["measured"], r["pairs"]) for r in core.QUERIES["q_lsh_collision_curve"](spark, sf).collect()}
    assert set(got) == set(dist)
    assert all(got[d][1] == 8 * len(v) and math.isclose(got[d][0], sum(v) / 8 / len(v), abs_tol=1e-6) for d, v in dist.items())
    sets = {r["item_id"]: {w for w in r["text"].lower().split(" ") if w} for r in spark.read.parquet("/root/testdata/sf0.1/benchmark.parquet").collect()}
    want = {(a, b): len(x & y) / len(x | y) for a, x in sets.items() for b, y in sets.items() if a < b and x & y}
    table = {(r["a"], r["b"]): r["j"] for r in relational.QUERIES["q_jaccard_arrays"](spark, "/root/testdata/sf0.1").collect()}
    assert set(table) == set(want) and all(math.isclose(table[k], want[k], abs_tol=1e-8) for k in want) and max(b for _, b in table) >= 40


@pytest.mark.parametrize("weak, need, bits, seeded", [("join", None, 8, False), ("open", 2, 6, False), ("join", None, 12, True)])
def test_exact_batches_are_the_serial_order(spark, weak, need, bits, seeded):
    spec = FilterSpec(k=4, slot_bits=bits, record_bits=128, n_sets=3, weak_winner=weak, threshold=need)
    rows = plant(spark.range(160), "id", F.pmod("id", F.lit(3)), TINY, spec).select("record_id", "slots")
    rows = rows.unionByName(rows.where("record_id < 20").withColumn("record_id", F.col("record_id") + 500))
    rows = committed(rows, "planted")
    first = centres(spark, TINY, spec) if seeded else None
    want = {r["record_id"]: tuple(r) for r in motifs.sequential(rows, spec, exemplars=first).collect()}
    for size in (70, 1000):
        got = motifs.discover(rows, spec, batch_rows=size, exemplars=first, exact_conflicts=True)
        assert {r["record_id"]: tuple(r) for r in got.collect()} == want


def test_reductions_agree_and_are_chosen_by_the_sets(spark):
    assert motifs.reduction(8, 4) == "by_set" and motifs.reduction(4, 8) == "by_record" and motifs.reduction(4, 4) == "by_record"
    rows = core._orders(spark, "/root/testdata/sf0.001", CONFIG_A, core.BASE_A)
    state = filters.membership_state(centres(spark, CONFIG_A, core.BASE_A))
    a, b = (sorted(map(tuple, motifs.score_auto(rows, state, 4, how=how).collect())) for how in ("by_set", "by_record"))
    assert a == b
    with pytest.raises(ValueError):
        motifs.score_auto(rows, state, 4, how="other")
