"""Queries that hold or try too much at once on larger tables, against plain loops."""

import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from rangesieve.operators import motifs
from rangesieve.plans import core
from rangesieve.sources.planted import Plant, centre_slots, planted_slots
from rangesieve.spec import FilterSpec

SMALL = "/root/testdata/sf0.001"


def plan_of(df):
    return df._jdf.queryExecution().toString()


@pytest.mark.parametrize("seeded", [False, True])
@pytest.mark.parametrize(
    "kw",
    [dict(k=8, slot_bits=12, n_sets=4), dict(k=12, slot_bits=24, n_sets=8), dict(k=8, slot_bits=6, n_sets=4), dict(k=6, slot_bits=8),
     dict(k=8, slot_bits=12, n_sets=4, weak_winner="open", mark_margin=1), dict(k=8, slot_bits=12, n_sets=4, mark="if_new"),
     dict(k=8, slot_bits=8, n_sets=8, tie="lowest"), dict(k=8, slot_bits=10, n_sets=4, threshold=0)],
)
def test_block_kernel_is_the_serial_kernel(kw, seeded):
    spec, plan = FilterSpec(**kw), Plant(512, 8, 0.125, 0.1, 3, True)
    ids, base = np.arange(2500) * 7 + 3, np.array([plan.base(p) for p in range(512)])
    slots = planted_slots(plan, np.array(spec.positions()), base, ids, np.random.default_rng(1).integers(0, spec.n_sets, len(ids)))
    one, many = motifs.Kernel(spec), motifs.BlockKernel(spec)
    if seeded:
        for kernel in (one, many):
            kernel.seed(list(enumerate(centre_slots(plan, spec)))[: spec.n_sets])
    want = [one.step(i, s) for i, s in zip(ids.tolist(), slots)]
    parts = [many.steps(ids[a:b].tolist(), slots[a:b]) for a, b in ((0, 1000), (1000, 1001), (1001, 2500))]
    assert [tuple(r) for r in zip(*(np.concatenate(x).tolist() for x in zip(*parts)))] == [tuple(r) for r in want]
    assert one.opened == many.opened


def test_serial_sweep_streams_its_runs(spark):
    df = core.serial_sweep(spark, SMALL, core.CONFIG_A, [FilterSpec(k=8, slot_bits=12, n_sets=4)], "cold", 3)
    assert "FlatMapGroups" not in plan_of(df)  # a group would be a whole run in memory
    got = df.collect()[0]
    keys = core.load(spark, SMALL, "orders").select("o_orderkey", (F.col("o_custkey") % 4).alias("g")).orderBy("o_orderkey").collect()
    shares = []
    for seed in (1, 2, 3):
        spec, own = FilterSpec(k=8, slot_bits=12, n_sets=4, seed=6 + seed), Plant(512, 4, 0.25, 0.1, seed, True)
        ids, true = np.array([r[0] for r in keys]), np.array([r[1] for r in keys])
        slots = planted_slots(own, np.array(spec.positions()), np.array([own.base(p) for p in range(512)]), ids, true)
        kernel, n = motifs.Kernel(spec), np.zeros((4, 4), np.int64)
        np.add.at(n, ([kernel.step(i, s)[0] for i, s in zip(ids.tolist(), slots)], true), 1)
        shares.append(1 - max(sum(n[i, p[i]] for i in range(4)) for p in __import__("itertools").permutations(range(4))) / len(ids))
    assert got["total_fpr"] == pytest.approx(np.median(shares), abs=1e-6) and got["seeds"] == 3


def word_table(spark, n, seed=5, copies=7):
    r = np.random.default_rng(seed)
    base = r.integers(-(2**63), 2**63 - 1, n)
    near = base[: n // 4] ^ (1 << r.integers(0, 62, n // 4))
    words = np.concatenate([base, near, np.full(copies, base[3])])
    return words, spark.createDataFrame(list(enumerate(words.tolist())), "id long, b long").repartition(5)


def test_all_pairs_take_tables_of_any_size(spark, monkeypatch):
    from rangesieve.operators import baselines as B

    assert not hasattr(B, "PAIR_LIMIT")  # larger tables were refused
    monkeypatch.setattr(B, "BLOCK", 100)
    monkeypatch.setattr(B, "SLICE", 32)
    words, df = word_table(spark, 400)
    d = np.array([[(int(x) ^ int(y)) & (2**64 - 1) for y in words] for x in words], object)
    d = np.vectorize(lambda v: v.bit_count())(d)
    n = len(words)
    up = [(i, j) for i in range(n) for j in range(i + 1, n) if d[i, j] <= 18]
    assert sorted((r["a"], r["b"]) for r in B.pairwise(df, "id", "b", 18).collect()) == up
    assert {r["id"]: r["redundant"] for r in B.has_earlier_near(df, "id", "b", 18).collect()} == {j: any((d[:j, j] <= 18)) for j in range(n)}
    probes = df.where("id % 10 = 0")
    want = sorted((i, j, k + 1) for i in range(0, n, 10) for k, j in enumerate(sorted((x for x in range(n) if x != i), key=lambda x: (d[i, x], x))[:5]))
    for got in (B.knn_exact(df, probes, "id", "b", 5), B.kd_knn(df, probes, "id", "b", 3, 5)[0]):
        assert sorted((r["probe"], r["neighbour"], r["rank"]) for r in got.collect()) == want
    counts = {r["dist"]: (r["n"], r["same"]) for r in B.distance_counts(B.distinct_words(df, "id", "b"), [7, 56]).collect()}
    hist = {}
    for i in range(n):
        for j in range(i + 1, n):
            x = int(words[i]) ^ int(words[j])
            a, s = hist.get(d[i, j], (0, 0))
            hist[d[i, j]] = (a + 1, s + (x & 7 == 0) + (x & 56 == 0))
    assert counts == hist


def test_sweep_makes_the_noise_once(spark, monkeypatch):
    made = []
    monkeypatch.setattr(core, "plant", lambda *a: made.append(a))  # a table of records for every point
    specs = [FilterSpec(k=8, slot_bits=12, n_sets=4), FilterSpec(k=12, slot_bits=13, n_sets=4)]
    got = {(r["k"], r["slot_bits"]): r for r in core._sweep(spark, SMALL, core.CONFIG_A, specs).collect()}
    monkeypatch.undo()
    for spec in specs:
        rows, a = core._frozen(spark, SMALL, core.CONFIG_A, spec)
        one = core.M.error_summary(core.M.per_set_errors(core.M.confusion(a, rows), 4)).first()
        assert [one[c] for c in one.asDict()] == [got[spec.k, spec.slot_bits][c] for c in one.asDict()]
    assert not made


@pytest.mark.parametrize(
    "name",
    ["q_best_thread_split", "q_bloom_best_k", "q_bloom_fpr", "q_bound_grid", "q_capacity_table", "q_complexity_table", "q_filter_size", "q_fpr_general", "q_hits_expectation", "q_hoeffding"],
)
def test_theory_reads_a_table(spark, name):
    assert any("lineitem" in f for f in core.QUERIES[name](spark, SMALL).inputFiles())


def test_checksums_take_one_python_pass(spark, tmp_path):
    import zlib

    from rangesieve import _tokenizer_assets
    from rangesieve.llm import token_files as TF

    docs = spark.createDataFrame([(3, "one two three"), (1, None), (7, "Größe ok."), (None, "x")], "doc_id long, text string")
    path = str(tmp_path / "ids")
    TF.write_token_files(docs, path, _tokenizer_assets.path("word_bpe_49k.json"))
    sums = TF.read_checksums(spark, path)
    assert plan_of(sums).split("== Physical Plan ==")[1].count("MapInArrow") == 1  # two passes hold two workers a task
    want = {r["id"]: (r["start"], r["n_tokens"], zlib.crc32(np.array(r["ids"], "<u4").tobytes())) for r in TF.read_token_files(spark, path).collect()}
    assert {r["id"]: (r["start"], r["n_tokens"], r["ids_crc32"]) for r in sums.collect()} == want and len(want) == 4


def test_serial_sweep_reads_keys_once_a_core(spark, monkeypatch):
    sent = []
    keep = core.committed
    monkeypatch.setattr(core, "committed", lambda df, name: sent.append(keep(df, name)) or sent[-1])
    specs = [FilterSpec(k=4, slot_bits=b, n_sets=4) for b in (6, 8, 10)]
    df = core.serial_sweep(spark, SMALL, core.CONFIG_A, specs, "exemplars", 3)
    dealt = re.search(r"shufflepartitionidpassthrough\(.*\), (\d+)\), REPARTITION", plan_of(df))
    assert int(dealt[1]) == min(9, spark.sparkContext.defaultParallelism)  # not once a run
    packs = sent[0].collect()
    assert max(len(r["rids"]) + len(r["sets"]) for r in packs) <= 64 * 9  # 10,000 of them are one Arrow batch
    assert {(r["k"], r["slot_bits"], r["seeds"]) for r in df.collect()} == {(4, b, 3) for b in (6, 8, 10)}


def test_words_of_a_text_are_asked_of_the_model_alone():
    import random

    from rangesieve import _tokenizer_assets
    from rangesieve.llm import token_files as TF

    with open(_tokenizer_assets.path("word_bpe_49k.json")) as f:
        enc = TF.ChunkEncoder(f.read())
    r, parts = random.Random(5), ["The", "don't", "ÉTÉ", "straße", "''s", ",'t", "1²", "<|endoftext|>", "é", "İ", "\x85", "\x1c", "漢字", "a<|b", "\n", "\t", " ", "×", "ª", "?!", ""]
    texts = ["".join(r.choice(parts) for _ in range(r.randint(0, 12))) for _ in range(600)]
    ids, counts = enc.encode(texts)
    ends = np.cumsum(counts)
    assert [ids[e - n : e].tolist() for e, n in zip(ends, counts)] == [enc.tok.encode(t, add_special_tokens=False).ids for t in texts]
    plain = TF.ChunkEncoder(enc.tok.to_str())
    asked = []
    plain._ask = lambda chunks, ask=plain._ask: asked.extend(chunks) or ask(chunks)
    got, _ = plain.encode(["Größe und Zeit, l'été: it's fine"] * 2)
    assert got.tolist() == 2 * enc.tok.encode("Größe und Zeit, l'été: it's fine", add_special_tokens=False).ids
    assert sorted(asked) == ["'", "'s", ",", ":"]  # the slow way, once for each new word, was taken for all of them


@pytest.mark.parametrize("step, wide", [(1, 1), (1000, 2), (10**6, 4), (10**12, 8)])
def test_packs_hold_gaps(spark, step, wide):
    keys = spark.createDataFrame([(-(2**63) + 5, 1), *[(7 + step * i, i % 8) for i in range(3000)], (2**63 - 1, 63)], "rid long, true_set int")
    rows = motifs.packed(keys.where("abs(rid) < 1e16")).orderBy("first", "pack").collect()
    assert sum(len(r["rids"]) for r in rows) <= wide * 3000  # 8 bytes a key were sent to every task
    table = motifs.packed(keys).orderBy("first", "pack").toArrow().combine_chunks()
    cut = list(motifs.unpacked(*(table.column(c).chunk(0).slice(0) for c in ("first", "rids", "sets")), 700))
    assert max(len(r) for r, _ in cut) <= 700
    got = list(zip(*(np.concatenate(x).tolist() for x in zip(*cut))))
    assert got == sorted((r["rid"], r["true_set"]) for r in keys.collect())


def test_packing_sorts_parts_of_bounded_size(spark, monkeypatch):
    monkeypatch.setattr(motifs, "SORT_ROWS", 100, raising=False)
    packs = motifs.packed(spark.range(3000).selectExpr("id AS rid", "CAST(id % 4 AS INT) AS true_set"))
    assert packs.rdd.getNumPartitions() == 30  # 4, as the session says, at any size


def test_runs_of_a_task_share_their_room():
    from rangesieve.sources.planted import mixed_turns, turned_slots

    plan, specs = Plant(512, 4, 0.25, 0.1, 3, True), [FilterSpec(k=8, slot_bits=b, n_sets=4) for b in (12, 9, 11)]
    seat, base = motifs.BlockKernel.seats(specs), np.array([plan.base(p) for p in range(512)])
    ids = np.arange(2000) * 7 + 3
    true = np.random.default_rng(2).integers(0, 4, len(ids))
    shared, alone = [motifs.BlockKernel(s, seat) for s in specs], [motifs.BlockKernel(s) for s in specs]
    assert all(k.seat is seat for k in shared) and seat.nbytes == 4 * specs[0].total_slots  # 4 bytes a slot for every run
    at = np.unique([p for s in specs for lane in s.positions() for p in lane])
    for a in range(0, len(ids), 500):
        r, t = ids[a : a + 500], true[a : a + 500]
        turns = mixed_turns(plan, at, r)
        for spec, one, many in zip(specs, alone, shared):
            places = np.array(spec.positions())
            slots = turned_slots(plan, places, base, t, turns, np.searchsorted(at, places))
            assert np.array_equal(slots, planted_slots(plan, places, base, r, t))
            assert all(np.array_equal(x, y) for x, y in zip(one.steps(r.tolist(), slots), many.steps(r.tolist(), slots)))


def test_knn_asks_for_every_vector(spark):
    """q_knn_exact and its SQL asked for the neighbours of every tenth vector only."""
    rows = spark.read.parquet(f"{SMALL}/embeddings.parquet").orderBy("vec_id").collect()
    bits = np.array([[x > 0 for x in r["embedding"]] for r in rows])
    ids, apart = [r["vec_id"] for r in rows], (bits[:, None] != bits[None]).sum(2)
    got = sorted((r["probe"], r["rank"], r["neighbour"]) for r in core.QUERIES["q_knn_exact"](spark, SMALL).collect())
    want = [(ids[i], k + 1, ids[j]) for i in range(len(ids)) for k, j in enumerate(sorted((j for j in range(len(ids)) if j != i), key=lambda j: (apart[i, j], j))[:5])]
    assert got == want
    assert "% 10" not in core.SQL["q_knn_exact"] and "vec_id % 10 = 0" in core.SQL["q_kd_knn"]


def test_pairs_of_a_block_of_probes_follow_each_other(spark, monkeypatch):
    """A task handed on the nearest of every pair of blocks, so candidates grew with the square of the table."""
    from rangesieve.operators import baselines as B

    monkeypatch.setattr(B, "BLOCK", 40)
    _, df = word_table(spark, 400)
    packs = B.blocks(df, "id", "b")
    n = packs.count()
    pairs = B.block_pairs(packs, packs, runs=True).select(F.spark_partition_id().alias("task"), "x_block", "y_block").collect()
    assert n > 8 and len(pairs) == len({(r["x_block"], r["y_block"]) for r in pairs}) == n * n
    tasks = {r["task"] for r in pairs}
    assert len({(r["task"], r["x_block"]) for r in pairs}) < n + len(tasks)
    for t in tasks:
        mine = [(r["x_block"], r["y_block"]) for r in pairs if r["task"] == t]
        assert mine == sorted(mine)
