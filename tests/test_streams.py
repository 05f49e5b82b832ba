"""Streams, SQL functions, the planted source and the user object, on small tables."""

import numpy as np
from pyspark.sql import functions as F

from rangesieve.api import Sieve
from rangesieve.functions import hashing, sql
from rangesieve.sources.planted_format import PlantedSource
from rangesieve.spec import FilterSpec
from rangesieve.streaming import dedup
from rangesieve.streaming.feed import Feed, in_slices

SPEC = FilterSpec(k=4, slot_bits=3, record_bits=24)


def records(spark, n=120):
    rows = [(i, (i * 7919 % 40) * 104729 % (1 << 24)) for i in range(n)]
    return spark.createDataFrame(rows, "rid long, bits long")


def serial(spark, need):
    slots = Sieve(spark, SPEC, "rid", hashing.long_bit("bits")).slots(records(spark)).orderBy("rid").collect()
    seen, out = set(), []
    for r in slots:
        places = list(enumerate(r["slots"]))
        hits = sum(p in seen for p in places)
        seen.update(places)
        out.append((r["rid"], hits, hits >= need))
    return out


def test_micro_batches_equal_the_serial_scan_and_replay(spark):
    sieve = Sieve(spark, SPEC, "rid", hashing.long_bit("bits"))
    sink = sieve.stream_dedup()
    sink.compact_every = 2
    parts = in_slices(sieve.slots(records(spark)), F.col("rid"), 3)
    for number, part in enumerate(parts):
        sink(part, number)
    want = serial(spark, SPEC.need)
    assert sorted(tuple(x) for x in sink.verdicts(spark).collect()) == want
    state = sorted(tuple(x) for x in sink.marked(spark, 3).collect())
    sink(parts[1], 1)  # a replay reads no later state and changes nothing
    assert sorted(tuple(x) for x in sink.verdicts(spark).collect()) == want
    assert sorted(tuple(x) for x in sink.marked(spark, 3).collect()) == state
    sink(parts[0].where("false"), 3)
    assert sink.verdicts(spark).count() == len(want)


def test_lane_state_over_restarts(spark, tmp_path):
    sieve, out = Sieve(spark, SPEC, "rid", hashing.long_bit("bits")), f"file://{tmp_path}/hits"
    feed = Feed(spark, records(spark).schema, f"file://{tmp_path}/feed")
    feed.play(
        in_slices(records(spark), F.col("rid"), 2),
        lambda s: dedup.lane_hits(sieve.slots(s).withColumn("o", F.col("rid")), "rid", "o").writeStream.format("parquet").option("path", out),
    )
    got = {r["rid"]: r["h"] for r in spark.read.parquet(out).groupBy("rid").agg(F.sum("hit").alias("h")).collect()}
    assert got == {i: h for i, h, _ in serial(spark, SPEC.need)}


def test_slices_cover_nulls_and_empty_tables(spark):
    df = spark.createDataFrame([(None,), (1,), (1,), (9,)], "k long")
    assert sum(x.count() for x in in_slices(df, F.col("k"), 3)) == 4
    assert [x.count() for x in in_slices(df.where("k > 100"), F.col("k"), 3)] == [0]


def test_sql_functions(spark):
    sql.register(spark)
    got = spark.sql("SELECT hamming_words(7, 1) a, hamming_words(NULL, 1) b, near_sign(4, 4) c, bloom_fpr(1, 10, 7) d, fnr_bound(0.1, 0.25, 12, 8, 4) e").first()
    assert (got["a"], got["b"], got["c"]) == (2, None, True) and abs(got["d"] - 0.00819) < 1e-5 and got["e"] == 1.0
    rows = spark.createDataFrame([(1, 1), (1, 4), (2, None)], "g int, m long")
    both = rows.groupBy("g").agg(sql.lane_or("m").alias("x")).join(rows.groupBy("g").agg(F.bit_or("m").alias("y")), "g").collect()
    assert {r["g"]: (r["x"], r["y"]) for r in both} == {1: (5, 5), 2: (None, None)}
    assert spark.sql("SELECT * FROM slots_of(array(5L, 6L))").collect() == [(0, 5), (1, 6)]
    assert spark.sql("SELECT * FROM slots_of(CAST(NULL AS ARRAY<BIGINT>))").count() == 0


def test_planted_format(spark):
    spark.dataSource.register(PlantedSource)
    read = lambda parts: spark.read.format("planted").options(rows=60, sets=3, record_bits=128, parts=parts).load()
    a, b = (sorted((r["record_id"], r["true_set"], bytes(r["bits"])) for r in read(p).collect()) for p in (1, 7))
    assert a == b and len(a) == 60
    bits = np.unpackbits(np.frombuffer(b"".join(x[2] for x in a), np.uint8)).reshape(60, -1)
    truth = np.array([x[1] for x in a])
    gap = (bits[:, None] != bits[None]).mean(-1)
    same = truth[:, None] == truth[None]
    assert gap[same & ~np.eye(60, dtype=bool)].mean() < 0.15 < 0.25 < gap[~same].mean()


def test_user_object(spark):
    sieve, df = Sieve(spark, SPEC, "rid", hashing.long_bit("bits")), records(spark)
    assert sorted(r["rid"] for r in sieve.dedup(df).collect()) == [i for i, _, bad in serial(spark, SPEC.need) if not bad]
    assert sieve.probe(df, df).where("near").count() == df.count()
    assert sieve.discover(df).count() == df.count()
    heads = df.where("rid < 1").withColumn("set_id", F.lit(0))
    assert sieve.assign(df, heads).count() == df.count()


def test_binary_files_are_records(spark, tmp_path):
    for i in range(3):
        (tmp_path / f"{i}.bin").write_bytes(bytes([i, 255]))
    got = spark.read.format("binaryFile").load(f"file://{tmp_path}").selectExpr("length", "hex(content) AS h").collect()
    assert sorted(r["h"] for r in got) == ["00FF", "01FF", "02FF"] and {r["length"] for r in got} == {2}
