"""Queries through the SQL functions."""

from __future__ import annotations

from ..functions import sql
from ..sources.tables import load
from .core import EMB_LANES, emb_slots

QUERIES: dict = {}
SQL: dict = {}


def query(twin: str):
    def add(f):
        QUERIES[f.__name__], SQL[f.__name__] = f, twin
        return f

    return add


@query("SELECT o_orderkey, CAST(bit_count(xor(o_orderkey, o_custkey)) AS INTEGER) AS n FROM orders")
def q_udf_hamming(spark, d):
    sql.register(spark)
    return load(spark, d, "orders").selectExpr("o_orderkey", "hamming_words(o_orderkey, o_custkey) AS n")


@query("SELECT CAST(o_custkey % 64 AS BIGINT) AS lane, bit_or(o_orderkey) AS members, true AS equal_native FROM orders GROUP BY 1")
def q_udaf_or(spark, d):
    """The Arrow aggregate after a native partial one, beside the built-in."""
    sql.register(spark)
    rows = load(spark, d, "orders").selectExpr("o_custkey % 64 AS lane", "o_custkey AS part", "o_orderkey AS members")
    some = rows.groupBy("lane", "part").agg({"members": "bit_or"}).toDF("lane", "part", "members")
    arrow = some.groupBy("lane").agg(sql.lane_or("members").alias("members"))
    native = rows.groupBy("lane").agg({"members": "bit_or"}).toDF("lane", "native")
    return arrow.join(native, "lane").selectExpr("CAST(lane AS BIGINT) AS lane", "members", "members = native AS equal_native")


@query(f"WITH {EMB_LANES} SELECT vec_id, CAST(lane AS INTEGER) AS lane, slot FROM l")
def q_udtf_slots(spark, d):
    sql.register(spark)
    return spark.sql("SELECT vec_id, s.lane, s.slot FROM {r} AS r, LATERAL slots_of(r.slots) AS s", r=emb_slots(spark, d).select("vec_id", "slots"))
