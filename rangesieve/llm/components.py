"""Connected components of an edge table by alternating star contractions, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch


FILE_ROWS = 200_000


def _star(edges: DataFrame, larger_only: bool) -> DataFrame:
    """Links each node's neighbours (all larger ones, or all smaller ones) to its least neighbour."""
    if larger_only:
        both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    else:
        both = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("m", "u"))
    joined = both.join(least, "u")
    if larger_only:
        joined = joined.where(F.col("v") > F.col("u"))
        out = joined.select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).union(
            least.select("u", F.col("m").alias("v"))
        )
    return out.where("u <> v").distinct()


def components(edges: DataFrame, scratch: Scratch, rounds: int = 60) -> DataFrame:
    """(node, component) of every node that has an edge; component is the least reachable node.

    edges: columns u, v (long). Every round is written to the scratch folder, so a lost
    executor costs one round. Ends when a round changes nothing: then the edges are stars
    whose centre is the least node.
    """
    cur = scratch.save(edges.where("u <> v").select("u", "v").distinct(), "edges")
    mark = many = None
    for _ in range(rounds):
        large = _star(cur, True)
        # small tables would otherwise become one file for each shuffle partition
        nxt = _star(large, False)
        nxt = scratch.save(nxt if many is None else nxt.coalesce(1 + many // FILE_ROWS), "stars")
        sign = nxt.agg(
            F.count("*"),
            F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0)),
        ).first()
        scratch.drop(cur)
        cur = nxt
        many = sign[0]
        if sign == mark:
            return cur.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("component")).union(
                cur.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
            )
        mark = sign
    raise RuntimeError("components did not settle")
