"""What the lane filter is compared with: all pairs, nearest neighbours, space partition, repeated hashing."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import committed

BLOCK = 4096  # rows of a block of all-pairs work: two blocks make 16 MB of distances


def blocks(df: DataFrame, id_col: str, word: str, *more: str, by: str | None = None) -> DataFrame:
    """(cell, block, n, ids, words, ...) of df's rows (all longs) in runs of at most BLOCK ascending ids, packed as bytes.

    by: an integer column; blocks then hold rows of one value of it (cell; else 0).
    """
    cols = ["ids", "words", *more]

    def run(batches):
        part, seq = None, 0
        held: dict[int, list] = {}

        def pack(cell, arrays):
            nonlocal seq
            seq += 1
            return pa.RecordBatch.from_arrays(
                [pa.array([cell], pa.int64()), pa.array([(part << 32) + seq], pa.int64()), pa.array([len(arrays[0])], pa.int64()), *[pa.array([x.tobytes()]) for x in arrays]],
                names=["cell", "block", "n", "ids", "words", *more],
            )

        for batch in batches:
            part = batch.column(0)[0].as_py() if part is None and batch.num_rows else part
            cell = batch.column(1).to_numpy()
            arrays = [c.to_numpy().astype(np.int64) for c in batch.columns[2:]]
            for c in np.unique(cell).tolist():
                mine = [x[cell == c] for x in arrays]
                mine = [np.concatenate(x) for x in zip(held[c], mine)] if c in held else mine
                while len(mine[0]) >= BLOCK:
                    yield pack(c, [x[:BLOCK] for x in mine])
                    mine = [x[BLOCK:] for x in mine]
                held[c] = mine
        for c, mine in held.items():
            if len(mine[0]):
                yield pack(c, mine)

    rows = df.select(F.lit(0).cast("long").alias("cell") if by is None else F.col(by).cast("long").alias("cell"), F.col(id_col).alias("ids"), F.col(word).alias("words"), *more)
    rows = committed(rows, "pair-rows").repartitionByRange("cell", "ids").sortWithinPartitions("cell", "ids")
    rows = rows.select(F.spark_partition_id().cast("long").alias("part"), "cell", *cols)
    names = "".join(f", {c} binary" for c in cols)
    return committed(rows.mapInArrow(run, f"cell long, block long, n long{names}"), "pair-blocks")


def block_pairs(left: DataFrame, right: DataFrame, on: Column | None = None, runs: bool = False) -> DataFrame:
    """Pairs of blocks (columns x_..., y_...), dealt over the tasks by hash; `on` keeps some of them. runs: a task takes
    pairs that follow each other by x_block, then y_block, in this order."""
    x, y = left.select([F.col(c).alias(f"x_{c}") for c in left.columns]), right.select([F.col(c).alias(f"y_{c}") for c in right.columns])
    spark = left.sparkSession
    # pairs of names first: they are few, and the join that follows brings the bytes to where they are used
    names = F.broadcast(y.drop(*[c for c in y.columns if c not in ("y_cell", "y_block", "y_n")]))
    pairs = x.drop(*[c for c in x.columns if c not in ("x_cell", "x_block", "x_n")]).crossJoin(names)
    pairs = (pairs if on is None else pairs.where(on)).select("x_block", "y_block")
    most = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)
    parts = max(1, min(most, left.count() * right.count()))  # no more tasks than pairs
    pairs = pairs.join(x, "x_block").join(y, "y_block")
    if runs:
        return pairs.repartitionByRange(parts, "x_block", "y_block").sortWithinPartitions("x_block", "y_block")
    return pairs.repartition(parts, "x_block", "y_block")


def _apart(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x.view(np.uint64)[:, None] ^ y.view(np.uint64)[None])


def _longs(raw) -> np.ndarray:
    return np.frombuffer(raw.as_py(), np.int64)


SLICE = 256  # rows of a block that meet another block at once


def near_pairs(packs: DataFrame, eps: float, value: str = "ids") -> DataFrame:
    """(a, b, d) of the values of all pairs of words within eps, once each; packs: blocks of distinct words."""

    def run(batches):
        for batch in batches:
            col = {n: batch.column(k) for k, n in enumerate(batch.schema.names)}
            for i in range(batch.num_rows):
                x, y, same = _longs(col["x_words"][i]), _longs(col["y_words"][i]), col["x_block"][i].as_py() == col["y_block"][i].as_py()
                vx, vy = _longs(col[f"x_{value}"][i]), _longs(col[f"y_{value}"][i])
                for a in range(0, len(x), SLICE):
                    d = _apart(x[a : a + SLICE], y)
                    p, q = np.nonzero(d <= eps)
                    if same:
                        p, q = p[q > p + a], q[q > p + a]
                    yield pa.RecordBatch.from_arrays([pa.array(vx[p + a]), pa.array(vy[q]), pa.array(d[p, q].astype(np.int32))], names=["a", "b", "d"])

    return block_pairs(packs, packs, F.col("x_block") <= F.col("y_block")).mapInArrow(run, "a long, b long, d int")


def distinct_words(df: DataFrame, id_col: str, word: str) -> DataFrame:
    """(word, n, first): every word once, with its rows and the least id."""
    return committed(df.groupBy(F.col(word).alias("word")).agg(F.count("*").alias("n"), F.min(id_col).alias("first")), "words")


def pairwise(df: DataFrame, id_col: str, word: str, eps: float) -> DataFrame:
    """(a, b), a < b, of all pairs of rows whose words differ in at most eps bits.

    Distinct words meet block by block in whole arrays; rows with one word are told apart after that.
    """
    rows = committed(df.select(F.col(id_col).alias("id"), F.col(word).alias("word")), "pair-rows")
    words = distinct_words(rows, "id", "word")
    near = near_pairs(blocks(words, "word", "word"), eps).select(F.col("a").alias("wa"), F.col("b").alias("wb"))
    near = near.union(words.where("n > 1").select(F.col("word").alias("wa"), F.col("word").alias("wb")))
    met = near.join(rows.select(F.col("word").alias("wa"), F.col("id").alias("i")), "wa").join(rows.select(F.col("word").alias("wb"), F.col("id").alias("j")), "wb")
    return met.where("wa <> wb or i < j").select(F.least("i", "j").alias("a"), F.greatest("i", "j").alias("b"))


def has_earlier_near(df: DataFrame, id_col: str, word: str, eps: float) -> DataFrame:
    """id, redundant by definition: an earlier record lies within eps."""
    words = distinct_words(df, id_col, word)
    near = near_pairs(blocks(words.select("word", "first"), "first", "word"), eps)
    both = near.select(F.greatest("a", "b").alias("first"), F.least("a", "b").alias("earlier")).groupBy("first").agg(F.min("earlier").alias("earlier"))
    least = words.join(both, "first", "left").select("word", F.least("first", "earlier").alias("least"))
    rows = df.select(F.col(id_col), F.col(word).alias("word")).join(least, "word")
    return rows.select(id_col, (F.col("least") < F.col(id_col)).alias("redundant"))


def _nearest(x: np.ndarray, ids: np.ndarray, y: np.ndarray, others: np.ndarray, k: int):
    """(row, column, distance) of the k nearest columns of each row other than itself, ties by position."""
    d = _apart(x, y).astype(np.uint8)
    d[ids[:, None] == others[None]] = 255
    if d.shape[1] > k:
        p, q = np.nonzero((d <= np.partition(d, k - 1, axis=1)[:, k - 1 : k]) & (d < 255))
    else:
        p, q = np.nonzero(d < 255)
    far = d[p, q]
    order = np.lexsort((q, far, p))
    p, q, far = p[order], q[order], far[order]
    keep = np.arange(len(p)) - np.searchsorted(p, p) < k
    return p[keep], q[keep], far[keep].astype(np.int32)


def _search(pairs: DataFrame, k: int, reach: bool = False) -> DataFrame:
    """(probe, neighbour, rank, d) over pairs of a block of probes (x) and one of rows (y). reach: a probe meets only
    the blocks whose cell differs from its own in no more bits than x_reach says. Of pairs of one block of probes that
    follow each other, a task hands on the k nearest of each probe, so blocks of rows do not multiply what is ranked."""

    def pack(ids, row, near, far):
        return pa.RecordBatch.from_arrays([pa.array(ids[row]), pa.array(near), pa.array(far)], names=["probe", "neighbour", "d"])

    def run(batches):
        block, held = None, None
        for batch in batches:
            col = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
            for i in range(batch.num_rows):
                if block != col["x_block"][i].as_py():
                    if held:
                        yield pack(*held)
                    block, held = col["x_block"][i].as_py(), None
                x, ids, y, others = (_longs(col[c][i]) for c in ("x_words", "x_ids", "y_words", "y_ids"))
                keep = np.arange(len(x))
                if reach:
                    apart = (col["x_cell"][i].as_py() ^ col["y_cell"][i].as_py()).bit_count()
                    keep = np.flatnonzero(_longs(col["x_reach"][i]) >= apart)
                found = [held[1:]] if held else []
                for a in range(0, len(keep), SLICE):
                    mine = keep[a : a + SLICE]
                    p, q, far = _nearest(x[mine], ids[mine], y, others, k)
                    found.append((mine[p], others[q], far))
                if not found:
                    continue
                row, near, far = (np.concatenate(z) for z in zip(*found))
                order = np.lexsort((near, far, row))
                order = order[np.arange(len(row)) - np.searchsorted(row[order], row[order]) < k]
                held = (ids, row[order], near[order], far[order])
        if held:
            yield pack(*held)

    w = Window.partitionBy("probe").orderBy("d", "neighbour")
    found = pairs.mapInArrow(run, "probe long, neighbour long, d int")
    return found.withColumn("rank", F.row_number().over(w).cast("int")).where(F.col("rank") <= k).select("probe", "neighbour", "rank", "d")


def knn_exact(df: DataFrame, probes: DataFrame, id_col: str, word: str, k: int) -> DataFrame:
    """(probe, neighbour, rank) of the k nearest other records, ties by id."""
    pairs = block_pairs(blocks(probes, id_col, word), blocks(df, id_col, word), runs=True)
    return _search(pairs, k).select("probe", "neighbour", "rank")


def distance_counts(words: DataFrame, masks: list[int] | None = None) -> DataFrame:
    """(dist, n, same) over all pairs of rows, counted with words (word, n): pairs at each distance, and how often they
    agree in all bits of a mask, summed over the masks. Only words that agree in a mask meet for it."""

    def run(lane):
        def counts(batches):
            total = np.zeros(65, np.int64)
            for batch in batches:
                col = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
                for i in range(batch.num_rows):
                    x, nx, y, ny = (_longs(col[c][i]) for c in ("x_words", "x_n_rows", "y_words", "y_n_rows"))
                    same, plain = col["x_block"][i].as_py() == col["y_block"][i].as_py(), nx.max() == 1 == ny.max()
                    for a in range(0, len(x), SLICE):
                        d = _apart(x[a : a + SLICE], y)
                        if same:  # each pair once: the words behind a row's own
                            d[np.arange(len(y))[None] <= np.arange(a, a + len(d))[:, None]] = 65
                        if plain:
                            total += np.bincount(d.ravel(), minlength=66)[:65]
                        else:
                            for w in np.unique(nx[a : a + SLICE]).tolist():
                                part = d[nx[a : a + SLICE] == w]
                                for v in np.unique(ny).tolist():
                                    total += w * v * np.bincount(part[:, ny == v].ravel(), minlength=66)[:65]
            at = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at]), pa.array(np.full(len(at), lane, np.int32))], names=["dist", "pairs", "lane"])

        return counts

    rows = words.select("word", F.col("n").alias("n_rows"))
    parts = [words.select(F.lit(0).alias("dist"), (F.col("n") * (F.col("n") - 1) / 2).cast("long").alias("pairs"), F.explode(F.array(*[F.lit(x) for x in range(-1, len(masks or []))])).alias("lane")).where("pairs > 0")]
    for lane, mask in enumerate([None, *(masks or [])], -1):
        some = rows if mask is None else rows.withColumn("own", F.col("word").bitwiseAND(F.lit(mask).cast("long")))
        packs = blocks(some, "word", "word", "n_rows", by=None if mask is None else "own")
        on = F.col("x_block") <= F.col("y_block")
        pairs = block_pairs(packs, packs, on if mask is None else on & (F.col("x_cell") == F.col("y_cell")))
        parts.append(pairs.mapInArrow(run(lane), "dist int, pairs long, lane int"))
    every = reduce(DataFrame.unionByName, parts)
    return every.groupBy("dist").agg(
        F.coalesce(F.sum(F.when(F.col("lane") < 0, F.col("pairs"))), F.lit(0)).alias("n"), F.coalesce(F.sum(F.when(F.col("lane") >= 0, F.col("pairs"))), F.lit(0)).alias("same")
    )


def kd_cells(df: DataFrame, coords: list[Column], cuts: list[float]) -> DataFrame:
    """df with `cell`: one bit for each coordinate above its cut."""
    cell = F.lit(0)
    for j, (c, cut) in enumerate(zip(coords, cuts)):
        cell = cell + F.when(c > cut, 1 << j).otherwise(0)
    return df.withColumn("cell", cell.cast("int"))


def kd_visit_fraction(df: DataFrame, id_col: str, coords: list[Column], full_distance: Column | None, depth: int, radius: float) -> DataFrame:
    """Mean share of cells that a search of this radius must open at each depth: it nears 1 as dimensions grow."""
    cuts = df.select(*[F.percentile_approx(c, 0.5).alias(f"c{j}") for j, c in enumerate(coords[:depth])]).first()
    rows = df.select(id_col, *[F.abs(c - cuts[j]).alias(f"g{j}") for j, c in enumerate(coords[:depth])])
    both = sum((F.col(f"g{j}") <= radius).cast("int") for j in range(depth))
    return rows.agg(F.round(F.avg(F.pow(F.lit(2.0), both) / (1 << depth)), 9).alias("visit_fraction"))


def kd_knn(df: DataFrame, probes: DataFrame, id_col: str, word: str, depth: int, k: int) -> tuple[DataFrame, DataFrame]:
    """K nearest other records in Hamming distance by a partition on the first `depth` bits, exact.

    A probe first searches its own cell; the k-th distance there bounds which other cells it opens:
    those whose codes differ from its own in no more bits. Returns (probe, neighbour, rank) and
    (probe, cells, visited): opened cells and the rows in them. Few rows in a cell, or many
    dimensions, make the bound useless and nearly all rows are visited.
    """
    cell = F.col(word).bitwiseAND(F.lit((1 << depth) - 1).cast("long"))
    rows = df.select(F.col(id_col).alias("id"), F.col(word).alias("w"), cell.alias("cell"))
    asks = committed(probes.select(F.col(id_col).alias("id"), F.col(word).alias("w"), cell.alias("cell")), "kd-probes")
    held = blocks(rows, "id", "w", by="cell")
    home = block_pairs(blocks(asks, "id", "w", by="cell"), held, F.col("x_cell") == F.col("y_cell"))
    near = _search(home, k).groupBy("probe").agg(F.max("d").alias("d"), F.count("*").alias("n")).where(F.col("n") == k).select(F.col("probe").alias("id"), "d")
    reach = committed(asks.join(near, "id", "left").select("id", "w", "cell", F.coalesce("d", F.lit(depth)).cast("long").alias("reach")), "kd-reach")
    sizes = held.groupBy("cell").agg(F.sum("n").alias("size"))
    # probes of one cell and one bound open the same cells
    kinds = reach.select(F.col("cell").alias("home"), F.least("reach", F.lit(depth)).alias("d")).distinct().crossJoin(F.broadcast(sizes))
    kinds = kinds.where(F.bit_count(F.col("home").bitwiseXOR(F.col("cell"))) <= F.col("d")).groupBy("home", "d").agg(F.count("*").alias("cells"), F.sum("size").alias("visited"))
    cost = reach.select(F.col("id").alias("probe"), F.col("cell").alias("home"), F.least("reach", F.lit(depth)).alias("d")).join(F.broadcast(kinds), ["home", "d"])
    out = block_pairs(blocks(reach, "id", "w", "reach", by="cell"), held)
    return _search(out, k, reach=True).select("probe", "neighbour", "rank"), cost.select("probe", "cells", "visited")


def lsh_pairs(df: DataFrame, id_col: str) -> DataFrame:
    """Candidate pairs that share a slot in some lane (df: id, slots)."""
    rows = df.select(F.col(id_col).alias("i"), F.posexplode("slots").alias("lane", "slot"))
    x, y = rows.select(F.col("i").alias("a"), "lane", "slot"), rows.select(F.col("i").alias("b"), "lane", "slot")
    return x.join(y, ["lane", "slot"]).where("a < b").select("a", "b").distinct()


def lsh_dedup(df: DataFrame, id_col: str, payload: str, dist, eps: float) -> DataFrame:
    """Pairs within eps among those that share a slot: one neighbour query for every record."""
    pairs = lsh_pairs(df, id_col)
    x = df.select(F.col(id_col).alias("a"), F.col(payload).alias("pa"))
    y = df.select(F.col(id_col).alias("b"), F.col(payload).alias("pb"))
    return pairs.join(x, "a").join(y, "b").where(dist(F.col("pa"), F.col("pb")) <= eps).select("a", "b")


def lsh_knn(df: DataFrame, probes: DataFrame, id_col: str, payload: str, dist, k: int) -> DataFrame:
    """(probe, neighbour, rank) among records that share a slot with the probe."""
    rows = df.select(F.col(id_col).alias("neighbour"), F.posexplode("slots").alias("lane", "slot"))
    asks = probes.select(F.col(id_col).alias("probe"), F.posexplode("slots").alias("lane", "slot"))
    pairs = asks.join(rows, ["lane", "slot"]).where("probe <> neighbour").select("probe", "neighbour").distinct()
    x = probes.select(F.col(id_col).alias("probe"), F.col(payload).alias("pa"))
    y = df.select(F.col(id_col).alias("neighbour"), F.col(payload).alias("pb"))
    d = pairs.join(x, "probe").join(y, "neighbour").withColumn("d", dist(F.col("pa"), F.col("pb")))
    w = Window.partitionBy("probe").orderBy("d", "neighbour")
    return d.withColumn("rank", F.row_number().over(w).cast("int")).where(F.col("rank") <= k).select("probe", "neighbour", "rank")


def exact_motifs(df: DataFrame, id_col: str, word: str, radius: float) -> DataFrame:
    """id, motif (least id) of connected components of the graph within 2 * radius that are cliques.

    The graph is made of distinct words, a word standing for all its rows. Labels sink until nothing
    changes; a component is a clique if all pairs of its rows are linked.
    """
    words = distinct_words(df, id_col, word)
    pairs = committed(near_pairs(blocks(words.select("word", "first"), "first", "word"), 2 * radius).select("a", "b"), "motif-pairs")
    both = pairs.union(pairs.select("b", "a"))
    label = words.select(F.col("first").alias("a"), F.col("first").alias("m"))
    while True:
        low = both.join(label.select(F.col("a").alias("b"), "m"), "b").groupBy("a").agg(F.min("m").alias("low"))
        nxt = label.join(low, "a", "left").select("a", F.least("m", "low").alias("m"), F.coalesce(F.col("low") < F.col("m"), F.lit(False)).alias("sank"))
        nxt = committed(nxt, "exact-motifs")
        if nxt.where("sank").limit(1).count() == 0:
            break
        # a label is itself a word's name, so its own label is as good: long chains halve
        jump = nxt.select(F.col("a").alias("m"), F.col("m").alias("root"))
        label = committed(nxt.join(jump, "m").select("a", F.col("root").alias("m")), "exact-motifs")
    size = words.select(F.col("first").alias("a"), "n").join(label, "a")
    links = pairs.join(size, "a").select("m", F.col("n").alias("na"), F.col("b").alias("a")).join(size.select("a", "n"), "a").groupBy("m").agg(F.sum(F.col("na") * F.col("n")).alias("links"))
    sums = size.groupBy("m").agg(F.sum("n").alias("size"), F.sum(F.col("n") * F.col("n")).alias("own"))
    cliques = sums.join(links, "m", "left").where("size * size = own + 2 * coalesce(links, 0)").select("m")
    motif = label.join(cliques, "m").join(words.select(F.col("first").alias("a"), "word"), "a").select("word", F.col("m").alias("motif"))
    return df.select(F.col(id_col), F.col(word).alias("word")).join(motif, "word").select(id_col, "motif")
