"""Jaccard self-join on word shingles by a grouped prefix join.

Documents with equal shingle sets collapse into one node; nodes of equal size and equal prefix
collapse into one group. Prefixes follow a global order, rarest shingle first, taken from a
fixed-size count sketch of the whole table; the order steers cost, never results. The join of
prefix tokens works in two waves:

* wave 1 proposes one or two partners for every node (the group head, and the head of its most
  shared token lists), verifies them exactly and contracts what is linked;
* wave 2 proposes every pair of groups that a token list still holds in different components,
  under length and positional bounds, expands them to members, drops pairs that the triangle
  inequality of the Jaccard distance rules out, and verifies the rest exactly.

Before a pair's sets are fetched its parity marks are compared: mark bit b of a set is the parity
of its shingles that hash to b, so two marks differ in at most as many bits as the sets differ in
shingles. A pair whose marks differ in more bits than the threshold allows is no link; the bound is
exact, so nothing is lost, and sets travel for little more than the true links.

Links inside one component are implied, so the components are exact while a group of n copies
costs about n verifications. No list is gathered into a task or on the driver. Sets are compared
by the 64-bit hashes of their shingles.

Ids are integers or any other type that can be ordered. Nulls and empty texts have no shingles:
size 0, linked with nothing (component: the own id). Repeated rows stay repeated and share a
component; an id may stand on different texts. A null id is no name: component_id is the least
non-null id of the component, or null. Very long texts are read in whole; one row's shingles are
held in memory. An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import math
from fractions import Fraction

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C
from .components import components

SEGMENTS = 32
SALTS = 1024
MARK_LONGS = 16


def _sketch(docs: DataFrame, k: int, buckets: int) -> np.ndarray:
    """Number of documents that hold a shingle of each hash bucket; its size is fixed."""
    classes = C.byte_classes("blank")
    width = buckets // SEGMENTS

    def count(batches):
        from pyspark import TaskContext

        total = np.zeros(buckets, np.int64)
        for batch in batches:
            data, offsets = C.raw_utf8(C.text_column(batch, "text"))
            for a, b in C.row_blocks(offsets):
                w = C.Words(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], classes)
                _, h = C.shingle_sets(w, k)
                total += np.bincount((h & np.uint64(buckets - 1)).astype(np.int64), minlength=buckets)
        part = TaskContext.get().partitionId() % SALTS
        yield pa.RecordBatch.from_arrays(
            [
                pa.array(np.arange(SEGMENTS, dtype=np.int32)),
                pa.array(np.full(SEGMENTS, part, np.int32)),
                pa.array([_planes(x) for x in total.reshape(SEGMENTS, width)], pa.binary()),
            ],
            names=["segment", "salt", "counts"],
        )

    def add(pdf: pd.DataFrame) -> pd.DataFrame:
        total = np.zeros(width, np.int64)
        for x in pdf["counts"]:
            total += _from_planes(x)
        return pd.DataFrame({"segment": pdf["segment"].iloc[:1], "salt": pdf["salt"].iloc[:1], "counts": [_planes(total)]})

    kind = "segment int, salt int, counts binary"
    parts = C.narrow(docs, "text").mapInArrow(count, kind)
    parts = parts.groupBy("segment", "salt").applyInPandas(add, kind)
    parts = parts.groupBy("segment").applyInPandas(add, kind)
    out = np.zeros((SEGMENTS, width), np.uint32)
    for r in parts.collect():
        out[r["segment"]] = _from_planes(r["counts"])
    return out.reshape(-1)


def _planes(counts: np.ndarray) -> bytes:
    """Counts as four planes of bytes: the high ones are mostly zero and shrink to nothing in a shuffle."""
    return np.minimum(counts, 2**32 - 1).astype("<u4").view(np.uint8).reshape(-1, 4).T.tobytes()


def _from_planes(raw: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(4, -1).T).view("<u4").reshape(-1).astype(np.int64)


def _marks(row: np.ndarray, h: np.ndarray, rows: int) -> np.ndarray:
    """Parity of each row's shingles in each of 64 * MARK_LONGS bits, as longs."""
    bits = 64 * MARK_LONGS
    at = row * bits + (h >> np.uint64(20) & np.uint64(bits - 1)).astype(np.int64)
    odd = (np.bincount(at, minlength=rows * bits) & 1).astype(np.uint8)
    return np.packbits(odd.reshape(rows, bits), axis=1).view("<i8")


def _kept(sizes: np.ndarray, t: Fraction) -> np.ndarray:
    """Prefix length: a partner must share one of the first n - ceil(t n) + 1 shingles."""
    p, q = t.numerator, t.denominator
    return sizes - (p * sizes + q - 1) // q + 1


def _signatures(docs: DataFrame, id_col: str, k: int, t: Fraction, weight) -> DataFrame:
    """id, n_shingles, digest of the set, its prefix in the global order, parity marks (and their fold)."""
    classes = C.byte_classes("blank")
    mask = np.uint64(len(weight.value) - 1)

    def run(batches):
        rare = weight.value
        for batch in batches:
            ids = batch.column(batch.schema.get_field_index(id_col))
            data, offsets = C.raw_utf8(C.text_column(batch, "text"))
            for a, b in C.row_blocks(offsets):
                w = C.Words(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], classes)
                row, h = C.shingle_sets(w, k)
                n = np.bincount(row, minlength=b - a).astype(np.int64)
                first = np.cumsum(n) - n
                raw = h.tobytes()
                digest = [hashlib.blake2b(raw[8 * s : 8 * (s + m)], digest_size=16).digest() for s, m in zip(first, n)]
                order = np.lexsort((h, rare[(h & mask).astype(np.int64)], row))
                keep = np.where(n > 0, _kept(n, t), 0)
                prefix = h[order][C.ragged_index(first, keep)].view(np.int64)
                ends, flat = np.cumsum(keep) * 8, prefix.tobytes()
                group = [_key(hashlib.blake2b(flat[e - 8 * m : e], digest_size=8).digest()) for e, m in zip(ends, keep)]
                marks = np.concatenate([_marks(row[first[i] : first[j - 1] + n[j - 1]] - i, h[first[i] : first[j - 1] + n[j - 1]], j - i) for i, j in _steps(b - a, 512)])
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(a, b - a), pa.array(n), pa.array(digest, pa.binary()),
                     pa.array([_key(d) for d in digest], pa.int64()), pa.array(group, pa.int64()), C.ragged(prefix, keep, pa.int64()),
                     C.ragged(marks.reshape(-1), np.full(b - a, MARK_LONGS), pa.int64()), pa.array(np.bitwise_xor.reduce(marks, axis=1))],
                    names=["id", "n", "digest", "dkey", "gkey", "prefix", "marks", "fold"],
                )

    kind = docs.schema[id_col].dataType.simpleString()
    return C.narrow(docs, id_col, "text").mapInArrow(
        run, f"id {kind}, n long, digest binary, dkey long, gkey long, prefix array<long>, marks array<long>, fold long"
    )


def _steps(n: int, size: int):
    return [(i, min(n, i + size)) for i in range(0, n, size)]


def _key(digest: bytes) -> int:
    return int.from_bytes(digest[:8], "little", signed=True)


def _sets(docs: DataFrame, id_col: str, k: int, by_digest: bool, ids: DataFrame) -> DataFrame:
    """Node id and its set as packed hashes in ascending order, of at least the nodes in ids."""
    classes = C.byte_classes("blank")
    wanted = docs.sparkSession.sparkContext.broadcast(C.key_filter(ids, "id"))

    def run(batches):
        for batch in batches:
            ids = batch.column(batch.schema.get_field_index(id_col))
            data, offsets = C.raw_utf8(C.text_column(batch, "text"))
            for a, b in C.row_blocks(offsets):
                w = C.Words(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], classes)
                row, h = C.shingle_sets(w, k)
                n = np.bincount(row, minlength=b - a)
                raw = h.astype("<u8").tobytes()
                packed = [raw[e - 8 * m : e] for e, m in zip(np.cumsum(n) * 8, n)]
                if by_digest:
                    key = pa.array([_key(hashlib.blake2b(x, digest_size=16).digest()) for x in packed], pa.int64())
                else:
                    key = ids.slice(a, b - a).cast(pa.int64())
                keep = C.maybe(wanted.value, key.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64))
                yield pa.RecordBatch.from_arrays([key.filter(pa.array(keep)), pa.array(packed, pa.binary()).filter(pa.array(keep))], names=["id", "packed"])

    return C.narrow(docs, id_col, "text").mapInArrow(run, "id long, packed binary")


def _verify(pairs: DataFrame, sets: DataFrame, t: Fraction) -> DataFrame:
    """(x, y, distance, linked): exact Jaccard of every proposed pair."""
    p, q = t.numerator, t.denominator

    def run(batches):
        for batch in batches:
            xs, ys, dist, ok = batch.column(0), batch.column(1), [], []
            last, right = None, None
            for left, other in zip(batch.column(2), batch.column(3)):
                a, other = np.frombuffer(left.as_py(), "<u8"), other.as_py()
                if other != last:
                    last, right = other, np.frombuffer(other, "<u8")
                both = len(np.intersect1d(a, right, assume_unique=True))
                union = len(a) + len(right) - both
                dist.append(1.0 - both / union if union else 1.0)
                ok.append(q * both >= p * union and union > 0)
            yield pa.RecordBatch.from_arrays(
                [xs, ys, pa.array(dist, pa.float64()), pa.array(ok, pa.bool_())], names=["x", "y", "d", "linked"]
            )

    left = sets.select(F.col("id").alias("x"), F.col("packed").alias("px"))
    right = sets.select(F.col("id").alias("y"), F.col("packed").alias("py"))
    both = pairs.select("x", "y").join(left, "x").join(right, "y").select("x", "y", "px", "py")
    return both.mapInArrow(run, "x long, y long, d double, linked boolean")


def _fits(t: Fraction, a_n: str, b_n: str):
    """Length bound: sizes of linked sets differ by the factor t at most."""
    p, q = t.numerator, t.denominator
    return (F.col(a_n) * q >= F.col(b_n) * p) & (F.col(b_n) * q >= F.col(a_n) * p)


def _positions(t: Fraction):
    """Positional bound: shared shingles from this token on must be able to reach the overlap."""
    p, q = t.numerator, t.denominator
    most = F.least(F.col("an") - F.col("ap"), F.col("bn") - F.col("bp"))
    return most * (p + q) >= (F.col("an") + F.col("bn")) * p


def _alike(t: Fraction, differing, a_n: str, b_n: str):
    """Parity bound: linked sets differ in at most (1 - t) / (1 + t) of their summed sizes."""
    p, q = t.numerator, t.denominator
    return differing * (p + q) <= (F.col(a_n) + F.col(b_n)) * (q - p)


def _possible(pairs: DataFrame, marks: DataFrame, t: Fraction) -> DataFrame:
    """The pairs (x, y) that sizes and parity marks (id, n, marks) leave open."""
    left = marks.select(F.col("id").alias("x"), F.col("n").alias("an"), F.col("marks").alias("am"))
    right = marks.select(F.col("id").alias("y"), F.col("n").alias("bn"), F.col("marks").alias("bm"))
    differing = sum(F.bit_count(F.col("am")[k].bitwiseXOR(F.col("bm")[k])) for k in range(MARK_LONGS))
    both = pairs.select("x", "y").join(left, "x").join(right, "y")
    return both.where(_fits(t, "an", "bn") & _alike(t, differing, "an", "bn")).select("x", "y")


def ngram_components(
    docs: DataFrame,
    id_col: str = "doc_id",
    words: int = 3,
    threshold: Fraction | str = "0.9",
    sketch_buckets: int = 1 << 20,
) -> DataFrame:
    """doc_id, n_shingles, component_id of every row of docs (column `text`).

    words: shingle width; threshold: least Jaccard similarity of a link. Only id_col and text
    are read; further columns may have any name. sketch_buckets: counters of the fixed-size
    sketch behind the order of shingles.
    """
    spark, t = docs.sparkSession, Fraction(threshold)
    scratch = C.Scratch(spark, "ngram-join")
    docs = C.narrow(docs, id_col, "text")
    weight = spark.sparkContext.broadcast(_sketch(docs, words, sketch_buckets))
    rows = scratch.save(_signatures(docs, id_col, words, t, weight), "signatures")

    # one node for each distinct set; a group for each (size, prefix). A node is named by its
    # least id; where ids repeat, are null or no integers, by its digest instead
    odd = not isinstance(rows.schema["id"].dataType, T.IntegralType) or _repeats(rows)
    name = F.col("dkey" if odd else "id").cast("long")
    nodes = rows.where("n > 0").groupBy("digest").agg(
        F.min(name).alias("x"), F.first("n").alias("n"), F.first("gkey").alias("gkey"), F.first("fold").alias("fold")
    )
    nodes = scratch.save(nodes, "nodes")
    heads = nodes.groupBy("gkey", "n").agg(F.min("x").alias("g"))
    members = scratch.save(nodes.select("x", "gkey", "n", "fold").join(heads, ["gkey", "n"]).select("x", "n", "g", "fold"), "members")
    marks = rows.where("n > 0").select(name.alias("id"), "n", "marks")
    marks = marks.dropDuplicates(["id"]) if odd else marks
    leaders = rows.where("n > 0").select(name.alias("g"), "n", "prefix").join(members.where("x = g").select("g"), "g", "left_semi")
    leaders = leaders.dropDuplicates(["g"]) if odd else leaders
    # token lists of one group can propose nothing; one exchange by token finds and drops them
    dealt = leaders.select("g", "n", F.posexplode("prefix").alias("p", "token"))
    same = Window.partitionBy("token")
    dealt = dealt.withColumn("least", F.min("g").over(same)).withColumn("most", F.max("g").over(same))
    tokens = scratch.save(dealt.where("least <> most").select("g", "n", "p", "token"), "tokens")

    # wave 1: the head of a token list is its least (size band, group); propose what is shared most
    band = F.floor(F.log(F.col("n").cast("double")) / math.log(float(1 / t)) / 2).cast("int")
    banded = tokens.withColumn("band", band)
    listed = banded.groupBy("token", "band").agg(F.min(F.struct("g", "n", "p")).alias("centre"), F.count("*").alias("many")).where("many > 1")
    shared = banded.join(listed, ["token", "band"]).select(
        "g", F.col("n").alias("an"), F.col("p").alias("ap"), F.col("centre.g").alias("centre"), F.col("centre.n").alias("bn"), F.col("centre.p").alias("bp")
    )
    shared = shared.where((F.col("g") != F.col("centre")) & _fits(t, "an", "bn") & _positions(t))
    votes = shared.groupBy("g", "centre").agg(F.count("*").alias("votes"))
    best = votes.groupBy("g").agg(F.max_by("centre", F.struct("votes", -F.col("centre"))).alias("y"))
    wave = members.where("x <> g").select("x", F.col("g").alias("y")).union(
        best.select(F.col("g").alias("x"), "y")
    )

    def check(pairs: DataFrame) -> DataFrame:
        """Verifies the pairs that are still possible with the sets of the nodes that they name."""
        pairs = scratch.save(_possible(pairs, marks, t), "possible")
        ids = pairs.select(F.col("x").alias("id")).union(pairs.select("y"))
        sets = _sets(docs, id_col, words, odd, ids)
        sets = sets.groupBy("id").agg(F.min("packed").alias("packed")) if odd else sets
        sets = scratch.save(sets, "sets")
        done = scratch.save(_verify(pairs, sets, t), "verified")
        scratch.drop(sets, pairs)
        return done

    tried = check(wave)
    links = tried.where("linked").select(F.col("x").alias("u"), F.col("y").alias("v"))
    labels = components(links, scratch)
    placed = scratch.save(
        members.join(labels.withColumnRenamed("node", "x"), "x", "left")
        .join(tried.groupBy("x").agg(F.min_by(F.struct("y", "d"), "d").alias("near")), "x", "left")
        .select("x", "n", "g", "fold", F.coalesce("component", "x").alias("c"), F.coalesce("near.y", "x").alias("hub"),
                F.coalesce("near.d", F.lit(0.0)).alias("hd")),
        "placed",
    )

    # wave 2: token lists that still hold several components; a group of one node carries its folded marks
    state = placed.groupBy("g").agg(
        F.min("c").alias("lo"), F.max("c").alias("hi"), F.when(F.count("*") == 1, F.min("fold")).alias("fold")
    )
    listed = tokens.join(state, "g")
    mixed = listed.groupBy("token").agg(F.min("lo").alias("least"), F.max("hi").alias("most")).where("least <> most")
    listed = scratch.save(listed.join(mixed.select("token"), "token", "left_semi"), "mixed")
    scratch.drop(tokens)
    lead = listed.where("lo = hi").groupBy("token", "lo").agg(F.count("*").alias("many")).groupBy("token").agg(
        F.max_by("lo", F.struct("many", "lo")).alias("lead")
    )
    listed = listed.join(lead, "token", "left")
    minor = listed.where("lead is null or lo <> hi or lo <> lead").select(
        "token", *[F.col(c).alias("a" + c) for c in ("g", "n", "p", "lo", "hi", "fold")]
    )
    every = listed.select(
        "token", *[F.col(c).alias("b" + c) for c in ("g", "n", "p", "lo", "hi", "fold")],
        (F.col("lead").isNull() | (F.col("lo") != F.col("hi")) | (F.col("lo") != F.col("lead"))).alias("bminor"),
    )
    differing = F.coalesce(F.bit_count(F.col("afold").bitwiseXOR(F.col("bfold"))), F.lit(0))
    pairs = minor.join(every, "token").where(
        (F.col("ag") != F.col("bg"))
        & ((F.col("ag") < F.col("bg")) | ~F.col("bminor"))
        & ~((F.col("alo") == F.col("ahi")) & (F.col("blo") == F.col("bhi")) & (F.col("alo") == F.col("blo")))
        & _fits(t, "an", "bn")
        & _positions(t)
        & _alike(t, differing, "an", "bn")
    ).select("ag", "bg").union(state.where("lo <> hi").select(F.col("g").alias("ag"), F.col("g").alias("bg")))
    a = placed.select(F.col("g").alias("ag"), F.col("x").alias("x"), F.col("c").alias("ac"), F.col("hub").alias("ahub"), F.col("hd").alias("ahd"))
    b = placed.select(F.col("g").alias("bg"), F.col("x").alias("y"), F.col("c").alias("bc"), F.col("hub").alias("bhub"), F.col("hd").alias("bhd"))
    slack = float(1 - t) + 1e-9
    far = (F.col("ahub") == F.col("bhub")) & (F.abs(F.col("ahd") - F.col("bhd")) > slack)
    more = pairs.distinct().join(a, "ag").join(b, "bg").where((F.col("ac") != F.col("bc")) & ~far)
    more = scratch.save(more.select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).distinct(), "more")
    if more.limit(1).count():
        second = check(more).where("linked").select(F.col("x").alias("u"), F.col("y").alias("v"))
        labels = components(links.union(second), scratch)

    named = rows.select("id", "n", "digest").join(nodes.select("digest", "x"), "digest", "left")
    named = named.join(labels.withColumnRenamed("node", "x"), "x", "left")
    label = F.when(F.col("n") > 0, F.coalesce("component", "x"))
    if odd:
        least = named.where("n > 0").groupBy(label.alias("label")).agg(F.min("id").alias("least"))
        named, label = named.join(least, label == F.col("label"), "left"), F.when(F.col("n") > 0, F.col("least")).otherwise(F.col("id"))
    else:
        label = F.coalesce(label, "id")
    out = named.select(
        F.col("id").alias(id_col), F.col("n").alias("n_shingles"), label.cast(docs.schema[id_col].dataType).alias("component_id")
    )
    return scratch.keep(out, "components")


def _repeats(rows: DataFrame) -> bool:
    """Whether an id is null or occurs on several rows."""
    return bool(rows.groupBy("id").count().where("count > 1 or id is null").limit(1).count())


def keep_one(docs: DataFrame, id_col: str = "doc_id", words: int = 5, threshold: Fraction | str = "0.8") -> DataFrame:
    """docs with one row of each component: the least id, null last; all columns stay.

    Texts without a word are linked with nothing, so all their rows stay, repeated ones too. Where
    ids are null or repeat, rows are told apart by their texts: of rows with one text the least id
    stays (any one of them if ids are equal too), then of texts in one component.
    """
    if not _repeats(docs.select(F.col(f"`{id_col}`").alias("id"))):
        found = ngram_components(docs, id_col, words, threshold)
        drop = C.small(found.where(F.col("component_id") < F.col(id_col)).select(F.col(id_col).alias("rejected_id")))
        return docs.join(drop, F.col(f"`{id_col}`") == F.col("rejected_id"), "left_anti")
    scratch = C.Scratch(docs.sparkSession, "keep-one")
    name = docs.select(F.struct("*").alias("whole"), F.col(f"`{id_col}`").alias("id"), F.col("text").alias("words")).withColumn("name", F.sha2(F.coalesce("words", F.lit("")), 256))
    blank = F.coalesce(F.col("words").rlike("^[\\x20\\x09-\\x0d]*$"), F.lit(True))
    rank = F.struct(F.col("id").isNull(), F.col("id"))
    texts = name.where(~blank).groupBy("name").agg(F.min_by("whole", rank).alias("whole"), F.min_by("id", rank).alias("id"), F.first("words").alias("text"))
    texts = scratch.save(texts, "texts")
    found = ngram_components(texts.select("name", "text"), "name", words, threshold)
    best = found.join(texts.select("name", "id"), "name").groupBy("component_id").agg(F.min_by("name", F.struct(F.col("id").isNull(), F.col("id"), F.col("name"))).alias("name"))
    kept = texts.join(best.select("name"), "name", "left_semi").select("whole").union(name.where(blank).select("whole"))
    return kept.select("whole.*")
