"""Copies of images by local descriptors: cropped or edited copies share classes.

Grey images become key points (Harris corners at two scales), each with the direction of its
intensity centroid and 320 binary brightness tests turned into that direction. Eight 40-bit parts
of a descriptor are keys of eight tables; two key points meet if they agree on a part and differ in
at most `max_bits` of all tests. Two images are linked if, for one turn, scale and shift
(geometric consensus), at least `votes` key points of either image, and `share` of those of the
image that has fewer, agree within `max_bits`, one of them by meeting in a table. Images with equal
pixels collapse first.

* First each image proposes up to three others, those that it shares most entries with among the two
  images drawn to stand for each entry; links contract components.
* Then every two key points of different components that meet propose their images, so each link
  that joins two classes is found, whatever else stands in an entry, while a group of n copies
  costs about n proposals. The classes are the connected components of the links.

An image that is null, damaged or smaller than 24 pixels on a side has no key points and is linked
only with equal pixels (null with nothing). Repeated rows share a class; an id may stand on
different images. Ids are of any type that can be ordered; a null id is no name: class_id is the
least other id of the class, or null. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C
from .components import components

RADIUS, TESTS, PARTS, MARGIN, STACK, PROPOSALS = 28, 320, 8, 8, 32, 3
_RNG = np.random.Generator(np.random.PCG64(5))
PAIRS = np.clip(_RNG.normal(0, RADIUS / 2, (TESTS, 4)), -RADIUS + 1, RADIUS - 1)
POINT = np.dtype([("x", "<f4"), ("y", "<f4"), ("size", "<f4"), ("angle", "<f4"), ("bits", "<u8", (TESTS // 64,))])


def _box(img: np.ndarray, r: int) -> np.ndarray:
    """Mean over a (2r+1)-square; edges repeat."""
    p = np.pad(img, ((0, 0), (r + 1, r), (r + 1, r)), "edge").cumsum(1).cumsum(2)
    n = 2 * r + 1
    return (p[:, n:, n:] - p[:, :-n, n:] - p[:, n:, :-n] + p[:, :-n, :-n]) / (n * n)


def key_points(img: np.ndarray) -> tuple[np.ndarray, ...]:
    """(image, x, y, angle, bits as 5 x uint64) of corners of a stack of equal-sized grey images."""
    img = img.astype(np.float64)
    gy, gx = np.gradient(img, axis=(1, 2))
    xx, yy, xy = _box(gx * gx, 2), _box(gy * gy, 2), _box(gx * gy, 2)
    r = xx * yy - xy * xy - 0.05 * (xx + yy) ** 2
    top = r.copy()
    for dy in range(-3, 4):
        for dx in range(-3, 4):
            top = np.maximum(top, np.roll(r, (dy, dx), (1, 2)))
    peak = (r == top) & (r > 0.01 * r.max((1, 2), keepdims=True)) & (r > 1e-9)
    peak[:, :MARGIN] = peak[:, -MARGIN:] = False
    peak[:, :, :MARGIN] = peak[:, :, -MARGIN:] = False
    i, y, x = np.nonzero(peak)
    d = np.arange(1 - MARGIN, MARGIN)
    ox, oy = np.meshgrid(d, d)
    disc = (ox**2 + oy**2 < MARGIN**2).ravel()
    ox, oy = ox.ravel()[disc], oy.ravel()[disc]
    smooth = _box(img, 2)
    patch = smooth[i[:, None], y[:, None] + oy, x[:, None] + ox]
    patch = patch - patch.mean(1, keepdims=True)
    angle = np.arctan2((patch * oy).sum(1), (patch * ox).sum(1))
    c, s = np.cos(angle)[:, None], np.sin(angle)[:, None]

    def look(px, py):
        u = np.rint(x[:, None] + c * px - s * py).astype(int)
        v = np.rint(y[:, None] + s * px + c * py).astype(int)
        return smooth[i[:, None], np.clip(v, 0, img.shape[1] - 1), np.clip(u, 0, img.shape[2] - 1)]

    bits = look(PAIRS[:, 0], PAIRS[:, 1]) < look(PAIRS[:, 2], PAIRS[:, 3])
    return i, x, y, angle, np.packbits(bits, axis=1).view("<u8")


def _stack_points(stack: list[tuple[int, np.ndarray]]):
    """(name, packed points) of images of one shape."""
    img = np.stack([p for _, p in stack]).astype(np.float64)
    owner, found = [], []
    for size in (1, 2):
        if size == 2:
            h, w = img.shape[1] // 2 * 2, img.shape[2] // 2 * 2
            img = (img[:, 0:h:2, 0:w:2] + img[:, 1:h:2, 0:w:2] + img[:, 0:h:2, 1:w:2] + img[:, 1:h:2, 1:w:2]) / 4
        if min(img.shape[1:]) >= 24:
            i, x, y, angle, bits = key_points(img)
            got = np.zeros(len(i), POINT)
            got["x"], got["y"], got["size"], got["angle"], got["bits"] = x * size, y * size, size, angle, bits
            owner.append(i)
            found.append(got)
    owner, found = np.concatenate(owner), np.concatenate(found)
    for k, (name, _) in enumerate(stack):
        yield name, found[owner == k]


def descriptors(images: DataFrame) -> DataFrame:
    """(img, n, points) with packed key points; images: img, width, height, pixels (grey bytes)."""

    def run(batches):
        for batch in batches:
            img, wide, high = (batch.column(k).to_pylist() for k in range(3))
            names, counts, blobs, shapes = [], [], [], {}

            def flush(stack):
                for name, found in _stack_points(stack):
                    names.append(name)
                    counts.append(len(found))
                    blobs.append(found.tobytes())

            for k in range(batch.num_rows):
                pixels, w, h = batch.column(3)[k], wide[k], high[k]
                if not pixels.is_valid or not w or not h or min(w, h) < 24:
                    continue
                raw = np.frombuffer(pixels.as_buffer(), np.uint8)
                if len(raw) == w * h:
                    stack = shapes.setdefault((h, w), [])
                    stack.append((img[k], raw.reshape(h, w)))
                    if len(stack) == STACK:
                        flush(shapes.pop((h, w)))
            for stack in shapes.values():
                flush(stack)
            yield pa.RecordBatch.from_arrays(
                [pa.array(names, pa.int64()), pa.array(counts, pa.int64()), pa.array(blobs, pa.binary())], names=["img", "n", "points"]
            )

    return images.select("img", F.col("width").cast("int"), F.col("height").cast("int"), "pixels").mapInArrow(run, "img long, n long, points binary")


def _parts(bits: np.ndarray) -> np.ndarray:
    """The parts of each descriptor as numbers."""
    raw = np.ascontiguousarray(bits).view(np.uint8).reshape(len(bits), PARTS, TESTS // 8 // PARTS).astype(np.int64)
    return (raw << (8 * np.arange(raw.shape[2]))).sum(2)


BITS = [f"b{k}" for k in range(TESTS // 64)]


def _entries(points: DataFrame) -> DataFrame:
    """(key, img, b0..): one row for each table in which a key point stands."""

    def run(batches):
        for batch in batches:
            img, n = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            bits = np.frombuffer(b"".join(batch.column(2).to_pylist()), POINT)["bits"]
            key = _parts(bits) + (np.arange(PARTS) << 40)
            wide = [np.repeat(x, PARTS) for x in (np.repeat(img, n), *np.ascontiguousarray(bits).view("<i8").T)]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (key.ravel(), *wide)], names=["key", "img", *BITS])

    return points.mapInArrow(run, "key long, img long, " + ", ".join(f"{b} long" for b in BITS))


def _agree(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray, max_bits: int, votes: int, share: float) -> np.ndarray:
    """Whether each pair of point lists (a: those of the first images in a row, na: how many) has a consensus."""
    combos = na * nb
    pair = np.repeat(np.arange(len(na)), combos)
    at = np.arange(len(pair)) - np.repeat(np.cumsum(combos) - combos, combos)
    i = np.repeat(np.cumsum(na) - na, combos) + at // np.maximum(nb, 1)[pair]
    j = np.repeat(np.cumsum(nb) - nb, combos) + at % np.maximum(nb, 1)[pair]
    apart = a["bits"][i] ^ b["bits"][j]
    near = np.flatnonzero(np.bitwise_count(apart).sum(1) <= max_bits)
    met = (_parts(apart[near]) == 0).any(1)
    pair, i, j = pair[near], i[near], j[near]
    p, q = a[i], b[j]
    turn = np.floor(np.mod(q["angle"] - p["angle"], 2 * np.pi) / (np.pi / 6) + 0.5).astype(np.int64) % 12
    c, s, scale = np.cos(turn * np.pi / 6), np.sin(turn * np.pi / 6), q["size"] / p["size"]
    sx = q["x"] - scale * (c * p["x"] - s * p["y"])
    sy = q["y"] - scale * (s * p["x"] + c * p["y"])
    ok = np.zeros(len(na), bool)
    enough = np.maximum(votes, np.ceil(share * np.minimum(na, nb)))
    similar = (pair * 12 + turn) * 8 + (scale * 2).astype(np.int64)
    for dx in (0, 1):
        for dy in (0, 1):
            cell = np.stack([similar, np.floor(sx / 12).astype(np.int64) + dx, np.floor(sy / 12).astype(np.int64) + dy], 1)
            _, head, cell = np.unique(cell // [1, 2, 2], axis=0, return_index=True, return_inverse=True)
            cell = cell.ravel()
            few = np.full(len(head), True)
            for keep, least in ((np.ones(len(pair), bool), enough[pair[head]]), (met, 1)):
                for end in (i, j):
                    one = np.unique(np.stack([cell[keep], end[keep]], 1), axis=0)[:, 0]
                    few &= np.bincount(one, minlength=len(head)) >= least
            ok[pair[head[few]]] = True
    return ok


def _verify(pairs: DataFrame, points: DataFrame, max_bits: int, votes: int, share: float) -> DataFrame:
    """The pairs (u, v) that are linked."""

    def run(batches):
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                part = batch.slice(k, 512)
                sides = [np.frombuffer(b"".join(part.column(c).to_pylist()), POINT) for c in (3, 5)]
                ok = pa.array(_agree(*sides, part.column(2).to_numpy(), part.column(4).to_numpy(), max_bits, votes, share))
                yield pa.RecordBatch.from_arrays([part.column(0).filter(ok), part.column(1).filter(ok)], names=["u", "v"])

    both = pairs.join(points.toDF("u", "un", "up"), "u").join(points.toDF("v", "vn", "vp"), "v")
    return both.select("u", "v", "un", "up", "vn", "vp").mapInArrow(run, "u long, v long")


def copy_classes(images: DataFrame, id_col: str = "id", max_bits: int = 40, votes: int = 4, share: float = 0.15) -> DataFrame:
    """id, class_id (least id of the class), n_points, n_links (verified ones, as many as connect the classes) of every image."""
    scratch = C.Scratch(images.sparkSession, "media")
    images = C.narrow(images, id_col, "width", "height", "pixels").withColumnRenamed(id_col, "id")
    images = images.withColumn("digest", F.when(F.col("pixels").isNotNull(), F.sha2(F.concat_ws(":", "width", "height", F.hex("pixels")), 256)))
    named = scratch.save(images.select("id", "digest"), "ids")
    # an image is named by its least id; where ids repeat, are null or no integers, by its digest instead
    odd = not isinstance(named.schema["id"].dataType, T.IntegralType) or named.groupBy("id").count().where("count > 1 or id is null").limit(1).count()
    name = F.xxhash64("digest") if odd else F.col("id").cast("long")
    same = scratch.save(named.where("digest is not null").groupBy("digest").agg(F.min(name).alias("img")), "images")
    if odd:
        heads = images.where("digest is not null").groupBy("digest").agg(*[F.first(c).alias(c) for c in ("width", "height", "pixels")]).withColumn("img", F.xxhash64("digest"))
    else:
        heads = images.join(same.select(F.col("img").alias("id"), "img"), "id")
    points = scratch.save(descriptors(heads.select("img", "width", "height", "pixels")), "points")
    several = scratch.save(_entries(points).groupBy("key").agg(F.min("img").alias("a"), F.max("img").alias("b")).where("a <> b").select("key"), "keys")
    entries = scratch.save(_entries(points).join(several, "key"), "entries")
    scratch.drop(several)
    drawn = F.struct(F.xxhash64("img").alias("draw"), "img")
    ends = entries.groupBy("key").agg(F.array_distinct(F.array(F.min(drawn)["img"], F.max(drawn)["img"])).alias("others"))
    asked = entries.select("key", "img").join(ends, "key").select("img", F.explode("others").alias("other")).where("img <> other")
    asked = asked.groupBy("img", "other").agg(F.count("*").alias("shared")).groupBy("img").agg(F.collect_list(F.struct((-F.col("shared")).alias("less"), "other")).alias("asked"))
    best = asked.select("img", F.explode(F.slice(F.array_sort("asked"), 1, PROPOSALS)["other"]).alias("other"))
    best = best.select(F.least("img", "other").alias("u"), F.greatest("img", "other").alias("v")).distinct()
    links = scratch.save(_verify(best, points, max_bits, votes, share), "links")
    labels = scratch.save(components(links, scratch).withColumnRenamed("node", "img"), "labels")

    listed = entries.join(labels, "img", "left").withColumn("component", F.coalesce("component", "img"))
    mixed = listed.groupBy("key", "component").agg(F.count("*").alias("many")).groupBy("key").agg(
        F.max_by("component", F.struct("many", "component")).alias("lead"), F.count("*").alias("several")
    )
    listed = listed.join(mixed.where("several > 1").select("key", "lead"), "key").withColumn("minor", F.col("component") != F.col("lead"))
    side = lambda s: listed.select("key", *[F.col(c).alias(s + c) for c in ("img", "component", "minor", *BITS)])
    apart = sum(F.bit_count(F.col("a" + b).bitwiseXOR(F.col("b" + b))) for b in BITS)
    met = side("a").where("aminor").join(side("b"), "key").where((F.col("acomponent") != F.col("bcomponent")) & (apart <= max_bits))
    pairs = scratch.save(met.select(F.least("aimg", "bimg").alias("u"), F.greatest("aimg", "bimg").alias("v")).distinct(), "met")
    links = links.union(scratch.save(_verify(pairs, points, max_bits, votes, share), "links"))
    labels = components(links, scratch)

    degree = links.select(F.explode(F.array("u", "v")).alias("img")).groupBy("img").agg(F.count("*").alias("n_links"))
    counts = points.select("img", F.col("n").alias("n_points"))
    out = named.join(same, "digest", "left").join(labels.withColumnRenamed("node", "img"), "img", "left")
    out = out.join(counts, "img", "left").join(degree, "img", "left").withColumn("label", F.coalesce("component", "img"))
    least = out.where("label is not null").groupBy("label").agg(F.min("id").alias("least"))
    out = out.join(least, "label", "left")
    out = out.select(
        F.col("id").alias(id_col), F.when(F.col("label").isNull(), F.col("id")).otherwise(F.col("least")).alias("class_id"),
        F.coalesce("n_points", F.lit(0)).cast("long").alias("n_points"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
    )
    return scratch.keep(out, "classes")


def render(vector: np.ndarray, size: int = 72) -> np.ndarray:
    """A grey image of a vector: an 8 x 8 grid of its first 64 values, enlarged bilinearly."""
    grid = np.resize(vector.astype(np.float64), 64).reshape(8, 8)
    at = np.linspace(0, 7, size)
    lo = np.minimum(at.astype(int), 6)
    f = at - lo
    rows = grid[lo] * (1 - f)[:, None] + grid[lo + 1] * f[:, None]
    out = rows[:, lo] * (1 - f) + rows[:, lo + 1] * f
    span = np.abs(grid).max() or 1.0
    return np.clip(np.rint(127.5 + 127.5 * out / span), 0, 255).astype(np.uint8)


def images_of_vectors(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", size: int = 72) -> DataFrame:
    """The stand-in for a media column: one rendered image for each vector (null: null)."""

    def run(batches):
        for batch in batches:
            pix = [None if not v else render(np.array([x or 0.0 for x in v]), size).tobytes() for v in batch.column(1).to_pylist()]
            n = batch.num_rows
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).cast(pa.int64()), pa.array([size] * n, pa.int32()), pa.array([size] * n, pa.int32()), pa.array(pix, pa.binary())],
                names=[id_col, "width", "height", "pixels"],
            )

    return C.narrow(vectors, id_col, vector_col).mapInArrow(run, f"`{id_col}` long, width int, height int, pixels binary")
