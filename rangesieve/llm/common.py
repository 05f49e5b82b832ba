"""Shared helpers of the training-data operators: scratch tables, Arrow batches, vectorised words."""

from __future__ import annotations

import ctypes
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

BLOCK_BYTES = (1 << 20) - 2


# --------------------------------------------------------------------------- scratch tables
def scratch_root(spark: SparkSession) -> str:
    """The shared folder the cluster names; a local one only where none is set (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        root = "file:///tmp/checkpoints"
    return root.rstrip("/")


class Scratch:
    """Parquet tables in the shared checkpoint folder; writing one cuts the lineage for good."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
        self.count = 0

    def path(self, name: str) -> str:
        self.count += 1
        return f"{self.root}/{self.count:03d}-{name}"

    def save(self, df: DataFrame, name: str) -> DataFrame:
        path = self.path(name)
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch_path = path
        return out

    def drop(self, *tables: DataFrame) -> None:
        """Deletes saved tables that no later read needs."""
        for df in tables:
            self._delete(df._scratch_path)

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """Saves the result in a folder of its own and deletes all other tables of this scratch."""
        path = f"{self.root}-{name}"
        df.write.parquet(path)
        self._delete(self.root)
        return self.spark.read.schema(df.schema).parquet(path)

    def _delete(self, path: str) -> None:
        path = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


# --------------------------------------------------------------------------- memory of executors
BATCH_BYTES = 4 << 20
_BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"


def small_batches(spark: SparkSession) -> None:
    """Lets the session cut Arrow batches at BATCH_BYTES (or its own smaller bound). By default a batch may grow to
    64 MB, which a task holds several times over: in buffers outside the heap and in its Python worker."""
    now = spark.conf.get(_BATCH)
    size = int(spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(now))
    if not 0 < size <= BATCH_BYTES:
        spark.conf.set(_BATCH, str(BATCH_BYTES))


def give_back() -> None:
    """Returns freed memory of this process to the system, so that an idle Python worker does not hold it."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


# --------------------------------------------------------------------------- Arrow columns
def text_column(batch: pa.RecordBatch, name: str) -> pa.Array:
    """A string column with 64-bit offsets; null is the empty text."""
    col = batch.column(batch.schema.get_field_index(name))
    col = col.cast(pa.large_string())
    return col.fill_null("") if col.null_count else col


def raw_utf8(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a large_string array and its row offsets, from 0."""
    if len(col) == 0:
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(col.buffers()[1], np.int64)[col.offset : col.offset + len(col) + 1]
    data = col.buffers()[2]
    data = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def row_blocks(offsets: np.ndarray, limit: int = BLOCK_BYTES):
    """(first, last) row ranges of at most `limit` bytes, one row at least."""
    n, first = len(offsets) - 1, 0
    while first < n:
        last = int(np.searchsorted(offsets, offsets[first] + limit, "right")) - 1
        last = min(n, max(last, first + 1))
        yield first, last
        first = last


def ragged(flat: np.ndarray, counts: np.ndarray, kind: pa.DataType) -> pa.Array:
    """A list column from flat values and the count of each row."""
    offsets = np.zeros(len(counts) + 1, np.int32)
    np.cumsum(counts, out=offsets[1:])
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(flat, kind))


def ragged_index(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """starts[0], starts[0]+1, ... for every run of the given count."""
    ends = np.cumsum(counts)
    total = int(ends[-1]) if len(ends) else 0
    return np.arange(total) + np.repeat(starts - (ends - counts), counts)


# --------------------------------------------------------------------------- words and hashes
def mix64(x: np.ndarray) -> np.ndarray:
    """The 64-bit finaliser of public splitmix generators."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_RNG = np.random.Generator(np.random.PCG64(20240607))
BYTE_CODE = _RNG.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BASE = int(_RNG.integers(1, 2**61, dtype=np.uint64)) * 8 + 5
LANE_CODE = _RNG.integers(1, 2**63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_POWERS = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n + 1:
        size = 1 << int(n + 1).bit_length()
        for k, base in enumerate((BASE, pow(BASE, -1, 2**64))):
            step = np.full(size, base, np.uint64)
            step[0] = 1
            _POWERS[k] = np.cumprod(step, dtype=np.uint64)
    return _POWERS[0], _POWERS[1]


def byte_classes(kind: str) -> tuple[np.ndarray, np.ndarray]:
    """(is a word byte, lower-cased byte) tables; only A-Z fold, so UTF-8 bytes stay whole.

    blank: words are runs of anything but \\x20 and \\x09-\\x0D.
    alnum: words are runs of 0-9, a-z (after folding) and every non-ASCII character.
    """
    lower = np.arange(256, dtype=np.uint8)
    lower[65:91] += 32
    word = np.ones(256, bool)
    if kind == "blank":
        word[[32, *range(9, 14)]] = False
    else:
        word[:128] = False
        word[48:58] = word[65:91] = word[97:123] = True
    return word, lower


class Words:
    """Words of a block of rows: hash, row and byte range of each; counts of each row."""

    __slots__ = ("hash", "row", "start", "end", "counts", "prefix", "inverse")

    def __init__(self, data: np.ndarray, offsets: np.ndarray, classes):
        word, lower = classes
        n = len(data)
        mask = np.zeros(n + 2, bool)
        mask[1:-1] = word[data]
        here, before = mask[1:-1], mask[:-2].copy()
        heads = offsets[:-1][offsets[:-1] < n]
        before[heads] = False
        self.start = np.flatnonzero(here & ~before)
        after = mask[2:].copy()
        tails = offsets[1:][offsets[1:] > 0] - 1
        after[tails] = False
        self.end = np.flatnonzero(here & ~after) + 1
        powers, self.inverse = _powers(n)
        self.prefix = np.zeros(n + 1, np.uint64)
        np.cumsum(BYTE_CODE[lower[data]] * powers[:n], out=self.prefix[1:])
        self.hash = self.span_hash(self.start, self.end)
        self.row = np.searchsorted(offsets, self.start, "right") - 1
        self.counts = np.bincount(self.row, minlength=len(offsets) - 1)

    def span_hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Hash of the folded bytes of each range."""
        h = (self.prefix[end] - self.prefix[start]) * self.inverse[start]
        return mix64(h + (end - start).astype(np.uint64) * LANE_CODE[63])

    def grams(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(position of the first word, hash) of every run of k words within a row."""
        n = len(self.hash)
        if n < k:
            return np.empty(0, np.int64), np.empty(0, np.uint64)
        at = np.flatnonzero(self.row[: n - k + 1] == self.row[k - 1 :])
        return at, gram_hash([self.hash[at + j] for j in range(k)])


def gram_hash(words: list[np.ndarray]) -> np.ndarray:
    """Order-sensitive hash of word hashes, one array for each place."""
    total = np.full(len(words[0]), len(words), np.uint64) * LANE_CODE[62]
    for j, w in enumerate(words):
        total = total + mix64(w + LANE_CODE[j % 48]) * LANE_CODE[(j * 7 + 3) % 48]
    return mix64(total)


def shingle_sets(w: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct k-word shingles of each row: (row, hash) sorted by row, then hash.

    A row with fewer words, but not none, has its whole sequence as the only shingle.
    """
    at, h = w.grams(k)
    rows = [w.row[at]]
    hashes = [h]
    first = np.cumsum(w.counts) - w.counts
    for m in range(1, k):
        short = np.flatnonzero(w.counts == m)
        if len(short):
            rows.append(short)
            hashes.append(gram_hash([w.hash[first[short] + j] for j in range(m)]))
    row, h = np.concatenate(rows), np.concatenate(hashes)
    order = np.lexsort((h, row))
    row, h = row[order], h[order]
    if len(row):
        keep = np.ones(len(row), bool)
        keep[1:] = (row[1:] != row[:-1]) | (h[1:] != h[:-1])
        row, h = row[keep], h[keep]
    return row, h


# --------------------------------------------------------------------------- filters of keys
FILTER_BITS = (1 << 20, 1 << 27)
FILTER_PARTS = 32


def _spots(key: np.ndarray, bits: int) -> list[np.ndarray]:
    h = mix64(key.view(np.uint64))
    return [((h >> np.uint64(k)) & np.uint64(bits - 1)).astype(np.int64) for k in (0, 18, 36)]


def maybe(packed: np.ndarray, key: np.ndarray) -> np.ndarray:
    """Whether each key (int64) may be among those of a filter; False is certain."""
    out = np.ones(len(key), bool)
    for at in _spots(np.ascontiguousarray(key, np.int64), len(packed) * 8):
        out &= (packed[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).astype(bool)
    return out


def key_filter(keys: DataFrame, col: str) -> np.ndarray:
    """A Bloom filter over a saved table's long keys, of 16 MB at most. It spares exchanges and
    decides nothing: a join with the keys themselves must follow."""
    many = keys.count()
    bits = FILTER_BITS[0]
    while bits < min(12 * many, FILTER_BITS[1]):
        bits *= 2
    part = bits // 8 // FILTER_PARTS

    def run(batches):
        mine = np.zeros(bits, bool)
        for batch in batches:
            for at in _spots(batch.column(0).to_numpy().astype(np.int64), bits):
                mine[at] = True
        packed = np.packbits(mine).reshape(FILTER_PARTS, -1)
        some = [k for k in range(FILTER_PARTS) if packed[k].any()]
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array([packed[k].tobytes() for k in some], pa.binary())], names=["part", "bits"])

    def join(pdf):
        out = np.zeros(part, np.uint8)
        for x in pdf["bits"]:
            out |= np.frombuffer(x, np.uint8)
        return type(pdf)({"part": pdf["part"].iloc[:1], "bits": [out.tobytes()]})

    out = np.zeros((FILTER_PARTS, part), np.uint8)
    parts = keys.select(col).mapInArrow(run, "part int, bits binary").groupBy("part").applyInPandas(join, "part int, bits binary")
    for r in parts.collect():
        out[r["part"]] = np.frombuffer(r["bits"], np.uint8)
    return out.reshape(-1)


BROADCAST_ROWS = 2_000_000


def small(ids: DataFrame) -> DataFrame:
    """One column of ids, for broadcast where it holds integers and a bounded count finds few: then texts need not move to meet it."""
    whole = all(isinstance(f.dataType, T.IntegralType) for f in ids.schema)
    return F.broadcast(ids) if whole and ids.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else ids


def narrow(df: DataFrame, *cols: str) -> DataFrame:
    """Only the named columns, so extra columns never travel or clash."""
    return df.select(*[F.col(f"`{c}`") for c in cols])


def text_key():
    """32 bytes that name the text of a row; null is the empty text."""
    return F.unhex(F.sha2(F.coalesce("text", F.lit("")), 256))
