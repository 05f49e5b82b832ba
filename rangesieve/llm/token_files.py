"""Token-id files in Simple-8b word-aligned coding.

A 64-bit word has a 4-bit selector and as many ids as the selector says at its width. The greedy
choice at each id is the selector that packs most of what is left of the document; escapes hold
a value of over 60 bits in the next word. A file is a Parquet directory whose rows are blocks of
consecutive documents: document ids, id counts, the first word of every document (so any document
decodes alone), the position of the block's first id, and the words as bytes. Blocks ascend by
(part, block), documents by id within and across them.

Null is the empty text, which still has the end id. A null id sorts first; rows with one id keep
an order by text hash. Extra columns are not read.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

# Fixed values of the public Simple-8b coding: ids in a word and bits of each, by selector. Selector 1 is the escape here.
COUNTS = np.array([240, 0, 60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1], np.int64)
BITS = np.array([0, 64, 1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 60], np.int64)
ESCAPE = 1
CACHE_CHUNKS = 200_000
CACHE_ATOMS = 900_000
# Letters that fold to lower case one by one and never compose with what follows if that is ASCII punctuation.
LATIN = re.compile(r"([A-Za-zÀ-ÖØ-öø-ÿ]+)((?:[!-&(-/:-@\[-`{-~]+)?)")
MARK = "\x01"
# Texts without these characters fold to lower case one by one, compose nothing and hold no added token (those begin with <|).
ODD = re.compile(r"[^\t\n\r -~¡-ÿ]|<\|")
# The split of the pre-tokeniser that ChunkEncoder looks for, for lower-case texts of such characters.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
LETTERS = re.compile("[a-zªµºß-öø-ÿ]+")
PIECE = re.compile(r"[a-zªµºß-öø-ÿ]+|'(?:s|t|re|ve|m|ll|d)|[0-9²³¹¼-¾]|[^\t\n\r 0-9a-zª²³µ¹º¼-¾ß-öø-ÿ]+")


_STEP = np.maximum(COUNTS, 1).astype(np.uint8)
_RANK = np.array([sorted(set(BITS.tolist())).index(b) for b in BITS.tolist()], np.uint8)  # of a selector's width


def _widths(values: np.ndarray) -> np.ndarray:
    """Rank of the least width of a selector that holds each value."""
    out = np.zeros(len(values), np.uint8)
    for width in sorted(set(BITS.tolist()))[:-1]:
        out += values >= values.dtype.type(1 << width)
    return out


_SMALL = _widths(np.arange(1 << 16))


def pack(values: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(words, words of each list) of lists of unsigned integers, laid flat; no word crosses a list."""
    n = len(values)
    values = values.astype(np.int64 if n and int(values.max()) < 2**62 else np.uint64)
    if n == 0:
        return np.empty(0, np.uint64), np.zeros(len(counts), np.int64)
    ends = np.cumsum(counts)
    left = np.repeat(np.minimum(ends, 2**31 - 1).astype(np.int32), counts) - np.arange(n, dtype=np.int32)
    left = np.minimum(left, 255).astype(np.uint8)
    wide = _SMALL[values] if int(values.max()) < len(_SMALL) else _widths(values)
    pick = np.full(n, ESCAPE, np.int8)
    for s in np.flatnonzero(COUNTS)[::-1]:  # up to the selector that packs most
        many = int(COUNTS[s])
        ok = wide <= _RANK[s]
        if many <= 5:
            if n < many:
                continue
            run = ok[: n - many + 1] & (left[: n - many + 1] >= many)
            for k in range(1, many):
                run &= ok[k : n - many + 1 + k]
            pick[: n - many + 1][run] = s
            continue
        at = np.flatnonzero(ok)
        if len(at) < many:
            continue
        fits = at[: len(at) - many + 1]
        fits = fits[at[many - 1 :] - fits == many - 1]
        pick[fits[left[fits] >= many]] = s
    step = _STEP[pick].tobytes()
    heads, i = [], 0
    while i < n:
        heads.append(i)
        i += step[i]
    heads = np.array(heads)
    sel = pick[heads]
    size = np.where(sel == ESCAPE, 2, 1)
    spot = np.cumsum(size) - size
    words = np.zeros(int(size.sum()), np.uint64)
    for s in np.unique(sel):
        mine = np.flatnonzero(sel == s)
        word = np.full(len(mine), s, np.uint64) << np.uint64(60)
        if s == ESCAPE:
            words[spot[mine] + 1] = values[heads[mine]].astype(np.uint64)
        elif BITS[s]:
            for k in range(COUNTS[s]):
                word |= values[heads[mine] + k].astype(np.uint64) << np.uint64(k * BITS[s])
        words[spot[mine]] = word
    row = np.searchsorted(ends, heads, "right")
    return words, np.bincount(row, weights=size, minlength=len(counts)).astype(np.int64)


def unpack(words: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(values, values of each list) of packed lists; counts: words of each list."""
    sel = (words >> np.uint64(60)).astype(np.int64)
    # a word after an escape is a raw value, whatever its top bits are
    raw = np.zeros(len(words), bool)
    for i in np.flatnonzero(sel == ESCAPE).tolist():
        if not raw[i]:
            raw[i + 1] = True
    many = np.where(raw, 1, np.where(sel == ESCAPE, 0, COUNTS[sel]))
    ends = np.cumsum(many)
    start = ends - many
    out = np.zeros(int(ends[-1]) if len(ends) else 0, np.uint64)
    out[start[raw]] = words[raw]
    for s in np.unique(sel[~raw]):
        if s == ESCAPE or not BITS[s]:
            continue
        mine = np.flatnonzero((sel == s) & ~raw)
        mask = np.uint64((1 << int(BITS[s])) - 1)
        for k in range(COUNTS[s]):
            out[start[mine] + k] = words[mine] >> np.uint64(k * BITS[s]) & mask
    total = np.r_[0, ends][np.cumsum(counts)]
    return out, np.diff(np.r_[0, total])


_BAD = np.ones(256, bool)
_BAD[[9, 10, 13, *range(32, 127), *range(0x80, 0xC0), 0xC2, 0xC3]] = False


def _has_odd(raw: bytes) -> bool:
    """Whether ODD is found in this UTF-8."""
    data = np.frombuffer(raw, np.uint8)
    if _BAD[data].any():
        return True
    return bool((data[np.flatnonzero(data == 0xC2) + 1] <= 0xA0).any()) or b"<|" in raw


class _Chunks(dict):
    def __init__(self):
        super().__init__()
        self.new: list[str] = []

    def __missing__(self, chunk: str) -> int:
        self[chunk] = code = len(self)
        self.new.append(chunk)
        return code


class ChunkEncoder:
    """Ids of whole texts by the tokenizers library, asked once for every new blank-free chunk.

    Exact for tokenizers whose pre-tokeniser drops white space: neither composition, nor lower
    case, nor a merge crosses an ASCII blank there. Others are given whole texts.
    """

    def __init__(self, spec: str):
        import json

        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel

        self.tok = Tokenizer.from_str(spec)
        self.chunked = "\\s\\p{L}\\p{N}" in json.dumps(json.loads(spec).get("pre_tokenizer")).replace("\\\\", "\\") and '"Removed"' in spec
        self.pieces = self.chunked and self._splits(json.loads(spec))
        as_bytes = ByteLevel(add_prefix_space=False, use_regex=False)
        self.letters = {c: as_bytes.pre_tokenize_str(chr(c))[0][0] for c in range(0xA1, 0x100)}
        self._reset()

    @staticmethod
    def _splits(spec: dict) -> bool:
        """Whether PIECE gives the words of the tokenizer, so that texts without ODD are the ids of their pieces."""
        norm, pre = spec.get("normalizer") or {}, spec.get("pre_tokenizer") or {}
        pre = pre.get("pretokenizers") or [{}]
        return (
            [x.get("type") for x in norm.get("normalizers", [])] == ["NFC", "Replace", "Lowercase"]
            and norm["normalizers"][1].get("pattern") == {"Regex": r"\s+"} and norm["normalizers"][1].get("content") == " "
            and [x.get("type") for x in pre] == ["Split", "ByteLevel"] and pre[0].get("pattern") == {"Regex": SPLIT}
            and pre[0].get("behavior") == "Removed" and pre[0].get("invert") is True
            and not pre[1].get("add_prefix_space") and not pre[1].get("use_regex")
            and all(x["content"].startswith("<|") for x in spec.get("added_tokens") or [])
        )

    def _reset(self) -> None:
        self.codes, self.atoms = _Chunks(), _Chunks()
        self.flat, self.counts, self.starts = np.empty(0, np.int32), np.empty(0, np.int64), np.empty(0, np.int64)
        self.atom_flat, self.atom_counts, self.atom_starts = self.flat, self.counts, self.starts

    def _learn(self, chunks: list[str]) -> None:
        """Adds the ids of new chunks: a Latin word and the marks behind it are asked for apart."""
        heads, tails = [], []
        for c in chunks:
            m = LATIN.fullmatch(c)
            heads.append(self.atoms[m[1].lower() if m else c])
            tails.append(self.atoms[m[2] if m else ""])
        self._learn_atoms()
        both = np.column_stack([heads, tails]).reshape(-1)
        n = self.atom_counts[both]
        flat = self.atom_flat[C.ragged_index(self.atom_starts[both], n)]
        self.flat = np.concatenate([self.flat, flat])
        self.counts = np.concatenate([self.counts, n.reshape(-1, 2).sum(1)])
        self.starts = np.cumsum(self.counts) - self.counts

    def _learn_atoms(self) -> None:
        if self.atoms.new:
            flat, counts = self._ask_words(self.atoms.new) if self.pieces else self._ask(self.atoms.new)
            self.atoms.new = []
            self.atom_flat = np.concatenate([self.atom_flat, flat.astype(np.int32)])
            self.atom_counts = np.concatenate([self.atom_counts, counts])
            self.atom_starts = np.cumsum(self.atom_counts) - self.atom_counts

    def _ask_words(self, atoms: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The same ids; a lower-case Latin word is one word of the library's model once its bytes are letters, so only the model is asked."""
        model, lists, rest = self.tok.model, [], []
        for a in atoms:
            if LETTERS.fullmatch(a):
                lists.append([x.id for x in model.tokenize(a if a.isascii() else a.translate(self.letters))])
            else:
                lists.append(None)
                rest.append(a)
        flat, counts = self._ask(rest) if rest else (np.empty(0, np.int64), np.empty(0, np.int64))
        ends = iter(np.cumsum(counts).tolist())
        flat, last = flat.tolist(), 0
        for i, x in enumerate(lists):
            if x is None:
                end = next(ends)
                lists[i], last = flat[last:end], end
        return np.array([i for x in lists for i in x], np.int64), np.array([len(x) for x in lists], np.int64)

    def _ask(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of chunks, many in one call with a mark between them; chunks with the mark go alone."""
        mark = self.tok.encode(MARK, add_special_tokens=False).ids
        if len(mark) != 1:
            got = [x.ids for x in self.tok.encode_batch(chunks, add_special_tokens=False)]
            return np.array([i for x in got for i in x], np.int64), np.array([len(x) for x in got], np.int64)
        odd = {i: self.tok.encode(c, add_special_tokens=False).ids for i, c in enumerate(chunks) if MARK in c}
        plain = [c if i not in odd else "" for i, c in enumerate(chunks)]
        lists = []
        for k in range(0, len(plain), 2000):
            got = np.array(self.tok.encode(f" {MARK} ".join(plain[k : k + 2000]) + f" {MARK}", add_special_tokens=False).ids, np.int64)
            ends = np.flatnonzero(got == mark[0])
            lists.append((np.delete(got, ends), np.diff(np.r_[-1, ends]) - 1))
        flat, counts = (np.concatenate(x) for x in zip(*lists))
        if odd:
            starts = np.cumsum(counts) - counts
            pieces = [odd.get(i, flat[starts[i] : starts[i] + counts[i]]) for i in range(len(chunks))]
            flat, counts = np.concatenate([np.asarray(x, np.int64) for x in pieces]), np.array([len(x) for x in pieces], np.int64)
        return flat, counts

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        if not self.chunked:
            got = [x.ids for x in self.tok.encode_batch(texts, add_special_tokens=False)]
            return np.array([i for x in got for i in x], np.int64), np.array([len(x) for x in got], np.int64)
        if len(self.codes) > CACHE_CHUNKS or len(self.atoms) > CACHE_ATOMS:  # words and their ids stay, unless there are too many of them too
            self.codes = _Chunks()
            self.flat, self.counts, self.starts = np.empty(0, np.int32), np.empty(0, np.int64), np.empty(0, np.int64)
            if len(self.atoms) > CACHE_ATOMS:
                self._reset()
        plain = np.full(len(texts), self.pieces)
        if self.pieces and _has_odd("\n".join(texts).encode()):
            plain = np.array([ODD.search(t) is None for t in texts], bool)
        if plain.all():
            return self._by_pieces(texts)
        if not plain.any():
            return self._by_chunks(texts)
        counts, flat = np.zeros(len(texts), np.int64), []
        for mine, way in ((plain, self._by_pieces), (~plain, self._by_chunks)):
            ids, counts[mine] = way([texts[i] for i in np.flatnonzero(mine).tolist()])
            flat.append(ids)
        starts = np.zeros(len(texts), np.int64)
        starts[plain] = np.cumsum(counts[plain]) - counts[plain]
        starts[~plain] = np.cumsum(counts[~plain]) - counts[~plain] + len(flat[0])
        return np.concatenate(flat)[C.ragged_index(starts, counts)], counts

    def _by_pieces(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        pieces, many = [], []
        for t in texts:
            found = PIECE.findall(t.lower())
            many.append(len(found))
            pieces += found
        code = np.fromiter(map(self.atoms.__getitem__, pieces), np.int32, len(pieces))
        self._learn_atoms()
        return self._joined(code, np.array(many, np.int64), self.atom_flat, self.atom_starts, self.atom_counts)

    def _by_chunks(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        chunks, many = [], np.zeros(len(texts), np.int64)
        for i, t in enumerate(texts):
            found = t.replace("\n", " ").split(" ")
            many[i] = len(found)
            chunks += found
        code = np.fromiter(map(self.codes.__getitem__, chunks), np.int64, len(chunks))
        if self.codes.new:
            self._learn(self.codes.new)
            self.codes.new = []
        return self._joined(code, many, self.flat, self.starts, self.counts)

    @staticmethod
    def _joined(code: np.ndarray, many: np.ndarray, flat: np.ndarray, starts: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = counts[code]
        ids = flat[C.ragged_index(starts[code], n)]
        return ids, np.diff(np.r_[0, np.cumsum(np.r_[0, n])[np.cumsum(many)]])


_WORKER: dict[str, ChunkEncoder] = {}


def _encoder(spec: str) -> ChunkEncoder:
    if spec not in _WORKER:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        _WORKER.clear()
        _WORKER[spec] = ChunkEncoder(spec)
    return _WORKER[spec]


def write_token_files(
    docs: DataFrame, path: str, tokenizer_path: str, end_id: int | None = 2, id_col: str = "doc_id", block_ids: int = 1 << 16
) -> None:
    """Encodes every text of docs and writes the ids, documents ascending by id, to `path`."""
    with open(tokenizer_path) as f:
        spec = f.read()
    spark = docs.sparkSession
    docs = C.narrow(docs, id_col, "text").toDF("id", "text")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    cuts = docs.select(F.percentile_approx("id", [k / parts for k in range(1, parts)] or [0.5], 10_000)).first()[0] or []
    cuts = np.unique(np.array(cuts, np.int64))

    def encode(batches):
        enc = _encoder(spec)
        for batch in batches:
            texts = C.text_column(batch, "text")
            _, offsets = C.raw_utf8(texts)
            for a, b in C.row_blocks(offsets):
                ids, counts = enc.encode(texts.slice(a, b - a).to_pylist())
                if end_id is not None:
                    ids = np.insert(ids, np.cumsum(counts), end_id)
                    counts = counts + 1
                words, size = pack(ids, counts)
                raw, ends = words.astype("<u8").tobytes(), np.cumsum(size) * 8
                body = [raw[e - 8 * m : e] for e, m in zip(ends, size)]
                key = batch.column(0).slice(a, b - a).cast(pa.int64())
                low = key.fill_null(-(2**63)).to_numpy(zero_copy_only=False)
                part = np.searchsorted(cuts, low, "left").astype(np.int32)
                tie = batch.column(2).slice(a, b - a)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(part), key, tie, pa.array(counts), pa.array(body, pa.binary())], names=["part", "id", "tie", "n", "body"]
                )

    coded = docs.withColumn("tie", F.xxhash64("text")).mapInArrow(encode, "part int, id long, tie long, n long, body binary")
    ordered = coded.repartitionById(len(cuts) + 1, F.col("part")).sortWithinPartitions("part", F.col("id").asc_nulls_first(), "tie")

    def blocks(batches):
        part, block, seen, held, size = None, 0, 0, [], 0

        def flush():
            nonlocal block, seen, held, size
            ids = [r[0] for r in held]
            counts = np.array([r[1] for r in held], np.int64)
            words = np.array([len(r[2]) // 8 for r in held], np.int64)
            out = pa.RecordBatch.from_arrays(
                [pa.array([part], pa.int32()), pa.array([block], pa.int64()), pa.array([seen], pa.int64()), pa.array([int(counts.sum())], pa.int64()),
                 pa.array([ids], pa.list_(pa.int64())), pa.array([counts.tolist()], pa.list_(pa.int64())),
                 pa.array([(np.cumsum(words) - words).tolist()], pa.list_(pa.int64())), pa.array([b"".join(r[2] for r in held)], pa.binary())],
                names=["part", "block", "first", "n_ids", "doc_ids", "doc_counts", "doc_words", "words"],
            )
            block, seen, held, size = block + 1, seen + int(counts.sum()), [], 0
            return out

        for batch in batches:
            for p, i, n, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(3).to_pylist(), batch.column(4).to_pylist()):
                if held and (p != part or size + n > block_ids):
                    yield flush()
                if p != part:
                    part, block, seen = p, 0, 0
                held.append((i, n, body))
                size += n
        if held:
            yield flush()

    ordered.mapInArrow(
        blocks, "part int, block long, first long, n_ids long, doc_ids array<long>, doc_counts array<long>, doc_words array<long>, words binary"
    ).write.parquet(path)


def _read(spark, path: str, last: str, kind: str, column) -> DataFrame:
    """id, start, n_tokens and a column made from the ids and counts of each block, in one pass over the files."""
    files = spark.read.parquet(path)
    # one row for each part: the ids of the parts before it
    totals = files.groupBy("part").agg(F.sum("n_ids").alias("n")).orderBy("part").collect()
    before, base = 0, {}
    for r in totals:
        base[r["part"]] = before
        before += r["n"]

    def run(batches):
        _WORKER.clear()  # a worker that wrote the files still holds its encoder
        for batch in batches:
            for k in range(batch.num_rows):
                part, first, ids, counts, words = (batch.column(c)[k] for c in range(5))
                counts = counts.values.to_numpy().astype(np.int64)
                packed = np.frombuffer(words.as_buffer(), "<u8")
                values, got = unpack(packed, np.array([len(packed)]))
                if int(got[0]) != int(counts.sum()):
                    raise ValueError("damaged block")
                start = base[part.as_py()] + first.as_py() + np.cumsum(counts) - counts
                yield pa.RecordBatch.from_arrays([ids.values.cast(pa.int64()), pa.array(start), pa.array(counts), column(values, counts)], names=["id", "start", "n_tokens", last])

    cols = files.select("part", "first", "doc_ids", "doc_counts", "words")
    return cols.mapInArrow(run, f"id long, start long, n_tokens long, {last} {kind}")


def read_token_files(spark, path: str) -> DataFrame:
    """id, start (ids of all documents before it), n_tokens, ids (array<long>) from the files."""
    return _read(spark, path, "ids", "array<long>", lambda values, counts: C.ragged(values.astype(np.int64), counts, pa.int64()))


def read_checksums(spark, path: str) -> DataFrame:
    """id, start, n_tokens and the crc32 of the ids as little-endian unsigned 32-bit integers."""

    def crc(values, counts):
        raw, ends = values.astype("<u4").tobytes(), 4 * np.cumsum(counts)
        return pa.array([zlib.crc32(raw[e - 4 * n : e]) for e, n in zip(ends.tolist(), counts.tolist())], pa.int64())

    return _read(spark, path, "ids_crc32", "long", crc)
