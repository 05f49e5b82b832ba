"""SentencePiece (BPE model) encoding and decoding by vectorised merge rounds.

A text becomes its words (runs of spaces with the letters after them, which no piece crosses).
New words of a batch are laid out in one flat symbol array; each round finds the best pair of
every word by a segmented minimum over (rank, position), merges them all at once, and compacts
the arrays, until no word has a pair left. The ids of known words come from a bounded cache.
Words of over LONG symbols go through a heap with the same order of merges.

Null is the empty text: no ids. Decoding null gives the empty text. Unknown characters become
byte pieces; ids outside the vocabulary raise. Repeated rows and extra columns do not matter.
"""

from __future__ import annotations

import heapq
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

LONG = 256
CACHE_WORDS = 400_000
NONE = np.int64(2**31 - 1)
SPACE = "▁"


class Pieces:
    """Tables of a BPE model: character ids, pair ranks, byte pieces, surface bytes."""

    def __init__(self, model: bytes):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_proto=model)
        n = self.size = sp.get_piece_size()
        names = [sp.id_to_piece(i) for i in range(n)]
        plain = [i for i in range(n) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i))]
        ids = {names[i]: i for i in plain}
        self.unknown = sp.unk_id()
        self.bytes = np.full(256, self.unknown, np.int32)
        for i in range(n):
            if sp.is_byte(i):
                self.bytes[int(names[i][1:-1], 16)] = i
        crossing = [p for p in ids if p.strip(SPACE) and SPACE in p.lstrip(SPACE) or p.strip(SPACE) and p.startswith(SPACE * 2) or "\n" in p]
        if crossing:
            raise ValueError(f"pieces cross words: {crossing[:3]}")
        # symbol of a code point: its piece, or size + code point
        self.chars = np.arange(0x110000, dtype=np.int64) + n
        for p, i in ids.items():
            if len(p) == 1:
                self.chars[ord(p)] = i
        order = {s: k for k, s in enumerate(sorted({sp.get_score(i) for i in plain}, reverse=True))}
        sym = lambda p: ids[p] if p in ids else (n + ord(p) if len(p) == 1 else None)
        pairs = []
        for p, i in ids.items():
            for cut in range(1, len(p)):
                a, b = sym(p[:cut]), sym(p[cut:])
                if a is not None and b is not None:
                    pairs.append((a << 21 | b, order[sp.get_score(i)], i))
        pairs.sort()
        self.key = np.array([x[0] for x in pairs], np.int64)
        self.rank = np.array([x[1] for x in pairs], np.int64)
        self.made = np.array([x[2] for x in pairs], np.int64)
        self.surface = [
            bytes([int(names[i][1:-1], 16)]) if sp.is_byte(i)
            else b"" if sp.is_control(i)
            else " ⁇ ".encode() if sp.is_unknown(i)
            else names[i].replace(SPACE, " ").encode()
            for i in range(n)
        ]
        self.is_byte = np.array([sp.is_byte(i) for i in range(n)])
        self.surface_len = np.array([len(x) for x in self.surface], np.int64)
        self.surface_at = np.cumsum(self.surface_len) - self.surface_len
        self.surface_flat = np.frombuffer(b"".join(self.surface), np.uint8)

    def pair(self, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(rank, merged id) of symbol pairs; rank NONE where they make no piece."""
        key = a << 21 | b
        at = np.searchsorted(self.key, key)
        at[at == len(self.key)] = 0
        ok = self.key[at] == key
        return np.where(ok, self.rank[at], NONE), self.made[at]

    def merge(self, sym: np.ndarray, word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Merges the symbols of all words to the end; word: ascending number of each symbol's word."""
        done_sym, done_word = [], []

        def ranks(sym, word):
            rank, made = np.full(len(sym), NONE), np.zeros(len(sym), np.int64)
            at = np.flatnonzero(word[:-1] == word[1:])
            rank[at], made[at] = self.pair(sym[at], sym[at + 1])
            return rank, made

        rank, made = ranks(sym, word)
        while len(sym):
            head = np.flatnonzero(np.r_[True, word[1:] != word[:-1]])
            best = np.minimum.reduceat(rank << 32 | np.arange(len(sym)), head)
            live = best >> 32 < NONE
            if 8 * np.count_nonzero(~live) >= len(live):
                keep = np.repeat(live, np.diff(np.r_[head, len(sym)]))
                done_sym.append(sym[~keep])
                done_word.append(word[~keep])
                sym, word, rank, made = sym[keep], word[keep], rank[keep], made[keep]
                continue
            at = best[live] & 0xFFFFFFFF
            sym[at] = made[at]
            keep = np.ones(len(sym), bool)
            keep[at + 1] = False
            at = np.cumsum(keep)[at] - 1
            sym, word, rank, made = sym[keep], word[keep], rank[keep], made[keep]
            touched = np.zeros(len(sym), bool)
            touched[at] = touched[at[at > 0] - 1] = True
            near = np.flatnonzero(touched[:-1])
            rank[at[at == len(sym) - 1]] = NONE
            same = word[near] == word[near + 1]
            rank[near[~same]] = NONE
            near = near[same]
            rank[near], made[near] = self.pair(sym[near], sym[near + 1])
        sym, word = np.concatenate(done_sym or [sym]), np.concatenate(done_word or [word])
        order = np.argsort(word, kind="stable")
        return sym[order], word[order]

    def merge_long(self, sym: list[int]) -> list[int]:
        """One long word with a heap of pairs in the same order: rank, then place."""
        table = self.__dict__.setdefault("table", {k: (r, m) for k, r, m in zip(self.key.tolist(), self.rank.tolist(), self.made.tolist())})
        nxt, prv = list(range(1, len(sym) + 1)), list(range(-1, len(sym) - 1))
        heap = []

        def offer(i):
            if i >= 0 and nxt[i] < len(sym):
                got = table.get(sym[i] << 21 | sym[nxt[i]])
                if got:
                    heap.append((got[0], i, sym[i], sym[nxt[i]], got[1])) if not ready else heapq.heappush(heap, (got[0], i, sym[i], sym[nxt[i]], got[1]))

        ready = False
        for i in range(len(sym)):
            offer(i)
        heapq.heapify(heap)
        ready = True
        while heap:
            _, i, a, b, m = heapq.heappop(heap)
            j = nxt[i]
            if sym[i] != a or j >= len(sym) or sym[j] != b:
                continue
            sym[i], sym[j] = m, -1
            nxt[i] = nxt[j]
            if nxt[j] < len(sym):
                prv[nxt[j]] = i
            offer(prv[i])
            offer(i)
        return [s for s in sym if s >= 0]

    def encode_words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of each word, flat, and their counts; a word has SPACE for every space."""
        lens = np.fromiter(map(len, words), np.int64, len(words))
        sym = self.chars[np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)]
        word = np.repeat(np.arange(len(words)), lens)
        big = np.flatnonzero(lens > LONG)
        if len(big):
            first = np.cumsum(lens) - lens
            short = np.repeat(lens <= LONG, lens)
            parts = [(self.merge(sym[short], word[short]))]
            for i in big.tolist():
                got = np.array(self.merge_long(sym[first[i] : first[i] + lens[i]].tolist()), np.int64)
                parts.append((got, np.full(len(got), i)))
            sym, word = (np.concatenate(x) for x in zip(*parts))
            order = np.argsort(word, kind="stable")
            sym, word = sym[order], word[order]
        else:
            sym, word = self.merge(sym, word)
        odd = np.flatnonzero(sym >= self.size)
        if len(odd):  # characters without a piece become their bytes
            raw = [chr(c - self.size).encode("utf-8", "surrogatepass") for c in sym[odd].tolist()]
            many = np.ones(len(sym), np.int64)
            many[odd] = [len(x) for x in raw]
            out = np.repeat(sym, many)
            at = C.ragged_index((np.cumsum(many) - many)[odd], many[odd])
            out[at] = self.bytes[np.frombuffer(b"".join(raw), np.uint8)]
            sym, word = out, np.repeat(word, many)
        return sym.astype(np.int32), np.bincount(word, minlength=len(words))

    def decode(self, flat: np.ndarray, counts: np.ndarray) -> list[str]:
        """The text of each list of ids."""
        n = self.surface_len[flat]
        raw = self.surface_flat[C.ragged_index(self.surface_at[flat], n)].tobytes()
        ends = np.cumsum(np.r_[0, n])[np.cumsum(counts)]
        out, a, first = [], 0, 0
        for b, m in zip(ends.tolist(), counts.tolist()):
            ids = flat[first : first + m]
            body = raw[a:b]
            try:
                text = body.decode("utf-8")
            except UnicodeDecodeError:
                text = self._decode_bytes(ids)
            # the space that encoding puts before a text goes again
            if m and len(text) and text[0] == " " and not self.is_byte[ids[0]]:
                text = text[1:] if self.surface_len[ids[0]] and self.surface[ids[0]][:1] == b" " and ids[0] != self.unknown else text
            out.append(text)
            a, first = b, first + m
        return out

    def _decode_bytes(self, ids: np.ndarray) -> str:
        """Byte pieces that are no UTF-8 become one replacement character each."""
        out, run = [], bytearray()

        def flush():
            i = 0
            while i < len(run):
                for k in (1, 2, 3, 4):
                    try:
                        out.append(bytes(run[i : i + k]).decode("utf-8"))
                        i += k
                        break
                    except UnicodeDecodeError:
                        continue
                else:
                    out.append("�")
                    i += 1
            run.clear()

        for i in ids.tolist():
            if self.is_byte[i]:
                run += self.surface[i]
            else:
                flush()
                out.append(self.surface[i].decode("utf-8"))
        flush()
        return "".join(out)


WORD = re.compile(f"{SPACE}*[^{SPACE}\n]+|{SPACE}+|\n+")


class _Codes(dict):
    """Numbers words as they come; new ones are noted."""

    def __init__(self):
        super().__init__()
        self.new: list[str] = []

    def __missing__(self, word: str) -> int:
        self[word] = code = len(self)
        self.new.append(word)
        return code


class Encoder:
    """Encodes lists of texts, remembering the ids of up to `limit` words between calls."""

    def __init__(self, pieces: Pieces, limit: int = CACHE_WORDS):
        self.pieces, self.limit = pieces, limit
        self._reset()

    def _reset(self) -> None:
        self.codes = _Codes()
        self.flat, self.counts, self.starts = np.empty(0, np.int32), np.empty(0, np.int64), np.empty(0, np.int64)

    def shrink(self) -> None:
        """Forgets the words where there are too many."""
        if len(self.codes) > self.limit:
            self._reset()
            C.give_back()

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(flat ids, ids of each text)."""
        self.shrink()
        words, many = [], np.zeros(len(texts), np.int64)
        for i, t in enumerate(texts):
            if t:
                found = WORD.findall(SPACE + t.replace(" ", SPACE))
                many[i] = len(found)
                words += found
        code = np.fromiter(map(self.codes.__getitem__, words), np.int64, len(words))
        if self.codes.new:
            flat, counts = self.pieces.encode_words(self.codes.new)
            self.codes.new = []
            self.flat = np.concatenate([self.flat, flat])
            self.counts = np.concatenate([self.counts, counts])
            self.starts = np.cumsum(self.counts) - self.counts
        n = self.counts[code]
        ids = self.flat[C.ragged_index(self.starts[code], n)]
        ends = np.cumsum(np.r_[0, n])[np.cumsum(many)]
        return ids, np.diff(np.r_[0, ends])


_WORKER: dict[bytes, Encoder] = {}


def _encoder(model: bytes) -> Encoder:
    if model not in _WORKER:
        _WORKER.clear()
        _WORKER[model] = Encoder(Pieces(model))
    return _WORKER[model]


def encode_decode(docs: DataFrame, model_path: str, id_col: str = "doc_id", decode: bool = True, cache_words: int = CACHE_WORDS) -> DataFrame:
    """id, ids (array<int>), decoded (the text that the ids stand for; null unless asked for).

    cache_words: words whose ids a Python worker may keep from one block or task to the next.
    """
    with open(model_path, "rb") as f:
        model = f.read()
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        enc = _encoder(model)
        enc.limit = cache_words
        for batch in batches:
            texts = C.text_column(batch, "text")
            _, offsets = C.raw_utf8(texts)
            for a, b in C.row_blocks(offsets):
                ids, counts = enc.encode(texts.slice(a, b - a).to_pylist())
                back = pa.array(enc.pieces.decode(ids, counts), pa.string()) if decode else pa.nulls(b - a, pa.string())
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), C.ragged(ids, counts, pa.int32()), back], names=[id_col, "ids", "decoded"]
                )
        enc.shrink()

    return C.narrow(docs, id_col, "text").mapInArrow(run, f"`{id_col}` {kind}, ids array<int>, decoded string")


def decode_ids(rows: DataFrame, model_path: str, id_col: str = "doc_id") -> DataFrame:
    """id, decoded of rows with a column ids (array<int>)."""
    with open(model_path, "rb") as f:
        model = f.read()
    kind = rows.schema[id_col].dataType.simpleString()

    def run(batches):
        pieces = _encoder(model).pieces
        for batch in batches:
            lists = batch.column(1).to_pylist()
            counts = np.array([len(x or ()) for x in lists], np.int64)
            flat = np.array([i for x in lists for i in x or ()], np.int64)
            if len(flat) and (flat.min() < 0 or flat.max() >= pieces.size):
                raise ValueError("id outside the vocabulary")
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(pieces.decode(flat, counts), pa.string())], names=[id_col, "decoded"])

    return C.narrow(rows, id_col, "ids").mapInArrow(run, f"`{id_col}` {kind}, decoded string")


def ids_digest(ids: str = "ids"):
    """sha256 (hex) of the decimal ids joined by commas."""
    return F.sha2(F.array_join(F.col(ids).cast("array<string>"), ","), 256)
