"""Language identification with hyperdimensional profiles.

Every letter has a fixed random sign vector. A letter trigram binds the letters' vectors, rotated
by their place (elementwise product), a text bundles (adds) its trigrams, a language prototype
bundles the texts of its training rows. A text gets the language of the highest cosine.

Letters fold to lower case; Latin letters have a vector each, others share the rest of the table
by code point; every run of other characters is one gap symbol. A text that is null or has no
letter is `und` with score 0. Training uses rows with a language, and a bounded sample of at most
about `train_rows` of them (chosen by a hash of id and text), which is a parameter; the prediction
reads nothing but the text. Repeated rows get equal answers.
"""

from __future__ import annotations

import unicodedata

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common as C

DIM = 512
CACHE_TRIGRAMS = 30_000
SYMBOLS = 128


def _symbol_table() -> np.ndarray:
    """Symbol of each code point: 0 is the gap."""
    table = np.zeros(0x110000, np.int16)
    for cp in range(0x110000):
        if 0xD800 <= cp < 0xE000:
            continue
        ch = chr(cp)
        if ch.isalpha() or (cp > 127 and unicodedata.category(ch)[0] == "M"):
            low = ch.lower()
            cp = ord(low) if len(low) == 1 else cp
            table[ord(ch)] = cp - 96 if 97 <= cp < 123 else 27 + (cp % (SYMBOLS - 27))
    return table


_STATE: dict = {}


def _state():
    if not _STATE:
        rng = np.random.Generator(np.random.PCG64(97))
        letters = rng.choice(np.array([-1, 1], np.int8), (SYMBOLS, DIM))
        _STATE["table"] = _symbol_table()
        _STATE["letters"] = [np.roll(letters, k, axis=1) for k in range(3)]
    return _STATE["table"], _STATE["letters"]


def trigram_vectors(codes: np.ndarray) -> np.ndarray:
    """Bound vectors of trigram codes (three symbols in base SYMBOLS)."""
    _, (a, b, c) = _state()
    return a[codes // SYMBOLS**2] * b[codes // SYMBOLS % SYMBOLS] * c[codes % SYMBOLS]


def _rows_of(codes: np.ndarray) -> np.ndarray:
    """Rows of the bounded table of bound vectors, which gets the trigrams it lacks."""
    _state()
    if "lut" not in _STATE:
        _STATE["lut"] = np.full(SYMBOLS**3, -1, np.int32)
        _STATE["vec"] = np.empty((0, DIM), np.float32)
    lut = _STATE["lut"]
    if (lut[codes] < 0).any():
        new = np.unique(codes[lut[codes] < 0])
        if len(_STATE["vec"]) + len(new) > CACHE_TRIGRAMS:
            lut[:] = -1
            _STATE["vec"], new = _STATE["vec"][:0], np.unique(codes)
        lut[new] = np.arange(len(new)) + len(_STATE["vec"])
        _STATE["vec"] = np.concatenate([_STATE["vec"], trigram_vectors(new).astype(np.float32)])
    return lut[codes]


def profiles(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(bundled vectors, has a letter) of texts."""
    table, _ = _state()
    lens = np.fromiter(map(len, texts), np.int64, len(texts)) + 2
    cps = np.frombuffer("".join(f" {t} " for t in texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    sym = table[cps].astype(np.int64)
    row = np.repeat(np.arange(len(texts)), lens)
    letter = np.bincount(row, weights=sym > 0, minlength=len(texts)) > 0
    keep = np.ones(len(sym), bool)
    keep[1:] = (sym[1:] > 0) | (sym[:-1] > 0) | (row[1:] != row[:-1])
    sym, row = sym[keep], row[keep]
    out = np.zeros((len(texts), DIM), np.float32)
    if len(sym) >= 3:
        code = (sym[:-2] * SYMBOLS + sym[1:-1]) * SYMBOLS + sym[2:]
        code, r = code[row[:-2] == row[2:]], row[:-2][row[:-2] == row[2:]]
        for s in range(0, len(texts), 32):  # dense counts of 32 texts at a time
            mine = slice(*np.searchsorted(r, [s, s + 32]))
            place = _rows_of(code[mine])
            if len(place):
                met = np.zeros(len(_STATE["vec"]), bool)
                met[place] = True
                used = np.flatnonzero(met)
                local = (np.cumsum(met) - 1)[place]
                n = min(32, len(texts) - s)
                counts = np.bincount((r[mine] - s) * len(used) + local, minlength=n * len(used)).reshape(n, len(used))
                out[s : s + n] = counts.astype(np.float32) @ _STATE["vec"][used]
    return out, letter


def train(labelled: DataFrame, id_col: str = "doc_id", lang_col: str = "lang", train_rows: int = 12_000) -> tuple[list[str], np.ndarray]:
    """Languages and their unit prototypes; one vector for each language and task travels."""
    labelled = C.narrow(labelled, id_col, "text", lang_col).toDF("id", "text", "lang").where("lang is not null and text is not null")
    share = min(1.0, train_rows / max(1, labelled.count()))
    pick = F.pmod(F.xxhash64(F.col("id").cast("string"), F.col("text")), F.lit(1_000_000)) < int(share * 1_000_000)

    def run(batches):
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            langs = np.array(batch.column(1).to_pylist(), object)
            texts = C.text_column(batch, "text")
            _, offsets = C.raw_utf8(texts)
            for a, b in C.row_blocks(offsets):
                vec, letter = profiles(texts.slice(a, b - a).to_pylist())
                norm = np.linalg.norm(vec, axis=1, keepdims=True)
                vec = np.where(norm > 0, vec / np.maximum(norm, 1e-9), 0)
                for lang in set(langs[a:b]):
                    total[lang] = total.get(lang, 0) + vec[(langs[a:b] == lang) & letter].sum(0, dtype=np.float64)
        yield pa.RecordBatch.from_arrays(
            [pa.array(list(total), pa.string()), pa.array([v.tolist() for v in total.values()], pa.list_(pa.float64()))], names=["lang", "v"]
        )

    parts = labelled.where(pick).select("text", "lang").mapInArrow(run, "lang string, v array<double>")
    sums = parts.select("lang", F.posexplode("v").alias("k", "v")).groupBy("lang", "k").agg(F.sum("v").alias("v"))
    rows = sums.groupBy("lang").agg(F.array_sort(F.collect_list(F.struct("k", "v"))).alias("v")).orderBy("lang").collect()
    langs = [r["lang"] for r in rows]
    vec = np.array([[x["v"] for x in r["v"]] for r in rows]).reshape(len(langs), DIM)
    return langs, vec / np.maximum(np.linalg.norm(vec, axis=1, keepdims=True), 1e-12) if len(langs) else np.zeros((0, DIM))


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray], id_col: str = "doc_id") -> DataFrame:
    """id, lang_pred, score (cosine, 0 where negative)."""
    langs, proto = model
    proto = proto.astype(np.float32)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        for batch in batches:
            texts = C.text_column(batch, "text")
            _, offsets = C.raw_utf8(texts)
            for a, b in C.row_blocks(offsets):
                vec, letter = profiles(texts.slice(a, b - a).to_pylist())
                if langs:
                    cos = vec @ proto.T / np.maximum(np.linalg.norm(vec, axis=1, keepdims=True), 1e-9)
                    best = cos.argmax(1)
                    score = np.clip(cos[np.arange(b - a), best], 0, 1)
                else:
                    best, score, letter = np.zeros(b - a, int), np.zeros(b - a), np.zeros(b - a, bool)
                pred = [langs[k] if ok else "und" for k, ok in zip(best.tolist(), letter.tolist())]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), pa.array(pred, pa.string()), pa.array(np.where(letter, score, 0.0).astype(float))],
                    names=[id_col, "lang_pred", "score"],
                )

    return C.narrow(docs, id_col, "text").mapInArrow(run, f"`{id_col}` {kind}, lang_pred string, score double")


def held_out(id_col: str = "doc_id") -> Column:
    """Rows that training never sees: crc32 of the id as text leaves 2 modulo 4 (null id: not held out)."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))
