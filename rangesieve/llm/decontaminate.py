"""Benchmark decontamination by a prefix-filtered set join.

Every window of an item (13 consecutive words; an item of fewer words is one window) is a set of
word shingles. For full containment the necessary prefix is one token, so each window is filed
under its rarest shingle, rarity being the number of documents of the whole table that hold it.
A document token that equals a filed one fixes where the window would start (positional bound)
and end (length bound); a range that passes is compared word by word over the item-sized window.

The benchmark is taken in blocks of bounded size; a block of windows is small enough to be sent
to every executor, and a larger benchmark costs further passes, not a larger broadcast.

Null or empty texts have no words and are never contaminated; a null item id is no item of any
list but its windows still mark words; repeated item ids count once; repeated documents stay.
"""

from __future__ import annotations

import hashlib
import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

TOKEN_WORDS = 4


class Windows:
    """Windows of one benchmark block: words, filed token, place of the token."""

    def __init__(self, items: list[tuple[int | None, str | None]], size: int):
        classes = C.byte_classes("alnum")
        texts = pa.array([x[1] for x in items], pa.large_string()).fill_null("")
        data, offsets = C.raw_utf8(texts)
        w = C.Words(data, offsets, classes)
        lower = classes[1][data]
        raw = [lower[a:b].tobytes() for a, b in zip(w.start, w.end)]
        first = np.cumsum(w.counts) - w.counts
        self.size = size
        self.item, self.words, self.hashes, tokens = [], [], [], []
        seen = set()
        for i, (f, n) in enumerate(zip(first, w.counts)):
            for s in range(f, f + max(1, n - size + 1) if n else f):
                e = min(s + size, f + n)
                key = (items[i][0], tuple(raw[s:e]))
                if key not in seen:
                    seen.add(key)
                    self.item.append(items[i][0])
                    self.words.append(raw[s:e])
                    self.hashes.append(w.hash[s:e])
        self.length = np.array([len(x) for x in self.words], np.int64)
        for h in self.hashes:
            width = min(TOKEN_WORDS, len(h))
            grams = C.gram_hash([h[j : len(h) - width + 1 + j] for j in range(width)])
            tokens.append(grams)
        self.tokens = tokens
        self.width = np.minimum(self.length, TOKEN_WORDS)

    def __len__(self) -> int:
        return len(self.item)

    def all_tokens(self) -> np.ndarray:
        return np.unique(np.concatenate(self.tokens)) if self.tokens else np.empty(0, np.uint64)

    def file(self, counts: dict[int, int]) -> None:
        """Files each window under its rarest shingle and groups windows by (token, place)."""
        self.place = np.zeros(len(self), np.int64)
        key = np.zeros(len(self), np.uint64)
        for i, t in enumerate(self.tokens):
            j = min(range(len(t)), key=lambda j: (counts.get(int(t[j]), 0), int(t[j])))
            self.place[i], key[i] = j, t[j]
        order = np.lexsort((np.arange(len(self)), key))
        self.order, key = order, key[order]
        self.keys, self.begin = np.unique(key, return_index=True)
        self.many = np.diff(np.append(self.begin, len(key)))
        whole = [C.gram_hash([h[j : j + 1] for j in range(len(h))])[0] for h in self.hashes]
        self.whole = np.array(whole, np.uint64)


def _grams_of(w: C.Words, widths: list[int]):
    for width in widths:
        yield (width, *w.grams(width))


def _token_counts(docs: DataFrame, windows: Windows) -> dict[int, int]:
    """Documents of the whole table that hold each benchmark shingle; as many rows as the block has."""
    classes, wanted = C.byte_classes("alnum"), windows.all_tokens()
    widths = sorted(set(windows.width.tolist()))

    def run(batches):
        total = np.zeros(len(wanted), np.int64)
        for batch in batches:
            data, offsets = C.raw_utf8(C.text_column(batch, "text"))
            for a, b in C.row_blocks(offsets):
                w = C.Words(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], classes)
                for _, at, h in _grams_of(w, widths):
                    i = np.searchsorted(wanted, h)
                    i[i == len(wanted)] = 0
                    hit = np.flatnonzero(wanted[i] == h)
                    if len(hit):
                        pair = np.unique(w.row[at[hit]] * len(wanted) + i[hit])
                        total += np.bincount(pair % len(wanted), minlength=len(wanted))
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(total[some])], names=["i", "n"])

    got = C.narrow(docs, "text").mapInArrow(run, "i long, n long").groupBy("i").agg(F.sum("n").alias("n"))
    return {int(wanted[r["i"]]): r["n"] for r in got.collect()} if len(wanted) else {}


def _match(w: C.Words, lower: np.ndarray, win: Windows, widths: list[int]):
    """(document word where a window occurs, window) of every verified occurrence."""
    first = np.cumsum(w.counts) - w.counts
    ats, wins = [], []
    for width, at, h in _grams_of(w, widths):
        i = np.searchsorted(win.keys, h)
        i[i == len(win.keys)] = 0  # widths is empty where keys is
        hit = np.flatnonzero(win.keys[i] == h)
        if not len(hit):
            continue
        many = win.many[i[hit]]
        cand = win.order[C.ragged_index(win.begin[i[hit]], many)]
        pos = np.repeat(at[hit], many)
        same = win.width[cand] == width
        cand, pos = cand[same], pos[same]
        row = w.row[pos]
        start = pos - win.place[cand]
        fits = (start >= first[row]) & (start + win.length[cand] <= first[row] + w.counts[row])
        cand, start = cand[fits], start[fits]
        for n in np.unique(win.length[cand]):
            sel = np.flatnonzero(win.length[cand] == n)
            whole = C.gram_hash([w.hash[start[sel] + j] for j in range(n)])
            sel = sel[whole == win.whole[cand[sel]]]
            for s, c in zip(start[sel].tolist(), cand[sel].tolist()):
                if all(lower[w.start[s + j] : w.end[s + j]].tobytes() == x for j, x in enumerate(win.words[c])):
                    ats.append(s)
                    wins.append(c)
    return np.array(ats, np.int64), np.array(wins, np.int64)


def _blocks(benchmark: DataFrame, item_col: str, block_chars: int):
    """The benchmark's (item, text) rows in lists of bounded size."""
    items, chars = [], 0
    for r in C.narrow(benchmark, item_col, "text").toLocalIterator():
        items.append((r[0], r[1]))
        chars += len(r[1] or "")
        if chars >= block_chars:
            yield items
            items, chars = [], 0
    if items:
        yield items


def find_overlaps(
    docs: DataFrame,
    benchmark: DataFrame,
    id_col: str = "doc_id",
    item_col: str = "item_id",
    window: int = 13,
    block_chars: int = 4_000_000,
    keep_text: bool = False,
) -> DataFrame:
    """id, n_words, n_hit, items (array of distinct item ids) and spans of hit words per document.

    spans: array of (first, last) word positions, merged. Several benchmark blocks are joined on a
    row key made of id and text, so that repeated ids stay apart.
    """
    docs = C.narrow(docs, id_col, "text")
    kind_id = docs.schema[id_col].dataType.simpleString()
    kind_item = benchmark.schema[item_col].dataType.simpleString()
    blocks = _blocks(benchmark, item_col, block_chars)
    ahead = list(itertools.islice(blocks, 2))
    if len(ahead) > 1:
        # one block after the other: the driver and a plan hold the windows of a single one
        scratch, rows = C.Scratch(docs.sparkSession, "benchmark-blocks"), None
        for items in itertools.chain(ahead, blocks):
            one = _one_block(docs, Windows(items, window), id_col, kind_id, kind_item, True)
            one = one.groupBy("id", "digest").agg(*[F.first(c).alias(c) for c in ("n_words", "items", "spans")], F.count("*").alias("copies"))
            one = scratch.save(one, "block")
            rows = one if rows is None else rows.unionByName(one)
        rows = rows.groupBy("id", "digest").agg(
            F.first("n_words").alias("n_words"),
            F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"),
            F.array_sort(F.flatten(F.collect_list("spans"))).alias("spans"),
            F.first("copies").alias("copies"),
        )
        merge = """aggregate(spans, cast(array() as array<struct<first:bigint,last:bigint>>), (acc, s) ->
            case when size(acc) > 0 and element_at(acc, -1).last + 1 >= s.first
            then concat(slice(acc, 1, size(acc) - 1), array(named_struct('first', element_at(acc, -1).first,
                 'last', greatest(element_at(acc, -1).last, s.last))))
            else concat(acc, array(s)) end)"""
        out = rows.withColumn("spans", F.expr(merge)).withColumn(
            "n_hit", F.expr("aggregate(spans, 0L, (a, s) -> a + s.last - s.first + 1)")
        ).withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies"))))
    else:
        out = _one_block(docs, Windows(ahead[0] if ahead else [], window), id_col, kind_id, kind_item, False)
    return out.select(F.col("id").alias(id_col), "n_words", "n_hit", "items", "spans")


def contaminated():
    """The contract's rule on the columns of find_overlaps."""
    return (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", window: int = 13) -> DataFrame:
    """docs without the documents of which a twentieth of the words, or more, is benchmark text."""
    key = "__text_key"  # the verdict is one of the text, so ids may be null or repeat
    keyed = docs.withColumn(key, C.text_key())
    bad = find_overlaps(keyed, benchmark, key, window=window).where(contaminated()).select(key).distinct()
    return keyed.join(bad, key, "left_anti").select(docs.columns)


def _one_block(docs: DataFrame, win: Windows, id_col: str, kind_id: str, kind_item: str, digest: bool) -> DataFrame:
    classes = C.byte_classes("alnum")
    win.file(_token_counts(docs, win) if len(win) else {})
    widths = sorted(set(win.width.tolist()))
    shared = docs.sparkSession.sparkContext.broadcast(win)
    item_type = {"bigint": pa.int64(), "int": pa.int32()}.get(kind_item, pa.string())
    span_type = pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64())]))

    def run(batches):
        win = shared.value
        for batch in batches:
            ids = batch.column(batch.schema.get_field_index(id_col))
            data, offsets = C.raw_utf8(C.text_column(batch, "text"))
            for a, b in C.row_blocks(offsets):
                block, local = data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
                w = C.Words(block, local, classes)
                at, which = _match(w, classes[1][block], win, widths)
                mark = np.zeros(len(w.hash) + 1, np.int32)
                np.add.at(mark, at, 1)
                np.add.at(mark, at + win.length[which], -1)
                hit = np.cumsum(mark[:-1]) > 0
                n_hit = np.bincount(w.row[hit], minlength=b - a)
                items: list = [set() for _ in range(b - a)]
                for r, c in zip(w.row[at].tolist(), which.tolist()):
                    if win.item[c] is not None:
                        items[r].add(win.item[c])
                spans: list = [[] for _ in range(b - a)]
                if hit.any():
                    first = np.cumsum(w.counts) - w.counts
                    p = np.flatnonzero(hit)
                    cut = np.flatnonzero((np.diff(p) != 1) | (np.diff(w.row[p]) != 0))
                    for s, e in zip(p[np.r_[0, cut + 1]].tolist(), p[np.r_[cut, len(p) - 1]].tolist()):
                        r = int(w.row[s])
                        spans[r].append({"first": s - int(first[r]), "last": e - int(first[r])})
                sign = [hashlib.blake2b(block[x:y].tobytes(), digest_size=16).digest() for x, y in zip(local[:-1], local[1:])] if digest else [None] * (b - a)
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(a, b - a), pa.array(w.counts.astype(np.int64)), pa.array(n_hit.astype(np.int64)),
                     pa.array([sorted(x) for x in items], pa.list_(item_type)), pa.array(spans, span_type), pa.array(sign, pa.binary())],
                    names=["id", "n_words", "n_hit", "items", "spans", "digest"],
                )

    return docs.mapInArrow(
        run, f"id {kind_id}, n_words long, n_hit long, items array<{kind_item}>, "
        "spans array<struct<first:long,last:long>>, digest binary",
    )
