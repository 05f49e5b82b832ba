"""Exact substring removal by sliding sentence spans.

A text is cut after every run of sentence marks (. ! ? and the ideographic and Arabic ones, with
closing quotes) that white space or the end follows, and at line breaks. From every sentence on,
the shortest run of at least `run` sentences and more than `long_words` words is hashed; the runs
of all documents meet in one join. The first document (by id) keeps a run that several documents
hold, in every other one the sentences that it covers go. Because runs slide, a longer repeated
passage goes as a whole.

Passages that begin or end within sentences are found by their words. Of every window of
`long_words + 1` words the short word run with the least hash is picked (equal windows pick equal
runs); neighbouring windows with one pick form a span, which joins like a run of sentences. Only
where one pick stands in different spans (at the edges of a passage, or by chance) are single
windows compared. One to three words by which a passage runs on into a further sentence stay.

By default only what several documents hold counts: what repeats within one document is its own.
With `own`, each window of `long_words + 1` words that stands earlier in its document goes as well, so
that every passage stays once in all; of a text that repeats itself throughout, one turn stays.
Words are parted by ASCII white space, with ASCII letters lower-cased. Null and empty texts have no
sentences and stay as they are. Rows equal in id and text are one document that is listed again:
all keep the same sentences. Where ids are null or repeat, documents are ordered by a hash of id
and text. Very long texts are read in whole. Any number of columns with any names may be there;
an empty table gives an empty result.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

# A sentence ends at these marks (with closing quotes or brackets) before white space, or at a line break.
CUT = re.compile(r"[.!?。！？؟][\"'»”)\]]*[ \t\r\n\f\v]+|\n[ \t\r\n\f\v]*")
CUT_UTF8 = re.compile(r"(?:[.!?]|。|！|？|؟)(?:[\"')\]]|»|”)*[ \t\r\n\f\v]+|\n[ \t\r\n\f\v]*".encode())
# A passage may run on by so few equal words into a sentence that is not part of it; fewer than these stay.
CHANCE = 4
WORD = re.compile("[^\x20\x09-\x0d]+")
COUNT_BITS = 28
BLOCK_BYTES = 1 << 18


def sentences(text: str) -> list[str]:
    """Pieces whose concatenation is the text."""
    out, last = [], 0
    for m in CUT.finditer(text):
        out.append(text[last : m.end()])
        last = m.end()
    return out + [text[last:]] if last < len(text) else out


class _Sums:
    """Two independent 64-bit hashes of any range of words of a block."""

    def __init__(self, w: C.Words):
        n = len(w.hash)
        self.powers, self.inverse = C._powers(n)
        self.sums = []
        for salt in (C.LANE_CODE[50], C.LANE_CODE[51]):
            total = np.zeros(n + 1, np.uint64)
            np.cumsum(C.mix64(w.hash + salt) * self.powers[:n], out=total[1:])
            self.sums.append(total)

    def of(self, start: np.ndarray, count, which: int) -> np.ndarray:
        total, end = self.sums[which], start + count
        return C.mix64((total[end] - total[start]) * self.inverse[start] + np.asarray(count, np.uint64) * C.LANE_CODE[52])


def _sentence_runs(w: C.Words, first: np.ndarray, buf: bytes, offsets: np.ndarray, run: int, window: int):
    """(first word, words) of the run that begins with each sentence."""
    at = [m.end() for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist()) for m in CUT_UTF8.finditer(buf, a, b)]
    bound = np.unique(np.concatenate([np.searchsorted(w.start, np.array(at, np.int64)), first, [len(w.hash)]]))
    start = bound[:-1]
    last = np.maximum(np.searchsorted(bound, start + window), np.arange(len(start)) + run)
    ok = last < len(bound)
    start, end = start[ok], bound[last[ok]]
    ok = end <= (first + w.counts)[w.row[start]]
    return start[ok], (end - start)[ok]


def _least(code: np.ndarray, width: int) -> np.ndarray:
    """Position of the least of the `width` codes from each place on (the first such one)."""
    mask = np.uint64((1 << 20) - 1)
    key = (code & ~mask) | (np.arange(len(code), dtype=np.uint64) & mask)
    size = 1
    while size < width:
        step = min(size, width - size)
        key = np.minimum(key[:-step], key[step:])
        size += step
    here = np.arange(len(key))
    return here + (((key & mask).astype(np.int64) - here) & ((1 << 20) - 1))


def _word_spans(w: C.Words, sums: _Sums, window: int):
    """(pick, first word, words) of every span of neighbouring windows with one pick."""
    short = max(1, window // 4)
    n = len(w.hash) - window + 1
    none = np.empty(0, np.int64)
    if n < 1:
        return none, none, none
    code = sums.of(np.arange(len(w.hash) - short + 1), short, 0)
    pick = _least(code, window - short + 1)[:n]
    inside = w.row[:n] == w.row[window - 1 :]
    start = np.flatnonzero(inside)
    if not len(start):
        return none, none, none
    fresh = np.ones(len(start), bool)
    fresh[1:] = (pick[start[1:]] != pick[start[:-1]]) | (start[1:] != start[:-1] + 1)
    at = np.flatnonzero(fresh)
    last = start[np.append(at[1:], len(start)) - 1]
    return pick[start[at]], start[at], last - start[at] + window


def _spans(docs: DataFrame, run: int, long_words: int, wanted=None) -> DataFrame:
    """Keys of sentence runs and word spans: (gram) once for each document, or, with a filter of
    wanted grams, (gram, span, id, pos); pos packs first word, number of words and kind (1: words)."""
    kind = docs.schema["id"].dataType.simpleString()
    window, classes = long_words + 1, C.byte_classes("blank")

    def work(batches):
        for batch in batches:
            data, offsets = C.raw_utf8(C.text_column(batch, "text"))
            for a, b in C.row_blocks(offsets, BLOCK_BYTES):
                part, off = data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
                w = C.Words(part, off, classes)
                if not len(w.hash):
                    continue
                sums, first = _Sums(w), np.cumsum(w.counts) - w.counts
                s, n = _sentence_runs(w, first, part.tobytes(), off, run, window)
                pick, ws, wn = _word_spans(w, sums, window)
                gram = np.concatenate([sums.of(s, n, 0), sums.of(pick, max(1, window // 4), 0) ^ C.LANE_CODE[53]]).view(np.int64)
                start, count = np.concatenate([s, ws]), np.concatenate([n, wn])
                words = np.concatenate([np.zeros(len(s), np.int64), np.ones(len(ws), np.int64)])
                row = w.row[start]
                if wanted is None:
                    order = np.lexsort((gram, row))
                    gram, row = gram[order], row[order]
                    keep = np.ones(len(gram), bool)
                    keep[1:] = (gram[1:] != gram[:-1]) | (row[1:] != row[:-1])
                    yield pa.RecordBatch.from_arrays([pa.array(gram[keep])], names=["gram"])
                    continue
                keep = C.maybe(wanted.value, gram)
                gram, start, count, words, row = (x[keep] for x in (gram, start, count, words, row))
                pos = ((start - first[row]) << (COUNT_BITS + 1)) | (count << 1) | words
                span = sums.of(start, count, 1).view(np.int64)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(gram), pa.array(span), batch.column(0).take(pa.array(a + row)), pa.array(pos)], names=["gram", "span", "id", "pos"]
                )

    return docs.mapInArrow(work, "gram long" if wanted is None else f"gram long, span long, id {kind}, pos long")


def _windows(docs: DataFrame, long_words: int) -> DataFrame:
    """(gram, span, id, pos) of every single window within the spans that column `spots` lists."""
    kind = docs.schema["id"].dataType.simpleString()
    window, classes = long_words + 1, C.byte_classes("blank")

    def work(batches):
        for batch in batches:
            data, offsets = C.raw_utf8(C.text_column(batch, "text"))
            spots = batch.column(2)
            for a, b in C.row_blocks(offsets, BLOCK_BYTES):
                w = C.Words(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], classes)
                sums, first = _Sums(w), np.cumsum(w.counts) - w.counts
                lists = spots.slice(a, b - a)
                n = np.array([len(x) for x in lists], np.int64)
                pos = lists.flatten().to_numpy().astype(np.int64)
                begin = (pos >> (COUNT_BITS + 1)) + np.repeat(first, n)
                many = ((pos >> 1) & ((1 << COUNT_BITS) - 1)) - window + 1
                start = np.unique(C.ragged_index(begin, many))
                row = w.row[start]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(sums.of(start, window, 0).view(np.int64)), pa.array(sums.of(start, window, 1).view(np.int64)),
                     batch.column(0).take(pa.array(a + row)), pa.array(((start - first[row]) << (COUNT_BITS + 1)) | (window << 1) | 1)],
                    names=["gram", "span", "id", "pos"],
                )

    return docs.mapInArrow(work, f"gram long, span long, id {kind}, pos long")


def _own(docs: DataFrame, long_words: int) -> DataFrame:
    """(id, pos) of the windows that stand earlier in their own document, neighbours as one range.

    Equal windows pick equal runs, so only spans whose pick returns in the document are compared.
    A document is in one task as a whole: nothing is exchanged.
    """
    kind = docs.schema["id"].dataType.simpleString()
    window, classes = long_words + 1, C.byte_classes("blank")

    def later(*keys):
        """Positions of the entries whose keys stand at an earlier position."""
        order = np.lexsort(keys)
        same = np.logical_and.reduce([k[order[1:]] == k[order[:-1]] for k in keys])
        return order[1:][same], order[:-1][same]

    def work(batches):
        for batch in batches:
            data, offsets = C.raw_utf8(C.text_column(batch, "text"))
            for a, b in C.row_blocks(offsets, BLOCK_BYTES):
                w = C.Words(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], classes)
                if len(w.hash) <= window:
                    continue
                sums, first = _Sums(w), np.cumsum(w.counts) - w.counts
                pick, start, count = _word_spans(w, sums, window)
                again = np.unique(np.concatenate(later(sums.of(pick, max(1, window // 4), 0), w.row[start])))
                at = C.ragged_index(start[again], count[again] - window + 1)
                at = np.sort(at[later(sums.of(at, window, 0), sums.of(at, window, 1), w.row[at])[0]])
                if not len(at):
                    continue
                fresh = np.flatnonzero(np.append(True, at[1:] != at[:-1] + 1))
                last, at = at[np.append(fresh[1:], len(at)) - 1], at[fresh]
                row = w.row[at]
                pos = ((at - first[row]) << (COUNT_BITS + 1)) | ((last - at + window) << 1) | 1
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(a + row)), pa.array(pos)], names=["id", "pos"])

    return docs.mapInArrow(work, f"id {kind}, pos long")


def _keyed(docs: DataFrame, id_col: str) -> DataFrame:
    """name, id, text: a name that tells documents apart and orders them."""
    rows = C.narrow(docs, id_col, "text").toDF("id", "text")
    odd = rows.groupBy("id").count().where("count > 1 or id is null").limit(1).count()
    text = F.coalesce("text", F.lit(""))
    name = F.sha2(F.concat_ws(":", F.col("id").cast("string"), F.length(text), text), 256) if odd else F.col("id")
    return rows.select(name.alias("name"), "id", "text")


def _among(docs: DataFrame, key: str, wanted) -> DataFrame:
    """The rows whose key may be in a filter of keys."""

    def work(batches):
        for batch in batches:
            keep = C.maybe(wanted.value, batch.column(batch.num_columns - 1).to_numpy().astype(np.int64))
            out = batch.filter(pa.array(keep))
            yield out.select(out.schema.names[:-1])

    kind = docs.schema
    return docs.withColumn("_key", F.xxhash64(key)).mapInArrow(work, kind)


def repeated_spans(docs: DataFrame, scratch: C.Scratch, run: int, long_words: int, own: bool = False) -> DataFrame:
    """(name, spots) of documents (name, id, text) that hold repeated passages: packed word ranges.

    own: what stands earlier in the same document is repeated too."""
    if run < 1 or long_words < 1:
        raise ValueError("run and long_words must be 1 or more")
    send = docs.sparkSession.sparkContext.broadcast
    plain = docs.select(F.col("name").alias("id"), "text")
    grams = _spans(plain, run, long_words).groupBy("gram").count().where("count > 1").select("gram")
    grams = scratch.save(grams, "grams")
    rows = _spans(plain, run, long_words, send(C.key_filter(grams, "gram")))
    shared = scratch.save(rows.join(grams, "gram"), "shared")
    holders = shared.groupBy("gram", "span").agg(F.min("id").alias("first"), F.max("id").alias("last"))
    holders = scratch.save(holders, "holders")
    rivals = holders.groupBy("gram").agg(F.min("span").alias("a"), F.max("span").alias("b")).where("a <> b").select("gram", F.lit(True).alias("rival"))
    several = holders.where("first <> last").select("gram", "span", "first")
    later = shared.join(several, ["gram", "span"]).where("id <> first").select("id", "pos")
    alone = holders.join(rivals, "gram").select("gram", "span", F.col("first").alias("id"))
    unsure = shared.where("pos & 1 = 1").join(alone, ["gram", "span", "id"]).groupBy("id").agg(F.collect_set("pos").alias("spots"))
    unsure = scratch.save(unsure, "unsure")
    picked = _among(plain, "id", send(C.key_filter(unsure.select(F.xxhash64("id").alias("key")), "key")))
    single = scratch.save(_windows(picked.join(unsure, "id").select("id", "text", "spots"), long_words), "windows")
    firsts = single.groupBy("gram", "span").agg(F.min("id").alias("first"), F.max("id").alias("last")).where("first <> last").drop("last")
    more = single.join(firsts, ["gram", "span"]).where("id <> first").select("id", "pos")
    if own:
        more = more.union(scratch.save(_own(plain, long_words), "own"))
    out = scratch.save(later.union(more).groupBy(F.col("id").alias("name")).agg(F.collect_set("pos").alias("spots")), "spots")
    scratch.drop(grams, shared, holders, unsure, single)
    return out


def _cut_out(text: str, spots: list[int]) -> tuple[str, int, int, int]:
    """(text without the marked words, sentences, sentences gone or cut, words gone)."""
    parts = sentences(text)
    words = np.array([m.span() for m in WORD.finditer(text)], np.int64).reshape(-1, 2)
    real = sum(1 for s in parts if WORD.search(s))
    mark = np.zeros(len(words) + 1, np.int64)
    pos = np.array(spots, np.int64)
    start = pos >> (COUNT_BITS + 1)
    np.add.at(mark, start, 1)
    np.add.at(mark, start + ((pos >> 1) & ((1 << COUNT_BITS) - 1)), -1)
    hit = np.cumsum(mark[:-1]) > 0
    ends = np.cumsum([len(s) for s in parts])
    home = np.searchsorted(ends, words[:, 0], "right")
    size = np.bincount(home, minlength=len(parts))
    held = np.bincount(home[hit], minlength=len(parts))
    gone = (held == size) & (size > 0)
    cut = ~gone & (held >= CHANCE)
    hit &= (gone | cut)[home]
    kept = ["" if g else s for s, g in zip(parts, gone)]
    for k in np.flatnonzero(cut).tolist():
        begin, pieces = int(ends[k]) - len(parts[k]), []
        last = begin
        for p in np.flatnonzero(hit & (home == k)).tolist():
            pieces.append(text[last : words[p, 0]])
            last = min(int(words[p + 1, 0]) if p + 1 < len(words) else len(text), int(ends[k]))
        kept[k] = "".join(pieces) + text[last : int(ends[k])]
    return "".join(kept), real, int(gone.sum() + cut.sum()), int(hit.sum())


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", run: int = 2, long_words: int = 50, own: bool = False) -> DataFrame:
    """id, text without repeated passages, n_sentences, n_removed (sentences gone or cut), removed_words; one row for each row of docs.

    run: least sentences of a hashed run; long_words: a passage has more words than these; own: repeats within a document go too.
    """
    scratch = C.Scratch(docs.sparkSession, "sentence-spans")
    docs = _keyed(docs, id_col)
    found = repeated_spans(docs, scratch, run, long_words, own)
    wanted = docs.sparkSession.sparkContext.broadcast(C.key_filter(found.select(F.xxhash64("name").alias("key")), "key"))
    kind = docs.schema["id"].dataType.simpleString()

    def work(batches):
        for batch in batches:
            if "_key" in batch.schema.names:
                batch = batch.filter(pa.array(~C.maybe(wanted.value, batch.column(2).to_numpy().astype(np.int64))))
                marks = [None] * batch.num_rows
            else:
                marks = batch.column(2)
            out, counts = [], []
            for text, spots in zip(batch.column(1), marks):
                text, spots = text.as_py(), None if spots is None else spots.as_py()
                if text and spots:
                    text, *n = _cut_out(text, spots)
                else:
                    n = [sum(1 for s in sentences(text or "") if WORD.search(s)), 0, 0]
                out.append(text)
                counts.append(n)
            n = np.array(counts, np.int64).reshape(-1, 3)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(out, pa.string()), *[pa.array(n[:, k].copy()) for k in range(3)]],
                names=[id_col, "text", "n_sentences", "n_removed", "removed_words"],
            )

    touched = _among(docs, "name", wanted).join(found, "name", "left").select("id", "text", "spots")
    others = docs.select("id", "text", F.xxhash64("name").alias("_key"))
    kind = f"`{id_col}` {kind}, text string, n_sentences long, n_removed long, removed_words long"
    return touched.mapInArrow(work, kind).union(others.mapInArrow(work, kind))
