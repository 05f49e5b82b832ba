"""Toxicity by cumulative-link ordinal regression on sparse text features.

Features are the distinct words of a text and their prefixes of 4, 5 and 6 bytes, hashed; the
value of each is 1. One weight vector is shared by the ordered thresholds: P(grade <= k) is the
logistic of (threshold_k - score). The output is the grade's expectation and the most likely grade.

Grades come from labels: 0 where toxic is 0; toxic rows are 1 or 2 by the share of their words that
the toxic rows use at least eight times as often as the clean ones (2 above the median of that share).
Training takes a bounded sample of labelled rows (`train_rows`, chosen by a hash of the id), a
parameter. Null and empty texts have no features and are clean: expected severity 0, grade 0.
Repeated rows get equal answers; labels that are null are no training rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

BITS = 19
PREFIXES = (4, 5, 6)


@dataclass
class OrdinalModel:
    weights: np.ndarray  # by feature
    cuts: np.ndarray  # ascending thresholds, one fewer than grades

    def probabilities(self, score: np.ndarray) -> np.ndarray:
        below = 1 / (1 + np.exp(np.clip(score[:, None] - self.cuts[None, :], -40, 40)))
        return np.diff(np.column_stack([np.zeros(len(score)), below, np.ones(len(score))]), axis=1)


def features(w: C.Words) -> tuple[np.ndarray, np.ndarray]:
    """(row, feature) of distinct features, sorted."""
    size, parts = w.end - w.start, [(w.row, w.hash)]
    for k in PREFIXES:
        long = size > k
        parts.append((w.row[long], w.span_hash(w.start[long], w.start[long] + k) + np.uint64(k)))
    row = np.concatenate([p[0] for p in parts])
    f = (C.mix64(np.concatenate([p[1] for p in parts])) >> np.uint64(64 - BITS)).astype(np.int64)
    both = np.unique(row << BITS | f)
    return both >> BITS, both & ((1 << BITS) - 1)


def informative(feats: np.ndarray, counts: np.ndarray, grade: np.ndarray, least: float = 30.0, ratio: float = 20.0) -> np.ndarray:
    """Features that mark grades above 0: chi-square of at least `least` and `ratio` times the clean rate."""
    at = np.repeat(np.arange(len(grade)), counts)
    bad = grade > 0
    n, n_bad = len(grade), max(1, int(bad.sum()))
    n_good = max(1, n - n_bad)
    with_f = np.bincount(feats, minlength=1 << BITS).astype(float)
    with_bad = np.bincount(feats[bad[at]], minlength=1 << BITS).astype(float)
    gap = with_bad * n - with_f * n_bad
    chi = n * gap**2 / np.maximum(with_f * n_bad * (n - with_f) * n_good, 1e-9)
    return (chi >= least) & (with_bad / n_bad >= ratio * (with_f - with_bad + 1) / n_good) & (with_f >= 3)


def fit_ordinal(rows: np.ndarray, feats: np.ndarray, grade: np.ndarray, n_grades: int, epochs: int = 200, l1: float = 1e-3, rate: float = 0.2) -> OrdinalModel:
    """Proximal full-batch AdaGrad on the balanced ordinal likelihood over informative features."""
    weights, cuts = np.zeros(1 << BITS), np.linspace(1.0, 2.0, n_grades - 1)
    share = np.bincount(grade, minlength=n_grades)
    # grade 0 has half of the mass, the others share the rest
    mass = np.where(np.arange(n_grades) == 0, 0.5, 0.5 / max(1, np.count_nonzero(share[1:])))
    each = (mass / np.maximum(share, 1))[grade]
    usable = informative(feats, np.bincount(rows, minlength=len(grade)), grade)[feats]
    rows, feats = rows[usable], feats[usable]
    names, feats = np.unique(feats, return_inverse=True)
    n, weights = len(names), np.zeros(len(names))
    g2, c2 = np.full(n, 1e-8), np.full(n_grades - 1, 1e-8)
    for _ in range(epochs):
        score = np.clip(np.bincount(rows, weights=weights[feats], minlength=len(grade)), -30, 30)
        padded = np.r_[-40.0, cuts, 40.0]
        hi = 1 / (1 + np.exp(-(padded[grade + 1] - score)))
        lo = 1 / (1 + np.exp(-(padded[grade] - score)))
        p = np.maximum(hi - lo, 1e-9)
        dhi, dlo = hi * (1 - hi) / p, lo * (1 - lo) / p
        dscore = each * (dhi - dlo)
        grad = np.bincount(feats, weights=dscore[rows], minlength=n)
        gcut = -np.bincount(grade, weights=each * dhi, minlength=n_grades)[: n_grades - 1] + np.bincount(grade, weights=each * dlo, minlength=n_grades)[1:]
        g2 += grad**2
        c2 += gcut**2
        step = rate / np.sqrt(g2)
        weights -= step * grad
        weights = np.sign(weights) * np.maximum(np.abs(weights) - step * l1, 0)
        cuts = np.maximum.accumulate(cuts - rate / np.sqrt(c2) * gcut + np.arange(n_grades - 1) * 1e-6)
    out = np.zeros(1 << BITS)
    out[names] = weights
    return OrdinalModel(out, cuts)


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", train_rows: int = 12_000) -> OrdinalModel:
    """Fits the model on a bounded sample of labelled documents."""
    labels = C.narrow(labels, id_col, "toxic").toDF("lid", "toxic").where("toxic is not null and lid is not null")
    count = {r["toxic"]: r["n"] for r in labels.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    half = train_rows // 2
    keep = F.lit(False)
    for value, n in count.items():
        most = half if value == 1 else train_rows - half
        keep = keep | ((F.col("toxic") == value) & (F.pmod(F.xxhash64("lid"), F.lit(1_000_000)) < int(min(1.0, most / max(n, 1)) * 1_000_000)))
    picked = labels.where(keep).dropDuplicates(["lid"])
    rows = C.narrow(docs, id_col, "text").toDF("id", "text").join(
        F.broadcast(picked), F.col("id") == F.col("lid")  # at most about train_rows ids
    ).select("text", "toxic")
    classes = C.byte_classes("alnum")

    def run(batches):
        for batch in batches:
            data, offsets = C.raw_utf8(C.text_column(batch, "text"))
            for a, b in C.row_blocks(offsets):
                w = C.Words(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], classes)
                row, f = features(w)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(1).slice(a, b - a).cast(pa.int32()), C.ragged(f.astype(np.int32), np.bincount(row, minlength=b - a), pa.int32())],
                    names=["toxic", "features"],
                )

    got = rows.mapInArrow(run, "toxic int, features array<int>").toArrow()
    toxic = got.column("toxic").to_numpy().astype(np.int64)
    lists = got.column("features").combine_chunks()
    if not len(toxic) or len(set(toxic.tolist())) < 2:
        return OrdinalModel(np.zeros(1 << BITS), np.array([40.0, 41.0]))
    counts = np.diff(lists.offsets.to_numpy())
    feats = lists.flatten().to_numpy().astype(np.int64)
    at = np.repeat(np.arange(len(toxic)), counts)
    bad = np.bincount(feats[toxic[at] == 1], minlength=1 << BITS) / max(1, int((toxic == 1).sum()))
    good = np.bincount(feats[toxic[at] == 0], minlength=1 << BITS) / max(1, int((toxic == 0).sum()))
    marked = (bad > 8 * good) & (bad * max(1, int((toxic == 1).sum())) >= 3)
    share = np.bincount(at, weights=marked[feats], minlength=len(toxic)) / np.maximum(counts, 1)
    severe = share > np.median(share[toxic == 1])
    grade = np.where(toxic == 1, 1 + severe, 0).astype(np.int64)
    return fit_ordinal(at, feats, grade, 3)


def score(docs: DataFrame, model: OrdinalModel, id_col: str = "doc_id", clean_from: float = 0.7) -> DataFrame:
    """id, expected_severity, grade (most likely), toxic: the chance of grade 0 is below
    clean_from and the features weigh towards toxicity, so a text without evidence is never rejected."""
    kind = docs.schema[id_col].dataType.simpleString()
    classes = C.byte_classes("alnum")
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        m = shared.value
        for batch in batches:
            data, offsets = C.raw_utf8(C.text_column(batch, "text"))
            for a, b in C.row_blocks(offsets):
                w = C.Words(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], classes)
                row, f = features(w)
                total = np.bincount(row, weights=m.weights[f], minlength=b - a)
                p = m.probabilities(total)
                p[w.counts == 0] = np.eye(p.shape[1])[0]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), pa.array(p @ np.arange(p.shape[1])), pa.array(p.argmax(1).astype(np.int32)), pa.array((p[:, 0] < clean_from) & (total > 0))],
                    names=[id_col, "expected_severity", "grade", "toxic"],
                )

    return C.narrow(docs, id_col, "text").mapInArrow(run, f"`{id_col}` {kind}, expected_severity double, grade int, toxic boolean")


def drop_toxic(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", train_rows: int = 12_000) -> DataFrame:
    """docs without the documents that the model rejects."""
    key = "__text_key"  # the verdict is one of the text, so ids may be null or repeat
    keyed = docs.withColumn(key, C.text_key())
    bad = score(keyed, train(docs, labels, id_col, train_rows), key).where("toxic").select(key).distinct()
    return keyed.join(bad, key, "left_anti").select(docs.columns)
