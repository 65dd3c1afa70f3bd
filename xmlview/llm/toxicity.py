"""Toxicity: a linear classifier over character n-grams whose features are scaled by naive Bayes log-count ratios.

Features are the byte 4-, 5- and 6-grams of the case-folded text, hashed to 2**20 slots an order and counted as present or absent.
A document-frequency count over the training rows gives each slot's chi-square statistic and log-count ratio; the slots with the
highest statistic, scaled by their ratio, are the inputs of a logistic regression with an L2 penalty.

Defined results: a null or empty text has no feature and gets the bias's score; a null doc_id is scored like any other and comes out
null; repeated rows are scored one by one; with no labels, or labels of one class only, every score is 0 and nothing is toxic;
a doc_id with contradictory labels counts as toxic. Other columns are ignored by score() and kept as they are by reject().
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .frames import batch_of, cut, groups, lean, pick, spread

ORDERS = (4, 5, 6)
BITS = 20
SLICES = 24
#: Labelled rows that the classifier is fitted on, at most: those with the least hash of doc_id.
MAX_TRAINING_ROWS = 20_000
FEATURES = 2048
LEAST_CHI_SQUARE = 20.0
PENALTY = 1e-4


@dataclass
class Model:
    slots: np.ndarray
    weights: np.ndarray
    bias: float
    threshold: float = 0.5

    @property
    def empty(self) -> bool:
        return not len(self.slots)


def order_slots(folded: np.ndarray, offs: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The slot of the n-gram of order ORDERS[k] at each byte, and where the n-gram lies within one text."""
    n = ORDERS[k]
    p = K.pack(folded, n) if len(folded) >= n else np.zeros(0, np.uint64)
    h = ((p * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - BITS)).astype(np.int32) + np.int32(k << BITS)
    ok = np.ones(len(p), bool)
    for j in range(1, n):
        at = offs[1:] - j
        ok[at[(at >= 0) & (at < len(p))]] = False
    return h, ok


def _counts(batches):
    schema = pa.schema([("slice", pa.int32()), ("toxic", pa.binary()), ("clean", pa.binary())])
    pos, neg = np.zeros(len(ORDERS) << BITS, np.int32), np.zeros(len(ORDERS) << BITS, np.int32)
    for b in batches:
        label = b.column(1).to_numpy(zero_copy_only=False)
        for r, e, buf, offs in K.blocks(b.column(0)):
            f = K.fold(buf)
            for i in range(e - r):
                own, ends = f[offs[i] : offs[i + 1]], np.array([0, offs[i + 1] - offs[i]])
                for k in range(len(ORDERS)):
                    (pos if label[r + i] else neg)[np.unique(order_slots(own, ends, k)[0])] += 1
    for s, (p, q) in enumerate(zip(np.split(pos, SLICES), np.split(neg, SLICES))):
        yield batch_of(schema, [s], [p.tobytes()], [q.tobytes()])


def _select(n_toxic: int, n_clean: int, least: float):
    def run(batches):
        schema = pa.schema([("slot", pa.int32()), ("toxic", pa.int64()), ("clean", pa.int64()), ("chi", pa.float64())])
        for s, t in groups(batches, "slice"):
            a = sum(np.frombuffer(x.as_buffer(), np.int32).astype(np.int64) for x in t["toxic"])
            b = sum(np.frombuffer(x.as_buffer(), np.int32).astype(np.int64) for x in t["clean"])
            n, held = n_toxic + n_clean, (a + b).astype(float)
            with np.errstate(divide="ignore", invalid="ignore"):
                chi = n * (a * (n_clean - b) - b * (n_toxic - a)).astype(float) ** 2 / (held * (n - held) * n_toxic * n_clean)
            at = np.flatnonzero(np.nan_to_num(chi, posinf=0.0) >= least)
            slot = np.append(at + s * len(a), -1)
            yield batch_of(schema, slot.astype(np.int32), np.append(a[at], a.sum()), np.append(b[at], b.sum()), np.append(chi[at], np.inf))

    return run


def _mask(slots: np.ndarray) -> np.ndarray:
    m = np.full(len(ORDERS) << BITS, -1, np.int32)
    m[slots] = np.arange(len(slots))
    return m


def hits(mask: np.ndarray, buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, feature) of the features present in each text, without repeats."""
    f = K.fold(buf)
    rows, found = [], []
    for k in range(len(ORDERS)):
        h, ok = order_slots(f, offs, k)
        which = mask[h]
        at = np.flatnonzero((which >= 0) & ok)
        rows.append(np.searchsorted(offs, at, "right") - 1)
        found.append(which[at])
    row, found = np.concatenate(rows), np.concatenate(found)
    order = np.argsort(row, kind="stable")
    return K.distinct_in_rows(row[order], found[order].astype(np.int64))


def _features(slots: np.ndarray):
    def run(batches):
        schema = pa.schema([("toxic", pa.int32()), ("features", pa.binary())])
        mask = _mask(slots)
        for b in batches:
            for r, e, buf, offs in K.blocks(b.column(0)):
                row, found = hits(mask, buf, offs)
                cuts = np.searchsorted(row, np.arange(e - r + 1))
                yield batch_of(schema, b.column(1).slice(r, e - r).cast(pa.int32()), [found[i:j].astype(np.int32).tobytes() for i, j in zip(cuts, cuts[1:])])

    return run


def _fit(y: np.ndarray, row: np.ndarray, col: np.ndarray, scale: np.ndarray, penalty: float, steps: int = 400) -> tuple[np.ndarray, float]:
    """Logistic regression by accelerated gradient descent over the sparse matrix of ones at (row, col), columns times scale."""
    n, w, b = len(y), np.zeros(len(scale)), float(np.log(y.mean() / (1 - y.mean())))
    nnz = np.maximum(np.bincount(row, weights=scale[col] ** 2, minlength=n), 1)
    rate = 4.0 / (np.quantile(nnz, 0.99) + 1)
    vw, vb = np.zeros_like(w), 0.0
    for _ in range(steps):
        aw, ab = w + 0.9 * vw, b + 0.9 * vb
        z = np.bincount(row, weights=(aw * scale)[col], minlength=n) + ab
        d = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - y
        gw = scale * np.bincount(col, weights=d[row], minlength=len(scale)) / n + penalty * aw
        vw, vb = 0.9 * vw - rate * gw, 0.9 * vb - rate * d.mean()
        w, b = w + vw, b + vb
    return w * scale, b


def train(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS, features: int = FEATURES, least: float = LEAST_CHI_SQUARE, penalty: float = PENALTY) -> Model:
    """Fit on max_rows labelled documents at most; a text that comes more than once counts once."""
    labelled = pick(labels, "doc_id", "toxic").where("doc_id IS NOT NULL AND toxic IS NOT NULL").groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    sample = labelled.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    # The sample has max_rows rows of two numbers at most: it may always be broadcast.
    rows = cut(pick(docs, "doc_id", "text").where("text IS NOT NULL").join(F.broadcast(sample), "doc_id").groupBy(F.xxhash64("text").alias("h"), F.length("text").alias("n")).agg(F.first("text").alias("text"), F.max("toxic").alias("toxic")).select("text", "toxic"))
    tally = {r.toxic > 0: r["count"] for r in rows.groupBy((F.col("toxic") > 0).cast("int").alias("toxic")).count().collect()}
    n_toxic, n_clean = tally.get(True, 0), tally.get(False, 0)
    none = Model(np.zeros(0, np.int32), np.zeros(0), -np.inf)
    if not n_toxic or not n_clean:
        return none
    counted = spread(rows.select("text", (F.col("toxic") > 0).alias("toxic")).coalesce(12).mapInArrow(lean(_counts), "slice int, toxic binary, clean binary"), "slice")
    kept = counted.sortWithinPartitions("slice").mapInArrow(lean(_select(n_toxic, n_clean, least)), "slot int, toxic bigint, clean bigint, chi double")
    best = kept.orderBy(F.desc("chi"), "slot").limit(features + SLICES).toArrow().to_pandas()
    total = best[best.slot < 0]
    best = best[best.slot >= 0]
    if not len(best):
        return none
    p, q = best.toxic.to_numpy() + 1.0, best.clean.to_numpy() + 1.0
    ratio = np.log((p / (total.toxic.sum() + len(ORDERS) * 2**BITS)) / (q / (total.clean.sum() + len(ORDERS) * 2**BITS)))
    slots = best.slot.to_numpy().astype(np.int32)
    seen = rows.mapInArrow(lean(_features(slots)), "toxic int, features binary").toArrow()
    y = (seen["toxic"].to_numpy() > 0).astype(float)
    each = [np.frombuffer(x.as_buffer(), np.int32) for x in seen["features"]]
    weights, bias = _fit(y, np.repeat(np.arange(len(y)), [len(x) for x in each]), np.concatenate(each), ratio, penalty)
    return Model(slots, weights, bias)


def probabilities(model: Model, mask: np.ndarray, buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
    n = len(offs) - 1
    if model.empty:
        return np.zeros(n)
    row, found = hits(mask, buf, offs)
    z = np.bincount(row, weights=model.weights[found], minlength=n) + model.bias
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def score(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, score, toxic) of every document; score is the probability of being toxic."""

    def run(batches):
        schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64()), ("toxic", pa.bool_())])
        mask = _mask(model.slots)
        for b in batches:
            p = np.concatenate([probabilities(model, mask, buf, offs) for _, _, buf, offs in K.blocks(b.column(1))]) if b.num_rows else np.zeros(0)
            yield batch_of(schema, b.column(0), p, p >= model.threshold)

    return pick(docs, "doc_id", "text").select(F.col("doc_id").cast("bigint"), "text").mapInArrow(lean(run), "doc_id bigint, score double, toxic boolean")


def reject(docs: DataFrame, model: Model) -> DataFrame:
    """The documents that aren't toxic, with all their columns."""
    at = docs.columns.index("text")
    plain = docs.toDF(*(f"c{i}" for i in range(len(docs.columns))))

    def run(batches):
        mask = _mask(model.slots)
        for b in batches:
            if b.num_rows:
                p = np.concatenate([probabilities(model, mask, buf, offs) for _, _, buf, offs in K.blocks(b.column(at))])
                yield b.filter(pa.array(p < model.threshold))

    return plain.mapInArrow(lean(run), plain.schema).toDF(*docs.columns)
