"""Substring dedup: windows of WINDOW words that occur more than once in the corpus, counted exactly by super-k-mer partitioning.

Words are split at white space and compared as they are. A window's minimiser is the least hash of its MINIMISER-word m-grams; the
consecutive windows of a text that share one form a super-k-mer, which travels to its minimiser's bucket as one packed string. A window that
occurs twice has a minimiser that occurs at two places, so a first, light exchange of the minimisers' hashes alone tells which
super-k-mers can hold a repeat; a sieve of fixed size lets just those (and few others) leave the second scan. In the bucket, windows are sorted
by hash and neighbours compared word by word; should two different windows ever share a hash, the bucket is ranked by doubling instead.

Defined results: null and short texts have no window; rows with a null doc_id are ignored; a repeated row is a repeat like any other,
and a window that overlaps a copy of itself too; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernels as K
from .frames import batch_of, cut, groups, lean, partitions, passes, pick, sieve, split_by, spread

WINDOW, MINIMISER = 50, 16
U = np.uint64


def minimisers(buf: np.ndarray, offs: np.ndarray, k: int, m: int):
    """Word spans and range, hashes of the m-grams, and per window: row, place in the block's words, minimiser."""
    s, e, bounds = K.words(buf, offs)
    x, row = K.ngram_hashes(K.span_hashes(buf, s, e), bounds, m)
    w = k - m + 1
    low = K.window_min(x, w)
    ok = row[: len(low)] == row[w - 1 :] if len(low) else np.zeros(0, bool)
    counts = np.maximum(np.diff(bounds) - m + 1, 0)
    place = bounds[row] + np.arange(len(x)) - np.repeat(np.concatenate(([0], np.cumsum(counts)[:-1])), counts)
    return s, e, bounds, x, low, ok, row[: len(low)], place[: len(low)]


def _places(x: np.ndarray, low: np.ndarray, ok: np.ndarray, w: int) -> np.ndarray:
    """The hashes of m-grams that are some window's minimiser, once for each place."""
    if not len(low):
        return x[:0]
    pad = np.full(w - 1, ~U(0))
    most = ~K.window_min(np.concatenate((pad, ~np.where(ok, low, U(0)), pad)), w)
    return x[most == x]


def _light(buckets: int, k: int, m: int):
    schema = pa.schema([("bucket", pa.int32()), ("body", pa.binary())])

    def run(batches):
        for b in batches:
            found = []
            for _, _, buf, offs in K.blocks(b.column(1)):
                _, _, _, x, low, ok, _, _ = minimisers(buf, offs, k, m)
                found.append(_places(x, low, ok, k - m + 1))
            x = np.concatenate(found) if found else np.zeros(0, U)
            # Hashes are evenly spread above the 32 low bits too; these choose the bucket.
            out = [(i, v.tobytes()) for i, v in split_by(((x >> U(8)) % U(buckets)).astype(np.int32), x)]
            if out:
                yield batch_of(schema, *(list(c) for c in zip(*out)))

    return run


def _repeated(batches):
    schema = pa.schema([("hash", pa.int64())])
    for _, t in groups(batches, "bucket"):
        x = np.sort(np.concatenate([np.frombuffer(b.as_buffer(), U) for b in t["body"]]))
        again = x[1:][x[1:] == x[:-1]]
        yield batch_of(schema, np.unique(again).view(np.int64))


_PARTS = ("doc", "first", "count", "size")


def _heavy(held, buckets: int, k: int, m: int):
    schema = pa.schema([("bucket", pa.int32()), *((c, pa.binary()) for c in (*_PARTS, "packed"))])

    def run(batches):
        for b in batches:
            ids = b.column(0).to_numpy(zero_copy_only=False)
            for r, _, buf, offs in K.blocks(b.column(1), 4 * K.BLOCK):
                s, e, bounds, _, low, ok, row, place = minimisers(buf, offs, k, m)
                low, row, place = low[ok], row[ok], place[ok]
                at = np.flatnonzero(np.append(True, (low[1:] != low[:-1]) | (row[1:] != row[:-1]))) if len(low) else np.zeros(0, np.int64)
                count = np.diff(np.append(at, len(low)))
                may = passes(held, low[at].view(np.int64))
                at, count = at[may], count[may]
                begin, end = s[place[at]], e[place[at] + count + k - 2]
                bucket = ((low[at] >> U(8)) % U(buckets)).astype(np.int32)
                out = []
                for i, d, f, c, x, y in split_by(bucket, ids[r + row[at]], place[at] - bounds[row[at]], count, begin, end):
                    body, o = K.gather(buf, x, y)
                    out.append((i, d.tobytes(), f.astype(np.int32).tobytes(), c.astype(np.int32).tobytes(), np.diff(o).astype(np.int32).tobytes(), body.tobytes()))
                if out:
                    yield batch_of(schema, *(list(c) for c in zip(*out)))

    return run


def window_counts(ids: np.ndarray, begin: np.ndarray, k: int) -> np.ndarray:
    """How often each window of k ids from the places begin occurs among them."""
    if not len(begin):
        return np.zeros(0, np.int64)
    pow_, inv = K._powers(K._WORD_BASE, len(ids) + 1)
    g = np.concatenate((np.zeros(1, U), np.cumsum(K.mix(ids.astype(U) + U(1)) * pow_[: len(ids)], dtype=U)))
    h = (g[begin + k] - g[begin]) * inv[begin]
    order = np.argsort(h, kind="stable")
    same = h[order[1:]] == h[order[:-1]]
    pairs = np.flatnonzero(same)
    for i in range(0, len(pairs), 1 << 16):
        a, b = begin[order[pairs[i : i + (1 << 16)]]], begin[order[pairs[i : i + (1 << 16)] + 1]]
        if any((ids[a + j] != ids[b + j]).any() for j in range(k)):
            return _ranked_counts(ids, begin, k)
    group = np.concatenate(([0], np.cumsum(~same)))
    out = np.empty(len(begin), np.int64)
    out[order] = np.bincount(group)[group]
    return out


def _ranked_counts(ids: np.ndarray, begin: np.ndarray, k: int) -> np.ndarray:
    rank, span = ids.astype(np.int64), 1
    while span < k:
        step = min(span, k - span)
        rank = np.unique(rank[: len(rank) - step] * (rank.max() + 1) + rank[step:], return_inverse=True)[1]
        span += step
    group = np.unique(rank[begin], return_inverse=True)[1]
    return np.bincount(group)[group]


def _counted(k: int):
    """(doc_id, start, stop, copies): runs of words start..stop whose windows all repeat; copies is the count of the most frequent."""
    schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("stop", pa.int64()), ("copies", pa.int64())])

    def run(batches):
        for _, t in groups(batches, "bucket"):
            doc, first, count, size = (np.concatenate([np.frombuffer(x.as_buffer(), np.int64 if c == "doc" else np.int32) for x in t[c]]).astype(np.int64) for c in _PARTS)
            buf = np.concatenate([np.frombuffer(x.as_buffer(), np.uint8) for x in t["packed"]])
            offs = np.concatenate(([0], np.cumsum(size)))
            s, e, bounds = K.words(buf, offs)
            ids = K.strings(*K.gather(buf, s, e)).dictionary_encode().indices.to_numpy()
            own = np.repeat(np.arange(len(count)), count)
            nth = np.arange(len(own)) - np.repeat(np.concatenate(([0], np.cumsum(count)[:-1])), count)
            n = window_counts(ids, bounds[:-1][own] + nth, k)
            hit = n > 1
            edge = np.flatnonzero(hit & ~np.concatenate(([False], hit[:-1] & (own[1:] == own[:-1]))))
            last = np.flatnonzero(hit & ~np.concatenate((hit[1:] & (own[1:] == own[:-1]), [False])))
            if len(edge):
                place = first[own] + nth
                most = np.maximum.reduceat(np.where(hit, n, 0), edge)
                yield batch_of(schema, doc[own[edge]], place[edge], place[last] + k, most)

    return run


def repeats(docs: DataFrame, window: int = WINDOW, minimiser: int = MINIMISER) -> DataFrame:
    """(doc_id, start_word, end_word, copies): the longest runs of words all of whose windows occur more than once in the corpus."""
    spark = docs.sparkSession
    d = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("bigint"), "text").where("doc_id IS NOT NULL AND text IS NOT NULL")
    n = partitions(spark)
    light = spread(d.mapInArrow(lean(_light(n, window, minimiser)), "bucket int, body binary"), "bucket")
    often = cut(light.sortWithinPartitions("bucket").mapInArrow(lean(_repeated), "hash bigint"))
    packed = d.mapInArrow(lean(_heavy(sieve(often), n, window, minimiser)), "bucket int, doc binary, first binary, count binary, size binary, packed binary")
    runs = spread(packed, "bucket").sortWithinPartitions("bucket").mapInArrow(lean(_counted(window)), "doc_id bigint, start bigint, stop bigint, copies bigint")
    # Neighbouring windows in different buckets are joined: a run goes on while the next one's first window follows on or overlaps.
    by_doc = Window.partitionBy("doc_id").orderBy("start", "stop")
    reach = F.max("stop").over(by_doc.rowsBetween(Window.unboundedPreceding, -1))
    marked = runs.withColumn("fresh", F.coalesce((F.col("start") > reach - window + 1).cast("int"), F.lit(1)))
    island = marked.withColumn("island", F.sum("fresh").over(by_doc))
    return island.groupBy("doc_id", "island").agg(F.min("start").alias("start_word"), F.max("stop").alias("end_word"), F.max("copies").alias("copies")).drop("island")
