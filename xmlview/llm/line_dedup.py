"""Fuzzy line dedup: MinHash over character shingles, banding, exact Jaccard, union-find; one line of each component stays.

A line is a maximal run of text without a line feed. Lines whose stripped bytes are equal are exact copies. Of the others, two are alike
if the Jaccard coefficient of their sets of byte 8-grams, after case folding, is THRESHOLD at least (a line of less than 8 bytes is one
shingle). Candidates share one of BANDS bands of ROWS minima: a pair at the threshold is found with probability 0.99.

Two scans of the texts and exchanges of packed arrays do the work; texts themselves never travel, but for the lines that share a
band with another. The lines of a band group are compared where the group is: groups whose first lines share a least neighbour form a tile,
which holds each line once. A tile's pairs of lines that its union-find has tied together already need no comparison; for all others of a
group a bitmap of the shingles bounds the coefficient before the sets are intersected. Of a component, the line with the least (doc_id,
line_no) stays.

Defined results: blank lines are never compared and stay; null texts have no lines; rows with a null doc_id stay as they are and are not
compared; rows that repeat a doc_id share the verdicts of its lines by number, so repeated rows don't remove each other; other columns
are ignored by duplicates() and kept by remove(), which drops a document only if it had a line and none of them stays.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .components import components, forest
from .frames import batch_of, cut, groups, lean, partitions, passes, pick, sieve, split_by, spread

SHINGLE, THRESHOLD, ROWS, BANDS = 8, 0.75, 4, 12
U = np.uint64


def lines(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends, row and number of each line that isn't blank, white space at its ends left out."""
    newline = buf == 10
    s, e = K.runs(~newline, offs)
    at = np.flatnonzero(newline)
    row = np.searchsorted(offs, s, "right") - 1
    number = np.searchsorted(at, s) - np.searchsorted(at, offs[row])
    ws, we = K.runs(K.kept("space bytes", K._space_table)[buf], offs)
    first, last = np.searchsorted(ws, s), np.searchsorted(we, e, "right") - 1
    full = (first < len(ws)) & (last >= 0)
    full[full] &= ws[first[full]] < e[full]
    s, e = ws[first[full]], we[last[full]]
    return s, e, row[full], number[full]


def _permutations() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(8)
    return rng.integers(0, 1 << 32, ROWS * BANDS, dtype=np.uint32), rng.integers(0, 1 << 31, ROWS * BANDS, dtype=np.uint32) * np.uint32(2) + np.uint32(1)


def shingles(buf: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The byte 8-grams of the case-folded spans, joined, and where each span's begin."""
    n = e - s
    room = np.maximum(n, SHINGLE)
    offs = np.concatenate(([0], np.cumsum(room)))
    flat = np.zeros(offs[-1], np.uint8)
    at = np.repeat(offs[:-1] - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())
    flat[at] = K.gather(buf, s, e)[0]
    grams = K.pack(K.fold(flat), SHINGLE)
    keep = np.ones(len(grams), bool)
    for j in range(1, SHINGLE):
        p = offs[1:] - j
        keep[p[p < len(grams)]] = False
    counts = room - SHINGLE + 1
    return grams[keep], np.concatenate(([0], np.cumsum(counts)))


def band_hashes(buf: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """An array of BANDS hashes for each span."""
    out = np.empty((len(s), BANDS), U)
    if not len(s):
        return out
    grams, starts = shingles(buf, s, e)
    h = (K.mix(grams) >> U(32)).astype(np.uint32)
    xor, mul = K.kept("line permutations", _permutations)
    t = np.empty_like(h)
    for b in range(BANDS):
        x = np.full(len(s), b + 1, U)
        for r in range(ROWS):
            i = b * ROWS + r
            np.bitwise_xor(h, xor[i], out=t)
            np.multiply(t, mul[i], out=t)
            x = K.mix(x * U(0x9E3779B97F4A7C15) + np.minimum.reduceat(t, starts[:-1]).astype(U))
        out[:, b] = x
    return out


def _packed(buckets: int):
    """Rows (bucket, kind, body): kind 0 holds lines (identity, doc_id, number), kind 1 band entries (hash, identity)."""
    schema = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("body", pa.binary())])

    def emit(kind, bucket, *planes):
        ids, bodies = [], []
        for k, *parts in split_by(bucket, *planes):
            ids.append(k)
            bodies.append(b"".join([len(parts[0]).to_bytes(4, "little"), *(p.tobytes() for p in parts)]))
        if ids:
            yield batch_of(schema, ids, [kind] * len(ids), bodies)

    def run(batches):
        for b in batches:
            ids = b.column(0).to_numpy(zero_copy_only=False)
            found = []
            for r, e, buf, offs in K.blocks(b.column(1)):
                s, t, row, number = lines(buf, offs)
                print_ = K.span_hashes(buf, s, t).view(np.int64)
                new = np.unique(print_, return_index=True)[1]
                found.append((print_, ids[r + row], number.astype(np.int32), print_[new], band_hashes(buf, s[new], t[new])))
            if not found:
                continue
            print_, doc, number = (np.concatenate([f[i] for f in found]) for i in range(3))
            yield from emit(0, (print_.view(U) % U(buckets)).astype(np.int32), print_, doc, number)
            own, bands = np.concatenate([f[3] for f in found]), np.concatenate([f[4] for f in found])
            own, new = np.unique(own, return_index=True)
            flat = bands[new].ravel()
            yield from emit(1, (flat % U(buckets)).astype(np.int32), (flat >> U(24)).astype(np.uint32), ((flat >> U(16)) & U(255)).astype(np.uint8), np.repeat(own, BANDS))

    return run


def _planes(bodies, *types) -> list[np.ndarray]:
    parts = [[] for _ in types]
    for body in bodies:
        x = body.as_buffer()
        n, at = int.from_bytes(x[:4].to_pybytes(), "little"), 4
        for p, t in zip(parts, types):
            p.append(np.frombuffer(x, t, n, at))
            at += n * np.dtype(t).itemsize
    return [np.concatenate(p) if p else np.zeros(0, t) for p, t in zip(parts, types)]


def _stars(key: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (key, value) sorted, as group starts and values."""
    order = np.lexsort((value, key))
    k, v = key[order], value[order]
    new = np.append(True, (k[1:] != k[:-1]) | (v[1:] != v[:-1])) if len(k) else np.zeros(0, bool)
    k, v = k[new], v[new]
    return np.append(np.flatnonzero(np.append(True, k[1:] != k[:-1])), len(k)) if len(k) else np.zeros(1, np.int64), v


def all_pairs(starts: np.ndarray, value: np.ndarray, at_once: int = 1 << 20):
    """Every pair of values of each group, lesser first, in chunks of about at_once pairs."""
    n = np.diff(starts)
    many = np.flatnonzero(n > 1)
    # Member i of a group pairs with all after it.
    first = np.concatenate([np.arange(starts[g], starts[g + 1] - 1) for g in many]) if len(many) else np.zeros(0, np.int64)
    left = np.concatenate([np.arange(n[g] - 1, 0, -1) for g in many]) if len(many) else np.zeros(0, np.int64)
    done = np.cumsum(left)
    i = 0
    while i < len(first):
        j = max(i + 1, int(np.searchsorted(done, (done[i - 1] if i else 0) + at_once, "right")))
        c = left[i:j]
        a = np.repeat(first[i:j], c)
        b = a + 1 + np.arange(c.sum()) - np.repeat(np.concatenate(([0], np.cumsum(c)[:-1])), c)
        x, y = value[a], value[b]
        yield np.minimum(x, y), np.maximum(x, y)
        i = j


def _matched(batches):
    """kind 0: (a, b, c, d) = document and number of a removed exact copy and of the line that stays; kind 1: the lines of a band group, a the first."""
    schema = pa.schema([("kind", pa.int32()), ("a", pa.int64()), ("b", pa.int64()), ("c", pa.int64()), ("d", pa.int64()), ("lines", pa.list_(pa.int64()))])
    for _, t in groups(batches, "bucket"):
        kind = t["kind"].to_numpy()
        body = t["body"].combine_chunks() if t["body"].num_chunks > 1 else t["body"].chunk(0)
        print_, doc, number = _planes((body[i] for i in np.flatnonzero(kind == 0).tolist()), np.int64, np.int64, np.int32)
        if len(print_):
            order = np.lexsort((number, doc, print_))
            p, d, n = print_[order], doc[order], number[order].astype(np.int64)
            new = np.append(True, p[1:] != p[:-1])
            head = np.maximum.accumulate(np.where(new, np.arange(len(p)), 0))
            again = (d != d[head]) | (n != n[head])
            yield batch_of(schema, np.zeros(again.sum(), np.int32), d[again], n[again], d[head][again], n[head][again], pa.nulls(int(again.sum()), pa.list_(pa.int64())))
        high, low, own = _planes((body[i] for i in np.flatnonzero(kind == 1).tolist()), np.uint32, np.uint8, np.int64)
        starts, own = _stars(high.astype(U) << U(8) | low, own)
        many = np.diff(starts) > 1
        n = np.diff(starts)[many]
        inside = np.repeat(many, np.diff(starts))
        if len(n):
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(n))), pa.int32()), pa.array(own[inside]))
            zero = np.zeros(len(n), np.int64)
            yield batch_of(schema, np.ones(len(n), np.int32), own[starts[:-1][many]], zero, zero, zero, lists)


def _wanted(held):
    """(line, doc_id, number, text) of the lines whose identity the sieve holds."""
    schema = pa.schema([("line", pa.int64()), ("doc_id", pa.int64()), ("number", pa.int64()), ("body", pa.string())])

    def run(batches):
        for b in batches:
            ids = b.column(0).to_numpy(zero_copy_only=False)
            for r, e, buf, offs in K.blocks(b.column(1)):
                s, t, row, number = lines(buf, offs)
                print_ = K.span_hashes(buf, s, t).view(np.int64)
                ok = passes(held, print_)
                if ok.any():
                    yield batch_of(schema, print_[ok], ids[r + row[ok]], number[ok], K.strings(*K.gather(buf, s[ok], t[ok])))

    return run


BITMAP_BITS = 2048


def bitmaps(buf: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    out = np.empty((len(s), BITMAP_BITS // 64), U)
    for i in range(0, len(out), 512):
        grams, starts = shingles(buf, s[i : i + 512], e[i : i + 512])
        bits = np.zeros((len(starts) - 1, BITMAP_BITS), bool)
        bits[np.repeat(np.arange(len(bits)), np.diff(starts)), (K.mix(grams) & U(BITMAP_BITS - 1)).astype(np.int64)] = True
        out[i : i + len(bits)] = np.packbits(bits, axis=1).view(U)
    return out


class Tile:
    """The lines of a tile, and which of them are known to be in one component."""

    def __init__(self, bodies: pa.Array, threshold: float):
        self.buf, offs = K.texts(bodies)
        self.s, self.e = offs[:-1], offs[1:]
        self.total = np.maximum(self.e - self.s - SHINGLE + 1, 1)
        self.maps = bitmaps(self.buf, self.s, self.e)
        self.t, self.root, self.sets = threshold, np.arange(len(self.total)), {}

    def _set(self, i: int) -> np.ndarray:
        found = self.sets.get(i)
        if found is None:
            if len(self.sets) > 4000:
                self.sets.clear()
            found = self.sets[i] = np.unique(shingles(self.buf, self.s[i : i + 1], self.e[i : i + 1])[0])
        return found

    def alike(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Which pairs are alike. Bits in one map only stand for as many shingles in one set only."""
        ok = np.zeros(len(x), bool)
        for i in range(0, len(x), 1 << 13):
            a, b = x[i : i + (1 << 13)], y[i : i + (1 << 13)]
            apart = np.bitwise_count(self.maps[a] ^ self.maps[b]).sum(1, dtype=np.int64)
            ok[i : i + len(a)] = apart * (1 + self.t) <= (1 - self.t) * (self.total[a] + self.total[b]) + 1e-9
        for i in np.flatnonzero(ok).tolist():
            a, b = self._set(int(x[i])), self._set(int(y[i]))
            both = np.concatenate((a, b))
            both.sort(kind="stable")
            shared = int((both[1:] == both[:-1]).sum())
            ok[i] = shared >= self.t * (len(both) - shared)
        return ok

    def _tie(self, x: np.ndarray, y: np.ndarray) -> None:
        if len(x):
            node, root = forest(self.root[x], self.root[y])
            to = np.arange(len(self.root))
            to[node] = root
            self.root = to[self.root]

    def resolve(self, members: list[np.ndarray]) -> None:
        """Compare the lines of each group, all pairs that aren't tied yet."""
        sizes = np.array([len(m) for m in members])
        flat = np.concatenate(members)
        first = np.repeat(np.array([m[0] for m in members]), sizes - 1)
        rest = np.delete(flat, np.concatenate(([0], np.cumsum(sizes)[:-1])))
        pairs = np.unique(first * np.int64(len(self.root)) + rest)
        x, y = pairs // len(self.root), pairs % len(self.root)
        ok = self.alike(x, y)
        self._tie(x[ok], y[ok])
        done = set()
        for m in members:
            if len(m) < 3 or (self.root[m] == self.root[m[0]]).all() or (key := m.tobytes()) in done:
                continue
            done.add(key)
            # The first line has been compared with all others; each of these is now compared with those after it.
            for i in range(1, len(m) - 1):
                others = m[i + 1 :]
                others = others[self.root[others] != self.root[m[i]]]
                if len(others):
                    here = np.full(len(others), m[i])
                    ok = self.alike(here, others)
                    self._tie(here[ok], others[ok])
                elif (self.root[m] == self.root[m[0]]).all():
                    break


def _resolve(threshold: float):
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches):
        for _, t in groups(batches, "tile"):
            kind = t["kind"].to_numpy()
            is_line, is_group = np.flatnonzero(kind == 0), np.flatnonzero(kind == 1)
            line = t["line"].to_numpy()[is_line]
            order = np.argsort(line)
            line = line[order]
            body = t["body"].combine_chunks().take(pa.array(is_line[order]))
            tile = Tile(body, threshold)
            lists = t["lines"].combine_chunks().take(pa.array(is_group))
            at, ends = np.searchsorted(line, lists.values.to_numpy()[lists.offsets[0].as_py() : lists.offsets[-1].as_py()]), lists.offsets.to_numpy() - lists.offsets[0].as_py()
            tile.resolve([at[i:j] for i, j in zip(ends, ends[1:])])
            far = tile.root != np.arange(len(line))
            yield batch_of(schema, line[far], line[tile.root[far]])

    return run


def duplicates(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, line_no, keep_doc_id, keep_line_no): every line that goes, and the line of its component that stays."""
    spark = docs.sparkSession
    texts = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("bigint"), "text").where("doc_id IS NOT NULL AND text IS NOT NULL")
    packed = texts.mapInArrow(lean(_packed(partitions(spark))), "bucket int, kind int, body binary")
    matched = cut(spread(packed, "bucket").sortWithinPartitions("bucket").mapInArrow(lean(_matched), "kind int, a bigint, b bigint, c bigint, d bigint, lines array<bigint>"))
    band_groups = matched.where("kind = 1").select("a", "lines").distinct()
    low = cut(band_groups.select("a", F.explode("lines").alias("line")).groupBy("line").agg(F.min("a").alias("tile")))
    tiled = cut(band_groups.join(low, band_groups.a == low.line).select("tile", "lines"))
    wanted = cut(texts.mapInArrow(lean(_wanted(sieve(low.select("line")))), "line bigint, doc_id bigint, number bigint, body string"))
    bodies = wanted.groupBy("line").agg(F.first("body").alias("body"))
    needed = tiled.select("tile", F.explode("lines").alias("line")).distinct()
    rows = needed.join(bodies, "line").select("tile", F.lit(0).alias("kind"), "line", "body", F.lit(None).cast("array<bigint>").alias("lines"))
    rows = rows.union(tiled.select("tile", F.lit(1), F.lit(0).cast("bigint"), F.lit(None).cast("string"), "lines"))
    alike = spread(rows, "tile").sortWithinPartitions("tile").mapInArrow(lean(_resolve(threshold)), "a bigint, b bigint")
    roots = cut(components(alike))
    spot = F.struct("doc_id", "number")
    members = wanted.select("line", "doc_id", "number").join(roots, wanted.line == roots.node).select("root", "doc_id", "number")
    keeper = members.groupBy("root").agg(F.min(spot).alias("keep"))
    fuzzy = members.distinct().join(keeper, "root").where("doc_id <> keep.doc_id OR number <> keep.number").select("doc_id", "number", F.col("keep.doc_id").alias("kd"), F.col("keep.number").alias("kn"), F.lit(0).alias("rank"))
    exact = matched.where("kind = 0").select(F.col("a").alias("doc_id"), F.col("b").alias("number"), F.col("c").alias("kd"), F.col("d").alias("kn"), F.lit(1).alias("rank"))
    best = fuzzy.union(exact).groupBy("doc_id", "number").agg(F.min(F.struct("rank", "kd", "kn")).alias("k"))
    return best.select("doc_id", F.col("number").alias("line_no"), F.col("k.kd").alias("keep_doc_id"), F.col("k.kn").alias("keep_line_no"))


def remove(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents without the lines that go, with all their columns; n_chars, if there is one, is counted anew."""
    names = docs.columns
    plain = docs.toDF(*(f"c{i}" for i in range(len(names))))
    id_ = f"c{names.index('doc_id')}"
    gone = duplicates(docs, threshold).groupBy("doc_id").agg(F.collect_list("line_no").alias("gone"))
    joined = plain.join(gone.withColumnRenamed("doc_id", "gone_id"), plain[id_].cast("bigint") == F.col("gone_id"), "left")
    at, where, places = names.index("text"), len(names) + 1, plain.columns
    chars = names.index("n_chars") if "n_chars" in names else None

    def rebuild(batches):
        for b in batches:
            held, gone_lists, keep = b.column(at).to_pylist(), b.column(where).to_pylist(), np.ones(b.num_rows, bool)
            sizes = b.column(chars).to_pylist() if chars is not None else None
            for i, gone_here in enumerate(gone_lists):
                if gone_here is not None and held[i] is not None:
                    leave = set(gone_here)
                    held[i] = "\n".join(x for n, x in enumerate(held[i].split("\n")) if n not in leave)
                    keep[i] = bool(held[i].strip())
                    if sizes is not None:
                        sizes[i] = len(held[i])
            own = list(b.columns[: len(places)])
            own[at] = pa.array(held, b.schema.field(at).type)
            if sizes is not None:
                own[chars] = pa.array(sizes, b.schema.field(chars).type)
            yield pa.RecordBatch.from_arrays(own, names=places).filter(pa.array(keep))

    return joined.mapInArrow(lean(rebuild), plain.schema).toDF(*names)
