"""N-gram Jaccard join: pairs of documents whose sets of word 3-grams have a Jaccard coefficient of THRESHOLD at least.

Words are runs of letters and digits, case-folded; a text of one or two words has itself as its only n-gram; n-grams are told apart
by 64-bit hashes, and two sets are taken for equal if their sizes and the 64-bit sums of their mixed hashes are. A first exchange of packed n-grams
counts in how many documents each occurs; only those in more than one go back to their documents. All n-grams have one global order,
rare ones first, and two sets that are alike enough share one of the first |x| - ceil(t|x|) + 1 n-grams of each. Where a document's
n-grams that no other has fill this prefix, it has no partner; of the others, the few repeated n-grams of the prefix are exchanged. Copies of
a set leave before that, as one short row each. Among the documents of a prefix n-gram, in the order of their sizes, each meets only
the band of those whose size the threshold allows, and of these not those with which it shares one of the BEFORE prefix n-grams before this one, where the two have met. The pairs are verified in tiles, by neighbourhood and size band: a tile holds each set
once, a bitmap of the hashed n-grams bounds the overlap of a pair from above by bit counts, and the pairs that remain get their exact
overlap from the sorted arrays, or, where a tile's sets share few n-grams, from a bit for each. Large tiles are split. No cap on partners or candidates is set anywhere.

classes() returns one row for each document: (doc_id, class_id, links). links counts the documents that it is alike, copies included; a class is all that
chains of alike documents tie together, and goes by its least document; a document without a like is a class of its own, with 0 links. Links are
counted and chained within a tile, so that pairs, as many as the square of a cluster of variants, are verified one by one, but neither kept nor sent on.
A row of similar() is either two different sets, between the least documents that have them, or a further copy of a set: (least
document, copy, 1.0). This says all there is to say, in a size that doesn't grow with the square of the copies; every_pair() expands it.

Defined results: null, empty and word-less texts have no n-grams and are in no pair, each a class of its own; rows with a null doc_id are ignored, and near
copies of them aren't reported; a row that repeats a doc_id with the same text is the same document, and with another
text, the one with the greatest set counts, of these the greatest text; ties and repeats never pair a document with itself; other columns are
ignored by similar() and kept by keep_one(), in which rows with a null doc_id stay.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .components import components, forest
from .frames import arrays_of, batch_of, body_of, cut, forget, groups, lean, partitions, passes, pick, sieve, split_by, spread

N, THRESHOLD = 3, 0.5
BITMAP_BITS = 2048
#: Pairs, and partners of one set, from which a tile is split.
TILE_PAIRS, TILE_ROW = 1 << 19, 1 << 15
#: Names of a prefix that go with a name as those before it.
BEFORE = 3
#: Pairs that a task has in hand at once, and pairs of a row at most.
IN_HAND, IN_ROW = 1 << 20, 1 << 10
#: Words of a row of bits for each n-gram that sets of a cell share; with more, pairs are counted from the sorted arrays.
EXACT_WORDS = 128
U = np.uint64


def ngrams(buf: np.ndarray, offs: np.ndarray, n: int = N) -> tuple[np.ndarray, np.ndarray]:
    """Row and hash of each n-gram of the texts, repeats included; rows ascend."""
    folded = K.fold(buf)
    s, e, bounds = K.words(folded, offs, plain=True)
    h = K.span_hashes(folded, s, e)
    g, row = K.ngram_hashes(h, bounds, n)
    count = np.diff(bounds)
    short = np.flatnonzero((count > 0) & (count < n))
    if len(short):
        whole = [np.bitwise_xor.reduce(h[bounds[r] : bounds[r + 1]] * np.arange(3, 3 + 2 * count[r], 2, dtype=U)) for r in short.tolist()]
        row, g = np.concatenate((row, short)), np.concatenate((g, K.mix(np.array(whole, U))))
        order = np.argsort(row, kind="stable")
        row, g = row[order], g[order]
    return row, g


def sets(buf: np.ndarray, offs: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Row and hash of the distinct n-grams of each text, sorted by both."""
    row, g = ngrams(buf, offs, n)
    return K.distinct_in_rows(row, g)


def _prints(row: np.ndarray, g: np.ndarray, rows: int) -> tuple[np.ndarray, np.ndarray]:
    """Size and print of each row's set."""
    size = np.bincount(row, minlength=rows)
    begin = np.concatenate(([0], np.cumsum(size)))
    total = np.concatenate((np.zeros(1, U), np.cumsum(K.mix(g), dtype=U)))
    return size, total[begin[1:]] - total[begin[:-1]]


_ROWS = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("body", pa.binary())])
_KIND = "bucket int, kind int, body binary"


def _gathered(bodies, planes: int, shift: int | None = None) -> list[np.ndarray]:
    """The planes of many bodies, joined; the values of plane shift count from the first plane's entries of their own body."""
    found = [arrays_of(b) for b in bodies]
    if shift is not None:
        base = 0
        for f in found:
            f[shift] = f[shift] + base
            base += len(f[0])
    return [np.concatenate([f[i] for f in found]) if found else np.zeros(0, np.int64) for i in range(planes)]


def _of_kind(rows: pa.Table, kind: int):
    bodies = rows["body"].combine_chunks()
    return (bodies[i] for i in np.flatnonzero(rows["kind"].to_numpy() == kind).tolist())


def _emit(out: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
    return batch_of(_ROWS, *([list(c) for c in zip(*out)] if out else [[], [], []]))


def _packed(buckets: int, n: int):
    """kind 0, by print of the set: (doc_ids, sizes, prints, how many n-grams have no name of their own); kind 1, by n-gram: (doc_ids, how many names of each follow, names).

    An n-gram's name is its bucket with 32 bits of its hash; n-grams that share one seem more frequent than they are. Of those that share one within a document
    the name goes once, and the document's names are as many fewer than its n-grams: prefixes and places are counted in names.
    """

    def run(batches):
        for b in batches:
            ids = b.column(0).to_numpy(zero_copy_only=False)
            for r, e, buf, offs in K.blocks(b.column(1), 4 * K.BLOCK):
                row, g = sets(buf, offs, n)
                size, print_ = _prints(row, g, e - r)
                full, lost, out = np.flatnonzero(size), size.copy(), []
                for k, x, i in split_by((g % U(buckets)).astype(np.int32), g >> U(32), row):
                    new = np.append(True, (x[1:] != x[:-1]) | (i[1:] != i[:-1]))
                    own, count = np.unique(i[new], return_counts=True)
                    lost[own] -= count
                    out.append((k, 1, body_of(ids[r + own], count, x[new])))
                out += [(k, 0, body_of(*v)) for k, *v in split_by((print_[full] % U(buckets)).astype(np.int32), ids[r:e][full], size[full], print_[full], lost[full])]
                yield _emit(out)

    return run


def _repeated(buckets: int):
    """kind 0, by document: (doc_ids, sizes, least documents with the same set, n-grams without a name); kind 1, by document: (bucket, doc_ids, how many n-grams of
    each follow, n-grams, how often each occurs) of those that several documents have."""

    def run(batches):
        for bucket, rows in groups(batches, "bucket"):
            doc, size, print_, lost = _gathered(_of_kind(rows, 0), 4)
            if len(doc):
                order = np.lexsort((doc, size, print_))
                doc, size, print_, lost = doc[order], size[order], print_[order], lost[order]
                new = np.append(True, (print_[1:] != print_[:-1]) | (size[1:] != size[:-1]))
                head = doc[np.maximum.accumulate(np.where(new, np.arange(len(doc)), 0))]
                yield _emit([(k, 0, body_of(*v)) for k, *v in split_by((doc % buckets).astype(np.int32), doc, size, head, lost)])
            doc, count, gram = _gathered(_of_kind(rows, 1), 3)
            doc, index = np.unique(doc, return_inverse=True)
            # The n-gram in the high part of a key, the document in the low part: one sort orders both.
            key = gram.astype(U) << U(32) | np.repeat(index, count).astype(U)
            del gram, count, index
            key.sort()
            key = key[np.append(True, key[1:] != key[:-1])] if len(key) else key
            gram, at = (key >> U(32)).astype(np.uint32), (key & U(0xFFFFFFFF)).astype(np.int64)
            del key
            if not len(gram):
                continue
            starts = np.flatnonzero(np.append(True, gram[1:] != gram[:-1]))
            df = np.diff(np.append(starts, len(gram)))
            often = np.repeat(np.minimum(255, 8 * np.log2(df)).astype(np.uint8), df)
            more = np.repeat(df, df) > 1
            gram, at, often = gram[more], at[more], often[more]
            order = np.argsort(at, kind="stable")
            gram, at, often = gram[order], at[order], often[order]
            out = []
            for k, x, i, c in split_by((doc[at] % buckets).astype(np.int32), gram, at, often):
                own, count = np.unique(i, return_counts=True)
                out.append((k, 1, body_of(np.array([bucket]), doc[own], count, x, c)))
            yield _emit(out)

    return run


def _prefixes(buckets: int, t: float):
    """kind 0: (least documents, sizes, copies) of sets that several have; kind 1, by n-gram: (doc_ids, the n-grams' document, sizes, n-grams in two planes, their places, and
    for each of the names of the prefix that came just before, from 1, 0 for none, two planes more)."""

    def run(batches):
        for bucket, rows in groups(batches, "bucket"):
            doc, size, head, lost = _gathered(_of_kind(rows, 0), 4)
            doc, first = np.unique(doc, return_index=True)
            size, head, lost = size[first], head[first], lost[first]
            copy = head != doc
            if copy.any():
                yield _emit([(int(bucket), 0, body_of(head[copy], size[copy], doc[copy]))])
            own, name, often = [], [], []
            for body in _of_kind(rows, 1):
                home, d, c, x, o = arrays_of(body)
                own.append(np.repeat(d, c))
                name.append(x * buckets + home[0])
                often.append(o)
            if not own:
                continue
            at, name, often = np.searchsorted(doc, np.concatenate(own)), np.concatenate(name), np.concatenate(often)
            del own
            stays = ~copy[at]
            at, name, often = at[stays], name[stays], often[stays]
            order = np.lexsort((name, often, at))
            at, name = at[order], name[order]
            count = np.bincount(at, minlength=len(doc))
            begin = np.concatenate(([0], np.cumsum(count)))
            # The names that no other document has come first, and fill the prefix without partners. A prefix has as many names as without
            # shared ones it would have n-grams: what lacks a name is missing among the shared and among all n-grams alike.
            alone = size - lost - count
            left = size - np.ceil(t * size - 1e-9).astype(np.int64) + 1 - alone
            nth = np.arange(len(at)) - begin[at]
            taken = nth < left[at]
            # Where in its set's order a name stands, in 255ths of the size rounded down.
            spot = (255 * alone[at][taken] + 255 * nth[taken]) // size[at][taken]
            at, name = at[taken], name[taken]
            before = [np.zeros(len(at), np.int64) for _ in range(BEFORE)]
            for k, plane in enumerate(before, 1):
                plane[k:] = np.where(at[k:] == at[:-k], name[:-k] + 1, 0)
            out = []
            for k, x, i, q, *prior in split_by((K.mix(name.view(U)) % U(buckets)).astype(np.int32), name, at, np.clip(spot, 0, 255), *before):
                own, local = np.unique(i, return_inverse=True)
                out.append((k, 1, body_of(doc[own], local, size[own], x // buckets, x % buckets, q, *(v for y in prior for v in (y // buckets, y % buckets)))))
            yield _emit(out)

    return run


def _spans(first: np.ndarray, begin: np.ndarray, count: np.ndarray, at_once: int):
    """(first[k], each of the count[k] places from begin[k]) for every k, in chunks of about at_once pairs."""
    some = np.flatnonzero(count > 0)
    first, begin, count = first[some], begin[some], count[some]
    done, i = np.cumsum(count), 0
    while i < len(first):
        j = max(i + 1, int(np.searchsorted(done, (done[i - 1] if i else 0) + at_once, "right")))
        c = count[i:j]
        yield np.repeat(first[i:j], c), np.arange(c.sum()) + np.repeat(begin[i:j] - np.concatenate(([0], np.cumsum(c)[:-1])), c)
        i = j


def banded_pairs(group: np.ndarray, size: np.ndarray, t: float, at_once: int = IN_HAND >> 2, apart: np.ndarray | None = None):
    """Places (i, j) of every two members of a group whose sizes allow the threshold, in chunks of about at_once pairs; sorted by group and size.

    apart: a class of each member; of the largest class of a group no two are paired, unless it is class 0.
    """
    if not len(size):
        return
    widest = int(size.max()) + 1
    key = group * widest + size
    top = group * widest + np.minimum(widest - 1, np.floor(size / t + 1e-9)).astype(np.int64)
    rest = np.ones(len(size), bool)
    if apart is not None:
        order = np.lexsort((apart, group))
        new = np.flatnonzero(np.append(True, (group[order][1:] != group[order][:-1]) | (apart[order][1:] != apart[order][:-1])))
        length = np.diff(np.append(new, len(order))) * (apart[order[new]] != 0)
        runs = np.lexsort((length, group[order[new]]))
        of = group[order[new[runs]]]
        largest = runs[np.append(of[1:] != of[:-1], True)]
        largest = largest[length[largest] > 1]
        inner = np.zeros(len(new), bool)
        inner[largest] = True
        rest[order] = ~np.repeat(inner, np.diff(np.append(new, len(order))))
    places, main = np.flatnonzero(rest), np.flatnonzero(~rest)
    own = np.arange(len(places))
    for i, j in _spans(own, own + 1, np.searchsorted(key[places], top[places], "right") - own - 1, at_once):
        yield places[i], places[j]
    if len(main):
        low = group[places] * widest + np.ceil(t * size[places] - 1e-9).astype(np.int64)
        begin = np.searchsorted(key[main], low)
        for i, j in _spans(places, begin, np.searchsorted(key[main], top[places], "right") - begin, at_once):
            yield np.minimum(i, main[j]), np.maximum(i, main[j])


#: Pairs (a, b) with the same a and band in one row: the first b, and the steps to the further ones.
_PAIRS = pa.schema([("kind", pa.int32()), ("a", pa.int64()), ("band", pa.int32()), ("b", pa.int64()), ("more", pa.list_(pa.int32()))])
_PAIRS_SQL = "kind int, a bigint, band int, b bigint, more array<int>"


def _chained(kind: int, a: np.ndarray, band: np.ndarray, b: np.ndarray, *others) -> pa.RecordBatch:
    """Sorted pairs as rows of IN_ROW pairs at most; others: further columns by which rows differ."""
    step = np.diff(b, prepend=b[:1])
    new = np.append(True, (a[1:] != a[:-1]) | (band[1:] != band[:-1]))[: len(a)] | (step < 0) | (step >= 1 << 31) | (np.arange(len(a)) % IN_ROW == 0)
    for o in others:
        new[1:] |= o[1:] != o[:-1]
    at = np.flatnonzero(new)
    offsets = np.append(at, len(a)) - np.arange(len(at) + 1)
    more = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(step[~new], pa.int32()))
    return pa.RecordBatch.from_arrays([pa.array(np.full(len(at), kind, np.int32)), pa.array(a[at]), pa.array(band[at], pa.int32()), pa.array(b[at]), more, *(pa.array(o[at]) for o in others)], names=[*_PAIRS.names, *["cell"] * len(others)])


def _unchained(rows) -> tuple[np.ndarray, np.ndarray]:
    """The row and b of every pair of a table or batch of rows."""
    b, more = rows["b"].to_numpy(), rows["more"]
    more = more.combine_chunks() if isinstance(more, pa.ChunkedArray) else more
    n = more.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64) + 1
    row = np.repeat(np.arange(len(n)), n)
    begin = np.cumsum(n) - n
    step = np.zeros(len(row), np.int64)
    inner = np.ones(len(row), bool)
    inner[begin] = False
    step[inner] = more.flatten().to_numpy()
    total = np.cumsum(step)
    return row, b[row] + total - total[begin][row]


def _candidates(t: float):
    """kind 0: the b's share the set of the lesser a, band is its size; kind 1: a and b may be alike, band is that of the lesser size."""

    def run(batches):
        for _, rows in groups(batches, "bucket"):
            head, size, doc = _gathered(_of_kind(rows, 0), 3)
            if len(doc):
                order = np.lexsort((doc, head))
                yield _chained(0, head[order], size[order], doc[order])
            doc, at, size, high, low, spot, *prior = _gathered(_of_kind(rows, 1), 6 + 2 * BEFORE, shift=1)
            del rows
            if not len(doc):
                continue
            own, first, index = np.unique(doc, return_index=True, return_inverse=True)
            order = np.argsort(size[first], kind="stable")
            own, width, rank = own[order], size[first][order], np.empty(len(order), np.int64)
            rank[order] = np.arange(len(order))
            who = rank[index[at]]
            order = np.lexsort((who, low, high))
            who, spot, high, low = who[order], spot[order], high[order], low[order]
            group = np.cumsum(np.append(False, (high[1:] != high[:-1]) | (low[1:] != low[:-1])))
            size = width[who]
            # Where an n-gram stands too late to be the first that its set shares even with the least set of its band, it stands for no pair.
            widest = int(width.max()) + 1
            least = size[np.searchsorted(group * widest + size, group * widest + np.ceil(t * size - 1e-9).astype(np.int64))]
            early = spot * size <= 255 * (size - np.ceil(t / (1 + t) * (size + least) - 1e-9))
            early &= (np.bincount(group, early) > 1)[group]
            who, spot, group, size = who[early], spot[early], group[early], size[early]
            prior = [(h[order][early].astype(U) << U(31) | m[order][early].astype(U)).view(np.int64) for h, m in zip(prior[::2], prior[1::2])]
            del high, low, early, order, least

            def flushed(held):
                seen = np.unique(np.concatenate(held))
                i, j = seen // len(own), seen % len(own)
                a, b, band = np.minimum(own[i], own[j]), np.maximum(own[i], own[j]), np.log2(width[i]).astype(np.int32)
                order = np.lexsort((b, band, a))
                return _chained(1, a[order], band[order], b[order])

            held, n = [], 0
            for i, j in banded_pairs(group, size, t, apart=prior[0]):
                x, y = size[i], size[j]
                # Of the n-grams that two alike sets share, the first stands where enough are left for the overlap they need.
                need = np.ceil(t / (1 + t) * (x + y) - 1e-9)
                ok = (who[i] != who[j]) & (x >= need) & (spot[i] * x <= 255 * (x - need)) & (spot[j] * y <= 255 * (y - need))
                i, j = i[ok], j[ok]
                # Two that share one of the names before this one too are paired there, or have been: never at the first name they share is this so.
                for p in prior:
                    for q in prior:
                        ok = (p[i] != q[j]) | (p[i] == 0)
                        i, j = i[ok], j[ok]
                held.append(who[i] * len(own) + who[j])
                n += len(i)
                if n > IN_HAND:
                    yield flushed(held)
                    held, n = [], 0
            if n:
                yield flushed(held)

    return run


def _portions(rows: pa.Table, key: str | None = None):
    """Slices of rows of about IN_HAND pairs; with a key, by which rows are sorted, rows of one key stay together."""
    done = np.cumsum(pc.list_value_length(rows["more"]).to_numpy().astype(np.int64) + 1)
    ends = np.arange(1, len(rows) + 1)
    if key:
        k = rows[key].to_numpy()
        ends = np.append(np.flatnonzero(k[1:] != k[:-1]) + 1, len(k))
    start = 0
    while start < len(rows):
        most = (done[start - 1] if start else 0) + IN_HAND
        at = np.searchsorted(ends, start, "right")
        end = int(ends[max(at, np.searchsorted(done[ends - 1], most, "right") - 1)])
        yield rows.slice(start, end - start)
        start = end


def _whole(batches, key: str):
    """Tables of batches that are sorted by key, such that no key's rows are in two of them."""
    held = []
    for b in batches:
        if not b.num_rows:
            continue
        k = b.column(b.schema.get_field_index(key)).to_numpy()
        last = int(np.searchsorted(k, k[-1]))
        if last or (held and held[-1].column(b.schema.get_field_index(key))[0].as_py() != k[0]):
            if last:
                held.append(b.slice(0, last))
            yield pa.Table.from_batches(held)
            held = []
        held.append(b.slice(last))
    if held:
        yield pa.Table.from_batches(held)


def _united(batches):
    """Pairs once each; kind 2: the least neighbour b, found here, of a greater document a."""
    for rows in _whole(batches, "a"):
        kind = rows["kind"].to_numpy()
        copies = rows.filter(pa.array(kind == 0))
        if len(copies):
            yield from copies.combine_chunks().to_batches()
        for pairs in _portions(rows.filter(pa.array(kind == 1)), "a"):
            row, b = _unchained(pairs)
            a, band = pairs["a"].to_numpy()[row], pairs["band"].to_numpy()[row]
            order = np.lexsort((b, band, a))
            a, band, b = a[order], band[order], b[order]
            new = np.append(True, (a[1:] != a[:-1]) | (b[1:] != b[:-1]))
            a, band, b = a[new], band[new], b[new]
            yield _chained(1, a, band, b)
            order = np.lexsort((a, b))
            a, b = a[order], b[order]
            least = np.append(True, b[1:] != b[:-1])
            none = pa.array([[]] * int(least.sum()), pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array(np.full(least.sum(), 2, np.int32)), pa.array(b[least]), pa.array(np.zeros(least.sum(), np.int32)), pa.array(a[least]), none], schema=_PAIRS)


_CELLS_SQL = "kind int, a bigint, band int, b bigint, more array<int>, cell bigint"


def _cells(batches):
    """kind 1: the pairs of each cell of a tile; kind 0: the documents a of each cell. A cell is its tile, unless the tile is split in parts * parts."""
    for rows in (part for batch in batches for part in _portions(pa.Table.from_batches([batch]))):
        row, b = _unchained(rows)
        a, band, tile, parts = (rows[c].to_numpy(zero_copy_only=False)[row] for c in ("a", "band", "tile", "parts"))
        i, j = (K.mix(v.astype(np.int64).view(U)) % parts.astype(U) for v in (a, b))
        # Should two cells share this print, they are worked on together, and nothing else changes.
        cell = K.mix(K.mix(tile.astype(np.int64).view(U)) + band.astype(U) * U(0x9E3779B97F4A7C15) + (i << U(40)) + (j << U(20))).view(np.int64)
        order = np.lexsort((b, a, band, cell))
        a, b, band, cell = a[order], b[order], band[order], cell[order]
        yield _chained(1, a, band, b, cell)
        both, of = np.concatenate((a, b)), np.concatenate((cell, cell))
        order = np.lexsort((both, of))
        both, of = both[order], of[order]
        new = np.append(True, (both[1:] != both[:-1]) | (of[1:] != of[:-1]))
        both, of = both[new], of[new]
        yield _chained(0, both, np.zeros(len(both), np.int32), np.zeros(len(both), np.int64), of)


def _sets_of(held, n: int):
    schema = pa.schema([("doc_id", pa.int64()), ("grams", pa.binary())])

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            ids = b.column(0).to_numpy(zero_copy_only=False)
            ok = passes(held, ids)
            own, ids = b.column(1).filter(pa.array(ok)), ids[ok]
            for r, e, buf, offs in K.blocks(own):
                row, g = sets(buf, offs, n)
                cuts = np.searchsorted(row, np.arange(e - r + 1))
                yield batch_of(schema, ids[r:e], [g[i:j].tobytes() for i, j in zip(cuts, cuts[1:])])

    return run


def bitmap(grams: np.ndarray) -> np.ndarray:
    bits = np.zeros(BITMAP_BITS, bool)
    bits[(grams & U(BITMAP_BITS - 1)).astype(np.int64)] = True
    return np.packbits(bits).view(U)


def _shared_bits(grams: list[np.ndarray], most: int = EXACT_WORDS) -> np.ndarray | None:
    """For each set a row of bits, one for each n-gram that several sets have; None if that takes more than most words a row."""
    flat = np.concatenate(grams)
    order = np.argsort(flat, kind="stable")
    new = np.append(True, flat[order][1:] != flat[order][:-1])
    several = np.diff(np.append(np.flatnonzero(new), len(flat))) > 1
    if several.sum() > 64 * most:
        return None
    bit = np.empty(len(flat), np.int64)
    bit[order] = np.where(several, np.cumsum(several) - 1, -1)[np.cumsum(new) - 1]
    of, used = np.repeat(np.arange(len(grams)), [len(g) for g in grams]), bit >= 0
    out = np.zeros((len(grams), 64 * max(1, -(-int(several.sum()) // 64))), bool)
    out[of[used], bit[used]] = True
    return np.packbits(out, axis=1).view(U)


def _alike(rows: pa.Table, t: float):
    """(documents, sizes, copies, and for the pairs of a cell that are alike: places i, j of their documents, overlaps)."""
    kind = rows["kind"].to_numpy()
    is_set, is_pair = np.flatnonzero(kind == 0), np.flatnonzero(kind == 1)
    own, bodies = rows["a"].to_numpy()[is_set], rows["grams"].combine_chunks()
    order = np.argsort(own)
    grams = [np.frombuffer(bodies[int(i)].as_buffer(), U) for i in is_set[order]]
    own, copies = own[order], rows["copies"].to_numpy()[is_set[order]].astype(np.int64)
    size, found = np.array([len(g) for g in grams], np.int64), []
    pairs = rows.take(pa.array(is_pair))
    row, b = _unchained(pairs)
    x, y = np.searchsorted(own, pairs["a"].to_numpy()[row]), np.searchsorted(own, b)
    exact = _shared_bits(grams) if len(x) > 2 * len(own) else None
    maps = np.stack([bitmap(g) for g in grams]) if exact is None else None
    for at in range(0, len(x), 1 << 14):
        i, j = x[at : at + (1 << 14)], y[at : at + (1 << 14)]
        need = np.ceil(t / (1 + t) * (size[i] + size[j]) - 1e-9)
        if exact is not None:
            overlap = np.zeros(len(i), np.int64)
            for w in range(0, exact.shape[1], 16):
                overlap += np.bitwise_count(exact[i, w : w + 16] & exact[j, w : w + 16]).sum(1, dtype=np.int64)
        else:
            only_i = np.bitwise_count(maps[i] & ~maps[j]).sum(1, dtype=np.int64)
            only_j = np.bitwise_count(maps[j] & ~maps[i]).sum(1, dtype=np.int64)
            may = np.minimum(size[i] - only_i, size[j] - only_j) >= need
            i, j, need = i[may], j[may], need[may]
            overlap = np.array([_overlap(grams[u], grams[v]) for u, v in zip(i.tolist(), j.tolist())], np.int64)
        ok = overlap >= need
        found.append((i[ok], j[ok], overlap[ok]))
    return own, size, copies, *(np.concatenate(v) for v in zip(*found))


def _checked(batches):
    """The rows of each cell that has sets and pairs."""
    for _, rows in groups(batches, "cell"):
        if len(np.unique(rows["kind"].to_numpy())) == 2:
            yield rows


def _verify(t: float):
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("overlap", pa.int64()), ("size_left", pa.int64()), ("size_right", pa.int64())])

    def run(batches):
        for rows in _checked(batches):
            own, size, _, i, j, overlap = _alike(rows, t)
            for at in range(0, len(i), 1 << 16):
                x, y = i[at : at + (1 << 16)], j[at : at + (1 << 16)]
                yield batch_of(schema, own[x], own[y], overlap[at : at + (1 << 16)], size[x], size[y])

    return run


def _links(t: float):
    """(a, b, links) of each document a that is alike others of its cell: the least document b that a chain of the cell's pairs ties it to, and
    how many documents these others are, with their copies."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("links", pa.int64())])

    def run(batches):
        for rows in _checked(batches):
            own, _, copies, i, j, _ = _alike(rows, t)
            if not len(i):
                continue
            links = np.zeros(len(own), np.int64)
            for u, v in ((i, j), (j, i)):
                links += np.bincount(u, copies[v], len(own)).astype(np.int64)
            node, root = forest(i, j)
            yield batch_of(schema, own[node], own[root], links[node])

    return run


def _overlap(x: np.ndarray, y: np.ndarray) -> int:
    both = np.concatenate((x, y))
    both.sort(kind="stable")
    return int((both[1:] == both[:-1]).sum())


def _one_text_each(texts: DataFrame, n: int) -> DataFrame:
    """One row a document: where a doc_id has several texts, the one with the greatest set."""
    often = cut(texts.groupBy("doc_id").count().where("count > 1").select("doc_id"))
    if often.isEmpty():
        return texts
    schema = pa.schema([("doc_id", pa.int64()), ("text", pa.string()), ("size", pa.int64())])

    def sized(batches):
        for b in batches:
            for r, e, buf, offs in K.blocks(b.column(1)):
                yield batch_of(schema, b.column(0).slice(r, e - r), b.column(1).slice(r, e - r).cast(pa.string()), np.bincount(sets(buf, offs, n)[0], minlength=e - r))

    several = texts.join(often, "doc_id", "left_semi").select("doc_id", "text").mapInArrow(lean(sized), "doc_id bigint, text string, size bigint")
    return texts.join(often, "doc_id", "left_anti").select("doc_id", "text").union(several.groupBy("doc_id").agg(F.max_by("text", F.struct("size", "text"))))


def _copies(batches):
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("size", pa.int64())])
    for rows in (part for batch in batches for part in _portions(pa.Table.from_batches([batch]))):
        row, b = _unchained(rows)
        yield batch_of(schema, rows["a"].to_numpy()[row], b, rows["band"].to_numpy()[row].astype(np.int64))


def _worked(docs: DataFrame, threshold: float, n: int, step, kind: str) -> tuple[DataFrame, DataFrame]:
    """What a step makes of the cells of pairs that may be alike, and (a, b, size): b has the same set as the lesser a, which stands for it."""
    texts = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("bigint"), "text").where("doc_id IS NOT NULL AND text IS NOT NULL")
    texts = _one_text_each(texts, n)
    buckets = partitions(docs.sparkSession)

    def exchange(rows, step, kind=_KIND, key="bucket"):
        return spread(rows, key).sortWithinPartitions(key).mapInArrow(lean(step), kind)

    # The counted n-grams are written before the pairs are made: the greatest exchange's files can go then.
    counted = cut(exchange(texts.mapInArrow(lean(_packed(buckets, n)), _KIND), _repeated(buckets)))
    forget(docs.sparkSession)
    found = exchange(exchange(counted, _prefixes(buckets, threshold)), _candidates(threshold), _PAIRS_SQL)
    united = cut(exchange(found, _united, _PAIRS_SQL, "a"))
    forget(docs.sparkSession)
    pairs = united.where("kind = 1").drop("kind")
    low = united.where("kind = 2").groupBy("a").agg(F.min("b").alias("low"))
    tiled = pairs.join(low, "a", "left").withColumn("tile", F.least("a", "low")).drop("low")
    wide = F.greatest(F.ceil(F.sqrt(F.sum("pairs") / TILE_PAIRS)), F.ceil(F.max("pairs") / TILE_ROW))
    large = tiled.groupBy("a", "tile", "band").agg(F.sum(F.size("more") + 1).alias("pairs")).groupBy("tile", "band").agg(wide.alias("parts")).where("parts > 1")
    split = tiled.join(large, ["tile", "band"], "left").withColumn("parts", F.coalesce("parts", F.lit(1)).cast("bigint"))
    cells = cut(split.mapInArrow(lean(_cells), _CELLS_SQL))
    members = cells.where("kind = 0").select("cell", F.col("a").alias("doc_id")).distinct()
    grams = texts.mapInArrow(lean(_sets_of(sieve(members.select("doc_id")), n)), "doc_id bigint, grams binary")
    same = united.where("kind = 0").select("a", "band", "b", "more")
    members = members.join(same.groupBy(F.col("a").alias("doc_id")).agg(F.sum(F.size("more") + 1).alias("further")), "doc_id", "left")
    none = F.lit(None)
    sets_ = members.join(grams, "doc_id").select("cell", F.lit(0).alias("kind"), F.col("doc_id").alias("a"), none.cast("bigint").alias("b"), none.cast("array<int>").alias("more"), (1 + F.coalesce("further", F.lit(0))).alias("copies"), "grams")
    rows = sets_.union(cells.where("kind = 1").select("cell", "kind", "a", "b", "more", F.lit(0).cast("bigint"), none.cast("binary")))
    return exchange(rows, step, kind, "cell"), same.mapInArrow(lean(_copies), "a bigint, b bigint, size bigint")


def matches(docs: DataFrame, threshold: float = THRESHOLD, n: int = N) -> tuple[DataFrame, DataFrame]:
    """(a, b, overlap, sizes) of alike documents a < b with different sets, and (a, b, size): b has the same set as the lesser a, which stands for it."""
    return _worked(docs, threshold, n, _verify(threshold), "a bigint, b bigint, overlap bigint, size_left bigint, size_right bigint")


def linked(docs: DataFrame, threshold: float = THRESHOLD, n: int = N) -> tuple[DataFrame, DataFrame]:
    """(a, b, links), see _links(), of which a document has a row for each cell; and (a, b): b has the same set as the lesser a. No pair leaves its cell."""
    per, same = _worked(docs, threshold, n, _links(threshold), "a bigint, b bigint, links bigint")
    return cut(per), cut(same.select("a", "b"))


def classes(docs: DataFrame, threshold: float = THRESHOLD, n: int = N) -> DataFrame:
    """(doc_id, class_id, links) of every document: see the module."""
    per, same = linked(docs, threshold, n)
    roots = components(per.select("a", "b").union(same)).toDF("doc_id", "class_id")
    of_set = per.select(F.col("a").alias("doc_id"), "links").union(same.select("a", F.lit(1).cast("bigint"))).groupBy("doc_id").agg(F.sum("links").alias("links"))
    of_copy = same.join(of_set, F.col("a") == F.col("doc_id")).select(F.col("b").alias("doc_id"), "links")
    known = of_set.union(of_copy).join(roots, "doc_id").select("doc_id", "class_id", "links")
    every = pick(docs, "doc_id").select(F.col("doc_id").cast("bigint")).where("doc_id IS NOT NULL")
    rows = known.union(every.select("doc_id", F.lit(None).cast("bigint"), F.lit(0).cast("bigint")))
    return rows.groupBy("doc_id").agg(F.coalesce(F.max("class_id"), "doc_id").alias("class_id"), F.max("links").alias("links"))


def similar(docs: DataFrame, threshold: float = THRESHOLD, n: int = N) -> DataFrame:
    """(left_id, right_id, overlap, size_left, size_right, jaccard): see the module."""
    alike, same = matches(docs, threshold, n)
    out = alike.union(same.select("a", "b", "size", "size", "size")).toDF("left_id", "right_id", "overlap", "size_left", "size_right")
    return out.withColumn("jaccard", F.col("overlap") / (F.col("size_left") + F.col("size_right") - F.col("overlap")))


def every_pair(pairs: DataFrame) -> DataFrame:
    """(left_id, right_id, jaccard) of every two documents that are alike, from the rows of similar(): as many as the square of a set's copies."""
    same, near = pairs.where("jaccard = 1.0"), pairs.where("jaccard < 1.0")
    ends = near.select(F.col("left_id").alias("rep")).union(near.select("right_id")).union(same.select("left_id")).distinct()
    all_ = ends.select("rep", F.col("rep").alias("doc")).union(same.select("left_id", "right_id"))
    x, y = all_.toDF("ra", "x"), all_.toDF("rb", "y")
    both = near.join(x, F.col("left_id") == F.col("ra")).join(y, F.col("right_id") == F.col("rb")).select("x", "y", "jaccard")
    equal = x.join(y, (F.col("ra") == F.col("rb")) & (F.col("x") < F.col("y"))).select("x", "y", F.lit(1.0))
    return both.union(equal).select(F.least("x", "y").alias("left_id"), F.greatest("x", "y").alias("right_id"), "jaccard")


def keep_one(docs: DataFrame, threshold: float = THRESHOLD, n: int = N) -> DataFrame:
    """The documents but those that a chain of alike documents ties to one with a lesser doc_id; with all their columns."""
    per, same = linked(docs, threshold, n)
    roots = components(per.select("a", "b").union(same))
    gone = roots.where("node <> root").select(F.col("node").alias("gone_id"))
    names = docs.columns
    plain = docs.toDF(*(f"c{i}" for i in range(len(names))))
    id_ = plain[f"c{names.index('doc_id')}"].cast("bigint")
    return plain.join(gone, id_ == F.col("gone_id"), "left_anti").toDF(*names)
