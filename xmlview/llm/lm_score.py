"""Cross-entropy difference: how much likelier a document is to a model of good text than to one of the whole corpus.

Tokens are case-folded words (runs of letters, digits and bytes from 128 on), every other sign but white space, and a border at a text's end.
Both models are word bigrams with Dirichlet-prior smoothing over one open vocabulary: a pair leans on its second word's share of all
tokens, and this on the word's spelling under a bigram model of bytes, so that no word is unknown to either. The target model counts
the documents labelled with quality 1, the background model every document, and neither counts the document that it is scoring. A
document's score is its mean loss per token, in nats, under the target model less that under the background model; the lower, the
more it resembles the target.

The counts grow with the corpus and are never gathered in one place. Documents are stored in blocks of texts. Each block sends its distinct
words and pairs, with how often it has them, to the tasks that add them up by hash, and gets the sums back in the order in which it
sent them; only the two tables of bytes, of 256 * 256 counts, are broadcast. Words and pairs are told apart by 32 bits of their hash and by the task
that adds them up.

Defined results: a null text has null scores, an empty one the loss of the border alone; a null doc_id comes out null; repeated rows are
counted and scored each, and are known to the models from one another; a doc_id with contradictory labels counts as good; without labels
the target model knows no word and spells with equal chances; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .frames import batch_of, body_of, cut, forget, groups, lean, partitions, passes, pick, sieve, split_by, spread, squeezed, unsqueezed

#: How many tokens the prior of a pair, and that of a word, weigh.
PAIR_PRIOR, WORD_PRIOR = 4.0, 100.0
#: Bytes of text in a block.
BLOCK = 1 << 20
U = np.uint64
_BORDER = U(0x5851F42D4C957F2D)
_SLICES = 16
_COUNTS = 2 * 256 * 256


def tokens(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and texts of the tokens of a folded block, borders left out."""
    s, e, _ = K.words(buf, offs, plain=True)
    alone = np.flatnonzero(K.kept("sign bytes", lambda: K._space_table() & ~K._word_table())[buf])
    s, e = np.concatenate((s, alone)), np.concatenate((e, alone + 1))
    order = np.argsort(s, kind="stable")
    s, e = s[order], e[order]
    return s, e, np.searchsorted(offs, s, "right") - 1


def byte_pairs(buf: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """256 * the byte before, or 0 where a token starts, + the byte, for each byte."""
    pair = buf.astype(np.int64)
    pair[1:] += 256 * buf[:-1].astype(np.int64)
    pair[s] = buf[s]
    return pair


class Block:
    """The tokens of a block's texts; after index(), also its distinct words and pairs in the order of their hashes."""

    def __init__(self, body):
        rows = pa.ipc.open_stream(body).read_all().combine_chunks()
        self.ids, self.good = rows["doc_id"], rows["good"].to_numpy(zero_copy_only=False).astype(bool)
        text = rows["text"].combine_chunks() if rows.num_rows else pa.array([], pa.string())
        raw, offs = K.texts(text)
        self.buf = K.fold(raw[offs[0] : offs[-1]])
        self.s, self.e, doc = tokens(self.buf, offs - offs[0])
        n = len(self.good)
        size = np.bincount(doc, minlength=n) + 1
        self.ends = np.cumsum(size) - 1
        w = np.full(len(doc) + n, _BORDER)
        self.at = np.arange(len(doc)) + doc
        w[self.at] = K.span_hashes(self.buf, self.s, self.e)
        self.doc = np.repeat(np.arange(n), size)
        self.size = size
        self.w = w

    def index(self) -> Block:
        # What stands before a text's first token is the border of the text before: any border.
        w, before = self.w, np.roll(self.w, 1)
        self.words, self.first, self.word = np.unique(w, return_index=True, return_inverse=True)
        self.pairs, self.pair = np.unique(K.mix(before * U(0x9E3779B97F4A7C15) + w), return_inverse=True)
        return self

    def entries(self, buckets: int):
        """(bucket, place of its words and pairs in words + pairs) for each bucket, and all their keys."""
        keys = np.concatenate((self.words, self.pairs))
        return keys, split_by((keys % U(buckets)).astype(np.int32), np.arange(len(keys)))

    def own(self, index: np.ndarray) -> np.ndarray:
        """How often each token's word or pair occurs in its own text."""
        _, at, n = np.unique(self.doc * (int(index.max()) + 1) + index, return_inverse=True, return_counts=True)
        return n[at]


def _stored(batches):
    """Blocks under numbers of their own: they are written before they are used, so that these stay."""
    from pyspark import TaskContext

    at = TaskContext.get().partitionId() << 32
    schema = pa.schema([("block", pa.int64()), ("body", pa.binary())])
    for b in batches:
        for r, e, _, _ in K.blocks(b.column(1), BLOCK):
            sink = pa.BufferOutputStream()
            own = b.slice(r, e - r)
            with pa.ipc.new_stream(sink, own.schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", compression_level=9))) as w:
                w.write_batch(own)
            yield batch_of(schema, [at], [sink.getvalue().to_pybytes()])
            at += 1


def _spelled(batches):
    """The counts of byte pairs in all tokens, and in those of good texts, by slice."""
    schema = pa.schema([("slice", pa.int32()), ("body", pa.binary())])
    total = np.zeros(_COUNTS, np.int64)
    for b in batches:
        for body in b.column(1):
            x = Block(body.as_buffer())
            pair = byte_pairs(x.buf, x.s, x.e)
            inside = np.zeros(len(pair) + 1, np.int64)
            good = x.good[x.doc[x.at]]
            ends = 256 * x.buf[x.e - 1].astype(np.int64)
            for half, own in enumerate((np.ones(len(good), bool), good)):
                inside[:] = 0
                inside[x.s[own]] += 1
                inside[x.e[own]] -= 1
                part = total[half * 65536 : (half + 1) * 65536]
                part += np.bincount(pair[np.cumsum(inside)[:-1] > 0], minlength=65536)
                part += np.bincount(ends[own], minlength=65536)
                part[0] += int(x.good.sum()) if half else len(x.good)
    for i, part in enumerate(np.split(total, _SLICES)):
        yield batch_of(schema, [i], [part.tobytes()])


def _add(batches):
    schema = pa.schema([("slice", pa.int32()), ("body", pa.binary())])
    for s, t in groups(batches, "slice"):
        yield batch_of(schema, [s], [sum(np.frombuffer(x.as_buffer(), np.int64) for x in t["body"]).tobytes()])


def spelling(count: np.ndarray) -> np.ndarray:
    """Log-probabilities of each byte, or of the end, after each byte, or at the start: counts with a prior of one byte spread evenly."""
    c = count.reshape(256, 256).astype(float)
    return np.log((c + 1 / 256) / (c.sum(1, keepdims=True) + 1)).reshape(-1)


def _sent(buckets: int):
    """(bucket, block, hashes, counts in all texts, counts in good ones) of each block's words and pairs."""
    schema = pa.schema([("bucket", pa.int32()), ("block", pa.int64()), ("body", pa.binary())])

    def run(batches):
        for b in batches:
            for block, body in zip(b.column(0).to_pylist(), b.column(1)):
                x = Block(body.as_buffer()).index()
                good = x.good[x.doc].astype(np.int64)
                every = np.concatenate((np.bincount(x.word, minlength=len(x.words)), np.bincount(x.pair, minlength=len(x.pairs))))
                fine = np.concatenate((np.bincount(x.word, good, len(x.words)), np.bincount(x.pair, good, len(x.pairs)))).astype(np.int64)
                keys, parts = x.entries(buckets)
                out = [(k, block, squeezed(body_of(keys[at] >> U(32), every[at], fine[at]))) for k, at in parts]
                yield batch_of(schema, *([list(c) for c in zip(*out)] if out else [[], [], []]))

    return run


def _split(v: np.ndarray) -> list[np.ndarray]:
    """Counts as bytes, and in turn those that are too large for them, byte by byte: like bytes together are small when compressed."""
    high = v[v >= 255]
    return [np.minimum(v, 255), high & 255, high >> 8 & 255, high >> 16 & 255, high >> 24]


def _unsplit(low: np.ndarray, *high: np.ndarray) -> np.ndarray:
    out = low.copy()
    out[low == 255] = sum(h << 8 * i for i, h in enumerate(high))
    return out


def _summed(batches):
    """(block, bucket, sums): for each block the sums of what it sent to a bucket, in its order."""
    schema = pa.schema([("block", pa.int64()), ("bucket", pa.int32()), ("body", pa.binary())])
    for bucket, t in groups(batches, "bucket"):
        found = [[v.astype(np.uint32) for v in unsqueezed(x)] for x in t["body"]]
        keys, at = np.unique(np.concatenate([f[0] for f in found]), return_inverse=True)
        sums = [np.bincount(at, np.concatenate([f[i] for f in found]), len(keys)).astype(np.int64) for i in (1, 2)]
        cut_ = np.cumsum([0] + [len(f[0]) for f in found])
        out = [squeezed(body_of(*_split(sums[0][at[i:j]]), *_split(sums[1][at[i:j]]))) for i, j in zip(cut_, cut_[1:])]
        for i in range(0, len(out), 256):
            yield batch_of(schema, t["block"].combine_chunks().slice(i, 256), [bucket] * len(out[i : i + 256]), out[i : i + 256])


def log_chances(pair, before, word, spelled, total) -> np.ndarray:
    """Log-probability of each token, from how often its pair, the word before and the word occur elsewhere, the log-probability of its spelling, and all tokens elsewhere."""
    with np.errstate(divide="ignore"):
        single = np.where(word > 0, np.log(word + WORD_PRIOR * np.exp(spelled)), np.log(WORD_PRIOR) + spelled) - np.log(total + WORD_PRIOR)
        return np.where(pair > 0, np.log(pair + PAIR_PRIOR * np.exp(single)), np.log(PAIR_PRIOR) + single) - np.log(before + PAIR_PRIOR)


def _scored(buckets: int, held):
    schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("target_loss", pa.float64()), ("background_loss", pa.float64()), ("score", pa.float64())])

    def run(batches):
        tables = [(spelling(c), int(c.reshape(256, 256)[:, 0].sum())) for c in np.split(np.frombuffer(held.value, np.int64), 2)]
        for _, t in groups(batches, "block"):
            bucket, bodies = t["bucket"].to_numpy(), t["body"].combine_chunks()
            x = Block(bodies[int(np.flatnonzero(bucket < 0)[0])].as_buffer()).index()
            back = {int(k): unsqueezed(bodies[i]) for i, k in enumerate(bucket) if k >= 0}
            keys, parts = x.entries(buckets)
            sums = np.zeros((2, len(keys)), np.int64)
            for k, at in parts:
                sums[0, at], sums[1, at] = _unsplit(*back[k][:5]), _unsplit(*back[k][5:])
            pair_bytes = byte_pairs(x.buf, x.s, x.e)
            own_word, own_pair, starts = x.own(x.word), x.own(x.pair), x.ends - x.size + 1
            loss = []
            for i, (table, total) in enumerate(tables):
                along = np.concatenate(([0.0], np.cumsum(table[pair_bytes])))
                spelled = np.full(len(x.word), table[0])
                spelled[x.at] = along[x.e] - along[x.s] + table[256 * x.buf[x.e - 1].astype(np.int64)]
                # Each distinct word once, so that equal words have equal chances to the last bit.
                spelled = spelled[x.first][x.word]
                # The document itself is taken out of what it is part of.
                part = x.good[x.doc].astype(np.int64) if i else 1
                word = sums[i, x.word] - part * own_word
                pair = sums[i, len(x.words) + x.pair] - part * own_pair
                before = np.roll(word, 1)
                before[starts] = sums[i, x.word[-1]] - (x.good if i else 1)
                p = log_chances(pair, before, word, spelled, total - part * x.size[x.doc])
                loss.append(-np.add.reduceat(p, starts) / x.size)
            yield batch_of(schema, x.ids.combine_chunks(), x.size, loss[1], loss[0], loss[1] - loss[0])

    return run


def score(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, n_tokens, target_loss, background_loss, score) of every row."""
    spark = docs.sparkSession
    d = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("bigint"), "text")
    full = d.where("text IS NOT NULL")
    good = cut(pick(labels, "doc_id", "quality").where("doc_id IS NOT NULL AND quality = 1").select(F.col("doc_id").cast("bigint").alias("doc_id")).distinct())
    held = sieve(good)

    def sieved(may_be: bool):
        def run(batches):
            for b in batches:
                ids = b.column(0)
                ok = passes(held, ids.fill_null(0).to_numpy(zero_copy_only=False)) & ids.is_valid().to_numpy(zero_copy_only=False)
                yield b.filter(pa.array(ok == may_be))

        return full.mapInArrow(lean(run), "doc_id bigint, text string")

    # Only what may be good moves to find out whether it is.
    marked = sieved(True).join(good.select("doc_id", F.lit(True).alias("good")), "doc_id", "left").select("doc_id", "text", F.coalesce("good", F.lit(False)).alias("good"))
    every = marked.union(sieved(False).withColumn("good", F.lit(False)))
    blocks = cut(every.mapInArrow(lean(_stored), "block bigint, body binary"))
    forget(spark)
    kind = "slice int, body binary"
    slices = spread(blocks.mapInArrow(lean(_spelled), kind), "slice").sortWithinPartitions("slice").mapInArrow(lean(_add), kind).toArrow().sort_by("slice")
    counted = np.concatenate([np.frombuffer(x.as_buffer(), np.int64) for x in slices["body"]]) if len(slices) else np.zeros(_COUNTS, np.int64)
    tables = spark.sparkContext.broadcast(counted.tobytes())
    buckets = partitions(spark)
    sent = spread(blocks.mapInArrow(lean(_sent(buckets)), "bucket int, block bigint, body binary"), "bucket").sortWithinPartitions("bucket")
    back = sent.mapInArrow(lean(_summed), "block bigint, bucket int, body binary")
    both = spread(back.union(blocks.select("block", F.lit(-1), "body")), "block").sortWithinPartitions("block")
    out = "doc_id bigint, n_tokens bigint, target_loss double, background_loss double, score double"
    none = [F.lit(None).cast(t).alias(n) for n, t in (("n_tokens", "bigint"), ("target_loss", "double"), ("background_loss", "double"), ("score", "double"))]
    return both.mapInArrow(lean(_scored(buckets, tables)), out).union(d.where("text IS NULL").select("doc_id", *none))
