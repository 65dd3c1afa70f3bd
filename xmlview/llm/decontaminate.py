"""Benchmark decontamination by template canonicalisation.

Texts become token templates: numbers with their separators, names (runs of capitalised words, also at the start of a sentence, but for the words of
PLAIN) and units after a number are each replaced by one typed placeholder, other words are case-folded. Windows of WINDOW template tokens are joined
by hash with those of the benchmark, by their templates if LITERALS of their tokens are words at least, else by their exact tokens; a
sieve of fixed size keeps windows that occur in no item from leaving the scan. The windows that a document and
an item share at one offset form a run, and those at neighbouring offsets (up to NEAR tokens from one to the next) one more. A run counts if
it covers COVERED tokens (the whole item, if that is shorter) and its slots are
consistent: one value of the item is always replaced by one value of the document, so that re-parameterised questions are caught
and chance template matches aren't.

An item of fewer than WINDOW template tokens is one window. Since a capitalised word beside an item may join the name at its border, items of less
than COVERED + 2 template tokens are also looked for by all their exact words.

Defined results: null and empty texts have no windows; rows with a null doc_id or
item_id are ignored by leaks() and stay in remove(); repeated rows of either table change nothing; an item that several rows of
the benchmark share under different ids is reported for each id; other columns are ignored, and kept by remove().
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernels as K
from .frames import batch_of, cut, lean, passes, pick, sieve

WINDOW, LITERALS, COVERED, NEAR = 8, 5, 13, 3
UNITS = (
    "kg g mg t lb lbs oz km m cm mm mi ft in inch inches yd l ml cl gal s sec second seconds min mins minute minutes h hr hrs hour hours day days week weeks "
    "month months year years percent usd eur gbp dollar dollars euro euros cent cents pound pounds mph kmh hz khz mhz ghz b kb mb gb tb w kw mw v a j kj cal kcal c f k degrees"
).split()
#: Words that are no names, though capitalised.
PLAIN = (
    "the a an this that these those there here it its he she his her him they them their we our us you your i my me who whom whose what which when where why how "
    "if in on at by for from to of with without and or but nor so as than then thus while after before during until since because although though once each every all "
    "both some any no not none many much few several most more less other another one two three four five six seven eight nine ten first second third last next "
    "is are was were be been do does did has have had can could will would shall should may might must let given suppose consider assume find calculate compute determine "
    "solve show prove write explain describe name list choose select complete true false yes question answer also however therefore now today later finally"
).split()
SIEVE_BITS = 24
U = np.uint64
NUMBER, UNIT, NAME, EXACT, WORDS = (U(x) for x in (0x1111111111111111, 0x2222222222222222, 0x3333333333333333, 0x4444444444444444, 0x5555555555555555))


def _hashes(words: list[str]) -> np.ndarray:
    buf, offs = K.texts(pa.array(words))
    return np.sort(K.span_hashes(buf, offs[:-1], offs[1:]))


def _among(chars: bytes) -> np.ndarray:
    t = np.zeros(256, bool)
    t[list(chars)] = True
    return t


def templates(buf: np.ndarray, offs: np.ndarray) -> tuple[tuple[np.ndarray, np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]:
    """Template code and value of each token, and the tokens' range of each text, where the value is 0 for a literal; and the words with their range."""
    s, e, bounds = K.words(buf, offs, plain=True)
    h = K.span_hashes(K.fold(buf), s, e)
    if not len(s):
        return (h, h, bounds), (h, bounds)
    lead = buf[s]
    digit = (lead >= 48) & (lead <= 57)
    follow = buf[np.minimum(s + 1, len(buf) - 1)]
    upper = ((lead >= 65) & (lead <= 90)) | ((lead == 0xC3) & (follow >= 0x80) & (follow <= 0x9E) & (follow != 0x97))
    first = np.zeros(len(s), bool)
    first[bounds[:-1][bounds[:-1] < bounds[1:]]] = True
    unit = np.append(False, digit[:-1]) & ~first & ~digit & np.isin(h, K.kept("unit hashes", lambda: _hashes(UNITS)))
    name = upper & ~unit
    name[name] = ~np.isin(h[name], K.kept("plain hashes", lambda: _hashes(PLAIN)))
    # Words that go on with the value of the word before.
    ended = buf[e - 1]
    between = buf[e[:-1]]
    number = digit[1:] & digit[:-1] & ((ended >= 48) & (ended <= 57))[:-1] & K.kept("number separators", lambda: _among(b",.:/-"))[between]
    person = name[1:] & name[:-1] & K.kept("name separators", lambda: _among(b" \t\r\n"))[between]
    head = np.append(True, ~((number | person) & (s[1:] == e[:-1] + 1)) | first[1:])
    start = np.flatnonzero(head)
    within = (np.arange(len(s)) - np.repeat(start, np.diff(np.append(start, len(s))))).astype(U)
    whole = np.add.reduceat(K.mix(h + within * U(0x9E3779B97F4A7C15)), start)
    digit, unit, name = digit[start], unit[start], name[start]
    code = np.where(digit, NUMBER, np.where(unit, UNIT, np.where(name, NAME, h[start])))
    return (code, np.where(digit | unit | name, whole | U(1), U(0)), np.concatenate(([0], np.cumsum(head)))[bounds]), (h, bounds)


def windows(code: np.ndarray, value: np.ndarray, bounds: np.ndarray, n: int, literals: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Row, place in the row, place in the block and hash of each window: of its templates if there are enough literals, else of its exact tokens."""
    g, row = K.ngram_hashes(code, bounds, n)
    if not len(g):
        return row, row, row, g
    counts = np.maximum(np.diff(bounds) - n + 1, 0)
    at = np.arange(len(g)) - np.repeat(np.concatenate(([0], np.cumsum(counts)[:-1])), counts)
    place = bounds[row] + at
    free = np.concatenate(([0], np.cumsum(value == 0)))
    exact = free[place + n] - free[place] < literals
    if exact.any():
        g[exact] = K.mix(K.ngram_hashes(np.where(value == 0, code, value), bounds, n)[0][exact] ^ EXACT)
    return row, at, place, g


def _windows(n: int, literals: int, covered: int, short: tuple[list[int], list[int]] | None = None, held=None):
    """The windows of items, or, if the sieve is given, of documents. short: the lengths in template tokens and in words of the items that are one window."""
    schema = pa.schema([("id", pa.int64()), ("at", pa.int64()), ("hash", pa.int64()), ("slots", pa.list_(pa.int64())), ("tokens", pa.int64()), ("exact", pa.bool_())])

    def run(batches):
        for b in batches:
            ids = b.column(0).to_numpy(zero_copy_only=False)
            for r, e, buf, offs in K.blocks(b.column(1)):
                (code, value, bounds), (word, of_words) = templates(buf, offs)
                size, words = np.diff(bounds), np.diff(of_words)
                lengths = ([n, *np.unique(size[(size > 0) & (size < n)]).tolist()], np.unique(words[(size > 0) & (size < covered + 2)]).tolist()) if short is None else ([n, *short[0]], short[1])
                jobs = [(m, False, code, value, bounds, size) for m in lengths[0]] + [(m, True, word, np.zeros(len(word), U), of_words, words) for m in lengths[1]]
                for m, exact, codes, values, limits, total in jobs:
                    row, at, place, g = windows(codes, values, limits, m, 0 if exact else literals)
                    if exact:
                        g = K.mix(g ^ WORDS)
                    if held is not None:
                        ok = passes(held, g.view(np.int64))
                    elif exact:
                        ok = (total[row] == m) & (size[row] < covered + 2)
                    else:
                        ok = np.full(len(row), True) if m == n else total[row] == m
                    row, at, place, g = row[ok], at[ok], place[ok], g[ok]
                    if len(g):
                        slots = values[place[:, None] + np.arange(m)].view(np.int64).ravel()
                        lists = pa.ListArray.from_arrays(pa.array(np.arange(len(g) + 1) * m, pa.int32()), pa.array(slots))
                        yield batch_of(schema, ids[r + row], at, g.view(np.int64), lists, total[row], np.full(len(g), exact))

    return run


_KIND = "id bigint, at bigint, hash bigint, slots array<bigint>, tokens bigint, exact boolean"


def leaks(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, literals: int = LITERALS, covered: int = COVERED) -> DataFrame:
    """(doc_id, item_id, covered, item_tokens, same_values): the items that each document holds, as they are or with other values."""
    d = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("bigint"), "text").where("doc_id IS NOT NULL AND text IS NOT NULL")
    b = pick(benchmark, "item_id", "text").select(F.col("item_id").cast("bigint"), "text").where("item_id IS NOT NULL AND text IS NOT NULL").distinct()
    items = cut(b.mapInArrow(lean(_windows(window, literals, covered)), _KIND)).toDF("item_id", "i_at", "hash", "i_slots", "item_tokens", "exact")
    held = sieve(items.select("hash"), SIEVE_BITS)
    lengths = items.select(F.size("i_slots").alias("n"), "exact").distinct().collect()
    short = sorted(r.n for r in lengths if not r.exact and r.n < window), sorted(r.n for r in lengths if r.exact)
    found = cut(d.mapInArrow(lean(_windows(window, literals, covered, short, held)), _KIND)).toDF("doc_id", "d_at", "hash", "d_slots", "d_tokens", "exact")
    both = found.drop("exact").join(items, "hash").withColumn("shift", F.col("d_at") - F.col("i_at"))
    # Runs of one offset, of template windows and of words, and runs of neighbouring offsets; a run of many offsets is one more chance, never one less.
    pair = ["doc_id", "item_id", "exact"]
    offsets = both.where("NOT exact").select(*pair, "shift").distinct()
    ordered = Window.partitionBy(*pair).orderBy("shift")
    gap = F.when(F.col("shift") - F.lag("shift").over(ordered) <= NEAR, 0).otherwise(1)
    near = offsets.withColumn("gap", gap).withColumn("cluster", F.sum("gap").over(ordered)).drop("gap")
    near = near.withColumn("many", F.count("*").over(Window.partitionBy(*pair, "cluster"))).where("many > 1").drop("many")
    near = both.join(near, [*pair, "shift"]).withColumn("shift", F.col("cluster")).drop("cluster").withColumn("wide", F.lit(True))
    both = both.withColumn("wide", F.lit(False)).unionByName(near)
    run = [*pair, "wide", "shift"]
    places = F.transform(F.collect_set(F.struct("i_at", F.size("i_slots").alias("n"))), lambda p: F.sequence(p.i_at, p.i_at + p.n - 1))
    reach = both.groupBy(*run).agg(F.max("item_tokens").alias("item_tokens"), F.size(F.array_distinct(F.flatten(places))).cast("bigint").alias("covered"))
    slots = both.select(*run, F.explode(F.arrays_zip("i_slots", "d_slots")).alias("z")).where("z.i_slots <> 0")
    bound = slots.groupBy(*run, F.col("z.i_slots").alias("v")).agg(F.min("z.d_slots").alias("lo"), F.max("z.d_slots").alias("hi"))
    steady = bound.groupBy(*run).agg(F.bool_and(F.col("lo") == F.col("hi")).alias("consistent"), F.bool_and((F.col("lo") == F.col("v")) & (F.col("hi") == F.col("v"))).alias("same"))
    runs = reach.join(steady, run, "left").where("coalesce(consistent, true)").where(F.col("covered") >= F.least(F.lit(covered), F.col("item_tokens")))
    return runs.groupBy("doc_id", "item_id").agg(F.max("covered").alias("covered"), F.max("item_tokens").alias("item_tokens"), F.bool_or(F.coalesce("same", F.lit(True))).alias("same_values"))


def remove(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents that hold no item, with all their columns."""
    gone = leaks(docs, benchmark).select(F.col("doc_id").alias("gone_id")).distinct()
    plain = docs.toDF(*(f"c{i}" for i in range(len(docs.columns))))
    return plain.join(gone, plain[f"c{docs.columns.index('doc_id')}"].cast("bigint") == F.col("gone_id"), "left_anti").toDF(*docs.columns)
