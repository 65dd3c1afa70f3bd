"""Small helpers around DataFrames that the operators share."""

from __future__ import annotations

import os
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bits of a membership sieve: 16 MB, whatever the number of keys. A fuller sieve lets more rows pass, never fewer.
SIEVE_BITS = 27
_PAGE_BITS = 15


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pick(df: DataFrame, *names: str) -> DataFrame:
    """Just the named columns, found by exact name, so that others whose names clash don't matter."""
    at = [df.columns.index(n) for n in names]
    by_place = df.toDF(*(f"c{i}" for i in range(len(df.columns))))
    return by_place.select(*(F.col(f"c{i}").alias(n) for i, n in zip(at, names)))


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, or in tests, where it is unset, a local one."""
    sc = spark.sparkContext
    where = sc.getConf().get("spark.checkpoint.dir") or os.environ.get("XMLVIEW_SHARED_DIR")
    if not where:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        where = os.environ["XMLVIEW_SHARED_DIR"] = tempfile.mkdtemp(prefix="xmlview-")
    return where


def cut(df: DataFrame) -> DataFrame:
    """The same rows, written to the shared folder and read from there: no recomputation and no long lineage."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint(eager=True)


def forget(spark: SparkSession) -> None:
    """Let the driver collect its garbage, so that Spark deletes the shuffle files that nothing refers to any more."""
    import gc

    gc.collect()
    spark.sparkContext._jvm.System.gc()


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def spread(df: DataFrame, key: str) -> DataFrame:
    """Repartition by key into the session's number of shuffle partitions, safe from coalescing to too few by bytes."""
    return df.repartition(partitions(df.sparkSession), key)


def lean(step):
    """The same step of mapInArrow, which gives freed memory back to the system when its task ends: workers are used again."""

    def run(batches):
        try:
            yield from step(batches)
        finally:
            import ctypes
            import gc

            gc.collect()
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL("libc.so.6").malloc_trim(0)
            except OSError:
                pass

    return run


def batch_of(schema: pa.Schema, *columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, type=f.type) for c, f in zip(columns, schema)], schema=schema)


def binaries(parts: list[bytes]) -> pa.Array:
    return pa.array(parts, type=pa.binary())


def groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[tuple[object, pa.Table]]:
    """Runs of equal keys in batches that are sorted by it, across batch borders."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        k = batch.column(batch.schema.get_field_index(key)).to_numpy(zero_copy_only=False)
        ends = np.append(np.flatnonzero(k[1:] != k[:-1]) + 1, len(k))
        if held:
            last = held[0].column(held[0].schema.get_field_index(key))[0].as_py()
            if last != k[0]:
                yield last, pa.Table.from_batches(held)
                held = []
        start = 0
        for end in ends[:-1]:
            held.append(batch.slice(start, end - start))
            yield k[start], pa.Table.from_batches(held)
            held, start = [], end
        held.append(batch.slice(start))
    if held:
        yield held[0].column(held[0].schema.get_field_index(key))[0].as_py(), pa.Table.from_batches(held)


def sieve(keys: DataFrame, bits: int = SIEVE_BITS):
    """A broadcast bitmap of a fixed size that holds every key of a one-column frame of longs; see passes().

    Its pages are built by executors; the driver receives 2**bits bits at most, however many keys there are.
    """
    spark = keys.sparkSession
    page_bits = min(_PAGE_BITS, bits)
    schema = pa.schema([("page", pa.int32()), ("body", pa.binary())])

    def local(batches):
        seen = {}
        for b in batches:
            slot = slots(b.column(0).drop_null().to_numpy(zero_copy_only=False), bits)
            for p, at in split_by(slot >> np.uint64(page_bits), slot & np.uint64((1 << page_bits) - 1)):
                seen.setdefault(p, np.zeros(1 << page_bits, bool))[at] = True
            if len(seen) > 256:
                yield batch_of(schema, list(seen), [np.packbits(v).tobytes() for v in seen.values()])
                seen = {}
        if seen:
            yield batch_of(schema, list(seen), [np.packbits(v).tobytes() for v in seen.values()])

    def merge(batches):
        for page, t in groups(batches, "page"):
            out = np.zeros((1 << page_bits) // 8, np.uint8)
            for x in t["body"]:
                out |= np.frombuffer(x.as_buffer(), np.uint8)
            yield batch_of(schema, [page], [out.tobytes()])

    kind = "page int, body binary"
    first = pick(keys, keys.columns[0]).selectExpr(f"`{keys.columns[0]}` AS k")
    pages = spread(first.mapInArrow(lean(local), kind), "page").sortWithinPartitions("page").mapInArrow(lean(merge), kind).toArrow()
    full = np.zeros((1 << bits) // 8, np.uint8)
    width = (1 << page_bits) // 8
    for page, body in zip(pages["page"].to_pylist(), pages["body"]):
        full[page * width : (page + 1) * width] = np.frombuffer(body.as_buffer(), np.uint8)
    return spark.sparkContext.broadcast((bits, full.tobytes()))


def slots(keys: np.ndarray, bits: int) -> np.ndarray:
    x = keys.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    return x >> np.uint64(64 - bits)


def passes(held, keys: np.ndarray) -> np.ndarray:
    """Which keys the sieve may hold: all that it holds, few others."""
    bits, body = held.value
    slot = slots(keys, bits)
    body = np.frombuffer(body, np.uint8)
    return (body[(slot >> np.uint64(3)).astype(np.int64)] >> (np.uint8(7) - (slot & np.uint64(7)).astype(np.uint8))) & np.uint8(1) != 0


def split_by(key: np.ndarray, *values: np.ndarray) -> Iterator[tuple]:
    """(key, values of that key...) for each distinct key, in its order."""
    if not len(key):
        return
    order = np.argsort(key, kind="stable")
    k = key[order]
    starts = np.flatnonzero(np.append(True, k[1:] != k[:-1]))
    ends = np.append(starts[1:], len(k))
    sorted_values = [v[order] for v in values]
    for s, e in zip(starts.tolist(), ends.tolist()):
        yield (int(k[s]), *(v[s:e] for v in sorted_values))


_WIDTHS = (np.uint8, np.uint16, np.uint32, np.uint64)


def body_of(*planes: np.ndarray) -> bytes:
    """Arrays of integers one after the other: each as its steps where it ascends, else less its minimum, in the narrowest type that holds them."""
    head, parts = [len(planes)], []
    for p in planes:
        p = p.view(np.int64) if p.dtype == np.uint64 else p.astype(np.int64)
        base, code, v = 0, 3, p
        if len(p):
            steps = np.diff(p, prepend=p[:1])
            up = steps.min() >= 0
            low = p[0] if up else p.min()
            rest = (steps if up else p - low).view(np.uint64)
            need = int(rest.max())
            # Arithmetic wraps, so that any steps that fit give the values back.
            code = next(i for i, w in enumerate(_WIDTHS) if need <= np.iinfo(w).max)
            if code < 3:
                base, v, code = int(low), rest.astype(_WIDTHS[code]), code + 4 * bool(up)
        head += [len(p) << 3 | code, base]
        parts.append(v.tobytes())
    return b"".join([np.array(head, np.int64).tobytes(), *parts])


def arrays_of(body) -> list[np.ndarray]:
    x = body.as_buffer()
    n = int(np.frombuffer(x, np.int64, 1)[0])
    head, at, out = np.frombuffer(x, np.int64, 2 * n, 8), 8 + 16 * n, []
    for size, base in zip(head[::2].tolist(), head[1::2]):
        code, size = size & 7, size >> 3
        v = np.frombuffer(x, _WIDTHS[code & 3], size, at)
        at += v.nbytes
        out.append(v.view(np.int64) if code == 3 else np.cumsum(v, dtype=np.int64) + base if code & 4 else v.astype(np.int64) + base)
    return out


def squeezed(body: bytes) -> bytes:
    """The body compressed, after its length: for planes of small counts, which the exchange's own compression leaves large."""
    return len(body).to_bytes(8, "little") + pa.compress(body, codec="zstd", asbytes=True)


def unsqueezed(body) -> list[np.ndarray]:
    """The planes of a compressed body."""
    x = body.as_buffer()
    return arrays_of(pa.scalar(pa.decompress(x[8:], int.from_bytes(x[:8].to_pybytes(), "little"), codec="zstd", asbytes=True)))
