"""WARC files, written from a table of pages and read in splits with boundary-chain verification.

A file is cut into ranges of any size. The task of a range finds every place in it where a record may begin (the file's start, or after an empty
line), parses the header there, which may be of any length and end in a later range, and emits the candidate with the offset of its successor. A payload may hold text that looks like a record; only candidates that the chain from the
file's start reaches are records. Reachability is found by pointer jumping: with each step the reached set follows jumps of twice the
length. Files are independent, so that a file's candidates (two numbers each) are one group, and its payloads never travel: they are
read where they are used, record by record of the survivors.

Any storage that Arrow's file systems know can hold the files. A task writes under a name of its own and renames at the end, so that a lost
or repeated task leaves no half file.

Defined results: an empty page table gives no file and no record; a null html is an empty payload, a null url a record without a
target; a url with line breaks, or blanks at its ends, is written percent-encoded and marked as such; a null page_id is a record without one; repeated rows
are repeated records; other columns are ignored. A file whose chain doesn't end at the file's end (a truncated last record, or bytes after it) is an error.
"""

from __future__ import annotations

import os
import re
import uuid
from urllib.parse import quote, unquote_to_bytes

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .frames import batch_of, cut, lean, pick, shared_folder, spread

BLANK = b"\r\n\r\n"
MAGIC = re.compile(rb"WARC/1\.[0-9]+\r\n")
RANGE = 4 << 20
#: What is read beyond a range at first for the header that its end cuts; twice as much each time that isn't enough.
AHEAD = 64 << 10
ID = "urn:xmlview:page:"
ENCODED = b"X-Target-Encoding"


def record(page_id: int | None, url: str | None, html: str | None) -> bytes:
    body = (html or "").encode()
    head = [b"WARC/1.1", b"WARC-Type: resource", b"WARC-Date: 2024-01-01T00:00:00Z", b"Content-Type: text/html; charset=utf-8"]
    if page_id is not None:
        head.append(f"WARC-Record-ID: <{ID}{page_id}>".encode())
    if url is not None:
        plain = url == url.strip() and "\r" not in url and "\n" not in url
        head += [b"WARC-Target-URI: " + (url if plain else quote(url)).encode(), *([] if plain else [ENCODED + b": percent"])]
    return b"\r\n".join([*head, b"Content-Length: %d" % len(body), b"", b""]) + body + b"\r\n\r\n"


def open_fs(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)


def write(pages: DataFrame, folder: str) -> DataFrame:
    """Write a file for each task; (path, size) of the files, which are written by the time this returns."""

    def run(batches):
        where, base = open_fs(folder)
        name, size, out = f"{base}/{uuid.uuid4().hex}", 0, None
        for b in batches:
            for row in zip(*(b.column(i).to_pylist() for i in range(3))):
                if out is None:
                    where.create_dir(base, recursive=True)
                    out = where.open_output_stream(name + ".part")
                size += out.write(record(*row))
        if out is not None:
            out.close()
            where.move(name + ".part", name + ".warc")
            yield pa.RecordBatch.from_pydict({"path": [f"{folder}/{name.rsplit('/', 1)[1]}.warc"], "size": pa.array([size], pa.int64())})

    plain = pick(pages, "page_id", "url", "html").select(F.col("page_id").cast("bigint"), "url", "html")
    return cut(plain.mapInArrow(lean(run), "path string, size bigint"))


def parse(data: bytes, at: int) -> tuple[int, int, bytes, bytes | None] | None:
    """(payload's place, its length, id, target) of the record whose header begins at a place of the bytes; None if none does."""
    end = data.find(BLANK, at)
    if end < 0 or not MAGIC.match(data, at):
        return None
    fields = {}
    for line in data[at:end].split(b"\r\n")[1:]:
        name, colon, value = line.partition(b":")
        if not colon:
            return None
        fields.setdefault(name.strip().lower(), value.strip())
    length = fields.get(b"content-length", b"")
    if not length.isdigit():
        return None
    target = fields.get(b"warc-target-uri")
    if target is not None and fields.get(ENCODED.lower()) == b"percent":
        target = unquote_to_bytes(target)
    return end + 4, int(length), fields.get(b"warc-record-id", b""), target


def reached(start: np.ndarray, following: np.ndarray) -> np.ndarray:
    """Which of the ascending offsets the chain from offset 0 reaches, by pointer jumping."""
    n = len(start)
    seen = np.zeros(n + 1, bool)
    if not n or start[0] != 0:
        return seen[:n]
    to = np.searchsorted(start, following)
    to = np.append(np.where((to < n) & (start[np.minimum(to, n - 1)] == following), to, n), n)
    seen[0] = True
    while True:
        more = to[:-1][seen[:-1]]
        if seen[more].all() and (to == to[to]).all():
            break
        seen[more] = True
        to = to[to]
    return seen[:n]


def _candidates(batches):
    schema = pa.schema([("path", pa.string()), ("size", pa.int64()), ("start", pa.int64()), ("next", pa.int64()), ("place", pa.int64()), ("length", pa.int64()), ("id", pa.binary()), ("target", pa.binary())])
    for b in batches:
        for path, size, begin, end in zip(*(b.column(i).to_pylist() for i in range(4))):
            where, name = open_fs(path)
            base, more = max(0, begin - len(BLANK)), AHEAD
            with where.open_input_file(name) as f:
                data = f.read_at(min(end + more, size) - base, base)
                # A place counts if a blank line is before it, so that headers can't lie within each other and only the last one may need more.
                places = [m.start() for m in MAGIC.finditer(data) if begin <= base + m.start() < end and (base + m.start() == 0 or data.endswith(BLANK, 0, m.start()))]
                while places and data.find(BLANK, places[-1]) < 0 and base + len(data) < size:
                    data += f.read_at(min(more, size - base - len(data)), base + len(data))
                    more *= 2
            out = []
            for at in places:
                found = parse(data, at)
                if found:
                    place, length, id_, target = found
                    out.append((path, size, base + at, base + place + length + 4, base + place, length, id_, target))
            if begin == 0 and size and not (out and out[0][2] == 0):
                raise ValueError(f"no record begins at the start of {path}")
            if out:
                yield batch_of(schema, *(list(c) for c in zip(*out)))


def _chain(key, pdf):
    pdf = pdf.drop_duplicates("start").sort_values("start")
    keep = reached(pdf.start.to_numpy(), pdf.next.to_numpy())
    size, end = int(pdf["size"].iloc[0]), int(pdf.next.to_numpy()[keep].max())
    if end != size:
        raise ValueError(f"the records of {key[0]} lead to {end}, but the file ends at {size}")
    return pdf[keep]


def _payloads(batches):
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("html", pa.string())])
    for b in batches:
        path, place, length, id_, target = (b.column(b.schema.get_field_index(c)).to_pylist() for c in ("path", "place", "length", "id", "target"))
        order = sorted(range(len(path)), key=lambda i: (path[i], place[i]))
        f, opened, held, base = None, None, b"", 0
        out = []
        for i in order:
            if path[i] != opened:
                if f is not None:
                    f.close()
                where, name = open_fs(path[i])
                f, opened, held, base = where.open_input_file(name), path[i], b"", 0
            if not base <= place[i] or place[i] + length[i] > base + len(held):
                base, held = place[i], f.read_at(max(length[i], 1 << 20), place[i])
            body = held[place[i] - base : place[i] - base + length[i]]
            key = id_[i].strip(b"<>").decode(errors="replace")
            out.append((int(key[len(ID) :]) if key.startswith(ID) else None, target[i].decode(errors="replace") if target[i] is not None else None, body.decode(errors="replace")))
            if len(out) == 1000:
                yield batch_of(schema, *(list(c) for c in zip(*out)))
                out = []
        if f is not None:
            f.close()
        if out:
            yield batch_of(schema, *(list(c) for c in zip(*out)))


def records(files: DataFrame, range_bytes: int = RANGE) -> DataFrame:
    """(path, start, next, place, length, id, target) of the records of files (path, size)."""
    ranges = files.select("path", "size", F.explode(F.sequence(F.lit(0).cast("bigint"), F.greatest(F.col("size") - 1, F.lit(0)), F.lit(range_bytes).cast("bigint"))).alias("begin"))
    ranges = ranges.select("path", "size", "begin", F.least(F.col("begin") + range_bytes, "size").alias("stop"))
    # Ranges are few and small rows; an even spread gives each core some.
    kind = "path string, size bigint, start bigint, next bigint, place bigint, length bigint, id binary, target binary"
    found = spread(ranges.withColumn("spot", F.xxhash64("path", "begin")), "spot").drop("spot").mapInArrow(lean(_candidates), kind)
    return found.groupBy("path").applyInPandas(_chain, kind).drop("size")


def read(files: DataFrame, range_bytes: int = RANGE) -> DataFrame:
    """(page_id, url, html) of every record of files (path, size)."""
    return records(files, range_bytes).mapInArrow(lean(_payloads), "page_id bigint, url string, html string")


def list_files(spark: SparkSession, folder: str) -> DataFrame:
    """(path, size) of the .warc files of a folder."""
    where, base = open_fs(folder)
    found = [(f"{folder}/{os.path.basename(i.path)}", i.size) for i in where.get_file_info(fs.FileSelector(base)) if i.path.endswith(".warc")]
    return spark.createDataFrame(found, "path string, size bigint")


def round_trip(pages: DataFrame) -> DataFrame:
    """The pages, written as WARC files to the shared folder and read back."""
    spark = pages.sparkSession
    return read(write(pages, f"{shared_folder(spark)}/warc-{uuid.uuid4().hex}"))
