"""SentencePiece encoding and decoding; giant documents by a max-plus parallel scan.

The vocabulary's kind decides what the best path is. In a BPE vocabulary the encoding of a text is the one path of pieces in which each
two neighbours are compatible: encoded alone, their text gives just these two. Path weights are 0 and minus infinity, so the
(max, +) product of transfer matrices finds it. A state at a chunk's border is a piece that begins before the border and ends at or
after it. A chunk's matrix holds, for each state at its beginning and end, whether a compatible path joins them. Matrices are combined
by an associative scan; with the states then known, each chunk traces its own pieces. Since no piece crosses from a non-space to a
space, the inside of a chunk between its first and last such place doesn't depend on the states and is encoded outright.

Documents of up to GIANT characters are encoded word by word, each distinct word of a batch once, which is the same by that property.

Defined results: a null text gives null ids, an empty one none; a null doc_id comes out null; repeated rows come out as often
as they go in; other columns are ignored. Ids equal the library's, and decode(encode(text)) equals text.
"""

from __future__ import annotations

from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .frames import batch_of, cut, lean, pick

GIANT, CHUNK = 1 << 16, 1 << 14
SPACE = "▁"
FAR = -np.inf


def default_model() -> str:
    from xmlview import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


class Pieces:
    """A vocabulary, its library processor, and the compatibility of pieces."""

    def __init__(self, model: str):
        import sentencepiece

        self.lib = sentencepiece.SentencePieceProcessor(model_file=model)
        n = self.lib.vocab_size()
        every = range(n)
        plain = [i for i in every if not (self.lib.is_byte(i) or self.lib.is_control(i) or self.lib.is_unknown(i) or self.lib.is_unused(i))]
        self.ids = {self.lib.id_to_piece(i): i for i in plain}
        self.scores = {p: self.lib.get_score(i) for p, i in self.ids.items()}
        self.longest = max(map(len, self.ids))
        if any(a != SPACE and b == SPACE for p in self.ids for a, b in zip(p, p[1:])):
            raise ValueError("a piece of this vocabulary crosses from a word to a space")
        self.byte = {int(self.lib.id_to_piece(i)[3:5], 16): i for i in every if self.lib.is_byte(i)}
        surface = [bytes([int(self.lib.id_to_piece(i)[3:5], 16)]) if self.lib.is_byte(i) else b"" if self.lib.is_control(i) else " ⁇ ".encode() if self.lib.is_unknown(i) else self.lib.id_to_piece(i).replace(SPACE, " ").encode() for i in every]
        self.surface = pa.array(surface, pa.large_binary())
        self._fits: dict[tuple[str, str], bool] = {}

    def merged(self, text: str) -> list[str]:
        """The pieces of a short string: the neighbours whose join has the best score are merged first, the leftmost of equals."""
        parts = list(text)
        while len(parts) > 1:
            best = max(range(len(parts) - 1), key=lambda i: (self.scores.get(parts[i] + parts[i + 1], FAR), -i))
            if parts[best] + parts[best + 1] not in self.scores:
                break
            parts[best : best + 2] = [parts[best] + parts[best + 1]]
        return parts

    def fits(self, a: str | None, b: str) -> bool:
        if a is None:
            return True
        if b[0] == SPACE != a[-1]:
            return True
        known = self._fits.get((a, b))
        if known is None:
            if len(self._fits) > 1_000_000:
                self._fits.clear()
            known = self._fits[a, b] = self.merged(a + b) == [a, b]
        return known

    def is_piece(self, text: str) -> bool:
        return len(text) == 1 or (text in self.ids and self.merged(text) == [text])

    def to_ids(self, pieces: list[str]) -> list[int]:
        out: list[int] = []
        for p in pieces:
            i = self.ids.get(p)
            out.extend([i] if i is not None else [self.byte[x] for x in p.encode()])
        return out


def pieces(model: str) -> Pieces:
    return K.kept(f"pieces {model}", lambda: Pieces(model))


def encode_batch(array: pa.Array, p: Pieces) -> pa.Array:
    """Ids of each text of a batch, as lists of int32."""
    parts = []
    for r, e, buf, offs in K.blocks(array, 8 << 20):
        n = e - r
        inside = buf != 32
        s, t = K.runs(inside, offs)
        bounds = np.searchsorted(s, offs)
        spaces = np.concatenate(([0], np.cumsum(~inside)))
        count = np.diff(bounds)
        # Plain: single spaces between words only, and no literal space mark.
        plain = spaces[offs[1:]] - spaces[offs[:-1]] == np.maximum(count - 1, 0)
        marks = np.flatnonzero((buf[:-2] == 0xE2) & (buf[1:-1] == 0x96) & (buf[2:] == 0x81)) if len(buf) > 2 else np.zeros(0, np.int64)
        plain[np.searchsorted(offs, marks, "right") - 1] = False
        full = offs[1:] > offs[:-1]
        plain &= ~full | ((buf[np.minimum(offs[:-1], len(buf) - 1)] != 32) & (buf[offs[1:] - 1] != 32)) if len(buf) else True
        words = K.strings(*K.gather(buf, s, t)).dictionary_encode()
        spelled = p.lib.encode(words.dictionary.to_pylist(), num_threads=1) if len(words) else []
        lengths = np.fromiter(map(len, spelled), np.int64, len(spelled))
        ids = np.fromiter(chain.from_iterable(spelled), np.int32, int(lengths.sum()))
        at = words.indices.to_numpy()
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(lengths))), pa.int32()), pa.array(ids))
        flat = lists.take(words.indices).flatten() if len(at) else pa.array([], pa.int32())
        ends = np.concatenate(([0], np.cumsum(lengths[at])))[bounds]
        if plain.all():
            parts.append(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat))
            continue
        own = array.slice(r, n).to_pylist()
        values = flat.to_numpy(zero_copy_only=False)
        rows = [values[ends[i] : ends[i + 1]] if plain[i] else np.array(p.lib.encode(own[i] or ""), np.int32) for i in range(n)]
        parts.append(pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum([len(x) for x in rows]))), pa.int32()), pa.array(np.concatenate(rows))))
    out = pa.concat_arrays(parts) if parts else pa.array([], pa.list_(pa.int32()))
    return pc.if_else(array.is_valid(), out, pa.nulls(len(array), out.type)) if array.null_count else out


def decode_batch(lists: pa.Array, p: Pieces) -> pa.Array:
    """The texts of a batch of lists of ids."""
    offsets, flat = lists.offsets.to_numpy().astype(np.int64), lists.values
    base = offsets[0]
    taken = p.surface.take(flat.slice(base, offsets[-1] - base))
    _, o, data = taken.buffers()
    ends = (np.frombuffer(o, np.int64)[: len(taken) + 1] if len(taken) else np.zeros(1, np.int64))[offsets - base]
    buf = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    s, e = ends[:-1], ends[1:]
    lead = np.zeros(len(s), np.int64)
    some = e > s
    lead[some] = buf[s[some]] == 32
    out = K.strings(*K.gather(buf, s + lead, e)) if len(s) else pa.array([], pa.string())
    try:
        out.validate(full=True)
    except pa.ArrowInvalid:
        raw = pa.Array.from_buffers(pa.binary() if out.type == pa.string() else pa.large_binary(), len(out), out.buffers())
        out = pa.array([x.decode(errors="replace") for x in raw.to_pylist()], out.type)
    return pc.if_else(lists.is_valid(), out, pa.nulls(len(out), out.type)) if lists.null_count else out


def chunks_of(text: str, size: int, context: int) -> list[tuple[str, str, str]]:
    """(before, body, after) of the chunks of the marked text; every body but the last is size long, and none is shorter than context."""
    whole = SPACE + text.replace(" ", SPACE)
    cuts = list(range(0, max(1, len(whole) - context), size)) + [len(whole)]
    return [(whole[max(0, a - context) : a], whole[a:b], whole[b : b + context]) for a, b in zip(cuts, cuts[1:])]


def states(p: Pieces, text: str, border: int) -> list[tuple[int, int]]:
    """The pieces (start, end) of text that begin before the border and end at or after it."""
    return [(a, b) for a in range(max(0, border - p.longest), border) for b in range(border, min(len(text), a + p.longest) + 1) if p.is_piece(text[a:b])]


def _reach(p: Pieces, text: str, begin: int, prior: str | None, end: int, memo: dict | None = None) -> dict[int, str]:
    """From prior, which ends at begin: the last piece of the compatible path to each place up to end that has one."""
    last: dict[int, str | None] = {begin: prior}
    for at in range(begin + 1, end + 1):
        for a in range(max(begin, at - p.longest), at):
            if a in last and p.is_piece(text[a:at]) and p.fits(last[a], text[a:at]):
                last[at] = text[a:at]
                break
        if memo is not None and at - begin >= p.longest and at % 32 == 0:
            # What follows depends on the last pieces only; another state has been here already.
            key = (at, tuple(last.get(x) for x in range(at - p.longest, at + 1)))
            if key in memo:
                later = memo[key]
                return last | {x: y for x, y in later.items() if x > at}
            memo[key] = last
    return last


def _inner(text: str, begin: int, end: int) -> tuple[int, int]:
    """The first and last place in [begin, end] where a space follows another character; (-1, -1) without one."""
    first = last = -1
    at = text.find(SPACE, max(begin, 1))
    while 0 <= at < end:
        if text[at - 1] != SPACE:
            first = at
            break
        at = text.find(SPACE, at + 1)
    at = text.rfind(SPACE, 0, end)
    while at >= max(begin, 1) and first >= 0:
        if text[at - 1] != SPACE:
            last = at
            break
        at = text.rfind(SPACE, 0, at)
    return first, last


def transfer(p: Pieces, before: str, body: str, after: str) -> np.ndarray:
    """The chunk's matrix: 0 where a compatible path joins a state at its beginning with one at its end, else minus infinity."""
    text, begin = before + body + after, len(before)
    end = begin + len(body)
    entries = states(p, text, begin) if before else [(0, 0)]
    exits = states(p, text, end) if after else [(end, end)]
    first, last = _inner(text, min(begin + p.longest, end), end)
    out = np.full((len(entries), len(exits)), FAR)

    def row(reach):
        if not after:
            return [0.0 if end in reach else FAR]
        return [0.0 if a in reach and p.fits(reach[a], text[a:b]) else FAR for a, b in exits]

    tail = row(_reach(p, text, last, None, end)) if first >= 0 else None
    memo: dict = {}
    for i, (a, b) in enumerate(entries):
        prior = text[a:b] or None
        if tail is not None:
            if first in _reach(p, text, b, prior, first):
                out[i] = tail
        else:
            out[i] = row(_reach(p, text, b, prior, end, memo))
    return out


def scan(matrices: list[np.ndarray]) -> list[np.ndarray]:
    """All (max, +) prefix products, by doubling: each step's products are independent of each other."""
    out, step = list(matrices), 1
    while step < len(out):
        out = out[:step] + [(out[i - step][:, :, None] + out[i][None, :, :]).max(1) for i in range(step, len(out))]
        step *= 2
    return out


def choose(matrices: list[np.ndarray]) -> list[int]:
    """The state at the end of each chunk on the one path through all."""
    forward = [m[0] for m in scan(matrices)]
    picked = [0] * len(matrices)
    if forward[-1][0] == FAR:
        raise ValueError("no path through the chunks")
    backward = scan([m.T for m in reversed(matrices)])
    for i in range(len(matrices) - 1):
        picked[i] = int(np.argmax(forward[i] + backward[len(matrices) - 2 - i][0]))
    return picked


def trace(p: Pieces, before: str, body: str, after: str, entry: int, exit_: int) -> list[int]:
    """The ids of the pieces that begin in the chunk's body, given the states at its ends."""
    text, begin = before + body + after, len(before)
    end = begin + len(body)
    a0, b0 = (states(p, text, begin) if before else [(0, 0)])[entry]
    a1, b1 = (states(p, text, end) if after else [(end, end)])[exit_]
    first, last = _inner(text, min(begin + p.longest, end), end)

    def walk(reach, start, stop):
        found = []
        while stop > start:
            found.append(reach[stop])
            stop -= len(reach[stop])
        return found[::-1]

    close = [text[a1:b1]] if b1 > a1 else []
    prior = text[a0:b0] or None
    if first < 0:
        return p.to_ids(walk(_reach(p, text, b0, prior, a1), b0, a1) + close)
    head = p.to_ids(walk(_reach(p, text, b0, prior, first), b0, first))
    middle = p.lib.encode(text[first + 1 : last].replace(SPACE, " ")) if last > first else []
    return head + middle + p.to_ids(walk(_reach(p, text, last, None, a1), last, a1) + close)


def _encode(model: str):
    schema = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int32())), ("intact", pa.bool_())])

    def run(batches):
        p = pieces(model)
        for b in batches:
            # A slice holds some MB of text: tokens of more would take too much memory at once.
            _, offs = K.texts(b.column(1))
            cuts = np.unique(np.append(np.searchsorted(offs, np.arange(offs[0], offs[-1] + 1, 2 << 20)), b.num_rows))
            start = 0
            for end in cuts[cuts > 0].tolist():
                own = b.column(1).slice(start, end - start)
                ids = encode_batch(own, p)
                yield batch_of(schema, b.column(0).slice(start, end - start), ids, pc.equal(decode_batch(ids, p), own))
                start = end

    return run


def encode(docs: DataFrame, model: str | None = None, giant: int = GIANT, chunk: int = CHUNK) -> DataFrame:
    """(doc_id, ids, n_tokens, intact) of every row; intact: decoding gives back the text."""
    model = model or default_model()
    d = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("bigint"), "text")
    out = "doc_id bigint, ids array<int>, intact boolean"
    plain = d.where(F.length("text").isNull() | (F.length("text") <= giant)).mapInArrow(lean(_encode(model)), out)
    whole = plain.union(_encode_giant(d.where(F.length("text") > giant), model, chunk))
    return whole.select("doc_id", "ids", F.when(F.col("ids").isNull(), None).otherwise(F.size("ids")).cast("bigint").alias("n_tokens"), "intact")


def _encode_giant(d: DataFrame, model: str, chunk: int) -> DataFrame:
    kind = pa.schema([("doc_id", pa.int64()), ("mark", pa.binary()), ("no", pa.int32()), ("of", pa.int32()), ("before", pa.string()), ("body", pa.string()), ("after", pa.string())])

    def split(batches):
        from hashlib import blake2b

        p = pieces(model)
        for b in batches:
            for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                parts = chunks_of(text, max(chunk, p.longest), p.longest)
                mark = blake2b(text.encode(), digest_size=16).digest()
                n = len(parts)
                yield batch_of(kind, [doc] * n, [mark] * n, list(range(n)), [n] * n, *(list(x) for x in zip(*parts)))

    # A document is known by its id and its text's digest; copies of a row are counted and put back at the end.
    # The chunks are in the shared folder before they are used twice; the even spread lets all cores share the giants.
    rows = d.mapInArrow(lean(split), "doc_id bigint, mark binary, no int, of int, before string, body string, after string")
    chunks = cut(rows.groupBy("doc_id", "mark", "no", "of").agg(F.first("before").alias("before"), F.first("body").alias("body"), F.first("after").alias("after"), F.count("*").alias("copies")))

    def matrices(batches):
        p = pieces(model)
        out = pa.schema([("doc_id", pa.int64()), ("mark", pa.binary()), ("no", pa.int32()), ("matrix", pa.binary()), ("high", pa.int32())])
        for b in batches:
            m = [transfer(p, *x) for x in zip(*(b.column(i).to_pylist() for i in (4, 5, 6)))]
            yield batch_of(out, b.column(0), b.column(1), b.column(2), [x.tobytes() for x in m], [x.shape[0] for x in m])

    def combine(key, pdf):
        pdf = pdf.sort_values("no")
        m = [np.frombuffer(x).reshape(h, -1) for x, h in zip(pdf.matrix, pdf.high)]
        leave = choose(m)
        pdf = pdf[["doc_id", "mark", "no"]].copy()
        pdf["enter"], pdf["leave"] = [0, *leave[:-1]], leave
        return pdf.astype({"enter": "int32", "leave": "int32"})

    ways = chunks.mapInArrow(lean(matrices), "doc_id bigint, mark binary, no int, matrix binary, high int").groupBy("doc_id", "mark").applyInPandas(combine, "doc_id bigint, mark binary, no int, enter int, leave int")
    same = [F.col(f"w.{c}").eqNullSafe(F.col(f"c.{c}")) for c in ("doc_id", "mark", "no")]
    ready = chunks.alias("c").join(ways.alias("w"), same[0] & same[1] & same[2]).select("c.*", "w.enter", "w.leave")

    def traces(batches):
        p = pieces(model)
        out = pa.schema([("doc_id", pa.int64()), ("mark", pa.binary()), ("copies", pa.int64()), ("no", pa.int32()), ("ids", pa.list_(pa.int32()))])
        for b in batches:
            t = [trace(p, *x) for x in zip(*(b.column(b.schema.get_field_index(c)).to_pylist() for c in ("before", "body", "after", "enter", "leave")))]
            yield batch_of(out, b.column(0), b.column(1), b.column(b.schema.get_field_index("copies")), b.column(2), t)

    def compare(batches):
        from hashlib import blake2b

        p = pieces(model)
        out = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int32())), ("intact", pa.bool_()), ("copies", pa.int64())])
        for b in batches:
            same = [blake2b(x.encode(), digest_size=16).digest() == m for x, m in zip(decode_batch(b.column(2), p).to_pylist(), b.column(1).to_pylist())]
            yield batch_of(out, b.column(0), b.column(2), same, b.column(3))

    done = ready.mapInArrow(lean(traces), "doc_id bigint, mark binary, copies bigint, no int, ids array<int>")
    whole = done.groupBy("doc_id", "mark", "copies").agg(F.flatten(F.sort_array(F.collect_list(F.struct("no", "ids"))).getField("ids")).alias("ids"))
    checked = whole.select("doc_id", "mark", "ids", "copies").mapInArrow(lean(compare), "doc_id bigint, ids array<int>, intact boolean, copies bigint")
    return checked.select("doc_id", "ids", "intact", F.explode(F.array_repeat(F.lit(1), F.col("copies").cast("int")))).drop("col")


def decode(encoded: DataFrame, model: str | None = None) -> DataFrame:
    """(doc_id, text) of rows (doc_id, ids); ids that spell no valid UTF-8 give replacement characters, null ids a null text."""
    model = model or default_model()

    def run(batches):
        p = pieces(model)
        for b in batches:
            yield batch_of(pa.schema([("doc_id", pa.int64()), ("text", pa.string())]), b.column(0), decode_batch(b.column(1), p).cast(pa.string()))

    return pick(encoded, "doc_id", "ids").mapInArrow(lean(run), "doc_id bigint, text string")
