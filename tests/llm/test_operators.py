"""Operators against brute force on small fixtures, with nulls, empty and long texts, ties, repeated rows, empty tables and clashing names."""

import random
import re
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pytest

import corpus_pipeline
from xmlview.llm import components, decontaminate, frames, kernels, license_scan, line_dedup, lm_score, nearest, ngram_join, queries, sentencepiece_scan, substring_dedup, toxicity, warc

random.seed(11)
WORDS = ["".join(random.choice("abcdefgéüñ") for _ in range(random.randint(2, 8))) for _ in range(400)]


def prose(n, rng=random):
    return " ".join(rng.choice(WORDS) for _ in range(n)).capitalize() + "."


BASE = [prose(random.randint(60, 140)) for _ in range(30)]
ROWS = [(i, t) for i, t in enumerate(BASE)]
ROWS += [(100 + i, BASE[i]) for i in range(4)]  # exact copies
ROWS += [(200 + i, BASE[i].replace(BASE[i].split()[5], "changed", 1)) for i in range(3)]  # near copies
ROWS += [(300, "\n".join(BASE[5:8])), (301, BASE[9] + "\n\n  \n" + BASE[10]), (302, " ".join([prose(3000)] * 3))]
EDGE = [(400, None), (401, ""), (None, BASE[0]), (402, "x"), (402, "x"), (403, "\n \n"), (404, "two words"), (405, "two words")]
COLUMNS = "doc_id bigint, text string, lang string, source string, n_chars bigint, bucket int, kind string, line int, number int, `te.xt` string"


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t) if t is not None else None, 1, "k", 2, 3, "dot") for i, t in rows], COLUMNS)


@pytest.fixture(scope="module")
def docs(spark):
    return frame(spark, ROWS + EDGE).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return frame(spark, [])


def known():
    return [(i, t) for i, t in ROWS + EDGE if i is not None and t is not None]


def test_components(spark):
    edges = [(random.randrange(60), random.randrange(60)) for _ in range(45)]
    for per_task in (10**6, 4):
        got = {r.node: r.root for r in components.components(spark.createDataFrame(edges, "a bigint, b bigint"), per_task).collect()}
        parent = {x: x for e in edges for x in e}

        def find(x, parent=parent):
            while parent[x] != x:
                x = parent[x]
            return x

        for a, b in edges:
            a, b = find(a), find(b)
            parent[max(a, b)] = min(a, b)
        linked = {x for a, b in edges if a != b for x in (a, b)}
        assert got == {x: find(x) for x in linked}
    assert components.components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_toxicity(spark, docs, empty):
    rng = random.Random(2)
    bad = [(1000 + i, prose(40, rng) + (" scumword " + prose(30, rng) if i % 3 == 0 else "")) for i in range(300)]
    table = frame(spark, bad + EDGE)
    labels = spark.createDataFrame([(i, 1 if "scumword" in t else 0, 1) for i, t in bad if i < 1250] + [(None, 1, 1), (1001, None, 1)], "doc_id bigint, toxic int, quality int")
    model = toxicity.train(table, labels)
    got = {r.doc_id: r.toxic for r in toxicity.score(table, model).collect() if r.doc_id and r.doc_id >= 1250}
    assert got == {i: "scumword" in t for i, t in bad if i >= 1250}
    assert toxicity.score(table, model).count() == len(bad + EDGE)
    kept = toxicity.reject(table, model)
    assert kept.columns == table.columns and kept.count() == len(bad + EDGE) - 100
    none = toxicity.train(docs, labels.limit(0))
    assert toxicity.reject(docs, none).count() == docs.count() and toxicity.score(docs, none).where("toxic").count() == 0
    assert toxicity.score(empty, toxicity.train(empty, labels)).count() == 0


def test_toxicity_against_brute_force(spark):
    """Counts, chi-square, log-count ratios, the choice of features and the scores, from the n-grams themselves."""
    rng = random.Random(6)
    rows = [(i, prose(25, rng) + (" Scumword" if i % 4 == 0 else "") + (" x" * (i % 3))) for i in range(160)]
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i, _ in rows], "doc_id bigint, toxic int")
    model = toxicity.train(frame(spark, rows), labels)

    def grams(t):
        b = kernels.fold(np.frombuffer(t.encode(), np.uint8)).tobytes()
        return {(k, b[i : i + n]) for k, n in enumerate(toxicity.ORDERS) for i in range(len(b) - n + 1)}

    def slot(k, g):
        h = int.from_bytes(g, "little") * 0x9E3779B97F4A7C15 % 2**64 >> (64 - toxicity.BITS)
        return h + (k << toxicity.BITS)

    held = {i: {slot(*g) for g in grams(t)} for i, t in rows}
    a, b = Counter(s for i in held if i % 4 == 0 for s in held[i]), Counter(s for i in held if i % 4 for s in held[i])
    n1 = sum(i % 4 == 0 for i in held)
    n0 = len(held) - n1

    def chi(s):
        have = a[s] + b[s]
        return len(held) * (a[s] * (n0 - b[s]) - b[s] * (n1 - a[s])) ** 2 / (have * (len(held) - have) * n1 * n0) if have < len(held) else 0

    best = sorted((s for s in {*a, *b} if chi(s) >= toxicity.LEAST_CHI_SQUARE), key=lambda s: (-chi(s), s))[: toxicity.FEATURES]
    assert model.slots.tolist() == best and len(best) > 5
    room = len(toxicity.ORDERS) * 2**toxicity.BITS
    ratio = np.array([np.log((a[s] + 1) / (sum(a.values()) + room)) - np.log((b[s] + 1) / (sum(b.values()) + room)) for s in best])
    pairs = sorted((i, best.index(s)) for i in held for s in held[i] if s in best)
    weights, bias = toxicity._fit(np.array([float(i % 4 == 0) for i in held]), np.array([i for i, _ in pairs]), np.array([j for _, j in pairs]), ratio, toxicity.PENALTY)
    assert np.allclose(model.weights, weights, atol=1e-6) and model.bias == pytest.approx(bias, abs=1e-6)
    got = {r.doc_id: r.score for r in toxicity.score(frame(spark, rows), model).collect()}
    for i in held:
        z = bias + sum(weights[best.index(s)] for s in held[i] if s in best)
        assert got[i] == pytest.approx(1 / (1 + np.exp(-z)), abs=1e-6)


def fuzzy_lines(rows, least=line_dedup.THRESHOLD):
    lines = sorted({(d, i, x.strip()) for d, t in rows for i, x in enumerate(t.split("\n")) if x.strip()})

    def grams(x):
        b = x.encode()
        b = bytes(kernels.fold(np.frombuffer(b, np.uint8))).ljust(8, b"\0")
        return {b[i : i + 8] for i in range(len(b) - 7)}

    sets, root = [grams(x[2]) for x in lines], list(range(len(lines)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(lines)):
        for j in range(i):
            if len(sets[i] & sets[j]) >= least * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {(*lines[i][:2], *lines[find(i)][:2]) for i in range(len(lines)) if find(i) != i}


def test_line_dedup(spark, docs, empty):
    got = {tuple(r) for r in line_dedup.duplicates(docs).collect()}
    want = fuzzy_lines(known())
    assert got == want and len(want) > 8
    out = line_dedup.remove(docs)
    gone = defaultdict(set)
    for d, n, *_ in want:
        gone[d].add(n)
    expected = Counter()
    for d, t in ROWS + EDGE:
        if d in gone and t is not None:
            t = "\n".join(x for i, x in enumerate(t.split("\n")) if i not in gone[d])
            if not t.strip():
                continue
        expected[d, t] += 1
    assert Counter((r.doc_id, r.text) for r in out.collect()) == expected
    assert out.columns == docs.columns and all(r.n_chars == len(r.text) for r in out.collect() if r.text is not None)
    assert line_dedup.duplicates(empty).count() == 0 and line_dedup.remove(empty).count() == 0


def sets_of(text, n=3):
    w = re.findall("[a-z0-9\x80-\U0010ffff]+", text.lower())
    return set(zip(*(w[i:] for i in range(n)))) if len(w) >= n else ({tuple(w)} if w else set())


def test_ngram_join(spark, docs, empty):
    sets = {d: s for d, t in known() if (s := sets_of(t))}
    want = {}
    for a in sets:
        for b in sets:
            if a < b and (j := len(sets[a] & sets[b]) / len(sets[a] | sets[b])) >= ngram_join.THRESHOLD:
                want[a, b] = j
    rows = ngram_join.similar(docs)
    got = {(r.left_id, r.right_id): r.jaccard for r in ngram_join.every_pair(rows).collect()}
    least = {d: min(x for x in sets if sets[x] == s) for d, s in sets.items()}
    assert sorted((r.left_id, r.right_id) for r in rows.collect()) == sorted({(a, b) for a, b in want if (least[a], least[b]) == (a, b)} | {(h, d) for d, h in least.items() if h != d})
    assert got == want and len(want) >= 8
    kept = ngram_join.keep_one(docs)
    ids = [r.doc_id for r in kept.collect()]
    assert kept.columns == docs.columns and None in ids and not {b for _, b in want} & set(ids)
    assert ngram_join.similar(empty).count() == 0 and ngram_join.keep_one(empty).count() == 0


def test_ngram_join_splits_large_tiles(spark, monkeypatch):
    """A hundred variants of a text, in tiles that are split; and a doc_id with two texts, of which the greater set counts."""
    rng = random.Random(8)
    base = prose(90, rng).split()
    rows = [(i, " ".join(w if rng.random() > 0.03 else rng.choice(WORDS) for w in base)) for i in range(100)] + [(7, "other words than these"), (2**62, " ".join(base)), (-5, " ".join(base))]
    sets = {}
    for d, t in rows:
        sets[d] = max(sets.get(d, set()), sets_of(t), key=len)
    want = {(a, b): len(sets[a] & sets[b]) / len(sets[a] | sets[b]) for a in sets for b in sets if a < b}
    want = {k: j for k, j in want.items() if j >= ngram_join.THRESHOLD}
    monkeypatch.setattr(ngram_join, "TILE_PAIRS", 64)
    assert {(r.left_id, r.right_id): r.jaccard for r in ngram_join.every_pair(ngram_join.similar(frame(spark, rows))).collect()} == want


def test_ngram_join_classes(spark, monkeypatch, docs, empty):
    """A row for each document, with the class and the number of links that all pairs give; tiles are split or not, and pairs in hand are few."""
    rng = random.Random(8)
    base = prose(90, rng).split()
    rows = [(1000 + i, " ".join(w if rng.random() > 0.03 else rng.choice(WORDS) for w in base)) for i in range(60)]
    rows += [(i + 500, t) for i, t in rows[:20]] + ROWS + EDGE
    sets = {d: s for d, t in rows if d is not None and t is not None and (s := sets_of(t))}
    ids = {d for d, _ in rows if d is not None}
    links, root = Counter(), {d: d for d in ids}
    for a in sorted(sets):
        for b in sorted(sets):
            if a < b and len(sets[a] & sets[b]) >= ngram_join.THRESHOLD * len(sets[a] | sets[b]):
                links[a] += 1
                links[b] += 1
                low, high = sorted((root[a], root[b]))
                root = {k: low if v == high else v for k, v in root.items()}
    want = {(d, root[d], links[d]) for d in ids}
    assert max(links.values()) > 50
    for pairs in (1 << 19, 64):
        monkeypatch.setattr(ngram_join, "TILE_PAIRS", pairs)
        got = ngram_join.classes(frame(spark, rows))
        assert got.columns == ["doc_id", "class_id", "links"] and sorted(tuple(r) for r in got.collect()) == sorted(want)
    assert ngram_join.classes(empty).count() == 0


def test_ngram_join_variants(monkeypatch):
    """Hundreds of variants of a text, all of which share n-grams: every pair is a candidate, few come more than three times, and what a task holds or a row has stays bounded."""
    rng = random.Random(3)
    base = prose(300, rng).split()
    texts = [" ".join(w if rng.random() > 0.04 else rng.choice(WORDS) for w in base) for _ in range(400)]
    sets = [sets_of(t) for t in texts]
    want = {(a, b) for a in range(len(sets)) for b in range(a + 1, len(sets)) if len(sets[a] & sets[b]) >= ngram_join.THRESHOLD * len(sets[a] | sets[b])}
    rows = [pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], names=["doc_id", "text"])]
    for step in (ngram_join._packed(4, 3), ngram_join._repeated(4), ngram_join._prefixes(4, ngram_join.THRESHOLD)):
        rows = in_order(step, rows)
    monkeypatch.setattr(ngram_join, "IN_HAND", 4000)
    monkeypatch.setattr(ngram_join, "IN_ROW", 50)
    found = [pa.Table.from_batches([f]) for f in ngram_join._candidates(ngram_join.THRESHOLD)(iter(rows))]
    pairs = [(f["a"].to_numpy()[row], b) for f in found for row, b in [ngram_join._unchained(f)]]
    assert max(len(b) for _, b in pairs) < 4000 + (1 << 18) and max(x for f in found for x in pc.list_value_length(f["more"]).to_pylist()) < 50
    count = sum(len(b) for _, b in pairs)
    assert not want - {x for a, b in pairs for x in zip(a.tolist(), b.tolist())} and count < 3 * len(want), (count, len(want))
    united = [f for part in [pa.concat_tables(found).sort_by("a")] for f in ngram_join._united(iter(part.combine_chunks().to_batches()))]
    assert max(f.num_rows + pc.sum(pc.list_value_length(f["more"])).as_py() for f in united) < 8000
    got = Counter(x for f in united if f["kind"][0].as_py() == 1 for row, b in [ngram_join._unchained(f)] for x in zip(f["a"].to_numpy()[row].tolist(), b.tolist()))
    assert not want - set(got) and set(got.values()) == {1}


def in_order(step, batches, key="bucket"):
    """What a step of mapInArrow gives, sorted as the next one gets it."""
    return pa.Table.from_batches(list(step(iter(batches)))).sort_by(key).to_batches()


def test_ngram_join_with_shared_names(monkeypatch):
    """A text and one that goes on for as long again, in which many n-grams share their 32 bits of hash: a candidate still, as it is among millions of n-grams."""
    full = ngram_join.sets
    for bits in (14, 16, 18, 32):
        for more in (2, 4, 8):
            texts = [" ".join(f"w{i}" for i in range(3000)), " ".join(f"w{i}" for i in range(6000 - more))]
            sets = [{int(x) for x in full(*kernels.texts(pa.array([t])), 3)[1]} for t in texts]
            assert len(sets[0] & sets[1]) >= ngram_join.THRESHOLD * len(sets[0] | sets[1])
            monkeypatch.setattr(ngram_join, "sets", lambda buf, offs, n, low=np.uint64((1 << 32 + bits) - 1): kernels.distinct_in_rows((r := full(buf, offs, n))[0], r[1] & low))
            rows = [pa.RecordBatch.from_arrays([pa.array([1, 2]), pa.array(texts)], names=["doc_id", "text"])]
            for step in (ngram_join._packed(4, 3), ngram_join._repeated(4), ngram_join._prefixes(4, ngram_join.THRESHOLD)):
                rows = in_order(step, rows)
            found = list(ngram_join._candidates(ngram_join.THRESHOLD)(iter(rows)))
            assert {(x["kind"], x["a"], x["b"]) for f in found for x in f.to_pylist()} == {(1, 1, 2)}, (bits, more)


def test_bodies():
    rng = np.random.default_rng(2)
    planes = [np.array([-(2**63), 2**63 - 1]), np.array([2**63 - 1, -(2**63)]), np.zeros(0, np.int64), np.array([5, 5, 9, 70000]), rng.integers(-9, 9, 50), rng.integers(0, 2**64, 9, dtype=np.uint64).view(np.int64)]
    for x, y in zip(planes, frames.arrays_of(pa.array([frames.body_of(*planes)])[0])):
        assert (x == y).all() and len(x) == len(y)


def test_bitmap_bounds_overlap():
    rng = np.random.default_rng(5)
    for _ in range(200):
        x, y = (np.unique(rng.integers(0, 400, rng.integers(1, 300)).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) for _ in range(2))
        a, b = ngram_join.bitmap(x), ngram_join.bitmap(y)
        bound = min(len(x) - np.bitwise_count(a & ~b).sum(), len(y) - np.bitwise_count(b & ~a).sum())
        assert bound >= len(np.intersect1d(x, y)) == ngram_join._overlap(x, y)


def repeated(rows, k):
    windows = defaultdict(list)
    for d, t in rows:
        w = [x for x in re.split(r"[\x00-\x20]+", t) if x]
        for i in range(len(w) - k + 1):
            windows[tuple(w[i : i + k])].append((d, i))
    hit = defaultdict(dict)
    for places in windows.values():
        if len(places) > 1:
            for d, i in places:
                hit[d][i] = len(places)
    out = set()
    for d, at in hit.items():
        start = None
        for i in sorted(at):
            if start is None or i != last + 1:  # noqa: F821
                if start is not None:
                    out.add((d, start, last + k, most))  # noqa: F821
                start, most = i, 0
            last, most = i, max(most, at[i])
        out.add((d, start, last + k, most))
    return out


def test_substring_dedup(spark, docs, empty):
    assert {tuple(r) for r in substring_dedup.repeats(docs).collect()} == repeated(known(), 50)
    assert {tuple(r) for r in substring_dedup.repeats(docs, 6, 3).collect()} == repeated(known(), 6)
    assert substring_dedup.repeats(empty).count() == 0
    ids = np.random.default_rng(1).integers(0, 3, 500)
    begin = np.arange(490)
    assert (substring_dedup.window_counts(ids, begin, 7) == substring_dedup._ranked_counts(ids, begin, 7)).all()


def test_lm_score(spark, docs, empty, monkeypatch):
    labels = spark.createDataFrame([(i, int(i % 2)) for i in range(30)] + [(None, 1)], "doc_id bigint, quality int")
    monkeypatch.setattr(lm_score, "BLOCK", 3000)
    got = {r.doc_id: r for r in lm_score.score(docs, labels).collect() if r.doc_id is not None}
    every = [(i, t) for i, t in ROWS + EDGE if t is not None]

    def seq(t):
        return [*re.findall("[a-z0-9\x80-\U0010ffff]+|[^\x00-\x20a-z0-9\x80-\U0010ffff]", t.lower()), ""]

    def loss(t, texts, inside):
        """The mean loss of t under the model of texts, of which it is one if inside."""
        spell, words, pairs = Counter(), Counter(), Counter()
        for x in texts:
            for w in seq(x):
                spell.update(zip(b"\0" + w.encode(), w.encode() + b"\0"))
        for x, sign in [(x, 1) for x in texts] + [(t, -1)] * inside:
            for v, w in zip(["", *seq(x)], seq(x)):
                words[w] += sign
                pairs[v, w] += sign
        after = Counter()
        for (a, _), n in spell.items():
            after[a] += n
        total, out = sum(words.values()), []
        for v, w in zip(["", *seq(t)], seq(t)):
            p = np.prod([(spell[a, b] + 1 / 256) / (after[a] + 1) for a, b in zip(b"\0" + w.encode(), w.encode() + b"\0")])
            p = (words[w] + 100 * p) / (total + 100)
            out.append(-np.log((pairs[v, w] + 4 * p) / (words[v] + 4)))
        return np.mean(out)

    good = [t for i, t in every if i is not None and i < 30 and i % 2]
    for i in (0, 1, 7, 101, 200, 302, 401, 402):
        t = dict(known())[i]
        assert got[i].n_tokens == len(seq(t))
        assert got[i].background_loss == pytest.approx(loss(t, [x for _, x in every], True), abs=1e-9)
        assert got[i].target_loss == pytest.approx(loss(t, good, i < 30 and i % 2 == 1), abs=1e-9)
        assert got[i].score == pytest.approx(got[i].target_loss - got[i].background_loss)
    assert got[400].score is None
    # Known from its copy; the rest aren't.
    assert got[100].background_loss < min(got[i].background_loss for i in range(10, 20)) - 1
    assert lm_score.score(empty, labels).count() == 0 and lm_score.score(docs, labels.limit(0)).count() == docs.count()


def test_lm_score_counts_come_back():
    v = np.array([0, 1, 254, 255, 256, 70_000, 2**24, 2**31, 2**40 + 7, 3])
    assert (lm_score._unsplit(*frames.unsqueezed(pa.array([frames.squeezed(frames.body_of(*lm_score._split(v)))])[0])) == v).all()


def test_lm_score_any_script(spark):
    """Rare characters are told apart like others: of two texts in a script that few documents have, the one like the good text scores lower."""
    rng = random.Random(3)
    words = [["".join(chr(0x4E00 + rng.randrange(3000)) for _ in range(2)) for _ in range(40)] for _ in range(2)]
    rows = [(i, prose(60, rng)) for i in range(40)] + [(100 + i, " ".join(rng.choice(words[i % 2]) for _ in range(60))) for i in range(12)]
    labels = spark.createDataFrame([(100, 1), (101, 0)], "doc_id bigint, quality int")
    got = {r.doc_id: r.score for r in lm_score.score(frame(spark, rows), labels).collect()}
    assert max(got[i] for i in range(102, 112, 2)) < min(got[i] for i in range(103, 112, 2))


ITEM = "In the morning Alice gave 3 kg of sweet apples to Robert, and then Alice walked 12 km back to the old house by the river with Robert and a dog."


def test_decontamination(spark, docs, empty):
    other = ITEM.replace("Alice", "Maria").replace("Robert", "Peter").replace("3 kg", "7 lb").replace("12 km", "90 miles")
    mixed = ITEM.replace("Alice gave", "Maria gave").replace("Robert,", "Peter,")
    rows = [(1, prose(20) + " " + ITEM + " " + prose(9)), (2, prose(5) + "\n" + other.replace("miles", "km")), (3, mixed), (4, prose(80)), (5, ITEM.upper()[:20]), *EDGE]
    bench = spark.createDataFrame([(1, ITEM, 0), (2, prose(30), 0), (3, None, 0), (4, "", 0), (None, ITEM, 0), (1, ITEM, 0)], "item_id bigint, text string, hash int")
    got = {(r.doc_id, r.item_id): r.same_values for r in decontaminate.leaks(frame(spark, rows), bench).collect()}
    assert got == {(1, 1): True, (2, 1): False}
    kept = decontaminate.remove(frame(spark, rows), bench)
    assert sorted(r.doc_id or -1 for r in kept.collect()) == sorted(i or -1 for i, _ in rows if i not in (1, 2)) and "te.xt" in kept.columns
    assert decontaminate.leaks(empty, bench).count() == 0 and decontaminate.leaks(docs, bench.limit(0)).count() == 0


def found_items(spark, items, texts):
    bench = spark.createDataFrame(list(enumerate(items)), "item_id bigint, text string")
    return {(r.doc_id, r.item_id): r.same_values for r in decontaminate.leaks(frame(spark, list(enumerate(texts))), bench).collect()}


def test_decontamination_values(spark):
    item = "Alice has 5 apples. Alice gives 3 of them to Bob. Bob then sells the rest of his apples for 12 dollars at the old market."
    texts = [
        item.replace("Alice", "Maria"),
        item.replace("Alice", "Mary Ann").replace("12", "1,200"),
        prose(9) + " " + item.replace("Bob", "Tom Lee").replace("5", "3.5") + " " + prose(9),
        item.replace("Bob then", "Sam then"),
        item.replace("of them to", "of all of them to"),
    ]
    assert found_items(spark, [item], texts) == {(0, 0): False, (1, 0): False, (2, 0): False, (4, 0): True}


def test_decontamination_dense_and_short(spark):
    items = ["What is the capital of France?", "12 + 7 - 3 = 16 and 4 * 5 + 9 * 2 - 8 = 30, 6 + 1 = 7", "Anna Bell, Carl Dane, Eve Ford, Gil Hart, Ida Jung, Kim Lund, Max Nye, Oda Penn, Rex Sims", "Tom Lee was born where?"]
    texts = [prose(12) + " " + x + " " + prose(12) for x in items] + ["Ask Mr Tom Lee was born where?", items[1].replace("12", "15").replace("9", "8").replace("30", "28"), items[0].upper(), "What was the capital of France?"]
    got = found_items(spark, items, texts)
    assert got == {(0, 0): True, (1, 1): True, (2, 2): True, (3, 3): True, (4, 3): True, (6, 0): True}


def test_sentencepiece(spark, docs, empty):
    p = sentencepiece_scan.pieces(sentencepiece_scan.default_model())
    odd = [(500, " lead"), (501, "a  b"), (502, "日本語😀" * 40), (503, "nospaces" * 60), (504, "trail "), (504, "trail ")]
    table = frame(spark, ROWS + EDGE + odd)
    want = Counter((i, None if t is None else tuple(p.lib.encode(t))) for i, t in ROWS + EDGE + odd)
    for giant, chunk in ((1 << 16, 1 << 14), (100, 60)):
        got = sentencepiece_scan.encode(table, giant=giant, chunk=chunk).collect()
        assert Counter((r.doc_id, None if r.ids is None else tuple(r.ids)) for r in got) == want
        assert all(r.intact for r in got if r.ids is not None)
    back = sentencepiece_scan.decode(sentencepiece_scan.encode(table))
    assert Counter(map(tuple, back.collect())) == Counter(ROWS + EDGE + odd)
    assert sentencepiece_scan.encode(empty).count() == 0
    bad = sentencepiece_scan.decode_batch(pa.array([[3 + 0xC3, 3 + 0x28], None, []], pa.list_(pa.int32())), p).to_pylist()
    assert bad == ["�(", None, ""]


def test_max_plus_scan_is_associative():
    rng = np.random.default_rng(3)
    m = [np.where(rng.random((4, 4)) < 0.5, 0.0, -np.inf) for _ in range(9)]
    whole = m[0]
    for i, x in enumerate(sentencepiece_scan.scan(m)):
        whole = whole if i == 0 else (whole[:, :, None] + m[i][None]).max(1)
        assert (x == whole).all()


def test_warc(spark):
    evil = "x WARC/1.1\r\nContent-Length: 5\r\n\r\nhello\r\n\r\nWARC/1.1\r\nWARC-Type: a\r\nContent-Length: 3\r\n\r\nabc\r\n\r\n"
    rows = [(1, "u", evil), (None, None, None), (2, "v", ""), (2, "v", ""), (3, "w", "WARC/1.1\r\n" * 50), (4, "y", "é" * 5000)]
    pages = spark.createDataFrame([(*r, "z") for r in rows], "page_id bigint, url string, html string, path string").coalesce(1)
    want = Counter((i, u, h or "") for i, u, h in rows)
    files = warc.write(pages, warc.shared_folder(spark) + "/test-warc")
    for size in (23, 1000, 1 << 22):
        assert Counter(map(tuple, warc.read(files, size).collect())) == want
    assert warc.list_files(spark, warc.shared_folder(spark) + "/test-warc").count() == 1
    assert warc.round_trip(pages.limit(0)).count() == 0
    start = np.array([0, 10, 15, 20, 40])
    assert warc.reached(start, np.array([10, 20, 40, 99, 50])).tolist() == [True, True, False, True, False]


def test_warc_urls(spark):
    long = "data:text/html," + "é/x" * 30_000
    rows = [(1, "http://a", "x"), (2, long, "y" * 300), (3, "", "z"), (4, " blank ", ""), (5, "two\r\n\r\nlines%20\u2003", "WARC/1.1\r\nA: "), (6, "http://b", "end")]
    files = warc.write(spark.createDataFrame(rows, "page_id bigint, url string, html string").coalesce(1), warc.shared_folder(spark) + "/test-urls")
    for size in (1000, 1 << 22):
        assert sorted(map(tuple, warc.read(files, size).collect())) == rows
    whole = b"".join(warc.record(*r) for r in rows)
    for broken in (whole[:-9], whole + b"more", whole[3:]):
        with open(f"{warc.shared_folder(spark)}/broken.warc", "wb") as f:
            f.write(broken)
        with pytest.raises(Exception, match="the file ends at|no record begins"):
            warc.read(spark.createDataFrame([(f.name, len(broken))], "path string, size bigint"), 1000).collect()


def test_licenses(spark, docs, empty):
    texts = license_scan.TEMPLATES
    names = list(texts)
    rows = [(i, prose(50) + "\n" + t + "\n" + prose(30)) for i, t in enumerate(texts.values())]
    rows += [(600 + i, prose(10) + " " + " ".join(t.split()[:-1]) + " " + prose(5)) for i, t in enumerate(texts.values()) if len(t.split()) > 24] + EDGE
    other = {1000: "This work is licensed under the terms that are given in the general part of version 3.", 1001: "Licensed under CC BY-XY 4.0.", 1002: "The License of the software is free and the copyright notice is above.", 1003: prose(400)}
    got = {}
    for r in license_scan.scan(frame(spark, rows + list(other.items()))).collect():
        got.setdefault(r.doc_id, {})[r.license] = r.containment
    # Every whole template is found, and so are the long ones without their last word.
    for i, n in enumerate(names):
        assert got[i][n] == 1.0, n
        assert 600 + i not in got or n in got[600 + i], n
    assert sum(600 + i in got for i in range(len(names))) == sum(len(t.split()) > 24 for t in texts.values())
    # Nothing else is, but what the text also holds to the required share.
    for d, found in got.items():
        share = license_scan.brute(dict(rows + list(other.items()))[d])
        for n, c in found.items():
            assert share[n] >= c - 1e-9 and c >= license_scan.CONTAINMENT, (d, n)
    extra = sum(len(f) for f in got.values()) - len(got)
    assert extra <= 4 and not set(got) & set(other), {d: f for d, f in got.items() if len(f) > 1}
    for version in ("2", "3"):
        one = license_scan.scan(frame(spark, [(1, texts[f"GPL-{version}.0-notice"]), (2, texts[f"GPL-{version}.0-or-later"])])).collect()
        assert {(r.doc_id, r.license) for r in one} == {(1, f"GPL-{version}.0-notice"), (2, f"GPL-{version}.0-or-later")}
    assert license_scan.scan(docs).count() == 0 and license_scan.scan(empty).count() == 0
    assert license_scan.collision(0.5) > 0.98


def test_neighbours(spark):
    rng = np.random.default_rng(4)
    centres = rng.normal(size=(12, 16))
    x = np.concatenate([c + 0.3 * rng.normal(size=(90, 16)) for c in centres]).astype(np.float32)
    rows = [(i, v.tolist(), 1) for i, v in enumerate(x)] + [(5000, None, 1), (None, x[0].tolist(), 1), (5001, [1.0], 1), (5002, [float("nan")] * 16, 1), (5003, x[3].tolist(), 1), (3, x[3].tolist(), 1)]
    got = defaultdict(list)
    table = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, list int")
    for r in nearest.neighbours(table, k=10, list_size=32).orderBy("vec_id", "rank").collect():
        got[r.vec_id].append(r.neighbour_id)
    ids = np.array([*range(len(x)), 5003])
    full = np.concatenate((x, x[3:4]))
    d = nearest.distances(full, full)
    np.fill_diagonal(d, np.inf)
    recall = np.mean([len(set(got[i]) & set(ids[np.argsort(d[j], kind="stable")[:10]].tolist())) / 10 for j, i in enumerate(ids.tolist())])
    assert recall > 0.95 and got[3][0] == 5003 and set(got) == set(ids.tolist())
    assert nearest.neighbours(table.limit(0)).count() == 0 and nearest.neighbours(table.where("vec_id = 7")).count() == 0


def test_neighbours_without_clusters(spark):
    """Hundreds of lists, nearly all within the ratio: none of them may be cut."""
    x = np.random.default_rng(6).normal(size=(4000, 48)).astype(np.float32)
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id bigint, embedding array<float>")
    got = defaultdict(set)
    for r in nearest.neighbours(table, k=10, list_size=8).collect():
        got[r.vec_id].add(r.neighbour_id)
    d = nearest.distances(x, x)
    np.fill_diagonal(d, np.inf)
    near = np.argsort(d, axis=1, kind="stable")[:, :10]
    assert np.mean([len(got[i] & set(near[i].tolist())) / 10 for i in range(len(x))]) > 0.99


def test_search(spark, tmp_path):
    """Every 50th vector against all of them, with and without clusters; nothing else is asked, all vectors are answers, and each query gets all k."""
    rng = np.random.default_rng(4)
    loose = rng.normal(size=(6000, 24)).astype(np.float32)
    tight = (rng.normal(size=(40, 24))[rng.integers(0, 40, 6000)] + 0.2 * rng.normal(size=(6000, 24))).astype(np.float32)
    odd = [(50000, None, 1), (None, loose[0].tolist(), 1), (50050, [1.0], 1), (50100, [float("nan")] * 24, 1)]
    for x, n, size in ((loose, 6000, 16), (tight, 6000, 16), (loose, 6000, 96), (loose, 200, 96), (loose, 7, 96)):
        rows = [(i - 100, v.tolist(), 1) for i, v in enumerate(x[:n])] + [(9999, x[3].tolist(), 1), (3 - 100, x[3].tolist(), 1), (10000, x[3].tolist(), 1)]
        table = spark.createDataFrame(rows + odd, "vec_id bigint, embedding array<float>, list int")
        table.write.parquet(f"{tmp_path}/embeddings.parquet", mode="overwrite")
        got = defaultdict(list)
        for r in (queries.op3_nearest_neighbours(spark, str(tmp_path)) if size == 96 else nearest.search(table, list_size=size)).orderBy("vec_id", "rank").collect():
            got[r.vec_id].append((r.neighbour_id, r.distance))
        ids = np.array([*range(-100, n - 100), 9999, 10000])
        full = np.concatenate((x[:n], x[3:4], x[3:4]))
        asked = [i for i in ids.tolist() if i % 50 == 0]
        assert set(got) == set(asked)
        d = nearest.distances(full, full)
        np.fill_diagonal(d, np.inf)
        at = {i: j for j, i in enumerate(ids.tolist())}
        near = {i: set(ids[np.argsort(d[at[i]], kind="stable")[: min(10, n + 1)]].tolist()) for i in asked}
        found = np.mean([len(near[i] & {o for o, _ in got[i]}) / len(near[i]) for i in asked])
        assert found >= (0.9 if n > 7 else 1), (found, n, size)
        assert got[10000][:2] == [(-97, 0.0), (9999, 0.0)] and all(len(got[i]) == min(10, n + 1) and i not in dict(got[i]) for i in asked)
        assert all(abs(x - np.sqrt(((full[at[i]].astype(float) - full[at[o]]) ** 2).sum())) < 1e-6 for i in asked for o, x in got[i])
    assert nearest.search(table.limit(0)).count() == 0 and nearest.search(table.where("vec_id = -50")).count() == 0


def test_pipeline(spark, tmp_path, docs):
    rng = random.Random(8)
    toxic = [(3000 + i, prose(50, rng) + (" scumword " + prose(20, rng) if i % 4 == 0 else "")) for i in range(200)]
    leak = prose(40, rng)
    rows = ROWS + EDGE + toxic + [(9000, prose(30, rng) + "\n" + leak + "\n" + prose(20, rng))]
    frame(spark, rows).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, int("scumword" in t), 1) for i, t in toxic], "doc_id bigint, toxic int, quality int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, leak)], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = {r.doc_id: tuple(r.ids) if r.ids is not None else None for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    left = [(i, t) for i, t in rows if t is None or "scumword" not in t]
    gone = defaultdict(set)
    for d, n, *_ in fuzzy_lines([(i, t) for i, t in left if i is not None and t is not None]):
        gone[d].add(n)
    left = [(i, t if i not in gone or t is None else "\n".join(x for n, x in enumerate(t.split("\n")) if n not in gone[i])) for i, t in left]
    left = [(i, t) for i, t in left if i not in gone or t is None or t.strip()]
    sets = {i: s for i, t in left if i is not None and t is not None and (s := sets_of(t))}
    root = {i: i for i in sets}
    for a in sorted(sets):
        for b in sorted(sets):
            if a < b and len(sets[a] & sets[b]) >= ngram_join.THRESHOLD * len(sets[a] | sets[b]):
                ra, rb = root[a], root[b]
                root = {k: min(ra, rb) if v in (ra, rb) else v for k, v in root.items()}
    left = [(i, t) for i, t in left if root.get(i, i) == i and i != 9000]
    lib = sentencepiece_scan.pieces(sentencepiece_scan.default_model()).lib
    assert got == {i: None if t is None else tuple(lib.encode(t)) for i, t in left}
