"""The language model against a plain twin: counts, start, gradient updates and scores, token by token."""

import zlib
from collections import defaultdict
from math import exp, log, log10

import numpy as np
import pytest
import xxhash

pytest.importorskip("geoaddress._tokenizer_assets")

WORD = (1 << 64) - 1


def _texts():
    rnd = np.random.default_rng(3)
    words = ["the", "of", "rain", "falls", "on", "Plain,", "hills.", "and", "x1", "é", "w" * 90, "river", "runs"]
    pairs = {w: rnd.choice(words, 3) for w in words}
    out = [None, "", "one", "one", " \n "]
    for _ in range(60):
        text = [rnd.choice(words)]
        for _ in range(int(rnd.integers(1, 40))):
            text.append(rnd.choice(pairs[text[-1]]))
        out.append(" ".join(text))
    return out


def _twin(rows):
    """Scores by (id, text) of ``rows``, one update; every step is a loop over tokens."""
    from geoaddress.llm import lm

    odd = [int(x) for x in lm._odd]
    tokens = {i: [*(t or "").encode().lower().split(), b""] for i, (_, t) in enumerate(rows)}
    learn = {i: zlib.crc32(str(d).encode()) % 5 != 1 for i, (d, _) in enumerate(rows)}
    name = lambda w: xxhash.xxh3_64_intdigest(w) if w else lm.END_HASH
    kind = lambda w: lm.word_class(w) if w else lm.END_CLASS
    slot = lambda w: name(w) >> 20 & (lm.SLOTS - 1)
    counts = defaultdict(int)
    for i, ws in tokens.items():
        for w in ws if learn[i] else ():
            counts[w] += 1
    bits = min(lm.MOST_BITS, max(lm.LEAST_BITS, (len(counts) // lm.WORDS_A_ROW).bit_length()))

    def row(x):
        x &= WORD
        return ((x ^ x >> 31) * odd[5] & WORD) >> (64 - bits)

    def features(ws, at):
        one, two = (ws[at - k] if at >= k else b"" for k in (1, 2))
        k, h1, h2 = kind(ws[at]), name(one), name(two)
        first = [row(h1 * odd[0]), row(h2 * odd[1]), row(h1 * odd[2] + h2 * odd[3]), row((kind(one) * lm.CLASSES + kind(two) + 1) * odd[4])]
        return first, [row((h1 + k * odd[4]) * odd[0]), row((h2 + k * odd[5]) * odd[1])]

    n = [[0.5] * lm.SLOTS for _ in range(lm.CLASSES)]
    for w, c in counts.items():
        n[kind(w)][slot(w)] += c
    total = sum(map(sum, n))
    class_prior = [sum(x) / total for x in n]
    slot_prior = [[y / sum(x) for y in x] for x in n]
    seen, by_class = (defaultdict(lambda: [0.0] * lm.CLASSES) for _ in range(2)), defaultdict(lambda: [0.0] * lm.CLASSES)
    seen = list(seen)
    for i, ws in tokens.items():
        for at, w in enumerate(ws if learn[i] else ()):
            a, b = features(ws, at)
            for r in a:
                seen[0][r][kind(w)] += 1
            for r in b:
                seen[1][r][slot(w)] += 1
                by_class[r][kind(w)] += 1
    weights = [defaultdict(lambda: [0.0] * lm.CLASSES) for _ in range(2)]
    for table in (0, 1):
        for r, x in seen[table].items():
            m = sum(x)
            prior = [m * p for p in class_prior] if table == 0 else [sum(by_class[r][k] * slot_prior[k][s] for k in range(lm.CLASSES)) for s in range(lm.SLOTS)]
            weights[table][r] = [lm.SHARE * log((x[c] + lm.SMOOTH * prior[c] / m) / (prior[c] + lm.SMOOTH * prior[c] / m)) for c in range(lm.CLASSES)]

    def shares(ws, at):
        out = []
        for table, (rows_, bias) in enumerate(zip(features(ws, at), (class_prior, slot_prior[kind(ws[at])]))):
            z = [exp(sum(weights[table][r][c] for r in rows_) + log(bias[c])) for c in range(lm.CLASSES)]
            out.append([x / sum(z) for x in z])
        return out

    likely = [defaultdict(lambda: [0.0] * lm.CLASSES) for _ in range(2)]
    for i, ws in tokens.items():
        for at in range(len(ws) if learn[i] else 0):
            for table, (rows_, p) in enumerate(zip(features(ws, at), shares(ws, at))):
                for r in rows_:
                    for c in range(lm.CLASSES):
                        likely[table][r][c] += p[c]
    for table in (0, 1):
        for r, x in seen[table].items():
            for c in range(lm.CLASSES):
                weights[table][r][c] += lm.STEP * (x[c] - likely[table][r][c]) / (max(x[c], likely[table][r][c]) + lm.DAMP)
    cells, distinct = defaultdict(int), defaultdict(int)
    for w, c in counts.items():
        cells[kind(w), slot(w)] += c
        distinct[kind(w), slot(w)] += 1
    out = {}
    for i, ws in tokens.items():
        value = 0.0
        for at, w in enumerate(ws):
            p, q = shares(ws, at)
            cell = kind(w), slot(w)
            value += log10(p[cell[0]]) + log10(q[cell[1]]) + log10((counts.get(w, 0) + 0.5) / (cells[cell] + 0.5 * (distinct[cell] + 1)))
        out[rows[i][0]] = value
    return out


@pytest.fixture(scope="module")
def rows():
    return list(enumerate(_texts()))


def test_scores_are_the_twins(spark, rows, monkeypatch):
    from geoaddress.llm import lm

    want = _twin(rows)
    got = {r.doc_id: r for r in lm.score(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()}
    assert len(got) == len(rows) and all(abs(got[i].score - s) < 1e-3 * max(1, abs(s)) for i, s in want.items())
    assert sum(r.score for r in got.values()) > sum(r.base_score for r in got.values())


def test_partitions_do_not_matter(spark, rows):
    from geoaddress.llm import lm

    runs = [{r.doc_id: r.score for r in lm.score(spark.createDataFrame(rows[::d], "doc_id long, text string").repartition(p)).collect()} for p, d in ((1, 1), (7, 1), (4, -1))]
    assert runs[0].keys() == runs[1].keys() == runs[2].keys()
    assert all(abs(runs[0][i] - other[i]) < 1e-4 for other in runs[1:] for i in runs[0])


def test_windows_and_chunks_do_not_matter():
    """Contexts are the same whatever windows cut a chunk's tokens."""
    import pyarrow as pa

    from geoaddress.llm import lm

    lm.forget()
    held = [lm.numbered(t or "") for t in _texts()]
    numbers, names, kinds = lm.word_list(np.concatenate(held))
    packed = lm._packed({"id": pa.array(range(len(held))), "learn": pa.array([True] * len(held)), "n": pa.array([len(x) for x in held], pa.int64())})
    tokens = lm._packed({"low": pa.array((numbers & 0xFFFF).astype(np.uint16)), "high": pa.array((numbers >> 16).astype(np.uint16))})
    chunk = lm.Chunk(packed, tokens, lm._packed({"name": pa.array(names), "kind": pa.array(kinds)}))
    whole = list(chunk.windows(10))
    before, lm.WINDOW = lm.WINDOW, 7
    try:
        small = list(chunk.windows(10))
    finally:
        lm.WINDOW = before
    assert len(small) > 50
    for i in (2, 3, 4, 5):
        assert (np.concatenate([w[i] for w in small], -1) == np.concatenate([w[i] for w in whole], -1)).all()


def test_every_weight_moves_and_fits_better():
    from geoaddress.llm import lm

    rnd = np.random.default_rng(0)
    kind, slot = rnd.integers(0, 3, 4000).astype(np.int32), rnd.integers(0, 3, 4000).astype(np.int32)
    class_rows, slot_rows = np.stack([kind, kind + 10]), np.stack([slot + 100])
    totals = np.zeros((2, lm.CLASSES * lm.SLOTS), np.int64)
    totals[0] = np.bincount(kind * lm.SLOTS + slot, minlength=totals.shape[1])
    model = lm.Model(10, totals)
    seen = np.zeros((2, 1 << 10, lm.CLASSES))
    for table, rows_, target in ((0, class_rows, kind), (1, slot_rows, slot)):
        for r in rows_:
            np.add.at(seen[table], (r, target), 1)
    before = model.log10(class_rows, slot_rows, kind, slot).mean()
    for _ in range(30):
        likely = np.zeros_like(seen)
        for a, b, z, y in model.shares(class_rows, slot_rows, kind):
            for table, rows_, p in ((0, class_rows, z), (1, slot_rows, y)):
                for r in rows_:
                    lm._added(r[a:b], p / p.sum(1, keepdims=True), likely[table])
        lm.step(seen, likely, model)
    assert sorted(np.flatnonzero(np.abs(model.classes).sum(1))) == sorted(set(class_rows.ravel().tolist()))
    assert sorted(np.flatnonzero(np.abs(model.slots).sum(1))) == sorted(set(slot_rows.ravel().tolist()))
    after = model.log10(class_rows, slot_rows, kind, slot)
    assert before < -0.8 and after.mean() > log10(0.9)
    # A distribution: over all classes and slots the probabilities of one context sum to one.
    total = 0.0
    for c in range(lm.CLASSES):
        one = np.full(lm.SLOTS, c, np.int32)
        total += (10 ** model.log10(class_rows[:, :1].repeat(lm.SLOTS, 1), slot_rows[:, :1].repeat(lm.SLOTS, 1), one, np.arange(lm.SLOTS, dtype=np.int32))).sum()
    assert abs(total - 1) < 1e-4
    share = 10 ** model.share[0]
    assert share > 0


def test_long_words_and_hot_words_have_bounded_entries(spark):
    from geoaddress.llm import lm

    lm.forget()
    at = lm.numbered("z" * 5000 + " a " + "z" * 5000)
    assert at[0] == at[2] != at[1] and max(map(len, lm._lexicon)) <= 64
    docs = spark.createDataFrame([(i, "the " * 50) for i in range(400)], "doc_id long, text string").repartition(8)
    sent = lm.count_words(lm.chunks_of(docs), 4)
    # A word that every document has costs one number a chunk.
    assert max(len(r.counts) for r in sent.filter("counts IS NOT NULL").collect()) <= 8 * 2
    assert {r.train_tokens for r in lm.score(docs).collect()} == {51 * sum(zlib.crc32(str(i).encode()) % 5 != 1 for i in range(400))}


def test_expected_counts_are_summed_in_double():
    """A common row's sum keeps the digits that single precision loses, so that windows don't matter."""
    from geoaddress.llm import lm

    rnd = np.random.default_rng(1)
    rows, values = (rnd.random(100_000) < 0.01).astype(np.int32), rnd.random((100_000, lm.CLASSES)).astype(np.float32)
    into = np.ones((1 << 10, lm.CLASSES))
    lm._added(rows, values, into)
    for r in (0, 1, 2):
        want = 1 + values[rows == r].astype(np.float64).sum(0)
        assert np.abs(into[r] - want).max() < 1e-9 * want.max()
