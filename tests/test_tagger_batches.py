"""The tagger's work on many rows at once, against loops over rows and over all tag sequences."""

from itertools import product

import numpy as np

from geoaddress.operators.tagger import crf


def test_gradients_and_paths_of_many_rows(monkeypatch):
    rnd = np.random.default_rng(6)
    monkeypatch.setattr(crf, "T", 3)
    move, start = rnd.normal(size=(3, 3)), rnd.normal(size=3)
    for n in (1, 2, 4):
        unary, gold = rnd.normal(size=(5, n, 3)), rnd.integers(0, 3, (5, n))
        value = lambda u, p: start[p[0]] + sum(u[i, t] for i, t in enumerate(p)) + sum(move[x, y] for x, y in zip(p, p[1:]))
        likelihood, gu, gm, gs = crf.chain_gradients(unary, move, start, gold)
        want_move, want_start, paths = np.zeros((3, 3)), np.zeros(3), list(product(range(3), repeat=n))
        for u, g, one, d in zip(unary, gold.tolist(), likelihood, gu):
            p = np.exp([value(u, x) for x in paths])
            assert abs(one - (value(u, g) - np.log(p.sum()))) < 1e-9
            want = np.zeros((n, 3))
            for x, share in [*zip(paths, -p / p.sum()), (g, 1.0)]:
                want_start[x[0]] += share
                for i, t in enumerate(x):
                    want[i, t] += share
                for a, b in zip(x, x[1:]):
                    want_move[a, b] += share
            assert np.abs(d - want).max() < 1e-9
        assert np.abs(gm - want_move).max() < 1e-9 and np.abs(gs - want_start).max() < 1e-9
        assert crf.best_paths(unary, move, start).tolist() == [list(max(paths, key=lambda x: value(u, x))) for u in unary]


def test_rows_are_met_by_length(monkeypatch):
    monkeypatch.setattr(crf, "HELD", crf.T * crf.T * 6)
    sizes = np.array([3, 0, 2, 3, 3, 7, 0])
    groups = [x.tolist() for x in crf.of_length(sizes)]
    assert sorted(sum(groups, [])) == list(range(7)) and all(len(set(sizes[x])) == 1 and len(x) * max(1, sizes[x[0]]) <= 7 for x in groups)
    assert list(crf.of_length(np.empty(0, np.int64))) == []


def test_tagger_of_mixed_lengths(spark):
    """Trained from one partition; texts without tokens are tagged too."""
    rows = [(i, [f"city{i % 5}", "road", str(i)][: 3 - i % 2], ["B-CITY", "B-ROAD", "I-ROAD"][: 3 - i % 2]) for i in range(60)]
    kinds = [t for t in crf.TAGS if t.startswith("B-")]
    rows = [(i, x, [{"B-CITY": kinds[0], "B-ROAD": kinds[1], "I-ROAD": "O"}[t] for t in y]) for i, x, y in rows]
    tagged = spark.createDataFrame(rows, "addr_id long, tokens array<string>, tags array<string>").coalesce(1)
    model = crf.fit(tagged, epochs=4)
    texts = tagged.unionByName(spark.createDataFrame([(99, [], []), (100, None, None)], tagged.schema))
    found = {r.addr_id: r.tags for r in model.tag(texts).collect()}
    assert found == {i: y for i, _, y in rows} | {99: [], 100: []}
