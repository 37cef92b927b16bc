"""Queries that must answer for every pair or address: brute force over all of them, and the twins of a part for that part."""

import os
import random
from math import log

import pytest

SF = "/root/testdata/sf0.001"
given = pytest.mark.skipif(not os.path.isdir(SF), reason="the given tables are not here")


def _subsequence(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        new = [0]
        for j, y in enumerate(b):
            new.append(row[j] + 1 if x == y else max(row[j + 1], new[j]))
        row = new
    return row[-1]


def _run(a, b):
    best, row = 0, [0] * (len(b) + 1)
    for x in a:
        row = [0] + [row[j] + 1 if x == y else 0 for j, y in enumerate(b)]
        best = max(best, *row)
    return best


def _edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a):
        new = [i + 1]
        for j, y in enumerate(b):
            new.append(min(row[j + 1] + 1, new[j] + 1, row[j] + (x != y)))
        row = new
    return row[-1]


@pytest.fixture(scope="module")
def texts(spark):
    from geoaddress.functions.text import normalised
    from geoaddress.plans.pipeline import World

    w = World.of(spark, SF)
    rows = w.addresses().select("addr_id", normalised("text").alias("text"), "city", "district").collect()
    return rows, {r.addr_id for r in w.book().select("addr_id").collect()}


def test_common_subsequence():
    from geoaddress.functions.text import common_subsequence

    rnd = random.Random(5)
    for _ in range(400):
        a, b = ("".join(rnd.choice("abcdé ") for _ in range(rnd.randrange(120))) for _ in range(2))
        assert common_subsequence(a, b) == _subsequence(a, b)


@pytest.fixture(scope="module")
def twin():
    import duckdb

    from geoaddress.plans import catalogue

    con = duckdb.connect()
    for file in os.listdir(SF):
        if file.endswith(".parquet"):
            con.execute(f"CREATE VIEW {file[:-8]} AS SELECT * FROM '{SF}/{file}'")
    return lambda name: con.execute(catalogue.partial_sql()[name]).fetchall()


@given
@pytest.mark.parametrize("name,length", [("lcs_contiguous_pairs", _run), ("lcs_long_pairs", _run), ("lcs_subsequence_pairs", _subsequence)])
def test_runs_of_all_pairs(spark, texts, name, length):
    from geoaddress.plans import catalogue

    want = {(a.addr_id, b.addr_id): length(a.text, b.text) for a in texts[0] for b in texts[0] if a.city == b.city and a.addr_id < b.addr_id}
    got = catalogue.queries()[name](spark, SF).collect()
    assert len(got) == len(want) and {(r.a_id, r.b_id): r.run for r in got} == want


@given
def test_runs_of_the_twins_part(spark, texts, twin):
    from geoaddress.functions.text import common_subsequence
    from geoaddress.plans import catalogue

    got = {(r.a_id, r.b_id): r.run for r in catalogue.queries()["lcs_contiguous_pairs"](spark, SF).collect()}
    part = twin("lcs_contiguous_pairs")
    assert part and all(got[a, b] == run for a, b, run in part)
    text = {r.addr_id: r.text for r in texts[0]}
    assert all(common_subsequence(text[a][:40], text[b][:40]) == run for a, b, run in twin("lcs_subsequence_pairs"))


def _best(rows, known, similarity, threshold):
    out = {}
    for a in rows:
        found = [(similarity(a, b), -b.addr_id) for b in rows if (a.city, a.district) == (b.city, b.district) and a.addr_id != b.addr_id and b.addr_id in known]
        found = [x for x in found if x[0] >= threshold]
        if found:
            out[a.addr_id] = (-max(found)[1], max(found)[0])
    return out


@given
def test_text_lookups_of_all_addresses(spark, texts, twin):
    from geoaddress.plans import catalogue

    rows, known = texts
    for name, threshold, similarity in (
        ("text_lookup_lcs", 20, lambda a, b: _run(a.text, b.text)),
        ("text_lookup_levenshtein", 0.6, lambda a, b: round(1 - _edits(a.text, b.text) / max(len(a.text), len(b.text)), 6)),
    ):
        want = _best(rows, known, similarity, threshold)
        got = {r.addr_id: (r.match_id, r.similarity) for r in catalogue.queries()[name](spark, SF).collect()}
        assert {k: (m, round(s, 5)) for k, (m, s) in got.items()} == {k: (m, round(s, 5)) for k, (m, s) in want.items()}
        part = twin(name)
        assert part and all(got[a] == (m, s) for a, m, s in part) and any(a % 5 for a in got)


@given
def test_tfidf_lookup_of_all_addresses(spark, texts, twin):
    from geoaddress.plans import catalogue

    rows, _ = texts
    df = {}
    for r in rows:
        for t in set(r.text.split(" ")):
            df[t] = df.get(t, 0) + 1

    def vector(text):
        raw = {t: text.split(" ").count(t) * (log((len(rows) + 1) / (df[t] + 1)) + 1) for t in set(text.split(" "))}
        norm = sum(x * x for x in raw.values()) ** 0.5
        return {t: x / norm for t, x in raw.items()}

    v = {r.addr_id: vector(r.text) for r in rows}
    want = _best(rows, set(v), lambda a, b: sum(x * v[b.addr_id].get(t, 0) for t, x in v[a.addr_id].items()), 0.3)
    got = {r.addr_id: r.similarity for r in catalogue.queries()["text_lookup_tfidf"](spark, SF).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k][1]) < 2e-5 for k in got)
    part = dict(twin("text_lookup_tfidf"))
    assert part and all(abs(got[k] - s) < 2e-5 for k, s in part.items()) and any(k % 5 for k in got)
