"""Longest common subsequences of many pairs at once."""

import random

import pyarrow as pa
import pytest

from geoaddress.functions import text


@pytest.mark.parametrize("begin", ["", "one province, one city "])
@pytest.mark.parametrize("letters", ["x", "ab ", "ab\x01\x7fé\U0001f600\U0010ffff", "".join(chr(0x4E00 + i) for i in range(400))])
def test_many_pairs_at_once(monkeypatch, letters, begin):
    r = random.Random(3)
    # Rows of one word of 64 bits and of several, and texts that are too long for them.
    make = lambda: begin + "".join(r.choice(letters) for _ in range(r.choice([0, 1, 5, 30, 63, 64, 65, 80, 128, 129, 200, 256, 300])))
    pairs = [(make(), make()) for _ in range(400)]
    want = [text.common_subsequence(a, b) for a, b in pairs]
    calls = []
    monkeypatch.setattr(text, "common_subsequence", lambda a, b, one=text.common_subsequence: calls.append(1) or one(a, b))
    assert text.common_subsequences([a for a, _ in pairs], [b for _, b in pairs]).tolist() == want
    # A pair is compared by itself only where it has a long text.
    assert len(calls) == sum(len(a) > text.SHORT or len(b) > text.SHORT for a, b in pairs)
    assert text.common_subsequences([], []).tolist() == []


def test_each_text_of_a_batch_is_taken_over_once(monkeypatch):
    seen = []
    monkeypatch.setattr(text, "_codes", lambda a, b, codes=text._codes: seen.append((len(a), len(b))) or codes(a, b))
    a, b = pa.array(["ab", None, "abc"] * 50), pa.array(["abd"] * 150)
    for run, want in ((text._common_runs, [2, 0, 2]), (text._common_subsequences, [2, 0, 2])):
        assert [x.to_pylist() for x in run(iter([(a, b)]))] == [want * 50]
    assert seen == [(3, 1)] * 2
