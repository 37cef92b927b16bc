"""What the driver holds while the Jaccard join runs."""

import numpy as np

from geoaddress.llm import jaccard_join as jj
from geoaddress.operators import components as comps


def test_no_join_is_broadcast(spark, monkeypatch):
    """Also not where statistics would choose it: each table is built in the driver's heap."""
    plans = []

    def noted(df, *_):
        out = df.checkpoint()
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return out

    monkeypatch.setattr(comps, "reliable", noted)
    monkeypatch.setattr(jj, "cut", noted)
    texts = [f"w{i // 3} " + " ".join(f"x{i // 3}y{j}" for j in range(40)) + f" z{i % 3}" for i in range(60)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    out = jj.jaccard_join(docs)
    rows = {r[0]: (r[2], r[3]) for r in out.collect()}
    plans.append(out._jdf.queryExecution().executedPlan().toString())
    assert rows == {i: (i // 3 * 3, 2) for i in range(60)}
    assert not [p for p in plans if "BroadcastHashJoin" in p]


def test_bitmap_of_slices():
    """Slices of whole bytes, of parts of a byte, and slices that share a bit."""
    rng = np.random.default_rng(5)
    for bits in (6, jj.BITS - 2, jj.BITS, jj.BITS + 1):
        parts, room = 1 << bits, 1 << max(0, jj.BITS - bits)
        rows, want = [], np.zeros(1 << jj.BITS, bool)
        for part in rng.choice(parts, 40, replace=False).tolist():
            local = np.unique(rng.integers(0, room, 50)).astype(np.uint32)
            rows.append((part, local.tobytes()))
            want[((part << (jj.BITS - bits)) + local.astype(np.int64)) if bits <= jj.BITS else part >> (bits - jj.BITS)] = True
        assert np.array_equal(jj._bitmap(rows, parts), np.packbits(want))
