"""The query's model is trained by more gradient updates than the one that follows the starting weights."""

import numpy as np
import pytest


def _documents(spark, folder):
    rnd = np.random.default_rng(4)
    words = ["the", "of", "rain", "falls", "on", "hills", "and", "x1", "river", "runs"]
    after = {w: rnd.choice(words, 2) for w in words}
    rows = []
    for i in range(120):
        text = [str(rnd.choice(words))]
        for _ in range(40):
            text.append(str(rnd.choice(after[text[-1]])))
        rows.append((i, " ".join(text)))
    spark.createDataFrame(rows, "doc_id long, text string").repartition(3).write.parquet(f"{folder}/documents.parquet")


def test_each_update_fits_the_training_texts_better(spark, tmp_path, monkeypatch):
    pytest.importorskip("geoaddress._tokenizer_assets")
    from geoaddress.llm import lm, queries

    _documents(spark, str(tmp_path))
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    made = []
    monkeypatch.setattr(lm, "step", lambda *a, step=lm.step: made.append(1) or step(*a))

    def fit(rows):
        return sum(r.score for r in rows if not r.held_out)

    one, two = (fit(lm.score(docs, passes=n).collect()) for n in (1, 2))
    assert two > one
    made.clear()
    own = queries.op9_lm_scoring(spark, str(tmp_path)).collect()
    # The query goes on after the first update.
    assert len(made) >= 2 and fit(own) > one + (two - one) / 2
