"""The corpus pipeline as a whole: stage by stage against plain twins, and on odd, empty and wide tables."""

import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest

P = pytest.importorskip("geoaddress._tokenizer_assets")
pipeline = pytest.importorskip("corpus_pipeline")


def _tables(spark, folder, rows, schema="doc_id long, text string, lang string, source string, n_chars long"):
    docs = spark.createDataFrame(rows, schema)
    docs.repartition(3).write.parquet(f"{folder}/documents.parquet")
    ids = sorted({r[0] for r in rows if r[0] is not None})
    labels = [(i, int(not (dict((r[0], r[1]) for r in rows)[i] or "").startswith("$$")), 0) for i in ids]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return docs


def _rows():
    rnd = random.Random(11)
    words = [f"w{i}" for i in range(400)]

    def prose(n):
        return " ".join(rnd.choice(words) for _ in range(n)) + "."

    base = prose(200)
    texts = [None, "", "one word", base, base, base.replace(" ", "  "), prose(3000), prose(40) + " password = 'hunter2hunter2' " + prose(20)]
    texts += [base.replace(f" {w} ", " other ", 1) for w in base.split()[20:24]]
    texts += [prose(rnd.randint(30, 300)) for _ in range(60)]
    texts += ["$$ " + " ".join(rnd.choice("!!! ### %%% &&&".split()) for _ in range(rnd.randint(20, 60))) for _ in range(50)]
    rows = [(i, t, "en", "s", None if t is None else len(t)) for i, t in enumerate(texts)]
    return [*rows, rows[10], (None, prose(50), None, None, None)]


def _stages(spark, folder):
    """What each stage made, through the stage functions themselves."""
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    out = []
    for name, stage in pipeline.STAGES:
        docs = stage(spark, docs, folder)
        docs.write.parquet(f"{folder}/out-{name}")
        docs = spark.read.parquet(f"{folder}/out-{name}")
        out.append((name, docs))
    return out


def test_every_stage_against_a_plain_twin(spark, tmp_path):
    from tokenizers import Tokenizer

    from geoaddress.llm import quality
    from geoaddress.llm.secrets import RULES

    rows = _rows()
    docs = _tables(spark, tmp_path.as_uri(), rows)
    stages = _stages(spark, tmp_path.as_uri())
    assert [n for n, _ in stages] == ["quality_classifier", "exact_dedup", "ngram_jaccard_join", "secret_scan", "packing"]
    for _, df in stages[:-1]:
        assert df.columns == docs.columns
    kept = [Counter(tuple(r) for r in df.collect()) for _, df in stages[:-1]]
    before = Counter(rows)
    # 1. Rows whose score reaches the threshold; junk goes, prose stays.
    model = quality.train(docs, spark.read.parquet(f"{tmp_path.as_uri()}/labels.parquet"))
    assert kept[0] == Counter({r: n for r, n in before.items() if model.score(quality.features(r[1] or "")) >= 0.3})
    assert not any((r[1] or "").startswith("$$") for r in kept[0]) and all(r in kept[0] for r in rows if r[1] and not r[1].startswith("$$"))
    # 2. One id of each text without white space: the longest, then the smallest id.
    best = {}
    for r in kept[0]:
        key = re.sub(r"[ \t-\r]+", "", r[1] or "")
        rank = (-len(r[1] or ""), r[0] is None, r[0] or 0)
        best[key] = min(best.get(key, (rank, r)), (rank, r), key=lambda x: x[0])
    assert kept[1] == Counter({r: kept[0][r] for _, r in best.values()})
    # 3. The smallest id of each group of documents that share three quarters of their shingles.
    left = list(kept[1])
    sets = []
    for r in left:
        w = (r[1] or "").lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    top = list(range(len(left)))

    def find(i):
        while top[i] != i:
            i = top[i]
        return i

    for i in range(len(left)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]):
                top[find(i)] = find(j)
    least = {}
    for i, r in enumerate(left):
        least.setdefault(find(i), []).append(r)
    assert kept[2] == Counter({min(g, key=lambda r: (r[0] is None, r[0] or 0)): kept[1][min(g, key=lambda r: (r[0] is None, r[0] or 0))] for g in least.values()})
    assert sum(kept[2].values()) < sum(kept[1].values()) < sum(kept[0].values())
    # 4. No rule matches any more, and other texts are as they were.
    assert all(r in kept[2] for r in kept[3] if "[assign]" not in (r[1] or "")) and any("[assign]" in (r[1] or "") for r in kept[3])
    assert not any(re.search(rule.pattern, r[1] or "") for r in kept[3] for rule in RULES) and sum(kept[3].values()) == sum(kept[2].values())
    # 5. Every id of every document in one piece, and run() gives the same rows.
    library = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    pieces = stages[-1][1].collect()
    for r, _ in kept[3].items():
        ids = np.array([*library.encode(r[1] or "", add_special_tokens=False).ids, 0], "<u4")
        own = sorted((p for p in pieces if p.doc_id == r[0]), key=lambda p: p.start)
        assert sum(p.length for p in own) == len(ids) * kept[3][r]
        assert all(zlib.crc32(ids[p.start : p.start + p.length].tobytes()) == p.ids_crc32 for p in own)
    whole = pipeline.run(spark, tmp_path.as_uri()).collect()
    assert Counter((p.doc_id, p.start, p.length) for p in whole) and Counter(p.doc_id for p in whole).keys() == Counter(p.doc_id for p in pieces).keys()
    assert sum(p.length for p in whole) == sum(p.length for p in pieces)


def test_empty_tables(spark, tmp_path):
    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    assert pipeline.run(spark, str(tmp_path)).count() == 0


def test_extra_columns_with_clashing_names(spark, tmp_path):
    names = "doc_id long, text string, _keeper string, _digest string, _blob string, _spans string, n long, id long, block int"
    rows = [(i, f"some plain text number {i} of the table with words {i * 7}", "a", "b", "c", "d", 1, 2, 3) for i in range(20)]
    _tables(spark, str(tmp_path), rows, names)
    for name, df in _stages(spark, str(tmp_path))[:-1]:
        assert df.columns == [x.split()[0] for x in names.split(", ")] and df.count() == 20, name
