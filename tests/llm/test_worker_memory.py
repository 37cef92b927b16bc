"""What Python workers keep between operators and batches."""

import pyarrow as pa
import pytest

from geoaddress.llm import common


def test_freed_memory_is_handed_back(monkeypatch):
    """After each batch, and when an operator takes over from another one, once the other's caches are empty."""
    seen, cache = [], {"a": 1}
    monkeypatch.setattr(common, "hand_back", lambda: seen.append(len(cache)))
    monkeypatch.setattr(common, "_caches", {})
    monkeypatch.setattr(common, "_holder", "")
    batch = pa.RecordBatch.from_arrays([pa.array([1, 2, 3]), pa.array(["x" * 10, None, "y"])], names=["id", "text"])
    slices = [x.num_rows for x in common.by_bytes(iter([batch, batch]), limit=5)]
    assert slices == [1, 2, 1, 2] and seen == [1, 1]
    common.claim("one", cache.clear)
    seen.clear()
    common.claim("two", dict)
    assert seen == [0]
    common.claim("two", dict)
    assert seen == [0]


def test_small_caches_give_the_same_ids():
    tokenizers, public = pytest.importorskip("tokenizers"), pytest.importorskip("geoaddress._tokenizer_assets")
    from geoaddress.llm.bpe import BpeCoder

    path = public.path("byte_bpe_50k.json")
    few, many = BpeCoder.of(path, 8), BpeCoder.of(path)
    assert few is not many and few.inner.most == 8 < many.inner.most
    library = tokenizers.Tokenizer.from_file(path)
    for at in range(4):
        texts = [f"word{i} {i * at} it's  two\nlines, na\u00efve<|endoftext|>x" for i in range(30)]
        want = [library.encode(t, add_special_tokens=False).ids for t in texts]
        assert [list(memoryview(x).cast("I")) for x in few.encode(texts)] == want == [list(memoryview(x).cast("I")) for x in many.encode(texts)]


def test_pipeline_packs_with_small_caches(monkeypatch):
    pipeline = pytest.importorskip("corpus_pipeline")
    pytest.importorskip("geoaddress._tokenizer_assets")
    got = {}
    monkeypatch.setattr(pipeline.packing, "pack", lambda docs, path, **more: got.update(more))
    pipeline.pack_sequences(None, None, "")
    assert got["entries"] <= 1 << 17
