"""Token counts: batch encoding inside an Arrow function that returns lengths only.

Method. The texts of a task are cut into batches of equal bytes. Every text is split at safe boundaries, its runs of
ASCII white space: the tokenizer's pre-tokenisation never joins characters across white space, and neither do its
normalisation (NFC composes nothing with a blank) nor its special strings (they hold no blank). A segment of more than ``LONG``
bytes is split again before ASCII digits, which are always tokens' starts, and between a Latin letter and a mark other than an apostrophe.
The segments of a batch that are new to the worker go to the library as one ``encode_batch`` call; a cache bounded in entries and in bytes of
an entry keeps their lengths; a text's length is the sum over its segments. Very long texts need no more memory than their segments.

Scale. Map-only: no shuffle, no broadcast; tokenizer loaded once per worker; memory bounded by batch bytes and cache size. A run of letters alone
that is longer than ``LONG`` has no safe boundary and is one call of the library.

Defined results. Null or empty text: 0 bytes, 0 tokens, not over the limit. Repeated rows: one result each. Empty table: no
rows. Extra input columns are not read and not returned, whatever their names.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import BoundedCache, by_bytes, claim, texts_of

CACHE_ENTRIES = 800_000
#: Bytes of a segment beyond which it is split at further boundaries.
LONG = 1024
_inner = re.compile(rb"(?=[0-9])|(?<=[A-Za-z])(?=[,.;:!?/=&%_()-])")
_counters: dict[str, "SegmentCounter"] = {}


class SegmentCounter:
    """Counts tokens of texts by the distinct segments between runs of white space."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.long: dict[bytes, int] = {}
        self.cache = BoundedCache(CACHE_ENTRIES, lambda word: self.long[word])

    @classmethod
    def of(cls, path: str) -> "SegmentCounter":
        if path not in _counters:
            _counters[path] = cls(path)
        return _counters[path]

    @staticmethod
    def segments(text: bytes) -> list[bytes]:
        words = text.split()
        if len(text) > LONG and any(len(word) > LONG for word in words):
            words = [part for word in words for part in (_inner.split(word) if len(word) > LONG else (word,)) if part]
        return words

    def count(self, texts: list[str]) -> tuple[list[int], list[int]]:
        """Bytes and tokens of each text."""
        raw = [text.encode() for text in texts]
        # The normaliser lower-cases anyway, and folding first makes more segments equal; special strings are matched before
        # it and in their own case, so texts that may hold one keep theirs.
        split = [self.segments(text if b"<|" in text else text.lower()) for text in raw]
        claim(f"token counts {id(self)}", self.cache.clear)
        self.cache.room()
        self.long = {}
        new = [word for word in set(chain.from_iterable(split)) if word not in self.cache]
        for at in range(0, len(new), 8192):
            words = new[at : at + 8192]
            encoded = self.tokenizer.encode_batch_fast([word.decode() for word in words], add_special_tokens=False)
            for word, n in zip(words, map(len, encoded)):
                (self.cache if len(word) <= BoundedCache.LONG_KEY else self.long)[word] = n
        return [len(text) for text in raw], [sum(map(self.cache.__getitem__, words)) for words in split]


def token_counts(docs: DataFrame, tokenizer: str, limit: int = 2048, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, n_bytes, n_tokens, over_limit`` for every row; ``tokenizer`` is the path of a ``tokenizers`` JSON file."""
    source = texts_of(docs, id_col, text_col)
    schema = T.StructType(
        [
            source.schema[0],
            T.StructField("n_bytes", T.LongType(), False),
            T.StructField("n_tokens", T.LongType(), False),
            T.StructField("over_limit", T.BooleanType(), False),
        ]
    )

    def lengths(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = SegmentCounter.of(tokenizer)
        for batch in by_bytes(batches):
            n_bytes, n_tokens = counter.count(batch.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n_bytes, pa.int64()), pa.array(n_tokens, pa.int64()), pa.array([n > limit for n in n_tokens], pa.bool_())],
                names=[id_col, "n_bytes", "n_tokens", "over_limit"],
            )

    return source.mapInArrow(lengths, schema)
