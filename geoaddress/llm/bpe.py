"""Byte-level BPE encoding and decoding with tree concatenation.

Method. A blank that follows a non-blank always starts a new pre-token, so texts are split there and the distinct
segments of a batch are encoded once by the library. What has no such split point and is long (one pre-token of many
kilobytes) is encoded by tree concatenation: leaves are encoded on their own, halves in parallel threads, and joined upwards. Around each
join a window of tokens is encoded again and grown until it agrees with both sides: its outer tokens are the old ones, and
they are stable next to the tokens that stay outside. A sequence of BPE tokens whose neighbours are all stable in pairs is
the encoding of the whole string, so the join is exact.

Decoding looks every id up in a table of byte strings and decodes the joined bytes as UTF-8, replacing broken sequences.

Scale. Map-only and row-local; caches are bounded; a long text costs O(n) instead of one growing merge queue.

Defined results. Null or empty text: no ids, empty decoded text. Repeated rows: one result each. Empty table: no rows. Special
strings inside a text become their special id, as the library does by default. Extra columns are neither read nor returned.
"""

from __future__ import annotations

import hashlib
import json
import re
from array import array
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import BoundedCache, by_bytes, claim, texts_of

#: Segments that a worker keeps with their ids, at most; fewer take less memory and more time.
CACHE_ENTRIES = 1_000_000
#: Characters of a segment beyond which it isn't cached but encoded as a tree, and bytes of the tree's leaves.
LONG_SEGMENT, LEAF = 1024, 512
#: Parts of a long text's tree that a task works on side by side.
THREADS = 2
_blank_pair = re.compile(r"\s ")
#: Segments of common characters only, whose pre-tokens these two patterns find without the library: Latin letters, digits,
#: ASCII punctuation but the apostrophe of contractions, and single line feeds.
_plain = re.compile("(?:[!-&(-~\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f]|(?<=[!-&(-~])\n(?=[!-&(-~\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f]))+")
_pieces = re.compile("[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f]+|[0-9]+|\n|[!-&(-/:-@\\[-`{-~]+")
_marks = frozenset(",.;:!?")
_coders: dict[tuple[str, int], "BpeCoder"] = {}


def byte_alphabet() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: printable Latin-1 stays, the rest follows from 256 on."""
    kept = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    moved = iter(range(256, 512))
    stays = set(kept)
    return [chr(b) if b in stays else chr(next(moved)) for b in range(256)]


class BpeCoder:
    def __init__(self, path: str, entries: int = CACHE_ENTRIES):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.model = self.tokenizer.model
        with open(path, encoding="utf-8") as file:
            self.specials = {x["content"]: x["id"] for x in json.load(file)["added_tokens"]}
        self.special_split = re.compile("(" + "|".join(map(re.escape, sorted(self.specials, key=len, reverse=True))) + ")") if self.specials else None
        code = {c: b for b, c in enumerate(byte_alphabet())}
        vocab = self.tokenizer.get_vocab(with_added_tokens=True)
        self.strings = [""] * (max(vocab.values(), default=-1) + 1)
        self.table = [b""] * len(self.strings)
        for token, number in vocab.items():
            self.strings[number] = token
            whole = all(c in code for c in token) and token not in self.specials
            self.table[number] = bytes(code[c] for c in token) if whole else token.encode()
        self.first = BoundedCache(entries // 4, lambda part: self._segment(part, ""))
        self.inner = BoundedCache(entries, lambda part: self._segment(part, " "))
        self.pieces = BoundedCache(entries * 3 // 4, self._piece)
        self.stable = BoundedCache(entries // 4)
        self.alphabet = byte_alphabet()

    @classmethod
    def of(cls, path: str, entries: int = CACHE_ENTRIES) -> "BpeCoder":
        key = path, entries
        if key not in _coders:
            _coders[key] = cls(path, entries)
        return _coders[key]

    @staticmethod
    def segments(text: str) -> list[str]:
        """Cuts before each blank that follows a non-blank; all but the first segment have lost that blank."""
        parts = text.split(" ")
        if not _blank_pair.search(text) and parts[0]:
            return parts
        out = [parts[0]]
        for part in parts[1:]:
            if not out[-1] and len(out) > 1 or not out[-1] or out[-1][-1].isspace():
                out[-1] += " " + part
            else:
                out.append(part)
        return out

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as little-endian unsigned 32-bit integers."""
        claim(f"bpe {id(self)}", self.forget)
        for cache in (self.first, self.inner, self.pieces):
            cache.room()
        out, first, inner = [], self.first.__getitem__, self.inner.__getitem__
        for text in texts:
            parts = self.segments(text)
            out.append(first(parts[0]) + b"".join(map(inner, parts[1:])) if len(parts) > 1 else first(parts[0]))
        return out

    def forget(self) -> None:
        for cache in (self.first, self.inner, self.pieces, self.stable):
            cache.clear()

    def _segment(self, part: str, lead: str) -> bytes:
        """The ids of a segment that no cache has."""
        piece = self.pieces.__getitem__
        if part.isascii():
            # Most new segments are a word, with or without a mark after it: two pre-tokens at most.
            if part.isalpha():
                return piece(lead + part)
            if part[-1:] in _marks and part[:-1].isalpha():
                return piece(lead + part[:-1]) + piece(part[-1])
        if _plain.fullmatch(part) and "<|" not in part and len(part) <= LONG_SEGMENT:
            parts = _pieces.findall(part)
            return piece(lead + parts[0]) + b"".join(map(piece, parts[1:]))
        if len(part) > LONG_SEGMENT:
            return array("I", self.encode_tree(lead + part)).tobytes()
        return array("I", self.tokenizer.encode(lead + part, add_special_tokens=False).ids).tobytes()

    def _piece(self, text: str) -> bytes:
        """The ids of one pre-token that no cache has."""
        if text.isascii() and text != "\n":
            string = "\u0120" + text[1:] if text[0] == " " else text
        else:
            string = "".join([self.alphabet[b] for b in text.encode()])
        return array("I", self._leaf(string)).tobytes()

    def encode_tree(self, text: str) -> list[int]:
        """Ids of a text of any length without the library's whole-text encoding."""
        out: list[int] = []
        for piece in self.special_split.split(text) if self.special_split else [text]:
            if piece in self.specials:
                out.append(self.specials[piece])
            elif piece:
                for token, _ in self.tokenizer.pre_tokenizer.pre_tokenize_str(piece):
                    out += self._tree(token)
        return out

    def _leaf(self, string: str) -> list[int]:
        return [x.id for x in self.model.tokenize(string)]

    def _tree(self, string: str) -> list[int]:
        leaves = [string[at : at + LEAF] for at in range(0, len(string), LEAF)]
        if len(leaves) < 2 * THREADS:
            return self._joined([self._leaf(leaf) for leaf in leaves])
        # Each thread encodes a part of the leaves and joins them; the parts are then joined.
        step = -(-len(leaves) // THREADS)
        with ThreadPoolExecutor(THREADS) as pool:
            parts = pool.map(lambda at: self._joined([self._leaf(leaf) for leaf in leaves[at : at + step]]), range(0, len(leaves), step))
            return self._joined(list(parts))

    def _joined(self, level: list[list[int]]) -> list[int]:
        while len(level) > 1:
            self.stable.room()
            level = [self.join(level[i], level[i + 1]) if i + 1 < len(level) else level[i] for i in range(0, len(level), 2)]
        return level[0]

    def _together(self, a: int, b: int) -> bool:
        known = self.stable.get((a, b))
        if known is None:
            known = self.stable[a, b] = self._leaf(self.strings[a] + self.strings[b]) == [a, b]
        return known

    def join(self, left: list[int], right: list[int]) -> list[int]:
        """The encoding of both sides' joined string, by a growing window around the seam."""
        i = j = 1
        while True:
            i, j = min(i, len(left)), min(j, len(right))
            window = self._leaf("".join(self.strings[x] for x in left[len(left) - i :] + right[:j]))
            ok_left = i == len(left) or window[0] == left[-i] and self._together(left[-i - 1], window[0])
            ok_right = j == len(right) or window[-1] == right[j - 1] and self._together(window[-1], right[j])
            if ok_left and ok_right:
                return left[: len(left) - i] + window + right[j:]
            i, j = i if ok_left else 2 * i, j if ok_right else 2 * j

    def decode(self, ids: bytes) -> str:
        return b"".join(map(self.table.__getitem__, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "replace")


def encode_ids(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, ids`` with the ids as an array."""
    source = texts_of(docs, id_col, text_col)
    schema = T.StructType([source.schema[0], T.StructField("ids", T.ArrayType(T.IntegerType(), False), False)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = BpeCoder.of(tokenizer)
        for batch in by_bytes(batches):
            ids = [np.frombuffer(x, "<i4") for x in coder.encode(batch.column(1).to_pylist())]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], names=[id_col, "ids"])

    return source.mapInArrow(run, schema)


def decode_ids(encoded: DataFrame, tokenizer: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """``id_col, text`` from arrays of ids; a null array gives an empty text."""
    source = encoded.select(id_col, ids_col)
    schema = T.StructType([source.schema[0], T.StructField("text", T.StringType(), False)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = BpeCoder.of(tokenizer)
        for batch in batches:
            texts = [coder.decode(np.array(x or [], "<u4").tobytes()) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=[id_col, "text"])

    return source.mapInArrow(run, schema)


def round_trip(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Digest of ids and of the text they decode to: ``id_col, n_tokens, ids_sha256, decoded_sha256, same_text``."""
    source = texts_of(docs, id_col, text_col)
    schema = T.StructType(
        [
            source.schema[0],
            T.StructField("n_tokens", T.LongType(), False),
            T.StructField("ids_sha256", T.StringType(), False),
            T.StructField("decoded_sha256", T.StringType(), False),
            T.StructField("same_text", T.BooleanType(), False),
        ]
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = BpeCoder.of(tokenizer)
        for batch in by_bytes(batches):
            texts = batch.column(1).to_pylist()
            n, ids_sha, text_sha, same = [], [], [], []
            for text, ids in zip(texts, coder.encode(texts)):
                back = coder.decode(ids)
                n.append(len(ids) // 4)
                ids_sha.append(hashlib.sha256(ids).hexdigest())
                text_sha.append(hashlib.sha256(back.encode()).hexdigest())
                same.append(back == text)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string()), pa.array(same, pa.bool_())],
                names=schema.names,
            )

    return source.mapInArrow(run, schema)
