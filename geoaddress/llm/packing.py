"""Packing of documents into fixed windows by Karmarkar-Karp multiway differencing.

Method. A document's ids (its text's ids, then id 0) are cut into full windows and one remainder. Remainders go to groups of
a bounded size and are cut, as documents may be, into parts of ``PIECE`` ids from their end on. Inside a group the least possible number k of
windows is tried first. Every part starts as a partial partition of one load and k-1 empty windows. The two partial partitions of the
largest spread are merged, the fuller windows of one with the emptier windows of the other, until one partition is left, whose
windows are nearly equal. Whenever one of them exceeds the capacity, the window count rises and the differencing begins anew. Parts that
follow each other in one window are one piece. Check sums of pieces follow from those of their grains, so no ids are moved.

Scale. Texts are tokenised once, map-only; only lengths and check sums (a few bytes per 1024 tokens) are checkpointed and
shuffled. A group holds ``GROUP`` documents on average whatever the input, is independent of all others, and is salted by
row number, so equal ids don't meet in one group. Sequence numbers need no global order: group number and local number make one.

Defined results. Null or empty text: one piece, its closing id 0. Repeated rows: packed once per row. Ties between partial
partitions: the earlier made first. Empty table: no rows. Extra columns are neither read nor returned.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .bpe import CACHE_ENTRIES, BpeCoder
from .common import by_bytes, cut, texts_of

#: Documents of a packing group on average, and the bits of a sequence number that are local to a group.
GROUP, LOCAL_BITS = 512, 32
#: Ids of the parts that remainders are cut into, counted from their end; smaller parts make more equal windows, and more pieces.
PIECE = 128
END = b"\0\0\0\0"


def difference(loads: list[int], k: int) -> list[list[int]]:
    """Largest differencing over k windows: the members (indices of ``loads``) of every window."""
    heap, made = [], 0
    for i in sorted(range(len(loads)), key=lambda i: (-loads[i], i)):
        # A partial partition keeps its non-empty windows only, fullest first; k minus their number are empty.
        heap.append((-loads[i], made, [(loads[i], (i,))]))
        made += 1
    heapq.heapify(heap)
    while len(heap) > 1:
        _, _, a = heapq.heappop(heap)
        _, _, b = heapq.heappop(heap)
        if len(a) + len(b) <= k:
            merged = a + b
        else:
            # Opposing order: the fullest windows of a meet the empty ones of b, the emptier meet the fullest of b.
            over = len(a) + len(b) - k
            merged = a[: len(a) - over] + b[: len(b) - over]
            merged += [(x[0] + y[0], x[1] + y[1]) for x, y in zip(a[len(a) - over :], reversed(b[len(b) - over :]))]
        merged.sort(key=lambda x: -x[0])
        spread = merged[0][0] - (merged[-1][0] if len(merged) == k else 0)
        heapq.heappush(heap, (-spread, made, merged))
        made += 1
    return [list(members) for _, members in heap[0][2]] if heap else []


def windows(loads: list[int], capacity: int, piece: int = PIECE) -> list[list[tuple[int, int, int]]]:
    """``(load, start, length)`` of the pieces in every window; none is over capacity.

    Loads are cut into parts of ``piece`` from their ends; the number of windows rises until the fullest of the partition holds.
    """
    if max(loads, default=0) > capacity:
        raise ValueError("a load is larger than a window")
    parts = [(i, max(0, end - piece), end) for i, n in enumerate(loads) for end in range(n, 0, -piece)]
    sizes = [end - start for _, start, end in parts]
    k = max(1, -(-sum(sizes) // capacity))
    found = difference(sizes, k)
    while max((sum(sizes[j] for j in members) for members in found), default=0) > capacity:
        k += 1
        found = difference(sizes, k)
    out = []
    for members in found:
        joined: list[tuple[int, int, int]] = []
        for i, start, end in sorted(parts[j] for j in members):
            if joined and joined[-1][0] == i and sum(joined[-1][1:]) == start:
                joined[-1] = (i, joined[-1][1], end - joined[-1][1])
            else:
                joined.append((i, start, end - start))
        out.append(joined)
    return out


def shifted_by(n_bytes: int) -> list[np.ndarray]:
    """Four tables that together move a CRC-32 register past ``n_bytes`` zero bytes, a byte of the register each."""
    step = np.arange(256, dtype=np.uint32)
    for _ in range(8):
        step = np.where(step & 1, (step >> 1) ^ np.uint32(0xEDB88320), step >> 1)
    tables = [np.arange(256, dtype=np.uint32) << np.uint32(8 * at) for at in range(4)]
    for _ in range(n_bytes):
        tables = [(t >> 8) ^ step[t & 0xFF] for t in tables]
    return [t.tolist() for t in tables]


def joined_crc(crcs: list[int], tables: list) -> int:
    """CRC-32 of a concatenation from those of its grains, all but the first of the tables' length."""
    out = crcs[0]
    for crc in crcs[1:]:
        out = tables[0][out & 255] ^ tables[1][out >> 8 & 255] ^ tables[2][out >> 16 & 255] ^ tables[3][out >> 24] ^ crc
    return out


def pieces(docs: DataFrame, tokenizer: str, capacity: int = 1024, id_col: str = "doc_id", text_col: str = "text", entries: int = CACHE_ENTRIES) -> DataFrame:
    """``id_col, doc_tokens, crcs, grains``: a document's length, the CRC-32 of its full windows and of its remainder's grains.

    The remainder's first grain is the short one.
    """
    source = texts_of(docs, id_col, text_col)
    schema = T.StructType(
        [source.schema[0], T.StructField("doc_tokens", T.LongType(), False), *(T.StructField(x, T.ArrayType(T.LongType(), False), False) for x in ("crcs", "grains"))]
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, step, grain = BpeCoder.of(tokenizer, entries), 4 * capacity, 4 * PIECE
        for batch in by_bytes(batches):
            lengths, crcs, grains = [], [], []
            for ids in coder.encode(batch.column(1).to_pylist()):
                ids += END
                lengths.append(len(ids) // 4)
                full = len(ids) // step * step
                crcs.append([zlib.crc32(ids[at : at + step]) for at in range(0, full, step)])
                first = (len(ids) - full) % grain
                ends = [*([full + first] if first else []), *range(full + first + grain, len(ids) + 1, grain)]
                grains.append([zlib.crc32(ids[max(full, end - grain) : end]) for end in ends])
            lists = [pa.array(x, pa.list_(pa.int64())) for x in (crcs, grains)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(lengths, pa.int64()), *lists], names=schema.names)

    return source.mapInArrow(run, schema)


def pack(docs: DataFrame, tokenizer: str, capacity: int = 1024, id_col: str = "doc_id", text_col: str = "text", group: int = GROUP, entries: int = CACHE_ENTRIES) -> DataFrame:
    """One row per piece: ``id_col, start, length, ids_crc32, doc_tokens, sequence_id, offset``. ``entries`` bounds the coder's caches."""
    cuts = cut(pieces(docs, tokenizer, capacity, id_col, text_col, entries).withColumn("row", F.monotonically_increasing_id()))
    groups = max(1, -(-cuts.count() // group))
    schema = T.StructType(
        [cuts.schema[0]] + [T.StructField(name, T.LongType(), False) for name in ("start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")]
    )

    def fill(table: pa.Table) -> pa.Table:
        base = table.column("group")[0].as_py() << LOCAL_BITS
        table = table.sort_by([("doc_tokens", "descending"), ("row", "ascending")])
        lengths, crcs, grains = (table.column(x).to_pylist() for x in ("doc_tokens", "crcs", "grains"))
        tables = shifted_by(4 * PIECE)
        docs_at, start, length, crc, sequence, offset = [], [], [], [], [], []
        used = 0
        rests = []
        for i, (n, sums) in enumerate(zip(lengths, crcs)):
            full = n // capacity
            docs_at += [i] * full
            start += range(0, full * capacity, capacity)
            length += [capacity] * full
            crc += sums[:full]
            sequence += range(base + used, base + used + full)
            offset += [0] * full
            used += full
            if n % capacity:
                rests.append(i)
        loads = [lengths[i] % capacity for i in rests]
        for parts in windows(loads, capacity):
            at = 0
            for j, begin, size in parts:
                i, n = rests[j], loads[j]
                docs_at.append(i)
                start.append(lengths[i] - n + begin)
                length.append(size)
                # Grains are counted from the remainder's end, where a piece can begin and end.
                to = len(grains[i]) - (n - begin - size) // PIECE
                crc.append(joined_crc(grains[i][max(0, to - -(-size // PIECE)) : to], tables))
                sequence.append(base + used)
                offset.append(at)
                at += size
            used += 1
        where = pa.array(docs_at, pa.int64())
        values = [pa.array(x, pa.int64()) for x in (start, length, crc, [lengths[i] for i in docs_at], sequence, offset)]
        return pa.table([table.column(id_col).take(where), *values], names=schema.names)

    keyed = cuts.withColumn("group", F.pmod(F.xxhash64("row"), F.lit(groups)))
    return keyed.groupBy("group").applyInArrow(fill, schema)
