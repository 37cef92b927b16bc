"""Exact n-gram Jaccard join by token-combination prefixes.

Two documents link when their shingle sets have a Jaccard similarity of at least ``SHARE / 100``. The join finds every link between different
sets, without pairs of copies: documents of equal sets are one entity with a number of copies.

1. Counting. Each chunk of a task's documents sends a shingle once to its target partition, 4 bytes with either the number of its documents in the
   chunk or, if that is one, the document's number. A target partition adds up the documents. It answers which of a chunk's single shingles occur
   elsewhere, and with its slice of a bitmap of fixed size that marks the frequent shingles. A document of which less than the needed share
   occurs elsewhere has no link.
2. Prefixes. Shingles are ordered rare before frequent, then by hash. A prefix of n - ceil(t n) + 1 shingles meets each partner's in
   one at least. Rare ones are indexed singly. Where a prefix reaches the frequent class, it is extended by g shingles, so that
   partners share g + 1 in it; the frequent ones fall into g groups by hash, two shared ones into one group, and so
   the pairs within each group, 2-combinations, are indexed. g follows from the document's size class, and a
   document near the class's end is indexed in both classes.
3. Candidates. In the buckets of the index, runs of compatible sizes are tied to their smallest entity; the ties' connected
   components hold all links.
4. Verification. Candidate components are dealt into blocks of bounded size. ``links`` compares all pairs of a component's different sets exactly, a
   large component by pairs of its blocks, and counts each entity's partners; common shingles are counted by products of dense
   matrices, the others by an inverted list. Where only components are asked for, a block is searched breadth first, each reached entity
   against those not reached yet, so that a large group of near copies costs about its size; the blocks of a large component share some
   leaders, and only what is then outside its largest part is compared, in blocks, with all of it.

Scale. Two reads of the texts, the second only of what can have a partner. What is broadcast has a fixed size (``BITS / 8`` bytes twice). A
frequent shingle costs 8 bytes a chunk. A task holds two blocks at most, whatever a component's size. The links of m different
near copies are counted in blocks, which is quadratic in m, as their number is; components alone are not. Joins by component are salted.

Defined results. Null or empty text or one without words: no shingles, no link, its own component. Repeated rows link as equal sets. Ties in
size: by entity hash. Ids may be of any type that has an order; a null id links like others but never names a component unless all its ids
are null. Empty table: no rows. Extra columns are neither read nor returned.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.components import components, merged
from .common import by_bytes, cut, unused
from .shingles import WORDS, make_room, mixed, shingles

SHARE = 75
#: Documents that make a shingle frequent, at least.
FREQUENT = 32
#: Bits of each broadcast bitmap, as a power of two.
BITS = 27
#: Shingles of a block in one task's memory, and of a chunk of the counting stage.
BLOCK, CHUNK, CHUNK_DOCS = 3 << 20, 3 << 20, 60_000
#: Parts of a join by component.
SALT = 32
#: Numbers of a dense matrix of common shingles, at most, and rows of a product.
DENSE, ROWS = 24 << 20, 256


def needed(n: int) -> int:
    """The least overlap of a set of n with any partner."""
    return -(-SHARE * n // 100)


def set_digest(h: np.ndarray) -> int:
    """A 63-bit name of a set, not negative."""
    return xxhash.xxh3_64_intdigest(h.tobytes()) >> 1


def _parts_of(docs: DataFrame) -> int:
    return min(1 << 16, max(64, 1 << (2 * docs.rdd.getNumPartitions() - 1).bit_length()))


def _count(docs: DataFrame, parts: int, size: int) -> DataFrame:
    """``kind, chunk, payload``: documents ('d'), shares of their shingles ('s') and slices of the bitmap ('f')."""
    bits = parts.bit_length() - 1

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, serial = TaskContext.get().partitionId(), 0
        ids, sets, held = [], [], 0

        def flush() -> pa.RecordBatch:
            nonlocal serial
            n = np.array([len(s) for s in sets], np.int64)
            chunk = task << 24 | serial
            serial += 1
            # 48 bits of a shingle and 16 of its document, in order: a shingle's documents are a run.
            key = np.concatenate(sets) >> np.uint64(16) << np.uint64(16) | np.repeat(np.arange(len(sets), dtype=np.uint64), n)
            key.sort()
            owner, value = (key & np.uint64(0xFFFF)).astype(np.uint16), key >> np.uint64(16)
            first = np.flatnonzero(np.r_[True, value[1:] != value[:-1]]) if len(value) else np.empty(0, np.int64)
            times = np.diff(np.r_[first, len(value)])
            # What two documents of this chunk have is known to occur elsewhere.
            shared = np.bincount(owner[np.repeat(times > 1, times)], minlength=len(sets))
            table = pa.RecordBatch.from_arrays(
                [pa.concat_arrays(ids), pa.array(n), pa.array([set_digest(s) if len(s) else None for s in sets], pa.int64()), pa.array(shared)], names=["id", "n", "digest", "shared"]
            )
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, table.schema) as writer:
                writer.write_batch(table)
            part, kind, payload = [chunk % parts], ["d"], [sink.getvalue().to_pybytes()]
            value, owner = value[first], owner[first]
            edges = np.searchsorted(value >> np.uint64(48 - bits), np.arange(parts + 1))
            short = (value << np.uint64(16 + bits) >> np.uint64(32)).astype(np.uint32)
            for p in np.flatnonzero(np.diff(edges)).tolist():
                some = slice(edges[p], edges[p + 1])
                one = times[some] == 1
                part.append(p)
                kind.append("t")
                payload.append(np.array([one.sum()], np.uint64).tobytes() + short[some][one].tobytes() + owner[some][one].tobytes() + short[some][~one].tobytes() + times[some][~one].astype(np.uint32).tobytes())
            return pa.RecordBatch.from_arrays(
                [pa.array(part, pa.int32()), pa.array([chunk] * len(part), pa.int64()), pa.array(kind), pa.array(payload, pa.binary())], names=["part", "chunk", "kind", "payload"]
            )

        for batch in by_bytes(batches):
            make_room()
            begin = 0
            for i, text in enumerate(batch.column(1).to_pylist()):
                sets.append(shingles(text, size))
                held += len(sets[-1])
                if held >= CHUNK or len(sets) >= CHUNK_DOCS:
                    ids.append(batch.column(0).slice(begin, i + 1 - begin))
                    yield flush()
                    ids, sets, held, begin = [], [], 0, i + 1
            if begin < batch.num_rows:
                ids.append(batch.column(0).slice(begin))
        if sets:
            yield flush()

    def count(table: pa.Table) -> pa.Table:
        kinds, chunks, payloads = (table.column(c).to_pylist() for c in ("kind", "chunk", "payload"))
        part = table.column("part")[0].as_py()
        out_kind = [k for k in kinds if k == "d"]
        out_chunk = [c for k, c in zip(kinds, chunks) if k == "d"]
        out = [p for k, p in zip(kinds, payloads) if k == "d"]
        blocks = []
        for k, c, p in zip(kinds, chunks, payloads):
            if k == "t":
                one = int(np.frombuffer(p, np.uint64, 1)[0])
                at, all_ = 8 + 6 * one, np.frombuffer(p, np.uint8)
                more = (len(p) - at) // 2 + at
                blocks.append((c, all_[8 : 8 + 4 * one].view(np.uint32), all_[8 + 4 * one : at].view(np.uint16), all_[at:more].view(np.uint32), all_[more:].view(np.uint32)))
        if blocks:
            single = np.concatenate([b[1] for b in blocks])
            short = np.r_[single, *[b[3] for b in blocks]]
            order = np.argsort(short, kind="stable")
            ranked = short[order]
            first = np.flatnonzero(np.r_[True, ranked[1:] != ranked[:-1]])
            times = np.r_[np.ones(len(single), np.int64), *[b[4].astype(np.int64) for b in blocks]][order]
            counts = np.add.reduceat(times, first)
            shared = np.empty(len(short), bool)
            shared[order] = np.repeat(counts > 1, np.diff(np.r_[first, len(ranked)]))
            # A slice's bitmap stays sparse: at most one in 16 of its bits is set.
            most = max(1, (1 << (BITS - bits)) // 16) if BITS > bits else 1
            limit = FREQUENT
            if (counts >= limit).sum() > most:
                limit = int(np.partition(counts, len(counts) - most)[len(counts) - most]) + 1
            marks = np.unique(ranked[first][counts >= limit] >> np.uint32(max(0, 32 - (BITS - bits))))
            out_kind.append("f")
            out_chunk.append(part)
            out.append(marks.astype(np.uint32).tobytes())
            at = 0
            for chunk, mine, owner, _, _ in blocks:
                owner = owner[shared[at : at + len(mine)]]
                at += len(mine)
                if len(owner):
                    docs_here, times = np.unique(owner, return_counts=True)
                    out_kind.append("s")
                    out_chunk.append(chunk)
                    out.append(docs_here.tobytes() + times.astype(np.uint32).tobytes())
        return pa.table([pa.array(out_kind, pa.string()), pa.array(out_chunk, pa.int64()), pa.array(out, pa.binary())], names=["kind", "chunk", "payload"])

    sent = docs.mapInArrow(send, "part int, chunk long, kind string, payload binary")
    return sent.groupBy("part").applyInArrow(count, "kind string, chunk long, payload binary")


def _documents(counted: DataFrame, id_field: T.StructField) -> DataFrame:
    """``id, n, digest, shared`` per document."""

    def gather(table: pa.Table) -> pa.Table:
        kinds, payloads = table.column("kind").to_pylist(), table.column("payload").to_pylist()
        with pa.ipc.open_stream(payloads[kinds.index("d")]) as reader:
            docs = reader.read_all()
        shared = docs.column("shared").to_numpy().copy()
        for kind, payload in zip(kinds, payloads):
            if kind == "s":
                n = len(payload) // 6
                shared[np.frombuffer(payload, np.uint16, n)] += np.frombuffer(payload[2 * n :], np.uint32)
        return docs.select(["id", "n", "digest"]).append_column("shared", pa.array(shared))

    schema = T.StructType([id_field, *(T.StructField(x, T.LongType()) for x in ("n", "digest", "shared"))])
    return counted.filter("kind <> 'f'").groupBy("chunk").applyInArrow(gather, schema)


def _bitmap(rows: list, parts: int) -> np.ndarray:
    """The bitmap of the frequent class from its slices."""
    bits = parts.bit_length() - 1
    packed = np.zeros(1 << (BITS - 3), np.uint8)
    for part, payload in rows:
        local = np.frombuffer(payload, np.uint32)
        if BITS - bits >= 3:
            # A slice is whole bytes: it is unpacked alone, as the whole bitmap would take a byte a bit.
            marked = np.zeros(1 << (BITS - bits), bool)
            marked[local] = True
            packed[part << (BITS - bits - 3) : (part + 1) << (BITS - bits - 3)] = np.packbits(marked)
        elif len(local):
            at = (part << (BITS - bits)) + local.astype(np.int64) if BITS > bits else np.array([part >> (bits - BITS)])
            np.bitwise_or.at(packed, at >> 3, np.uint8(128) >> (at & 7).astype(np.uint8))
    return packed


def _id_bitmap(keys: DataFrame) -> np.ndarray:
    """A bitmap with the top bits of the 64-bit ``key`` column, made in slices of 2**17 bits."""

    def fill(table: pa.Table) -> pa.Table:
        bits = np.zeros(1 << 17, bool)
        bits[np.array(table.column("at"))] = True
        return pa.table([table.column("slice").slice(0, 1), pa.array([np.packbits(bits).tobytes()], pa.binary())], names=["slice", "bits"])

    at = F.shiftrightunsigned("key", 64 - BITS)
    slices = keys.select(F.shiftrightunsigned(at, 17).cast("int").alias("slice"), at.bitwiseAND((1 << 17) - 1).cast("int").alias("at")).distinct()
    out = np.zeros(1 << (BITS - 3), np.uint8)
    for number, packed in slices.groupBy("slice").applyInArrow(fill, "slice int, bits binary").collect():
        out[number << 14 : (number + 1) << 14] = np.frombuffer(packed, np.uint8)
    return out


def _marked(bitmap: np.ndarray, h: np.ndarray) -> np.ndarray:
    at = h >> np.uint64(64 - BITS)
    return bitmap[at >> np.uint64(3)] >> (np.uint8(7) - (at & np.uint64(7)).astype(np.uint8)) & np.uint8(1) == 1


def index_keys(h: np.ndarray, frequent: np.ndarray) -> np.ndarray:
    """The keys of a set in the index: rare shingles of its prefix, and 2-combinations of frequent ones."""
    n = len(h)
    prefix = n - needed(n) + 1
    rare = h[~frequent]
    if len(rare) >= prefix:
        return rare[:prefix]
    keys, often = [rare], h[frequent]
    low = n.bit_length() - 1
    # A partner has at most n * 100 / SHARE shingles: it may be of the next class, or this set of a partner's next class.
    classes = {low, (n * 100 // SHARE).bit_length() - 1, needed(n).bit_length() - 1}
    for level in classes:
        groups = max(1, (1 << level) // 8)
        some = often[: prefix + groups - len(rare)]
        group = (some % np.uint64(groups)).astype(np.int64)
        order = np.argsort(group, kind="stable")
        some, group = some[order], group[order]
        for step in range(1, len(some)):
            together = group[step:] == group[:-step]
            if not together.any():
                break
            salt = np.uint64((2 * level + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1)
            keys.append(mixed(some[:-step][together] * salt + mixed(some[step:][together] ^ salt)))
        if n < 8:
            # One group may hold a single shared shingle only, when a set is smaller than prefix and extension.
            keys.append(mixed(often * np.uint64((2 * level + 1) * 0xC2B2AE3D27D4EB4F & (1 << 64) - 1)))
    return np.concatenate(keys)


def _entities(docs: DataFrame, chosen, frequent, size: int) -> DataFrame:
    """``entity, n, tokens, keys`` of the documents whose key is in the bitmap ``chosen``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marks, often = chosen.value, frequent.value
        for batch in by_bytes(batches):
            make_room()
            here = _marked(marks, np.array(batch.column(2)).view(np.uint64))
            entity, n, tokens, keys = [], [], [], []
            for text in batch.column(1).filter(pa.array(here)).to_pylist():
                h = shingles(text, size)
                if len(h) == 0:
                    continue
                entity.append(set_digest(h))
                n.append(len(h))
                tokens.append(h.tobytes())
                keys.append(index_keys(h, _marked(often, h)).tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(entity, pa.int64()), pa.array(n, pa.int64()), pa.array(tokens, pa.binary()), pa.array(keys, pa.binary())], names=["entity", "n", "tokens", "keys"])

    return docs.mapInArrow(run, "entity long, n long, tokens binary, keys binary")


def _ties(entities: DataFrame, parts: int) -> DataFrame:
    """``src, dst``: entities tied to the smallest of a run of compatible sizes in a bucket of the index."""
    bits = parts.bit_length() - 1

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, names, sizes, count = [], [], [], 0

        def flush() -> pa.RecordBatch:
            key = np.concatenate(held)
            times = [len(k) for k in held]
            columns = [key, np.repeat(np.array(names, np.int64), times), np.repeat(np.array(sizes, np.int64), times)]
            # Keys are mixed once more: rare shingles of prefixes are the small ones of their sets.
            own = (mixed(key.copy()) >> np.uint64(64 - bits)).astype(np.int64)
            order = np.argsort(own, kind="stable")
            edges = np.searchsorted(own[order], np.arange(parts + 1))
            columns = [c[order] for c in columns]
            at = np.flatnonzero(np.diff(edges)).tolist()
            return pa.RecordBatch.from_arrays(
                [pa.array(at, pa.int32()), pa.array([b"".join(c[edges[p] : edges[p + 1]].tobytes() for c in columns) for p in at], pa.binary())], names=["part", "payload"]
            )

        for batch in batches:
            for entity, n, keys in zip(*(batch.column(i).to_pylist() for i in range(3))):
                held.append(np.frombuffer(keys, np.uint64))
                names.append(entity)
                sizes.append(n)
                count += len(held[-1])
                if count >= CHUNK:
                    yield flush()
                    held, names, sizes, count = [], [], [], 0
        if held:
            yield flush()

    def tie(table: pa.Table) -> pa.Table:
        blocks = [(p, len(p) // 24) for p in table.column("payload").to_pylist()]
        key = np.concatenate([np.frombuffer(p, np.uint64, n) for p, n in blocks])
        entity = np.concatenate([np.frombuffer(p, np.int64, n, 8 * n) for p, n in blocks])
        size = np.concatenate([np.frombuffer(p, np.int64, n, 16 * n) for p, n in blocks])
        order = np.lexsort((entity, size, key))
        key, entity, size = key[order], entity[order], size[order]
        apart = np.r_[True, (key[1:] != key[:-1]) | (100 * size[:-1] < SHARE * size[1:])]
        starts = np.flatnonzero(apart)
        low = np.repeat(np.minimum.reduceat(entity, starts), np.diff(np.r_[starts, len(key)]))
        differ = entity != low
        pairs = np.unique(np.stack([entity[differ], low[differ]], 1), axis=0)
        return pa.table([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], names=["src", "dst"])

    sent = entities.select("entity", "n", "keys").mapInArrow(send, "part int, payload binary")
    return sent.groupBy("part").applyInArrow(tie, "src long, dst long").distinct()


def linked(tokens: list[np.ndarray]) -> np.ndarray:
    """The number of each set's component under exact links, by breadth-first search against what is not reached yet."""
    m = len(tokens)
    n = np.array([len(t) for t in tokens], np.int64)
    label = np.full(m, -1, np.int64)
    if m == 0:
        return label
    everything = np.concatenate(tokens)
    owner = np.repeat(np.arange(m), n)
    order = np.argsort(everything, kind="stable")
    value, owner = everything[order], owner[order]
    # Shingles of one set only can't add to an overlap.
    first = np.flatnonzero(np.r_[True, value[1:] != value[:-1]])
    times = np.diff(np.r_[first, len(value)])
    many = np.repeat(times > 1, times)
    value, owner = value[many], owner[many]
    weight = np.bincount(owner, minlength=m)
    dead = 0
    for seed in np.argsort(-weight, kind="stable").tolist():
        if label[seed] >= 0:
            continue
        label[seed] = seed
        dead += weight[seed]
        queue = [seed]
        while queue:
            x = queue.pop()
            if dead * 2 > len(value):
                alive = label[owner] < 0
                value, owner, dead = value[alive], owner[alive], 0
            if len(value) == 0:
                queue.clear()
                break
            overlap = _overlaps(tokens[x], value, owner, m)
            near = np.flatnonzero((100 * overlap >= SHARE * (n[x] + n - overlap)) & (label < 0) & (overlap > 0))
            label[near] = seed
            dead += int(weight[near].sum())
            queue += near.tolist()
    return label


def _overlaps(tokens: np.ndarray, value: np.ndarray, owner: np.ndarray, m: int) -> np.ndarray:
    """How many of ``tokens`` each of m sets has, by the inverted list ``value, owner``."""
    low, high = np.searchsorted(value, tokens, "left"), np.searchsorted(value, tokens, "right")
    counts = high - low
    low, counts = low[counts > 0], counts[counts > 0]
    if len(low) == 0:
        return np.zeros(m, np.int64)
    at = np.repeat(low - np.r_[0, np.cumsum(counts)[:-1]], counts) + np.arange(counts.sum())
    return np.bincount(owner[at], minlength=m)


def partners(left: list[np.ndarray], right: list[np.ndarray]) -> Iterator[tuple[int, np.ndarray]]:
    """For every set of ``left``, the numbers of the sets of ``right`` that it links with, by exact overlaps.

    Shingles that at least one in 16 sets of ``right`` has are counted by products of dense matrices, of which there are at most
    16 times a set's mean size; all others by an inverted list.
    """
    n_left, n_right = (np.array([len(t) for t in x], np.int64) for x in (left, right))
    m = len(right)
    owner = np.repeat(np.arange(m), n_right)
    everything = np.concatenate(right)
    order = np.argsort(everything, kind="stable")
    value, owner = everything[order], owner[order]
    first = np.flatnonzero(np.r_[True, value[1:] != value[:-1]])
    times = np.diff(np.r_[first, len(value)])
    common = np.flatnonzero(times > max(4, m // 16))
    common = common[np.argsort(-times[common], kind="stable")][: DENSE // m]
    hot = np.sort(value[first[common]])
    is_hot = np.zeros(len(first), bool)
    is_hot[common] = True
    is_hot = np.repeat(is_hot, times)
    dense = np.zeros((m, len(hot)), np.float32)
    dense[owner[is_hot], np.searchsorted(hot, value[is_hot])] = 1
    value, owner = value[~is_hot], owner[~is_hot]
    for a in range(0, len(left), ROWS):
        rows = left[a : a + ROWS]
        mine = np.zeros((len(rows), len(hot)), np.float32)
        rest = []
        for i, t in enumerate(rows):
            at = np.searchsorted(hot, t)
            at[at == len(hot)] = 0
            found = hot[at] == t if len(hot) else np.zeros(len(t), bool)
            mine[i, at[found]] = 1
            rest.append(t[~found])
        overlap = (mine @ dense.T).astype(np.int64)
        for i, t in enumerate(rest):
            overlap[i] += _overlaps(t, value, owner, m)
            n = n_left[a + i]
            yield a + i, np.flatnonzero((100 * overlap[i] >= SHARE * (n + n_right - overlap[i])) & (overlap[i] > 0))


def met(left: list[np.ndarray], right: list[np.ndarray] | None, copies_left: np.ndarray, copies_right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Number of linked documents, and a label of the component, for all sets of ``left`` and then of ``right``.

    Without ``right`` all pairs of ``left`` are met. A set doesn't link with itself here.
    """
    n = len(left)
    own = right is None
    right = left if own else right
    shift = 0 if own else n
    label = np.arange(n + (0 if own else len(right)))
    count = np.zeros(len(label), np.int64)
    for x, near in partners(left, right):
        if own:
            near = near[near != x]
        if len(near) == 0:
            continue
        count[x] += copies_right[near].sum()
        if not own:
            count[shift + near] += copies_left[x]
        found = np.unique(np.r_[label[x], label[shift + near]])
        if len(found) > 1:
            label[np.isin(label, found)] = found[0]
    return count, label


EDGES = "src long, dst long, links long"


def _edges(entity: np.ndarray, label: np.ndarray, links: np.ndarray) -> pa.Table:
    return pa.table([pa.array(entity), pa.array(entity[label]), pa.array(links)], names=["src", "dst", "links"])


def _read(table: pa.Table) -> tuple[np.ndarray, np.ndarray, list[np.ndarray], np.ndarray, np.ndarray]:
    """``entity, copies, tokens, component, side`` of the distinct entities of a group; one on both sides counts on each."""
    entity, side = np.array(table.column("entity"), np.int64), np.array(table.column("side"), np.int64)
    _, at = np.unique(np.stack([side, entity]), axis=1, return_index=True)
    tokens = [np.frombuffer(table.column("tokens")[i].as_py(), np.uint64) for i in at.tolist()]
    return entity[at], np.array(table.column("copies"), np.int64)[at], tokens, np.array(table.column("component"), np.int64)[at], side[at]


def _searched(table: pa.Table) -> pa.Table:
    """Components only."""
    entity, _, tokens, _, _ = _read(table)
    return _edges(entity, linked(tokens), np.zeros(len(entity), np.int64))


def _compared(table: pa.Table) -> pa.Table:
    """All links, component by component: among rows of side -1, and between those of sides 0 and 1."""
    entity, copies, tokens, component, side = _read(table)
    label, links = np.arange(len(entity)), np.zeros(len(entity), np.int64)
    order = np.lexsort((side, component))
    edges = np.flatnonzero(np.r_[True, component[order][1:] != component[order][:-1], True])
    for a, b in zip(edges[:-1].tolist(), edges[1:].tolist()):
        some = order[a:b]
        cross = side[some[0]] >= 0
        at = int(np.searchsorted(side[some], 1)) if cross else len(some)
        left, right = [tokens[i] for i in some[:at].tolist()], [tokens[i] for i in some[at:].tolist()]
        if left and (right or not cross):
            links[some], own = met(left, right if cross else None, copies[some[:at]], copies[some[at:] if cross else some])
            label[some] = some[own]
    return _edges(entity, label, links)


def _salted(left: DataFrame, right: DataFrame, column: str) -> DataFrame:
    """An inner join by a column of which one value may have many rows of ``left``; ``right`` has one each and is repeated."""
    spread = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
    return left.withColumn("_salt", F.pmod(F.xxhash64(F.lit(5), "node"), F.lit(SALT)).cast("int")).join(merged(spread), [column, "_salt"]).drop("_salt")


def _verified(entities: DataFrame, ties: DataFrame, sets: DataFrame, links: bool) -> DataFrame:
    """``node, component, links``: the exact components of all entities that have a tie, and their linked documents if asked for."""
    groups = components(ties).join(merged(sets.select(F.col("digest").alias("node"), "n", "copies")), "node")
    totals = groups.groupBy("component").agg(F.sum("n").alias("total"))
    placed = _salted(groups, totals, "component").withColumn("blocks", F.greatest(F.lit(1), F.ceil(F.col("total") / BLOCK)).cast("int"))
    slot = F.pmod(F.xxhash64(F.lit(7), "node"), F.col("blocks")).cast("int")
    placed = cut(placed.select("node", "component", "copies", "n", "blocks", slot.alias("slot")))
    bodies = entities.select(F.col("entity").alias("node"), "tokens")

    def search(places: DataFrame, by) -> DataFrame:
        """``places`` has ``block, side`` besides the columns of ``placed``."""
        rows = places.join(merged(bodies), "node").select("block", "component", F.col("node").alias("entity"), "copies", "side", "tokens")
        return rows.groupBy("block").applyInArrow(by, EDGES)

    def at(i, j):
        return F.xxhash64("component", i, j)

    def every(name: str = "blocks"):
        return F.explode(F.sequence(F.lit(0), F.col(name) - 1))

    # Small components share blocks.
    all_tokens = max(1, placed.agg(F.sum("n")).first()[0] or 0)
    bundles = max(1, -(-4 * all_tokens // BLOCK))
    zero, alone = F.lit(0), F.lit(-1)
    small = placed.filter("blocks = 1").withColumn("block", F.pmod(F.xxhash64("component"), F.lit(bundles))).withColumn("side", alone)
    large = placed.filter("blocks > 1")
    found = search(small, _compared if links else _searched)
    if large.isEmpty():
        return cut(found.groupBy(F.col("src").alias("node")).agg(F.min("dst").alias("component"), F.max("links").alias("links")))
    if links:
        # Every pair of blocks meets once, each block with itself too.
        met_at = large.withColumn("other", every()).withColumn("side", F.when(F.col("slot") == F.col("other"), alone).otherwise((F.col("slot") > F.col("other")).cast("int")))
        pairs = met_at.withColumn("block", at(F.least("slot", "other"), F.greatest("slot", "other")))
        edges = cut(found.unionByName(search(pairs, _compared)))
    else:
        leads = large.withColumn("mark", F.xxhash64(F.lit(3), "node")).groupBy("component").agg(F.min_by("node", "mark").alias("a"), F.max_by("node", "mark").alias("b"), F.min("node").alias("c"), F.max("node").alias("d"))
        leads = leads.select(F.explode(F.array_distinct(F.array("a", "b", "c", "d"))).alias("node"))
        shown = large.join(merged(leads), "node", "left_semi").withColumn("slot", every())
        own = large.unionByName(shown).withColumn("block", at(F.col("slot"), zero)).withColumn("side", zero)
        first = cut(found.unionByName(search(own, _searched)))
        # What is outside the largest part of a large component meets all blocks of it.
        part = large.join(merged(components(first).withColumnRenamed("component", "part")), "node")
        main = part.groupBy("component", "part").agg(F.count(F.lit(1)).alias("members")).groupBy("component").agg(F.max_by("part", F.struct("members", "part")).alias("main"))
        rest = _salted(part, main, "component").filter(F.col("part") != F.col("main")).drop("part", "main")
        sizes = rest.groupBy("component").agg(F.ceil(F.sum("n") / BLOCK).cast("int").alias("heaps"))
        heap = F.pmod(F.xxhash64(F.lit(9), "node"), F.col("heaps")).cast("int")
        left = _salted(rest, sizes, "component").withColumn("other", every()).withColumn("block", at(heap, F.col("other"))).withColumn("side", zero)
        right = _salted(large, sizes, "component").withColumn("other", every("heaps")).withColumn("block", at(F.col("other"), F.col("slot"))).withColumn("side", F.lit(1))
        columns = ["node", "component", "copies", "block", "side"]
        again = search(left.select(columns).unionByName(right.select(columns)), _compared)
        edges = cut(first.unionByName(again))
    total = edges.groupBy(F.col("src").alias("node")).agg(F.sum("links").alias("links"))
    return components(edges).join(merged(total), "node")


def jaccard_join(docs: DataFrame, size: int = WORDS, id_col: str = "doc_id", text_col: str = "text", links: bool = True) -> DataFrame:
    """``id_col, n_shingles, component_id, n_links``: the smallest id that links lead to, the document itself included, and its links.

    ``n_links`` counts the other documents that a document links with, copies among them; without ``links`` it is null.
    """
    spark = docs.sparkSession
    source = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    parts = _parts_of(source)
    counted = cut(_count(source, parts, size))
    documents = cut(_documents(counted, source.schema["id"]))
    frequent = spark.sparkContext.broadcast(_bitmap(counted.filter("kind = 'f'").select("chunk", "payload").collect(), parts))
    sets = documents.filter("n > 0").groupBy("digest").agg(F.min("id").alias("first"), F.max("shared").alias("shared"), F.first("n").alias("n"), F.count(F.lit(1)).alias("copies"))
    likely = sets.filter(100 * F.col("shared") >= SHARE * F.col("n"))
    chosen = spark.sparkContext.broadcast(_id_bitmap(likely.select(F.xxhash64("first").alias("key"))))
    entities = cut(_entities(source.select("id", "text", F.xxhash64("id").alias("key")), chosen, frequent, size))
    found = _verified(entities, _ties(entities, parts), sets, links)
    tops = sets.join(merged(found), F.col("digest") == F.col("node"), "left").select("digest", "first", "copies", F.coalesce("component", "digest").alias("component"), F.coalesce("links", F.lit(0)).alias("links"))
    least = tops.groupBy("component").agg(F.min("first").alias("component_id"))
    named = _salted(tops.withColumnRenamed("digest", "node"), least, "component").select(F.col("node").alias("digest"), "component_id", (F.col("links") + F.col("copies") - 1).alias("links"))
    out = documents.join(merged(named), "digest", "left")
    n_links = F.coalesce("links", F.lit(0).cast("long")) if links else F.lit(None).cast("long")
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.coalesce("component_id", "id").alias("component_id"), n_links.alias("n_links"))


def one_of_each(docs: DataFrame, size: int = WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that stay when each component keeps its smallest id, with all their columns."""
    keeper = unused(docs, "_keeper")
    kept = jaccard_join(docs, size, id_col, text_col, links=False).filter(F.col("component_id").eqNullSafe(F.col(id_col))).select(F.col(id_col).alias(keeper)).distinct()
    return docs.join(kept.hint("shuffle_hash"), F.col(id_col).eqNullSafe(F.col(keeper)), "left_semi")
