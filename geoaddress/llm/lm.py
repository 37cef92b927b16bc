"""LM scoring with a hashed maximum-entropy model whose softmax is factored by word classes.

Model. log P(word | context) = log P(class | context) + log P(slot | class, context) + log P(word | slot). A word's class follows from its form
and its slot inside the class from its hash, so neither needs a table; the end of a text has a class of its own. The first two factors
are softmaxes over hashed features. Features of a class: the last word, the word before it (a skip), the pair of both, and the pair of their
classes. Features of a slot: the class with the last word, and the class with the word before it. P(word | slot) is a smoothed share of the
slot's training tokens, with one share for all unknown words, so the whole is a distribution.

Training. Starting weights follow from the counts of feature row with class or slot over all training tokens. Then distributed
gradient updates, ``PASSES`` unless the caller wants more, move every weight: each task sums the gradient, observed less expected counts, of its tokens in sparse numpy batches, the
sums are added by slices of the table, and a weight moves by its gradient over its own scale. As whole sums decide, neither the number of
partitions nor the order of rows changes the result but for rounding.

Counting. Texts are read once; a chunk of a task's documents is kept as numbers into the chunk's own word list. A chunk sends each of
its words once, with its count, to the word's partition, and gets the word's total back: the commonest word costs 20 bytes a chunk.

Scale. The chunks, word lists and counts grow with the corpus and are partitioned by chunk or word. The rows of the feature tables follow the
counted vocabulary up to ``2 ** MOST_BITS``, which bounds what is broadcast: two tables of ``4 * CLASSES * 2 ** MOST_BITS`` bytes, 8 MB.

Defined results. Null or empty text: the end token alone. Repeated rows repeat; ids may be of any type and null. Words are told apart by
64-bit hashes. Empty table: no rows. Without training rows N is 0 and V is 0. Extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import by_bytes, claim, cut, texts_of

#: Classes, and slots of each class; both softmaxes have the same width.
CLASSES = SLOTS = 32
END_CLASS = CLASSES - 1
END_HASH = xxhash.xxh3_64_intdigest(b"end", seed=1)
#: Rows of the feature tables, as powers of two.
LEAST_BITS, MOST_BITS = 10, 15
#: Words of the vocabulary for each row.
WORDS_A_ROW = 8
#: Rows of a table in one shuffled slice.
SLICE = 1024
PASSES, STEP = 1, 0.6
#: Tokens at the prior that a feature row's counts are smoothed by, the damping of a gradient's scale, and the features' share of the start.
SMOOTH, DAMP, SHARE = 120.0, 20.0, 0.65
#: No weight is larger, so sums of a token's weights need no shift before ``exp``.
LARGEST = 8.0
#: Tokens of a numpy batch and of a window that is scored, few enough for a core's own cache; of a window that is counted; and of a chunk.
BATCH, WINDOW, COUNTED, CHUNK = 2048, 1 << 14, 1 << 17, 2 << 20
_odd = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63, 0xA0761D6478BD642F)]


class Lexicon(dict):
    """Numbers words; hash and class stand in arrays by number. Number 0 is the end of a text.

    Words of more than ``LONG`` bytes are known by a digest, so an entry has a bounded size. Emptied between chunks when full.
    """

    MOST, LONG = 400_000, 64

    def __init__(self):
        super().__init__()
        self.hash, self.kind = np.zeros(self.MOST, np.uint64), np.zeros(self.MOST, np.uint8)
        self.clear()

    def __missing__(self, word: bytes) -> int:
        if len(word) > self.LONG:
            name = b"\0" + xxhash.xxh3_128_digest(word)
            known = self.get(name)
            return self._add(name, word) if known is None else known
        return self._add(word, word)

    def _add(self, name: bytes, word: bytes) -> int:
        at = len(self)
        if at == len(self.hash):
            self.hash, self.kind = np.r_[self.hash, np.zeros_like(self.hash)], np.r_[self.kind, np.zeros_like(self.kind)]
        self.hash[at], self.kind[at] = xxhash.xxh3_64_intdigest(word), word_class(word)
        self[name] = at
        return at

    def clear(self) -> None:
        super().clear()
        self.hash, self.kind = self.hash[: self.MOST].copy(), self.kind[: self.MOST].copy()
        self[b""] = 0
        self.hash[0], self.kind[0] = END_HASH, END_CLASS


def word_class(word: bytes) -> int:
    """Class by the first two characters and the kind of the last."""
    last = word[-1]
    tail = 0 if 97 <= last <= 122 or last >= 128 else 1 if last in b".,;:!?" else 2
    head = word[:8].decode("utf-8", "ignore")[:2]
    return xxhash.xxh3_64_intdigest(head.encode(), seed=tail) % (CLASSES - 1)


def slot_of(names: np.ndarray) -> np.ndarray:
    return (names >> np.uint64(20) & np.uint64(SLOTS - 1)).astype(np.int32)


_lexicon = Lexicon()


def room(always: bool = False) -> None:
    """Bounds the lexicon. Functions of tasks use this one, as they carry copies of a module's variables."""
    if always or len(_lexicon) > _lexicon.MOST:
        _lexicon.clear()


def forget() -> None:
    room(True)


def numbered(text: str) -> np.ndarray:
    """The text's word numbers, closed by the end token."""
    words = text.encode().lower().split()
    words.append(b"")
    return np.fromiter(map(_lexicon.__getitem__, words), np.int32, len(words))


def word_list(numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A chunk's own numbers, the commonest words first, and its words' hashes and classes."""
    times = np.bincount(numbers, minlength=len(_lexicon))
    used = np.flatnonzero(times)
    used = used[np.argsort(-times[used], kind="stable")]
    own = np.empty(len(times), np.uint32)
    own[used] = np.arange(len(used), dtype=np.uint32)
    return own[numbers], _lexicon.hash[used], _lexicon.kind[used]


def trains(id_column: Column) -> Column:
    return F.coalesce(F.crc32(id_column.cast("string")) % 5 != 1, F.lit(True))


def _packed(columns: dict[str, pa.Array]) -> bytes:
    batch = pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as writer:
        writer.write_batch(batch)
    return sink.getvalue().to_pybytes()


def _unpacked(data: bytes) -> pa.Table:
    with pa.ipc.open_stream(data) as reader:
        return reader.read_all()


class Chunk:
    """Documents with their tokens as numbers into ``names`` and ``kinds``."""

    def __init__(self, docs: bytes, tokens: bytes, words: bytes):
        self.docs = _unpacked(docs)
        self.sizes, self.learn = (np.array(self.docs.column(c)) for c in ("n", "learn"))
        table = _unpacked(tokens)
        self.numbers = np.array(table.column("low")).astype(np.int32) | np.array(table.column("high")).astype(np.int32) << 16
        table = _unpacked(words)
        self.names, self.kinds = np.array(table.column("name")), np.array(table.column("kind"))
        self.starts = np.cumsum(self.sizes) - self.sizes

    def windows(self, bits: int, size: int | None = None) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """``begin, end, class rows, slot rows, class, slot`` of runs of tokens: the feature rows that each token's context has."""
        slots = slot_of(self.names)
        end = np.uint64(END_HASH)
        size = size or WINDOW
        for a in range(0, len(self.numbers), size):
            b = min(a + size, len(self.numbers))
            low = max(0, a - 2)
            own = self.numbers[low:b]
            h, kind = self.names[own], self.kinds[own].astype(np.uint64)
            first = self.starts[np.searchsorted(self.starts, low) : np.searchsorted(self.starts, b)] - low
            second = first[first + 1 < len(own)] + 1

            def back(values: np.ndarray, steps: int, outside) -> np.ndarray:
                out = np.empty_like(values)
                out[:steps], out[steps:] = outside, values[:-steps]
                out[first] = outside
                if steps == 2:
                    out[second] = outside
                # The two tokens before the window are only context.
                return out[a - low :]

            h1, h2 = back(h, 1, end), back(h, 2, end)
            k1, k2 = back(kind, 1, np.uint64(END_CLASS)), back(kind, 2, np.uint64(END_CLASS))
            kind = kind[a - low :]
            yield (
                a,
                b,
                np.stack([_rows(x, bits) for x in (h1 * _odd[0], h2 * _odd[1], h1 * _odd[2] + h2 * _odd[3], (k1 * np.uint64(CLASSES) + k2 + np.uint64(1)) * _odd[4])]),
                np.stack([_rows(x, bits) for x in ((h1 + kind * _odd[4]) * _odd[0], (h2 + kind * _odd[5]) * _odd[1])]),
                kind.astype(np.int32),
                slots[own[a - low :]],
            )


def _rows(x: np.ndarray, bits: int) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * _odd[5]
    return (x >> np.uint64(64 - bits)).astype(np.int32)


def chunks_of(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``chunk, docs, tokens, words``: one row per chunk of a task's documents."""
    source = texts_of(docs, id_col, text_col).withColumn("learn", trains(F.col(id_col)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("lm", forget)
        task, serial = TaskContext.get().partitionId(), 0
        ids, learn, held, total = [], [], [], 0

        def flush() -> pa.RecordBatch:
            nonlocal serial
            numbers, names, kinds = word_list(np.concatenate(held))
            table = _packed({"id": pa.concat_arrays(ids), "learn": pa.array(learn, pa.bool_()), "n": pa.array([len(x) for x in held], pa.int64())})
            tokens = _packed({"low": pa.array((numbers & 0xFFFF).astype(np.uint16)), "high": pa.array((numbers >> 16).astype(np.uint16))})
            words = _packed({"name": pa.array(names), "kind": pa.array(kinds)})
            serial += 1
            room()
            return pa.RecordBatch.from_arrays([pa.array([task << 24 | serial], pa.int64()), *(pa.array([x], pa.binary()) for x in (table, tokens, words))], names=["chunk", "docs", "tokens", "words"])

        for batch in by_bytes(batches):
            texts, flags, begin = batch.column(1).to_pylist(), batch.column(2).to_pylist(), 0
            for i, text in enumerate(texts):
                held.append(numbered(text))
                learn.append(flags[i])
                total += len(held[-1])
                if total >= CHUNK:
                    ids.append(batch.column(0).slice(begin, i + 1 - begin))
                    yield flush()
                    ids, learn, held, total, begin = [], [], [], 0, i + 1
            if begin < len(texts):
                ids.append(batch.column(0).slice(begin))
        if held:
            yield flush()

    return source.mapInArrow(run, "chunk long, docs binary, tokens binary, words binary")


def count_words(chunks: DataFrame, parts: int) -> DataFrame:
    """``chunk, part, counts, totals``: for each chunk its words' total training counts, in the order of their hashes.

    One row of each partition has ``totals`` instead: tokens and distinct words of every slot of every class.
    """
    bits = parts.bit_length() - 1

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                chunk = Chunk(*(batch.column(c)[i].as_py() for c in ("docs", "tokens", "words")))
                own = np.bincount(chunk.numbers[np.repeat(chunk.learn, chunk.sizes)], minlength=len(chunk.names))
                order = np.argsort(chunk.names, kind="stable")
                names, own, cells = chunk.names[order], own[order], (chunk.kinds.astype(np.int32) * SLOTS + slot_of(chunk.names))[order]
                edges = np.searchsorted(names >> np.uint64(64 - bits), np.arange(parts + 1)) if bits else np.array([0, len(names)])
                here = np.flatnonzero(np.diff(edges)).tolist()
                payload = [names[a:b].tobytes() + own[a:b].astype(np.uint32).tobytes() + cells[a:b].astype(np.uint16).tobytes() for a, b in ((edges[p], edges[p + 1]) for p in here)]
                yield pa.RecordBatch.from_arrays([pa.array(here, pa.int32()), pa.array([batch.column("chunk")[i].as_py()] * len(here), pa.int64()), pa.array(payload, pa.binary())], names=["part", "chunk", "payload"])

    def count(table: pa.Table) -> pa.Table:
        chunks, payloads = table.column("chunk").to_pylist(), table.column("payload").to_pylist()
        n = [len(p) // 14 for p in payloads]
        names, where = np.unique(np.concatenate([np.frombuffer(p, np.uint64, m) for p, m in zip(payloads, n)]), return_inverse=True)
        counts = np.bincount(where, weights=np.concatenate([np.frombuffer(p, np.uint32, m, 8 * m) for p, m in zip(payloads, n)]), minlength=len(names)).astype(np.int64)
        cells = np.empty(len(names), np.int64)
        cells[where] = np.concatenate([np.frombuffer(p, np.uint16, m, 12 * m) for p, m in zip(payloads, n)])
        totals = np.stack([np.bincount(cells, weights=counts, minlength=CLASSES * SLOTS), np.bincount(cells[counts > 0], minlength=CLASSES * SLOTS)]).astype(np.int64)
        edges = np.cumsum([0, *n])
        back = [counts[where[a:b]].tobytes() for a, b in zip(edges[:-1], edges[1:])]
        part = table.column("part")[0].as_py()
        return pa.table(
            [pa.array([*chunks, None], pa.int64()), pa.array([part] * (len(chunks) + 1), pa.int32()), pa.array([*back, None], pa.binary()), pa.array([None] * len(chunks) + [totals.ravel()], pa.list_(pa.int64()))],
            names=["chunk", "part", "counts", "totals"],
        )

    sent = chunks.mapInArrow(send, "part int, chunk long, payload binary")
    return sent.groupBy("part").applyInArrow(count, "chunk long, part int, counts binary, totals array<long>")


class Model:
    """Weights of both softmaxes, ``classes`` and ``slots``, with the logarithms of their priors as biases."""

    def __init__(self, bits: int, totals: np.ndarray):
        self.bits = bits
        tokens = totals[0].reshape(CLASSES, SLOTS) + 0.5
        self.class_bias = np.log(tokens.sum(1) / tokens.sum()).astype(np.float32)
        self.slot_bias = np.log(tokens / tokens.sum(1, keepdims=True)).astype(np.float32)
        self.classes, self.slots = (np.zeros((1 << bits, CLASSES), np.float32) for _ in range(2))
        #: log10 of the share that a count of one has, by class and slot.
        self.share = -np.log10(totals[0] + 0.5 * (totals[1] + 1))

    def shares(self, class_rows: np.ndarray, slot_rows: np.ndarray, kind: np.ndarray) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        """In batches: exponentials of the class scores and of the slot scores of tokens, not yet divided by their sums."""
        more = np.empty((BATCH, CLASSES), np.float32)
        for a in range(0, len(kind), BATCH):
            b = min(a + BATCH, len(kind))
            out = []
            for weights, rows, bias in ((self.classes, class_rows, self.class_bias), (self.slots, slot_rows, self.slot_bias[kind[a:b]])):
                z = np.take(weights, rows[0, a:b], axis=0)
                for r in rows[1:]:
                    z += np.take(weights, r[a:b], axis=0, out=more[: b - a], mode="clip")
                z += bias
                out.append(np.exp(z, out=z))
            yield a, b, *out

    def log10(self, class_rows: np.ndarray, slot_rows: np.ndarray, kind: np.ndarray, slot: np.ndarray) -> np.ndarray:
        """log10 P(class, slot | context) of every token."""
        out = np.empty(len(kind), np.float64)
        for a, b, z, y in self.shares(class_rows, slot_rows, kind):
            at = np.arange(b - a)
            out[a:b] = np.log10(z[at, kind[a:b]] / z.sum(1))
            out[a:b] += np.log10(y[at, slot[a:b]] / y.sum(1))
        return out


def _added(rows: np.ndarray, values: np.ndarray, into: np.ndarray) -> None:
    """Adds each token's values to its row, a column at a time; fast where columns are contiguous."""
    rows = rows.astype(np.intp)
    for c in range(values.shape[1]):
        into[:, c] += np.bincount(rows, values[:, c], len(into))


def observed(chunk: Chunk, bits: int, into: np.ndarray) -> None:
    """Adds how often each row meets each class (the first table), slot (the second), and class again (the third, for slot rows)."""
    size = (1 << bits) * CLASSES
    learn = np.repeat(chunk.learn, chunk.sizes)
    for a, b, class_rows, slot_rows, kind, slot in chunk.windows(bits, COUNTED):
        use = learn[a:b]
        if use.any():
            for table, rows, target in ((0, class_rows, kind), (1, slot_rows, slot), (2, slot_rows, kind)):
                at = (rows[:, use].astype(np.int64) * CLASSES + target[use]).ravel()
                at, times = np.unique(at, return_counts=True) if size > 8 * len(at) else (slice(None), np.bincount(at, minlength=size))
                into[table].ravel()[at] += times


def expected(chunk: Chunk, model: Model, into: np.ndarray) -> None:
    """Adds the classes' and slots' expected counts of each row under the model: the gradient is what was observed less these."""
    learn = np.repeat(chunk.learn, chunk.sizes)
    own = np.zeros((2, CLASSES, 1 << model.bits))
    for a, b, class_rows, slot_rows, kind, _ in chunk.windows(model.bits, COUNTED):
        use = learn[a:b]
        if not use.all():
            class_rows, slot_rows, kind = class_rows[:, use], slot_rows[:, use], kind[use]
        if len(kind) == 0:
            continue
        p = np.empty((2, CLASSES, len(kind)))
        for c, d, z, y in model.shares(class_rows, slot_rows, kind):
            p[0, :, c:d] = (z / z.sum(1, keepdims=True)).T
            p[1, :, c:d] = (y / y.sum(1, keepdims=True)).T
        for table, rows in ((0, class_rows), (1, slot_rows)):
            for r in rows:
                _added(r, p[table].T, own[table].T)
    into += own.transpose(0, 2, 1)


def _summed(chunks: DataFrame, tables: int, bits: int, add) -> np.ndarray:
    """The sum over all chunks of what ``add(chunk, tables)`` adds: tasks send slices of their tables, partitions add slices."""
    rows, shape = 1 << bits, (min(SLICE, 1 << bits), CLASSES)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = np.zeros((tables, rows, CLASSES))
        for batch in batches:
            for i in range(batch.num_rows):
                add(Chunk(*(batch.column(c)[i].as_py() for c in ("docs", "tokens", "words"))), own)
        flat = own.reshape(-1, *shape)
        used = np.flatnonzero(flat.any((1, 2))).tolist()
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array([flat[s].astype(np.float32).tobytes() for s in used], pa.binary())], names=["slice", "payload"])

    def total(table: pa.Table) -> pa.Table:
        out = np.zeros(shape)
        for batch in table.column("payload").chunks:
            for value in batch:
                out += np.frombuffer(value.as_buffer(), np.float32).reshape(shape)
        return pa.table([table.column("slice").slice(0, 1), pa.array([out.tobytes()], pa.binary())], names=["slice", "payload"])

    sums = chunks.mapInArrow(run, "slice int, payload binary").groupBy("slice").applyInArrow(total, "slice int, payload binary")
    out = np.zeros((tables * rows // shape[0], *shape))
    for number, payload in sums.collect():
        out[number] = np.frombuffer(payload, np.float64).reshape(shape)
    return out.reshape(tables, rows, CLASSES)


def start(counts: np.ndarray, model: Model) -> None:
    """Starting weights: a share of the log of observed over expected counts at the prior, smoothed."""
    class_prior, slot_prior = np.exp(model.class_bias.astype(np.float64)), np.exp(model.slot_bias.astype(np.float64))
    for weights, seen, prior in ((model.classes, counts[0], counts[0].sum(1, keepdims=True) * class_prior), (model.slots, counts[1], counts[2] @ slot_prior)):
        whole = np.maximum(prior.sum(1, keepdims=True), 1e-9)
        more = SMOOTH * np.maximum(prior / whole, 1e-9)
        weights[:] = np.clip(SHARE * np.log((seen + more) / (prior + more)), -LARGEST, LARGEST)


def step(counts: np.ndarray, likely: np.ndarray, model: Model) -> None:
    """One gradient update of every weight, by its gradient over the larger of observed and expected counts."""
    for weights, seen, own in ((model.classes, counts[0], likely[0]), (model.slots, counts[1], likely[1])):
        weights += (STEP * (seen - own) / (np.maximum(seen, own) + DAMP)).astype(np.float32)
        np.clip(weights, -LARGEST, LARGEST, out=weights)


def train(chunks: DataFrame, totals: np.ndarray, passes: int = PASSES) -> Model:
    """The model of all training tokens of ``chunks``; ``totals`` are tokens and distinct words by class and slot."""
    words = int(totals[1].sum())
    bits = min(MOST_BITS, max(LEAST_BITS, (words // WORDS_A_ROW).bit_length()))
    model = Model(bits, totals)
    counts = _summed(chunks, 3, bits, lambda chunk, own: observed(chunk, bits, own))
    start(counts, model)
    for _ in range(passes):
        held = chunks.sparkSession.sparkContext.broadcast(model)
        step(counts, _summed(chunks, 2, bits, lambda chunk, own, held=held: expected(chunk, held.value, own)), model)
    return model


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", passes: int = PASSES) -> DataFrame:
    """``id_col, held_out, n_tokens, n_known, train_tokens, base_score, score`` of every row, by a model of ``passes`` gradient updates."""
    spark = docs.sparkSession
    chunks = cut(chunks_of(docs, id_col, text_col))
    parts = 1 << max(4, (chunks.rdd.getNumPartitions() - 1).bit_length())
    counted = cut(count_words(chunks, parts))
    totals = np.zeros((2, CLASSES * SLOTS), np.int64)
    sums = counted.filter("totals IS NOT NULL").select(F.posexplode("totals").alias("at", "n")).groupBy("at").agg(F.sum("n").alias("n"))
    for at, n in sums.collect():
        totals.ravel()[at] = n
    # Chunks are the unit of work: a few to each task of a pass, so that fewer tables are sent than chunks exist.
    wide = max(1, -(-chunks.rdd.getNumPartitions() // 2), min(chunks.rdd.getNumPartitions(), spark.sparkContext.defaultParallelism))
    model = spark.sparkContext.broadcast(train(chunks.coalesce(wide), totals, passes))
    n, v = int(totals[0].sum()), int(totals[1].sum())
    whole = float(np.log10(n + 0.5 * (v + 1)))
    schema = T.StructType(
        [docs.schema[id_col], *(T.StructField(x, k) for x, k in (("held_out", T.BooleanType()), ("n_tokens", T.LongType()), ("n_known", T.LongType()), ("train_tokens", T.LongType()), ("base_score", T.DoubleType()), ("score", T.DoubleType())))]
    )

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        chunk = Chunk(*(left.column(c)[0].as_py() for c in ("docs", "tokens", "words")))
        right = right.sort_by("part")
        counts = np.empty(len(chunk.names), np.int64)
        counts[np.argsort(chunk.names, kind="stable")] = np.frombuffer(b"".join(right.column("counts").to_pylist()), np.int64)
        fitted = model.value
        value = np.log10(counts + 0.5)
        inside = value + fitted.share[chunk.kinds.astype(np.int32) * SLOTS + slot_of(chunk.names)]
        known = np.add.reduceat((counts > 0)[chunk.numbers].astype(np.int64), chunk.starts)
        base = np.add.reduceat(value[chunk.numbers], chunk.starts) - chunk.sizes * whole
        own = inside[chunk.numbers]
        for a, b, class_rows, slot_rows, kind, slot in chunk.windows(fitted.bits):
            own[a:b] += fitted.log10(class_rows, slot_rows, kind, slot)
        columns = [pa.array(~chunk.learn), pa.array(chunk.sizes), pa.array(known), pa.array(np.full(len(known), n)), pa.array(base), pa.array(np.add.reduceat(own, chunk.starts))]
        return pa.Table.from_arrays([chunk.docs.column("id"), *columns], names=schema.names)

    answers = counted.filter("chunk IS NOT NULL").select("chunk", "part", "counts")
    return chunks.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(run, schema)
