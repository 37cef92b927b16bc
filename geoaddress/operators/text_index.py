"""Text candidates: an exact gram index, and lookup of the most similar text of the region."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import ngrams, normalised, tokens


def gram_index(texts: DataFrame, k: int, id_col: str = "addr_id", text_col: str = "text", *keys: str) -> DataFrame:
    """``gram, id`` and the key columns, grams being hashes: texts that share none have no common run of ``k``."""
    grams = F.array_distinct(F.transform(ngrams(text_col, k), lambda g: F.xxhash64(g)))
    return texts.select(F.explode(grams).alias("gram"), F.col(id_col).alias("id"), *keys)


def candidates(left: DataFrame, right: DataFrame, k: int, *keys: str) -> DataFrame:
    """``a_id, b_id`` of texts (``id, text`` and the key columns) that share a gram, and agree in the keys."""
    a = gram_index(left, k, "id", "text", *keys).withColumnRenamed("id", "a_id")
    b = gram_index(right, k, "id", "text", *keys).withColumnRenamed("id", "b_id")
    return a.join(b, ["gram", *keys]).select("a_id", "b_id").distinct()


class Runs:
    """An automaton of all substrings of some texts, with the two smallest ids that have each, for the longest common run with any of them."""

    def __init__(self, ids: list[int], texts: list[str]):
        self.step, self.link, self.size = [{}], [-1], [0]
        for text in texts:
            at = 0
            for ch in text:
                at = self._extend(at, ch)
        none = 1 << 63
        self.low, self.next = [none] * len(self.step), [none] * len(self.step)
        for number, text in zip(ids, texts):
            at = 0
            for ch in text:
                at = self.step[at][ch]
                self._mark(at, number)
        for at in sorted(range(1, len(self.step)), key=self.size.__getitem__, reverse=True):
            for number in (self.low[at], self.next[at]):
                if number != none:
                    self._mark(self.link[at], number)

    def _mark(self, at: int, number: int) -> None:
        if number < self.low[at]:
            self.low[at], self.next[at] = number, self.low[at]
        elif self.low[at] < number < self.next[at]:
            self.next[at] = number

    def _clone(self, p: int, ch: str, q: int) -> int:
        twin = len(self.step)
        self.step.append(dict(self.step[q]))
        self.link.append(self.link[q])
        self.size.append(self.size[p] + 1)
        self.link[q] = twin
        while p >= 0 and self.step[p].get(ch) == q:
            self.step[p][ch] = twin
            p = self.link[p]
        return twin

    def _extend(self, last: int, ch: str) -> int:
        q = self.step[last].get(ch)
        if q is not None:
            return q if self.size[q] == self.size[last] + 1 else self._clone(last, ch, q)
        now = len(self.step)
        self.step.append({})
        self.link.append(0)
        self.size.append(self.size[last] + 1)
        p = last
        while p >= 0 and ch not in self.step[p]:
            self.step[p][ch] = now
            p = self.link[p]
        if p >= 0:
            q = self.step[p][ch]
            self.link[now] = q if self.size[p] + 1 == self.size[q] else self._clone(p, ch, q)
        return now

    def best(self, text: str, own: int) -> tuple[int, int]:
        """Length of the longest run that another id's text has too, and the smallest such id; (0, -1) if there is none."""
        top, who = 0, -1
        at = run = 0
        for ch in text:
            while at and ch not in self.step[at]:
                at = self.link[at]
                run = self.size[at]
            if ch in self.step[at]:
                at = self.step[at][ch]
                run += 1
            # Where only the text itself has this run, a shorter one that ends here may be another's too.
            here, length = at, run
            while here and length >= top and self.low[here] == own and self.next[here] == 1 << 63:
                here = self.link[here]
                length = self.size[here]
            if here and length >= top:
                other = self.next[here] if self.low[here] == own else self.low[here]
                if length > top or other < who:
                    top, who = length, other
        return top, who


#: Targets and references of a pair of chunks in one task.
TARGETS, REFERENCES = 20_000, 4000


def _longest(threshold: float):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        found = []
        if left.num_rows and right.num_rows:
            ids = right.column("b_id").to_pylist()
            runs = Runs(ids, right.column("text").to_pylist())
            first = sorted(ids)[:2]
            for own, text in zip(left.column("a_id").to_pylist(), left.column("text").to_pylist()):
                length, who = runs.best(text, own)
                if who < 0 and threshold <= 0:
                    who = next((i for i in first if i != own), -1)
                if who >= 0 and length >= threshold:
                    found.append((own, who, float(length)))
        kinds = (pa.int64(), pa.int64(), pa.float64())
        return pa.table([pa.array([f[i] for f in found], k) for i, k in enumerate(kinds)], names=["a_id", "b_id", "similarity"])

    return run


def _in_chunks(a: DataFrame, b: DataFrame, block: tuple[str, ...], targets: int, references: int):
    """Both sides of a cogroup of all pairs of chunks inside blocks, so that a region of any size keeps within memory."""
    na = a.groupBy(*block).agg(F.ceil(F.count(F.lit(1)) / targets).cast("int").alias("ka"))
    nb = b.groupBy(*block).agg(F.ceil(F.count(F.lit(1)) / references).cast("int").alias("kb"))
    parts = na.join(nb, list(block))

    def spread(df: DataFrame, own: str, other: str, name: str, text: str) -> DataFrame:
        mine = F.pmod(F.xxhash64(name), F.col(own)).cast("int")
        joined = df.join(parts, list(block)).withColumn("_other", F.explode(F.sequence(F.lit(0), F.col(other) - 1)))
        i, j = (mine, F.col("_other")) if own == "ka" else (F.col("_other"), mine)
        # One key of the block and the pair of chunks, under a name of its own side: both sides may come from one table.
        return joined.select(F.concat_ws("\u001f", *block, i.cast("string"), j.cast("string")).alias(f"{own}_key"), name, F.col(text).alias("text"))

    left, right = spread(a, "ka", "kb", "a_id", "a_text"), spread(b, "kb", "ka", "b_id", "b_text")
    return left.groupBy("ka_key").cogroup(right.groupBy("kb_key"))


def best_run(a: DataFrame, b: DataFrame, threshold: float, block: tuple[str, ...]) -> DataFrame:
    """``a_id, b_id, similarity``: per target and chunk of references the longest common run with any of them, in time linear in the texts."""
    return _in_chunks(a, b, block, TARGETS, REFERENCES).applyInArrow(_longest(threshold), "a_id long, b_id long, similarity double")


def tfidf_vectors(texts: DataFrame) -> DataFrame:
    """``id, token, w``: unit-length weights of term counts and smoothed inverse document frequency."""
    terms = texts.select("id", F.explode(tokens("text")).alias("token")).groupBy("id", "token").agg(F.count(F.lit(1)).alias("tf"))
    total = texts.agg(F.count(F.lit(1)).alias("n"))
    df = terms.groupBy("token").agg(F.count(F.lit(1)).alias("df"))
    weighted = terms.join(df, "token").crossJoin(F.broadcast(total)).withColumn("w", F.col("tf") * (F.log((F.col("n") + 1) / (F.col("df") + 1)) + 1))
    norms = weighted.groupBy("id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return weighted.join(norms, "id").select("id", "token", (F.col("w") / F.col("norm")).alias("w"))


#: Rows of each side of a block that meet in one task.
CHUNK = 2000


def _overlaps(threshold: float):
    """Per target the best reference of one pair of chunks, by a product of token incidence matrices."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if left.num_rows == 0 or right.num_rows == 0:
            return pa.table([pa.array([], pa.int64()), pa.array([], pa.int64()), pa.array([], pa.float64())], names=["a_id", "b_id", "similarity"])
        right = right.sort_by("b_id")
        a_words, b_words = ([sorted(set(t.split(" "))) for t in x.column("text").to_pylist()] for x in (left, right))
        number = {t: i for i, t in enumerate(sorted({t for row in b_words for t in row}))}

        def incidence(rows: list[list[str]]) -> np.ndarray:
            out = np.zeros((len(rows), len(number)), np.float32)
            for i, row in enumerate(rows):
                out[i, [number[t] for t in row if t in number]] = 1
            return out

        both = (incidence(a_words) @ incidence(b_words).T).astype(np.float64)
        either = np.array([len(r) for r in a_words])[:, None] + np.array([len(r) for r in b_words]) - both
        value = np.round(np.divide(both, either, out=np.zeros_like(both), where=either > 0), 6)
        a_id, b_id = np.array(left.column("a_id")), np.array(right.column("b_id"))
        value[a_id[:, None] == b_id] = -1
        # References are in the order of their ids, so the first of equal ones has the smallest.
        at = value.argmax(1)
        top = value[np.arange(len(at)), at]
        keep = (top >= threshold) & (top >= 0)
        return pa.table([pa.array(a_id[keep]), pa.array(b_id[at[keep]]), pa.array(top[keep])], names=["a_id", "b_id", "similarity"])

    return run


def best_overlap(a: DataFrame, b: DataFrame, threshold: float, block: tuple[str, ...]) -> DataFrame:
    """``a_id, b_id, similarity``: the best Jaccard partner of each target per pair of chunks; chunks keep a region of any size within memory."""
    return _in_chunks(a, b, block, CHUNK, CHUNK).applyInArrow(_overlaps(threshold), "a_id long, b_id long, similarity double")


def _bounds(left: list[str], right: list[str]) -> np.ndarray:
    """The least number of edits that each pair may need, by the characters and the pairs of neighbours that it has in common."""
    sizes = [np.array([len(t) for t in x], np.int64) for x in (left, right)]
    longest = np.maximum(sizes[0][:, None], sizes[1])
    least = np.zeros(longest.shape, np.int64)
    for k in (1, 2):
        number: dict[tuple, int] = {}
        at = []
        for texts in (left, right):
            rows, columns = [], []
            for i, t in enumerate(texts):
                times: dict[str, int] = {}
                for j in range(len(t) - k + 1):
                    gram = t[j : j + k]
                    times[gram] = times.get(gram, 0) + 1
                    rows.append(i)
                    columns.append(number.setdefault((gram, times[gram]), len(number)))
            at.append((rows, columns))
        sides = [np.zeros((len(x), len(number)), np.float32) for x in (left, right)]
        for side, (rows, columns) in zip(sides, at):
            side[rows, columns] = 1
        # An edit touches at most k of a text's runs of k characters.
        lost = longest - (k - 1) - (sides[0] @ sides[1].T).astype(np.int64)
        np.maximum(least, -(-lost // k), out=least)
    return least


def edits(a: str, b: str) -> int:
    """Edits between two texts, a column of the usual table at a time as the bits of two numbers: where it rises and where it falls."""
    low, high = 0, min(len(a), len(b))
    while low < high and a[low] == b[low]:
        low += 1
    end = 0
    while end < high - low and a[-1 - end] == b[-1 - end]:
        end += 1
    a, b = a[low : len(a) - end], b[low : len(b) - end]
    if not a or not b:
        return len(a) + len(b)
    where: dict[str, int] = {}
    for i, ch in enumerate(a):
        where[ch] = where.get(ch, 0) | 1 << i
    full, last, score = (1 << len(a)) - 1, len(a) - 1, len(a)
    up, down = full, 0
    for ch in b:
        hit = where.get(ch, 0)
        across = ((hit & up) + up ^ up) | hit | down
        rise, fall = down | full & ~(across | up), up & across
        score += (rise >> last) - (fall >> last)
        rise = (rise << 1 | 1) & full
        hit |= down
        up, down = (fall << 1 | ~(hit | rise)) & full, rise & hit
    return score


def _micro(distance, longest):
    """1 - distance / longest in millionths, halves up; 0 for two empty texts."""
    return (2_000_000 * (longest - distance) + longest) // (2 * np.maximum(longest, 1))


def _nearest_texts(threshold: float):
    """Per target the reference of the largest ``levenshtein_share``: pairs whose bound is below the best so far aren't compared."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        right = right.sort_by("b_id")
        a, b = left.column("text").to_pylist(), right.column("text").to_pylist()
        a_id, b_id = np.array(left.column("a_id"), np.int64), np.array(right.column("b_id"), np.int64)
        top, who = np.full(len(a), -1, np.int64), np.zeros(len(a), np.int64)
        for i in range(0, len(a), CHUNK):
            for j in range(0, len(b), CHUNK):
                some, others = a[i : i + CHUNK], b[j : j + CHUNK]
                size = np.maximum(np.array([len(t) for t in some])[:, None], np.array([len(t) for t in others]))
                limit = _micro(_bounds(some, others), size)
                limit[(a_id[i : i + CHUNK, None] == b_id[j : j + CHUNK]) | (limit < threshold * 1e6 - 1)] = -1

                def meet(x: int, y: int) -> None:
                    value = int(_micro(edits(some[x], others[y]), int(size[x, y])))
                    # References may be met in any order, and equal ones are told apart by their ids.
                    if value > top[i + x] or value == top[i + x] and b_id[j + y] < who[i + x]:
                        top[i + x], who[i + x] = value, b_id[j + y]

                first = limit.argmax(1)
                for x, y in enumerate(first.tolist()):
                    if limit[x, y] > top[i + x]:
                        meet(x, y)
                limit[np.arange(len(some)), first] = -1
                x, y = np.nonzero((limit >= np.maximum(top[i : i + CHUNK], 0)[:, None]))
                order = np.lexsort((y, -limit[x, y], x))
                for x, y in zip(x[order].tolist(), y[order].tolist()):
                    if limit[x, y] > top[i + x] or limit[x, y] == top[i + x] and b_id[j + y] < who[i + x]:
                        meet(x, y)
        keep = top >= 0
        return pa.table([pa.array(a_id[keep]), pa.array(who[keep]), pa.array(top[keep] / 1e6)], names=["a_id", "b_id", "similarity"])

    return run


def _dense(vectors: pa.Array, number: dict[str, int], rows: slice) -> np.ndarray:
    some = vectors[rows]
    lists = some.field("token"), some.field("w")
    out = np.zeros((len(some), len(number)))
    words, w = lists[0].flatten().dictionary_encode(), lists[1].flatten().to_numpy()
    column = np.array([number.get(t, -1) for t in words.dictionary.to_pylist()], np.int64)[words.indices.to_numpy()]
    row = np.repeat(np.arange(len(some)), np.diff(lists[0].offsets.to_numpy()))
    known = column >= 0
    out[row[known], column[known]] = w[known]
    return out


def _products(threshold: float):
    """Per target the reference of the largest product of their vectors, by dense matrices of slices of both sides."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        right = right.sort_by("b_id")
        a_id, b_id = np.array(left.column("a_id"), np.int64), np.array(right.column("b_id"), np.int64)
        top, who = np.full(len(a_id), -1.0), np.zeros(len(a_id), np.int64)
        if len(a_id) and len(b_id):
            a, b = (pa.concat_arrays(x.column("text").chunks) for x in (left, right))
            for j in range(0, len(b_id), CHUNK):
                words = b[j : j + CHUNK].field("token").flatten().unique().to_pylist()
                number = {t: i for i, t in enumerate(words)}
                others = _dense(b, number, slice(j, j + CHUNK)).T
                for i in range(0, len(a_id), CHUNK):
                    value = np.round(_dense(a, number, slice(i, i + CHUNK)) @ others, 6)
                    # Texts without a common token are no pair.
                    value[(value <= 0) | (a_id[i : i + CHUNK, None] == b_id[j : j + CHUNK])] = -1
                    # References are in the order of their ids, so the first of equal ones has the smallest.
                    at = value.argmax(1)
                    most = value[np.arange(len(at)), at]
                    better = most > top[i : i + CHUNK]
                    top[i : i + CHUNK][better], who[i : i + CHUNK][better] = most[better], b_id[j + at[better]]
        keep = (top >= threshold) & (top >= 0)
        return pa.table([pa.array(a_id[keep]), pa.array(who[keep]), pa.array(top[keep])], names=["a_id", "b_id", "similarity"])

    return run


#: Rows of each side in one task where both are compared in slices of ``CHUNK``.
ROWS = 20_000


def text_lookup(targets: DataFrame, reference: DataFrame, kind: str = "lcs", threshold: float = 0.0, block: tuple[str, ...] = ("city", "district")) -> DataFrame:
    """Per target the most similar other reference text of its region, at ``threshold`` or more: ``addr_id, match_id, similarity``.

    Both have ``addr_id, text`` and the block columns. Regions keep the pairs local; ties go to the smaller reference id. No kind makes rows of pairs.
    """
    a = targets.select(F.col("addr_id").alias("a_id"), normalised("text").alias("a_text"), *block)
    b = reference.select(F.col("addr_id").alias("b_id"), normalised("text").alias("b_text"), *block)
    kinds = "a_id long, b_id long, similarity double"
    if kind == "tfidf":
        v = tfidf_vectors(reference.select(F.col("addr_id").alias("id"), "text").union(targets.select("addr_id", "text")).distinct())
        pair = F.sort_array(F.collect_list(F.struct("token", "w")))
        v = v.groupBy("id").agg(pair.alias("v")).select("id", F.struct(F.col("v.token").alias("token"), F.col("v.w").alias("w")).alias("v"))
        a = a.join(v, F.col("a_id") == F.col("id")).select("a_id", F.col("v").alias("a_text"), *block)
        b = b.join(v, F.col("b_id") == F.col("id")).select("b_id", F.col("v").alias("b_text"), *block)
        scored = _in_chunks(a, b, block, ROWS, ROWS).applyInArrow(_products(threshold), kinds)
    elif kind == "jaccard":
        scored = best_overlap(a, b, threshold, block)
    elif kind == "lcs":
        scored = best_run(a, b, threshold, block)
    elif kind == "levenshtein":
        scored = _in_chunks(a, b, block, ROWS, ROWS).applyInArrow(_nearest_texts(threshold), kinds)
    else:
        raise ValueError(kind)
    best = scored.filter(F.col("similarity") >= threshold).groupBy("a_id").agg(F.max_by(F.struct("b_id", "similarity"), F.struct("similarity", -F.col("b_id"))).alias("m"))
    return best.select(F.col("a_id").alias("addr_id"), F.col("m.b_id").alias("match_id"), F.col("m.similarity").alias("similarity"))


def located(matches: DataFrame, book: DataFrame, source: str) -> DataFrame:
    """The matches' coordinates."""
    return matches.join(book.select(F.col("addr_id").alias("match_id"), "lat_e6", "lng_e6"), "match_id").select("addr_id", "lat_e6", "lng_e6", F.lit(source).alias("source"))


#: Bits of the bitmap that marks the short texts' grams, as a power of two, and how many mark each.
BITS, MARKS = 27, 3
_odd = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9], np.uint64)


def gram_hashes(text: str, k: int) -> np.ndarray:
    """A 64-bit hash of each run of ``k`` characters, in order: those of long runs are put together from those of short ones."""
    power = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    if len(power) < k:
        return np.empty(0, np.uint64)
    power = (power + np.uint64(1)) * _odd[0]
    power = (power ^ power >> np.uint64(29)) * _odd[1]
    out, done, width, rest = None, 0, 1, k
    while True:
        if rest & 1:
            if out is None:
                out = power
            else:
                out = (out[: len(out) - width] ^ out[: len(out) - width] >> np.uint64(31)) * _odd[1] + power[done : done + len(out) - width]
            done += width
        rest >>= 1
        if not rest:
            return out[: len(text) - k + 1]
        power = (power[:-width] ^ power[:-width] >> np.uint64(31)) * _odd[2] + power[width:]
        width *= 2


def _places(grams: np.ndarray) -> list[np.ndarray]:
    return [grams * odd >> np.uint64(64 - BITS) for odd in _odd[:MARKS]]


def _bitmap(grams: DataFrame) -> np.ndarray:
    """The bitmap of the column ``gram``, of fixed size, made in slices of 2**17 bits."""

    def mark(batches):
        for batch in batches:
            at = np.unique(np.concatenate(_places(np.array(batch.column(0), np.int64).view(np.uint64)))).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(at >> 17, pa.int32()), pa.array(at & (1 << 17) - 1, pa.int32())], names=["slice", "at"])

    def fill(table: pa.Table) -> pa.Table:
        bits = np.zeros(1 << 17, bool)
        bits[np.array(table.column("at"))] = True
        return pa.table([table.column("slice").slice(0, 1), pa.array([np.packbits(bits).tobytes()], pa.binary())], names=["slice", "bits"])

    out = np.zeros(1 << (BITS - 3), np.uint8)
    marked = grams.select("gram").mapInArrow(mark, "slice int, at int").distinct()
    for number, packed in marked.groupBy("slice").applyInArrow(fill, "slice int, bits binary").collect():
        out[number << 14 : (number + 1) << 14] = np.frombuffer(packed, np.uint8)
    return out


def long_runs(short: DataFrame, long: DataFrame, k: int) -> DataFrame:
    """``item_id, doc_id, run``: the longest common run of each pair that shares ``k`` characters in a row.

    One read of the long texts: a bitmap of fixed size of the short texts' grams tells which of them go on, with those grams only.
    """
    from ..functions.text import lcs_long
    from .components import reliable

    def grams(batches):
        for batch in batches:
            own = [np.unique(gram_hashes(t or "", k)).view(np.int64) for t in batch.column(1).to_pylist()]
            row = np.repeat(np.arange(len(own)), [len(x) for x in own])
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row)), pa.array(np.concatenate(own) if own else [], pa.int64())], names=["item_id", "gram"])

    item, doc = short.schema["item_id"].dataType.simpleString(), long.schema["doc_id"].dataType.simpleString()
    wanted = reliable(short.select("item_id", "text").mapInArrow(grams, f"item_id {item}, gram long").distinct())
    held = short.sparkSession.sparkContext.broadcast(_bitmap(wanted))

    def met(batches):
        bitmap = held.value
        for batch in batches:
            rows, found = [], []
            for i, text in enumerate(batch.column(1).to_pylist()):
                own = gram_hashes(text or "", k)
                for place in range(MARKS):
                    at = _places(own)[place] if len(own) else own
                    own = own[bitmap[at >> np.uint64(3)] >> (np.uint8(7) - (at & np.uint64(7)).astype(np.uint8)) & np.uint8(1) == 1]
                if len(own):
                    rows.append(i)
                    found.append(np.unique(own).view(np.int64))
            some = batch.take(pa.array(rows, pa.int64()))
            yield pa.RecordBatch.from_arrays([some.column(0), some.column(1), pa.array(found, pa.list_(pa.int64()))], names=["doc_id", "text", "grams"])

    hits = reliable(long.select("doc_id", "text").mapInArrow(met, f"doc_id {doc}, text string, grams array<long>"))
    pairs = hits.select("doc_id", F.explode("grams").alias("gram")).join(wanted, "gram").select("item_id", "doc_id").distinct()
    texts = pairs.join(short.select("item_id", F.col("text").alias("a")), "item_id").join(hits.select("doc_id", F.col("text").alias("b")), "doc_id")
    # Equal hashes are no proof: a pair that shares none is dropped by its run.
    return texts.select("item_id", "doc_id", lcs_long("a", "b").alias("run")).filter(F.col("run") >= k)
