"""Text columns: one normalisation for tagger, index and ranking; longest common runs; similarities."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Full-width ASCII and the ideographic blank fold to their plain forms.
WIDE = "".join(chr(c) for c in range(0xFF01, 0xFF5F)) + "　"
PLAIN = "".join(chr(c) for c in range(0x21, 0x7F)) + " "


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x


def normalised(x) -> Column:
    """Width and case folded, punctuation to blanks, blanks run together, ends trimmed; null is empty."""
    folded = F.lower(F.translate(F.coalesce(_c(x), F.lit("")), WIDE, PLAIN))
    return F.trim(F.regexp_replace(folded, r"[\s,.;:!?]+", " "))


def tokens(x) -> Column:
    return F.filter(F.split(normalised(x), " "), lambda t: t != "")


def lcs_contiguous(a, b) -> Column:
    """Length of the longest run of characters of ``a`` that occurs in ``b``.

    One pass over end positions: the best length grows by one when the run one longer that ends here occurs in ``b``.
    """
    a, b = _c(a), _c(b)

    def longer(best: Column, end: Column) -> Column:
        run = F.substr(a, end - best, best + 1)
        return F.when((end > best) & F.contains(b, run), best + 1).otherwise(best)

    grown = F.aggregate(F.sequence(F.lit(1), F.length(a)), F.lit(0), longer)
    return F.when((F.length(a) == 0) | (F.length(b) == 0), F.lit(0)).otherwise(grown)


def lcs_subsequence(a, b) -> Column:
    """Length of the longest common subsequence, by rows of the usual table."""
    a, b = F.split(_c(a), ""), F.split(_c(b), "")

    def row(before: Column, x: Column) -> Column:
        def cell(held: Column, at: Column) -> Column:
            value = F.when(F.element_at(b, at) == x, F.get(before, at - 1) + 1).otherwise(F.greatest(F.get(before, at), F.element_at(held, -1)))
            return F.concat(held, F.array(value))

        return F.aggregate(F.sequence(F.lit(1), F.size(b)), F.array(F.lit(0)), cell)

    zero = F.transform(F.sequence(F.lit(0), F.size(b)), lambda _: F.lit(0))
    return F.when((F.length(_c(a) if isinstance(a, str) else F.array_join(a, "")) == 0) | (F.size(b) == 0), 0).otherwise(F.element_at(F.aggregate(a, zero, row), -1))


#: Characters of a text that is compared in arrays with others at most; characters of the texts that an array of runs holds at once, and words of
#: one of subsequences, whose rows are so much smaller that more pairs fit a core's own cache.
SHORT, HELD, WORDS = 256, 1 << 17, 1 << 21


def _codes(texts: list[str], others: list[str]) -> tuple[np.ndarray, np.ndarray, int]:
    """A row of codes per text for both lists, and their number; each list is filled up with a code of its own, which no text has."""
    rows, sizes = [], []
    for some in (texts, others):
        width = max(1, max(map(len, some)))
        flat = "".join(t.ljust(width) for t in some)
        plain = np.uint8 if flat.isascii() else np.uint32
        rows.append(np.frombuffer(flat.encode("ascii") if plain is np.uint8 else flat.encode("utf-32-le", "surrogatepass"), plain).reshape(len(some), width))
        sizes.append(np.array([len(t) for t in some]))
    n = 128
    if any(x.dtype != np.uint8 for x in rows):
        known = np.unique(np.concatenate([np.unique(x) for x in rows]))
        rows, n = [np.searchsorted(known, x) for x in rows], len(known)
    out = []
    for i, x in enumerate(rows):
        x = x.astype(np.uint8 if n <= 254 else np.uint32)
        x[np.arange(x.shape[1]) >= sizes[i][:, None]] = n + i
        out.append(x)
    return out[0], out[1], n + 2


def _numbered(texts: list[str]) -> tuple[list[str], np.ndarray]:
    """The different texts, and the number of each."""
    number: dict[str, int] = {}
    at = np.fromiter((number.setdefault(t, len(number)) for t in texts), np.int64, len(texts))
    return list(number), at


def _by_pairs(first: list[str], i: np.ndarray, second: list[str], j: np.ndarray, plain, table) -> np.ndarray:
    """``table`` of many short pairs ``first[i], second[j]`` at a time, ``plain`` of each pair with a longer text."""
    out = np.zeros(len(i), np.int32)
    long = [np.array([len(t) > SHORT for t in x], bool) for x in (first, second)]
    one_long = long[0][i] | long[1][j] if len(i) else np.zeros(0, bool)
    for at in np.flatnonzero(one_long).tolist():
        out[at] = plain(first[i[at]], second[j[at]])
    short = np.flatnonzero(~one_long)
    if len(short) == 0:
        return out
    # Long texts keep their numbers, as empty ones.
    a, b, n = _codes(*(["" if far else t for t, far in zip(x, own)] for x, own in zip((first, second), long)))
    step = _runs_at_once(a, b) if table is _run_table else _subsequences_at_once(a, n)
    for start in range(0, len(short), step):
        some = short[start : start + step]
        out[some] = table(a, i[some], b, j[some], n)
    return out


def _runs_at_once(a: np.ndarray, b: np.ndarray) -> int:
    return max(1, HELD // max(a.shape[1], b.shape[1]))


def _subsequences_at_once(a: np.ndarray, n: int) -> int:
    """Each pair may have a text of its own, with a word or more for each code."""
    return max(1, WORDS // (n * -(-a.shape[1] // 64)))


def _run_table(a: np.ndarray, i: np.ndarray, b: np.ndarray, j: np.ndarray, n: int) -> np.ndarray:
    a, b = np.ascontiguousarray(a[i].T), np.ascontiguousarray(b[j].T)
    kind = np.uint8 if min(len(a), len(b)) < 256 else np.int16
    best, row, same = np.zeros(b.shape, kind), np.zeros((len(b) + 1, b.shape[1]), kind), np.empty(b.shape, bool)
    longer = np.empty(b.shape, kind)
    for x in a:
        # The run that ends at a place of the second text is one longer than the run that ended before it, or none.
        np.equal(b, x, out=same)
        np.add(row[:-1], kind(1), out=longer)
        np.multiply(longer, same.view(np.uint8), out=row[1:])
        np.maximum(best, row[1:], out=best)
    return best.max(0)


def _subsequence_table(a: np.ndarray, i: np.ndarray, b: np.ndarray, j: np.ndarray, n: int) -> np.ndarray:
    """``common_subsequence`` of many pairs: the bits of a row are words of 64, and a sum carries from word to word."""
    # What all texts of both sides begin with is common to each pair.
    used, i = np.unique(i, return_inverse=True)
    a, j_used = a[used], np.unique(j)
    width = min(a.shape[1], b.shape[1])
    same = (a[:, :width] == a[0, :width]).all(0) & (b[j_used, :width] == a[0, :width]).all(0)
    begin = int(np.argmin(same)) if not same.all() else width
    a, b = a[:, begin:], np.ascontiguousarray(b[j, begin:].T)
    if a.shape[1] == 0 or len(b) == 0:
        return np.full(len(i), begin)
    words = -(-a.shape[1] // 64)
    where = np.zeros((words, len(a), n), np.uint64)
    for at in range(a.shape[1]):
        where[at // 64, np.arange(len(a)), a[:, at]] |= np.uint64(1 << at % 64)
    # Neither what fills up a text nor what fills up its partner is common.
    where[:, :, n - 2 :] = 0
    where = where.reshape(words, -1)
    full = np.uint64(0xFFFFFFFFFFFFFFFF)
    row = np.full((words, len(i)), full)
    base = i * n
    for x in b:
        at, carry = base + x, None
        for w in range(words):
            now = row[w]
            hit = np.take(where[w], at)
            hit &= now
            total = now + hit
            over = total < now
            if carry is not None:
                total += carry
                over |= total < carry
            now ^= hit
            now |= total
            carry = over
    grown = np.bitwise_count(~row).sum(0, dtype=np.int64)
    return begin + grown


def common_runs(first: list[str], second: list[str]) -> np.ndarray:
    """``common_run`` of many pairs."""
    return _by_pairs(*_numbered(first), *_numbered(second), common_run, _run_table)


def common_subsequences(first: list[str], second: list[str]) -> np.ndarray:
    """``common_subsequence`` of many pairs."""
    return _by_pairs(*_numbered(first), *_numbered(second), common_subsequence, _subsequence_table)


def _of_columns(plain, table):
    """A function of batches of two text columns; each different text of a batch is taken over once."""

    def run(batches: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        for batch in batches:
            sides = []
            for column in batch:
                coded = column.fill_null("").dictionary_encode()
                sides += [coded.dictionary.to_pylist(), np.asarray(coded.indices, np.int64)]
            yield pa.array(_by_pairs(*sides, plain, table), pa.int32())

    return run


def _common_runs(batches: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
    yield from _of_columns(common_run, _run_table)(batches)


#: Arrow twin of ``lcs_contiguous`` for long texts.
lcs_long = F.arrow_udf(_common_runs, T.IntegerType())


def common_run(a: str, b: str) -> int:
    """Longest common run in linear time: a suffix automaton of the shorter text is walked by the other."""
    if len(a) > len(b):
        a, b = b, a
    if not a:
        return 0
    step, link, size = [{}], [-1], [0]
    last = 0
    for ch in a:
        now = len(step)
        step.append({})
        link.append(0)
        size.append(size[last] + 1)
        p = last
        while p >= 0 and ch not in step[p]:
            step[p][ch] = now
            p = link[p]
        if p >= 0:
            q = step[p][ch]
            if size[p] + 1 == size[q]:
                link[now] = q
            else:
                twin = len(step)
                step.append(dict(step[q]))
                link.append(link[q])
                size.append(size[p] + 1)
                while p >= 0 and step[p].get(ch) == q:
                    step[p][ch] = twin
                    p = link[p]
                link[q] = link[now] = twin
        last = now
    best = at = run = 0
    for ch in b:
        while at and ch not in step[at]:
            at = link[at]
            run = size[at]
        if ch in step[at]:
            at = step[at][ch]
            run += 1
            best = max(best, run)
    return best


def _common_subsequences(batches: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
    yield from _of_columns(common_subsequence, _subsequence_table)(batches)


#: Arrow twin of ``lcs_subsequence`` for whole texts.
subsequence_long = F.arrow_udf(_common_subsequences, T.IntegerType())


def common_subsequence(a: str, b: str) -> int:
    """Longest common subsequence, a row of the usual table at a time as the bits of a number: a zero is a place of ``a`` where the row grows."""
    if not a or not b:
        return 0
    where: dict[str, int] = {}
    for i, ch in enumerate(a):
        where[ch] = where.get(ch, 0) | 1 << i
    full = (1 << len(a)) - 1
    row = full
    for ch in b:
        hit = row & where.get(ch, 0)
        row = (row + hit | row - hit) & full
    return len(a) - row.bit_count()


def ngrams(x, k: int) -> Column:
    """The distinct runs of ``k`` characters."""
    x = _c(x)
    return F.when(F.length(x) < k, F.array().cast("array<string>")).otherwise(
        F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.length(x) - k + 1, F.lit(1))), lambda i: F.substr(x, i, F.lit(k))))
    )


def jaccard(a: Column, b: Column) -> Column:
    """Of two arrays as sets, rounded; empty sets have none."""
    both, either = F.size(F.array_intersect(a, b)), F.size(F.array_union(a, b))
    return F.when(either == 0, 0.0).otherwise(F.round(both / either, 6))


def levenshtein_share(a, b) -> Column:
    a, b = _c(a), _c(b)
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest == 0, 0.0).otherwise(F.round(1 - F.levenshtein(a, b) / longest, 6))


def register(spark: SparkSession) -> None:
    """SQL names: ``lcs_long(a, b)``, SQL functions over native expressions, and the table functions and aggregates."""
    from . import table

    table.register(spark)
    spark.udf.register("lcs_long", lcs_long)
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION haversine_m(lat1 BIGINT, lng1 BIGINT, lat2 BIGINT, lng2 BIGINT) RETURNS DOUBLE "
        "RETURN round(12742000.0 * asin(sqrt((pow(sin(radians((lat2 - lat1) / 1e6) / 2), 2) + cos(radians(lat1 / 1e6)) * cos(radians(lat2 / 1e6)) * pow(sin(radians((lng2 - lng1) / 1e6) / 2), 2)))), 1)"
    )
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cell_id(x BIGINT, side BIGINT) RETURNS BIGINT RETURN CAST(floor(x / side) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION mix(k BIGINT, s INT) RETURNS BIGINT RETURN ((((k + s * 7919L) % 2147483647L) * 48271L % 2147483647L) * 16807L) % 2147483647L")
