"""A linear-chain conditional random field over an encoder.

Training maximises the conditional log-likelihood. With the ``window`` encoder, features of a token and its neighbours are hashed and every
epoch sums the gradients of all rows: each task computes its rows' part, the parts are summed, the weights are sent again. The
``lstm3`` encoder has three recurrent layers below the CRF and is trained on a bounded sample of ``sample`` rows in one place, as no
deep-learning library is at hand; tagging with either encoder is map-only.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .labels import TAGS

T = len(TAGS)
BUCKETS = 4096
NUMBER = {t: i for i, t in enumerate(TAGS)}


def window_features(tokens: list[str]) -> np.ndarray:
    """Hashed features per token: the word, its neighbours, its shape and place; one row each, equal lengths."""
    shapes = ["".join("0" if c.isdigit() else c for c in t) for t in tokens]
    rows = []
    for i, word in enumerate(shapes):
        before, after = shapes[i - 1] if i else "^", shapes[i + 1] if i + 1 < len(shapes) else "$"
        names = (f"w={word}", f"p={before}", f"n={after}", f"pw={before}|{word}", f"wn={word}|{after}", f"i={min(i, 9)}", f"c={word[:1]}{len(word)}")
        rows.append([zlib.crc32(x.encode()) % BUCKETS for x in names])
    return np.array(rows, np.int64).reshape(len(tokens), 7)


def _lse(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis, keepdims=True)
    return np.squeeze(top, axis) + np.log(np.exp(x - top).sum(axis))


def chain_gradients(unary: np.ndarray, move: np.ndarray, start: np.ndarray, gold: np.ndarray):
    """Log-likelihoods of many ``gold`` rows of one length, and the gradients with respect to each row's unary scores and, summed, move and start."""
    m, n = unary.shape[:2]
    a, b = np.empty((m, n, T)), np.zeros((m, n, T))
    a[:, 0] = start + unary[:, 0]
    for i in range(1, n):
        a[:, i] = _lse(a[:, i - 1, :, None] + move, 1) + unary[:, i]
    for i in range(n - 2, -1, -1):
        b[:, i] = _lse(move + (unary[:, i + 1] + b[:, i + 1])[:, None], 2)
    z = _lse(a[:, -1], 1)
    g_unary = -np.exp(a + b - z[:, None, None])
    g_start = g_unary[:, 0].sum(0)
    g_move = np.zeros((T, T))
    for i in range(1, n):
        g_move -= np.exp(a[:, i - 1, :, None] + move + (unary[:, i] + b[:, i] - z[:, None])[:, None]).sum(0)
    each, at = np.arange(m)[:, None], np.arange(n)
    score = start[gold[:, 0]] + unary[each, at, gold].sum(1) + move[gold[:, :-1], gold[:, 1:]].sum(1)
    g_unary[each, at, gold] += 1
    np.add.at(g_start, gold[:, 0], 1)
    np.add.at(g_move, (gold[:, :-1], gold[:, 1:]), 1)
    return score - z, g_unary, g_move, g_start


def chain_gradient(unary: np.ndarray, move: np.ndarray, start: np.ndarray, gold: np.ndarray):
    """Log-likelihood of ``gold`` and its gradients with respect to unary, move and start scores, by forward and backward sums."""
    score, g_unary, g_move, g_start = chain_gradients(unary[None], move, start, gold[None])
    return float(score[0]), g_unary[0], g_move, g_start


def best_paths(unary: np.ndarray, move: np.ndarray, start: np.ndarray) -> np.ndarray:
    """The most probable tag sequence of each of many rows of one length; ties go to the smaller tag number."""
    m, n = unary.shape[:2]
    path, back = np.zeros((m, n), np.int64), np.zeros((n, m, T), np.int64)
    if n == 0:
        return path
    score = start + unary[:, 0]
    for i in range(1, n):
        options = score[:, :, None] + move
        back[i] = options.argmax(1)
        score = options.max(1) + unary[:, i]
    path[:, -1] = score.argmax(1)
    for i in range(n - 1, 0, -1):
        path[:, i - 1] = back[i, np.arange(m), path[:, i]]
    return path


def best_path(unary: np.ndarray, move: np.ndarray, start: np.ndarray) -> list[int]:
    """The most probable tag sequence of one row."""
    return best_paths(unary[None], move, start)[0].tolist()


#: Scores of the rows that are worked on at once, at most.
HELD = 1 << 20


def of_length(sizes: np.ndarray) -> Iterator[np.ndarray]:
    """The numbers of rows of equal length, as many together as ``HELD`` allows."""
    order = np.argsort(sizes, kind="stable")
    for some in np.split(order, np.flatnonzero(np.diff(sizes[order])) + 1):
        if len(some):
            step = max(1, HELD // (T * T * max(1, int(sizes[some[0]]))))
            yield from (some[i : i + step] for i in range(0, len(some), step))


class Lstm3:
    """Three recurrent layers with a linear output per tag; forward and backward passes in numpy."""

    def __init__(self, hidden: int = 16, embed: int = 16, words: int = 1024, seed: int = 1):
        r = np.random.default_rng(seed)
        self.words, self.hidden = words, hidden
        self.p = {"e": r.normal(0, 0.3, (words, embed)), "o": r.normal(0, 0.3, (hidden, T)), "ob": np.zeros(T)}
        for layer in range(3):
            size = embed if layer == 0 else hidden
            self.p[f"w{layer}"] = r.normal(0, 0.6 / np.sqrt(size + hidden), (size + hidden, 4 * hidden))
            self.p[f"b{layer}"] = np.r_[np.ones(hidden), np.zeros(3 * hidden)]

    def rows(self, tokens: list[str]) -> np.ndarray:
        return np.array([zlib.crc32("".join("0" if c.isdigit() else c for c in t).encode()) % self.words for t in tokens], np.int64)

    def forward(self, tokens: list[str]):
        at = self.rows(tokens)
        x, kept, h_size = self.p["e"][at], [], self.hidden
        for layer in range(3):
            h, c, out, trace = np.zeros(h_size), np.zeros(h_size), [], []
            for v in x:
                joined = np.r_[v, h]
                z = joined @ self.p[f"w{layer}"] + self.p[f"b{layer}"]
                f, i, o = (1 / (1 + np.exp(-np.clip(z[k * h_size : (k + 1) * h_size], -30, 30))) for k in range(3))
                g = np.tanh(z[3 * h_size :])
                c_before, c = c, f * c + i * g
                h = o * np.tanh(c)
                out.append(h)
                trace.append((joined, f, i, o, g, c_before, c))
            kept.append(trace)
            x = np.array(out)
        return x @ self.p["o"] + self.p["ob"], (at, kept, x)

    def backward(self, memory, g_unary: np.ndarray) -> dict[str, np.ndarray]:
        at, kept, top = memory
        grads = {k: np.zeros_like(v) for k, v in self.p.items()}
        grads["o"], grads["ob"] = top.T @ g_unary, g_unary.sum(0)
        dx, h_size = g_unary @ self.p["o"].T, self.hidden
        for layer in (2, 1, 0):
            w, below = self.p[f"w{layer}"], []
            dh, dc = np.zeros(h_size), np.zeros(h_size)
            for d, (joined, f, i, o, g, c_before, c) in zip(dx[::-1], reversed(kept[layer])):
                dh = dh + d
                t = np.tanh(c)
                dc = dc + dh * o * (1 - t * t)
                dz = np.r_[dc * c_before * f * (1 - f), dc * g * i * (1 - i), dh * t * o * (1 - o), dc * i * (1 - g * g)]
                grads[f"w{layer}"] += np.outer(joined, dz)
                grads[f"b{layer}"] += dz
                back = w @ dz
                below.append(back[: len(joined) - h_size])
                dh, dc = back[len(joined) - h_size :], dc * f
            dx = np.array(below[::-1])
        np.add.at(grads["e"], at, dx)
        return grads


@dataclass
class CrfModel:
    encoder: str
    unary: object
    move: np.ndarray
    start: np.ndarray

    def scores(self, tokens: list[str]) -> np.ndarray:
        if self.encoder == "window":
            return self.unary[window_features(tokens)].sum(1) if tokens else np.zeros((0, T))
        return self.unary.forward(tokens)[0] if tokens else np.zeros((0, T))

    def tag(self, texts: DataFrame) -> DataFrame:
        """``addr_id, tokens, tags``; map-only. Call it on distinct texts."""
        held = texts.sparkSession.sparkContext.broadcast(self)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            model = held.value
            for batch in batches:
                rows = [list(x or []) for x in batch.column(1).to_pylist()]
                tags = [[]] * len(rows)
                for some in of_length(np.array([len(x) for x in rows], np.int64)):
                    found = best_paths(np.stack([model.scores(rows[i]) for i in some]), model.move, model.start)
                    for i, path in zip(some, found.tolist()):
                        tags[i] = [TAGS[t] for t in path]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(tags, pa.list_(pa.string()))], names=["addr_id", "tokens", "tags"])

        return texts.select("addr_id", "tokens").mapInArrow(run, "addr_id long, tokens array<string>, tags array<string>")


def tag_distinct(model: CrfModel, texts: DataFrame) -> DataFrame:
    """``addr_id, tokens, tags`` of all rows, each distinct text tagged once."""
    keyed = texts.select("addr_id", "tokens", F.xxhash64("tokens").alias("_text"))
    once = keyed.groupBy("_text", "tokens").agg(F.min("addr_id").alias("addr_id"))
    found = model.tag(once).select(F.col("tokens").alias("_tokens"), "tags", F.xxhash64("tokens").alias("_text"))
    return keyed.join(found, "_text").filter(F.col("tokens") == F.col("_tokens")).select("addr_id", "tokens", "tags")


def fit(tagged: DataFrame, encoder: str = "window", epochs: int = 12, step: float = 0.8, sample: int = 400) -> CrfModel:
    """Trains on ``tagged(addr_id, tokens, tags)``."""
    if encoder == "lstm3":
        return _fit_lstm(tagged, epochs, sample)
    spark = tagged.sparkSession
    size = BUCKETS * T + T * T + T
    weights, squares = np.zeros(size), np.full(size, 1e-8)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            features = [window_features(x).ravel() for x in batch.column(0).to_pylist()]
            gold = [[NUMBER[t] for t in x] for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(features, pa.list_(pa.int32())), pa.array(gold, pa.list_(pa.int32()))], names=["features", "gold"])

    # The rows are few beside the work on them: dealt to all cores, whatever the table's files or a shuffle's sizes are.
    dealt = tagged.filter(F.size("tokens") > 0).select("tokens", "tags").repartition(spark.sparkContext.defaultParallelism)
    rows = dealt.mapInArrow(read, "features array<int>, gold array<int>").persist()
    for _ in range(epochs):
        held = spark.sparkContext.broadcast(weights)

        def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            w = held.value
            unary, move, start = w[: BUCKETS * T].reshape(BUCKETS, T), w[BUCKETS * T : -T].reshape(T, T), w[-T:]
            total, seen = np.zeros(size), 0
            for batch in batches:
                features, gold = (batch.column(c) for c in (0, 1))
                sizes, starts = np.diff(gold.offsets), gold.offsets.to_numpy()
                tags, each = gold.values.to_numpy(), features.values.to_numpy().reshape(-1, 7)
                for some in of_length(sizes):
                    at = starts[some, None] + np.arange(sizes[some[0]])
                    f = each[at]
                    _, gu, gm, gs = chain_gradients(unary[f].sum(2), move, start, tags[at])
                    bins = (f[..., None].astype(np.int64) * T + np.arange(T)).ravel()
                    total[: BUCKETS * T] += np.bincount(bins, np.repeat(gu[:, :, None], 7, 2).ravel(), BUCKETS * T)
                    total[BUCKETS * T : -T] += gm.ravel()
                    total[-T:] += gs
                    seen += len(some)
            at = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(np.r_[-1, at], pa.int32()), pa.array(np.r_[float(seen), total[at]])], names=["at", "g"])

        sums = rows.mapInArrow(part, "at int, g double").groupBy("at").agg(F.sum("g").alias("g")).toArrow()
        at, g = (sums.column(c).to_numpy() for c in ("at", "g"))
        gradient = np.zeros(size)
        gradient[at[at >= 0]] = g[at >= 0]
        gradient = gradient / max(g[at < 0].sum(), 1.0) - 1e-4 * weights
        squares += gradient**2
        weights = weights + step * gradient / np.sqrt(squares)
    rows.unpersist()
    return CrfModel("window", weights[: BUCKETS * T].reshape(BUCKETS, T), weights[BUCKETS * T : -T].reshape(T, T), weights[-T:])


def _fit_lstm(tagged: DataFrame, epochs: int, sample: int) -> CrfModel:
    rows = tagged.filter(F.size("tokens") > 0).orderBy(F.xxhash64("addr_id")).limit(sample).select("tokens", "tags").collect()
    net, move, start = Lstm3(), np.zeros((T, T)), np.zeros(T)
    parts = net.p | {"move": move, "start": start}
    m, v = ({k: np.zeros_like(x) for k, x in parts.items()} for _ in range(2))
    random, t = np.random.default_rng(2), 0
    for _ in range(epochs):
        for i in random.permutation(len(rows)).tolist():
            unary, memory = net.forward(rows[i].tokens)
            _, gu, gm, gs = chain_gradient(unary, move, start, np.array([NUMBER[x] for x in rows[i].tags]))
            t += 1
            for k, g in (net.backward(memory, gu) | {"move": gm, "start": gs}).items():
                m[k] = 0.9 * m[k] + 0.1 * g
                v[k] = 0.999 * v[k] + 0.001 * g * g
                parts[k] += 0.01 * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
    return CrfModel("lstm3", net, move, start)
