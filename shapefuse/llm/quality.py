"""Document quality: a Bradley-Terry model of which of two documents is better, cut at a score quantile."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from shapefuse.llm.cluster import fresh
from shapefuse.llm.labelled import held_out, labels_of, share
from shapefuse.llm.textbytes import NOT_SPACE, blocks, words
from shapefuse.ship import mapped

#: Labelled rows to learn from, at most (about: they are chosen by a hash).
MAX_ROWS = 20_000
#: Preference pairs drawn from them.
PAIRS = 60_000
#: A document whose score reaches this is kept.
KEEP = 0.7

# Byte categories: lower, upper, digit, white space other than newline, newline, beyond ASCII, sentence marks, bars, other
_v = np.arange(256)
_category = np.full(256, 8, np.int64)
for _k, _in in enumerate([(_v >= 97) & (_v <= 122), (_v >= 65) & (_v <= 90), (_v >= 48) & (_v <= 57), np.isin(_v, [9, 11, 12, 13, 32]), _v == 10, _v >= 128, np.isin(_v, [33, 39, 44, 46, 58, 59, 63, 45, 34]), _v == 124]):
    _category[_in] = _k
_letter = (_category <= 1) | (_category == 5)
_upper = _category == 1
_exclaim = _v == 33
_line = _v != 10


def _distinct(hashes: np.ndarray, row: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Per row: distinct hashes, and how often the most frequent one occurs."""
    order = np.lexsort((hashes, row))
    h, r = hashes[order], row[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (r[1:] != r[:-1])
    first = np.flatnonzero(new)
    runs = np.diff(np.append(first, len(h)))
    top = np.zeros(n)
    np.maximum.at(top, r[first], runs)
    return np.bincount(r[first], minlength=n).astype(float), top


def features(column: pa.Array) -> np.ndarray:
    """A row of numbers per text, from all its bytes: what it is made of and how much of it repeats."""
    out = []
    for first, end, raw, at in blocks(column):
        n = end - first
        size = np.diff(at).astype(float)
        kinds = np.bincount(np.repeat(np.arange(n), np.diff(at)) * 9 + _category[raw], minlength=9 * n).reshape(n, 9)
        found = words(raw, at, NOT_SPACE, np.arange(256).astype(np.uint8))
        row = found.row_of()
        many = np.diff(found.rows).astype(float)
        some = np.maximum(many, 1)
        per_word = lambda hit: np.bincount(row[hit], minlength=n) / some
        up = np.concatenate([[0], np.cumsum(_upper[raw])])
        let = np.concatenate([[0], np.cumsum(_letter[raw])])
        length, letters = found.end - found.start, let[found.end] - let[found.start]
        shouted = (up[found.end] - up[found.start] >= 2) & (up[found.end] - up[found.start] == letters - np.bincount(np.repeat(np.arange(len(row)), length), weights=_category[raw[_spans(found)]] == 5, minlength=len(row)).astype(np.int64))
        last = raw[found.end - 1] if len(row) else raw[:0]
        odd_end = (_category[last] >= 7) & (length > 1)
        same = np.zeros(len(row), bool)
        same[1:] = (found.hash[1:] == found.hash[:-1]) & (row[1:] == row[:-1])
        distinct, top = _distinct(found.hash, row, n)
        lines = words(raw, at, _line, np.arange(256).astype(np.uint8))
        n_lines = np.maximum(np.diff(lines.rows), 1).astype(float)
        d_lines, _ = _distinct(lines.hash, lines.row_of(), n)
        letterless = letters == 0
        base = np.maximum(size, 1)
        expected = np.minimum(some, 60 * np.sqrt(some))
        values = [*(kinds[:, k] / base for k in (1, 2, 4, 5, 6, 7, 8)), per_word(shouted), per_word(odd_end), per_word(same), per_word(letterless), per_word(last == 33), 1 - distinct / some, np.maximum(0, 1 - distinct / expected), top / some, 1 - d_lines / n_lines]
        flat = [np.log1p(size), np.log1p(many), base / some, n_lines / some]
        out.append(np.stack([*values, *(np.log(v + 0.003) for v in values), *flat], 1))
    return np.concatenate(out) if out else np.zeros((0, 36))


def _spans(found) -> np.ndarray:
    """Indices of all bytes that lie in words."""
    n = found.end - found.start
    return np.repeat(found.start - np.cumsum(n) + n, n) + np.arange(int(n.sum()))


class BradleyTerry:
    """P(a better than b) = logistic(score(a) - score(b)); score is linear in standardised features."""

    def __init__(self, x: np.ndarray, y: np.ndarray, pairs: int = PAIRS, steps: int = 400, seed: int = 7) -> None:
        self.mean, self.scale = x.mean(0) if len(x) else 0.0, (x.std(0) + 1e-6) if len(x) else 1.0
        width = x.shape[1]
        self.weight, self.cut, self.slope = np.zeros(width), 0.0, 1.0
        good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
        if not len(good) or not len(bad):
            self.cut = -10.0 if len(good) or not len(bad) else 10.0
            return
        z = (x - self.mean) / self.scale
        rng = np.random.default_rng(seed)
        differ = z[rng.choice(good, pairs)] - z[rng.choice(bad, pairs)]
        m = v = np.zeros(width)
        for t in range(1, steps + 1):
            d = differ[rng.integers(0, pairs, 4096)]
            lost = 1 / (1 + np.exp(np.clip(d @ self.weight, -30, 30)))
            slope = -(lost[:, None] * d).mean(0) + 1e-4 * self.weight
            m, v = 0.9 * m + 0.1 * slope, 0.999 * v + 0.001 * slope**2
            self.weight = self.weight - 0.05 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        s = np.sort(z @ self.weight)
        k = min(max(1, len(bad)), len(s) - 1)
        self.cut = float(s[k - 1] + s[k]) / 2  # the quantile at the share of rejected rows
        self.slope = 4 / max(1e-6, float(np.std(s)))

    def score(self, x: np.ndarray) -> np.ndarray:
        s = ((x - self.mean) / self.scale) @ self.weight
        return 1 / (1 + np.exp(-np.clip(self.slope * (s - self.cut) + math.log(KEEP / (1 - KEEP)), -40, 40)))


def _vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        x = features(batch.column(0))
        values = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1]), pa.array(x.ravel()))
        yield pa.RecordBatch.from_arrays([values, batch.column(1)], names=["x", "y"])


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", key: str = "doc_id", text: str = "text") -> BradleyTerry:
    """Fits the model on at most about MAX_ROWS labelled rows outside the held-out fourth.

    The quantile at which scores are cut, and their slope, are those of these rows: preferences are known of labelled
    rows alone, and the share of bad ones among them is what the quantile stands for.
    Without labels, or with one label only, every document is kept (or, if all known ones are bad, none).
    """
    known = labels_of(labels, label, key)
    there = known.count()
    known = known.where(share(key, MAX_ROWS, there, 10))  # bounded, so it may be broadcast
    rows = docs.select(key, text).join(F.broadcast(known), key).select(text, "y")
    got = mapped(rows, _vectors, "x array<double>, y int").toArrow()
    width = features(pa.array([""])).shape[1]
    x = np.asarray(pa.concat_arrays([c.flatten() for c in got.column("x").chunks] or [pa.array([], pa.float64())])).reshape(-1, width)
    y = np.asarray(got.column("y"), dtype=np.int64)
    order = np.lexsort(x.T) if len(x) else np.zeros(0, np.int64)  # the fit is the same in whatever order rows arrive
    return BradleyTerry(x[order], y[order])


def score_documents(docs: DataFrame, model: BradleyTerry, text: str = "text", name: str = "score") -> DataFrame:
    """Columns of docs and a score from 0 to 1; a column of that name is replaced, any other names are kept.

    Null texts are scored as empty ones, very long texts by all of their bytes; repeated rows get the same score each,
    and a score of exactly KEEP is good. An empty table gives an empty result.
    """
    docs = docs.drop(name) if name in docs.columns else docs

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = pa.array(model.score(features(batch.column(batch.schema.names.index(text)))), pa.float64())
            yield pa.RecordBatch.from_arrays([*batch.columns, column], names=[*batch.schema.names, name])

    return mapped(docs, scored, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def keep_good(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents whose score reaches KEEP, with their own columns, whatever these are called."""
    (name,) = fresh(docs, "score")
    scored = score_documents(docs, train(docs, labels, key=key, text=text), text, name)
    return scored.where(F.col(name) >= KEEP).drop(name)


def op10_quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score_documents(docs.select("doc_id", "text"), train(docs, labels))
    return scored.select("doc_id", held_out("doc_id", 4, 2).alias("held_out"), "score", (F.col("score") >= KEEP).cast("int").alias("predicted"))
