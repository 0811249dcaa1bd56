"""Toxicity from confirmed toxic examples and unlabelled text: non-negative positive-unlabelled learning."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from shapefuse.llm.cluster import cut
from shapefuse.llm.labelled import held_out, labels_of, share
from shapefuse.llm.textbytes import ALNUM, blocks, mix, words
from shapefuse.ship import mapped

#: Rows to learn from, at most (about: they are chosen by a hash of the id).
MAX_POSITIVE, MAX_UNLABELLED = 4_000, 12_000
#: Positives that have to share a feature.
SUPPORT = 3
#: Decay of the weights, which keeps features that mark nothing small; stronger with fewer positives than FEW.
DECAY, FEW = 1e-3, 30
#: How far from the prior the share of unlabelled rows that reach TOXIC may be, as a part of it.
SLACK = 0.1
#: Word beginnings, in bytes, that count as features beside whole words.
STEMS = (3, 4, 5, 6, 7)
#: A document is called toxic from this score on.
TOXIC = 0.3


def occurrences(column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """For blocks of rows: first row, end row, and (row in block, feature) of all words and word beginnings."""
    for first, end, raw, at in blocks(column):
        found = words(raw, at, ALNUM)
        row, length = found.row_of(), found.end - found.start
        rows, hashes = [row], [found.hash]
        for n in STEMS:
            some = length >= n
            rows.append(row[some])
            hashes.append(mix(found.prefix_hash(n)[some] ^ np.uint64(0x5851F42D4C957F2D)))
        yield first, end, np.concatenate(rows), np.concatenate(hashes)


def presence(row: np.ndarray, feature: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each feature once per row."""
    order = np.lexsort((feature, row))
    r, f = row[order], feature[order]
    new = np.ones(len(r), bool)
    new[1:] = (r[1:] != r[:-1]) | (f[1:] != f[:-1])
    return r[new], f[new]


def lean(positives: int) -> float:
    """Standard errors by which a feature has to be more frequent among positives than in all texts to be weighed: about
    one where there are few positives, three and more where there are thousands and chance has as many features to try."""
    return max(1.0, 1.2 * math.log10(max(1, positives)) - 0.9)


@dataclass
class Presence:
    """Which features rows hold, as pairs of row and feature numbers in the order of rows."""

    row: np.ndarray
    feature: np.ndarray
    rows: int
    features: int

    def scores(self, weight: np.ndarray) -> np.ndarray:
        return np.bincount(self.row, weights=weight[self.feature], minlength=self.rows)

    def slopes(self, by_row: np.ndarray) -> np.ndarray:
        return np.bincount(self.feature, weights=by_row[self.row], minlength=self.features)


class PositiveUnlabelled:
    """A logistic classifier over the presence of words and word beginnings.

    The risk of calling clean text toxic is estimated as that of all unlabelled text less the prior's share of that of
    the positives. The estimate is held at zero or more: where it falls below, a step goes up that part alone. All
    weights are decayed. Last, the bias is set so that about the prior's share of the unlabelled rows reaches TOXIC.
    """

    def __init__(self, chosen: np.ndarray, prior: float) -> None:
        self.chosen, self.prior = np.sort(chosen.astype(np.uint64)), min(max(prior, 1e-4), 0.9)
        self.weight = np.zeros(len(chosen))
        self.bias = min(math.log(self.prior / (1 - self.prior)), math.log(TOXIC / (1 - TOXIC)) - 1e-6)

    def members(self, feature: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(self.chosen) or not len(feature):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        if not hasattr(self, "_bits"):
            self._bits = np.zeros(1 << 18, bool)
            self._bits[(self.chosen & np.uint64((1 << 18) - 1)).astype(np.int64)] = True
        at = np.flatnonzero(self._bits[(feature & np.uint64((1 << 18) - 1)).astype(np.int64)])
        which = np.minimum(np.searchsorted(self.chosen, feature[at]), len(self.chosen) - 1)
        same = self.chosen[which] == feature[at]
        return at[same], which[same]

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k != "_bits"}

    def risk(self, f: np.ndarray, positive: np.ndarray, unlabelled: np.ndarray) -> tuple[float, float]:
        """The two parts of the risk under scores f: of positives called clean, and of clean text called toxic (estimated)."""
        p, u = positive / positive.sum(), unlabelled / unlabelled.sum()
        as_negative = np.logaddexp(0, f)
        return self.prior * float(p @ np.logaddexp(0, -f)), float(u @ as_negative) - self.prior * float(p @ as_negative)

    def fit(self, x: Presence, positive: np.ndarray, unlabelled: np.ndarray, steps: int = 200, rate: float = 0.05) -> "PositiveUnlabelled":
        """x: what the rows hold; a row may be positive, unlabelled or both."""
        if not positive.any() or not unlabelled.any():
            return self
        decay = DECAY * max(1.0, FEW / positive.sum()) ** 2
        p, u = positive / positive.sum(), unlabelled / unlabelled.sum()
        theta = np.append(self.weight, math.log(self.prior / (1 - self.prior)))
        m = v = np.zeros(len(theta))
        for t in range(1, steps + 1):
            f = theta[-1] + x.scores(theta[:-1])
            q = 1 / (1 + np.exp(-np.clip(f, -30, 30)))
            g_clean = (u - self.prior * p) * q
            g = -self.prior * p * (1 - q) + g_clean if self.risk(f, positive, unlabelled)[1] >= 0 else -g_clean
            slope = np.append(x.slopes(g) + decay * theta[:-1], g.sum())
            m, v = 0.9 * m + 0.1 * slope, 0.999 * v + 0.001 * slope**2
            theta = theta - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        self.weight = theta[:-1]
        # the widest gap between scores near the one above which the prior's share of the unlabelled rows lies
        own = np.sort(x.scores(self.weight)[unlabelled > 0])
        low, high = (min(len(own) - 1, max(0, int(len(own) * (1 - share * self.prior)))) for share in (1 + SLACK, 1 - SLACK))
        some = own[low : high + 2]
        k = int(np.argmax(np.diff(some))) if len(some) > 1 else 0
        self.bias = math.log(TOXIC / (1 - TOXIC)) - max(1e-9, float(some[k] + some[min(k + 1, len(some) - 1)]) / 2)
        return self

    def score(self, column: pa.Array) -> np.ndarray:
        out = np.full(len(column), self.bias)
        for first, end, row, feature in occurrences(column):
            at, which = self.members(feature)
            if len(at):
                pairs = np.unique(row[at] * (len(self.chosen) + 1) + which)
                r, w = pairs // (len(self.chosen) + 1), pairs % (len(self.chosen) + 1)
                out[first:end] += np.bincount(r, weights=self.weight[w], minlength=end - first)
        return 1 / (1 + np.exp(-np.clip(out, -40, 40)))


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts to how many of them hold each feature."""
    for batch in batches:
        for _, _, row, feature in occurrences(batch.column(0)):
            kinds, often = np.unique(presence(row, feature)[1], return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(kinds.view(np.int64)), pa.array(often.astype(np.int64))], names=["feature", "n"])


def frequencies(texts: DataFrame, features: np.ndarray) -> np.ndarray:
    """How many of all texts hold each of some features, in one pass; a row per task and feature is shuffled."""
    wanted = PositiveUnlabelled(features, 0.5)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        often = np.zeros(len(wanted.chosen), np.int64)
        for batch in batches:
            for _, _, row, feature in occurrences(batch.column(0)):
                at, which = wanted.members(feature)
                pairs = np.unique(row[at] * (len(often) + 1) + which)
                often += np.bincount(pairs % (len(often) + 1), minlength=len(often))
        held = np.flatnonzero(often)
        yield pa.RecordBatch.from_arrays([pa.array(held), pa.array(often[held])], names=["nth", "n"])

    out = np.zeros(len(wanted.chosen), np.int64)
    for r in mapped(texts, count, "nth long, n long").groupBy("nth").agg(F.sum("n").alias("n")).collect():
        out[r["nth"]] = r["n"]
    return out


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", key: str = "doc_id", text: str = "text") -> PositiveUnlabelled:
    """Fits on about MAX_POSITIVE positives and MAX_UNLABELLED other rows outside the held-out fourth. How often the
    positives' features are in texts at large is counted over all documents outside that fourth. All features that
    SUPPORT positives share and that lean to them (see ``lean``) get a weight.

    Label 0 is used for the class prior alone (its share among labelled rows). Without a positive label every text
    gets the same low score.
    """
    known = labels_of(labels, label, key)
    n, n_pos = known.agg(F.count(F.lit(1)), F.coalesce(F.sum("y"), F.lit(0))).first()
    picked = known.where((F.col("y") == 1) & share(key, MAX_POSITIVE, n_pos, 1)).select(key, F.lit(1).alias("p"))  # bounded, so it may be broadcast
    there = docs.where(~held_out(key, 4, 2)).count()
    rows = docs.select(key, text).where(~held_out(key, 4, 2)).withColumn("u", share(key, MAX_UNLABELLED, there, 2).cast("int"))
    rows = rows.join(F.broadcast(picked), key, "left").where("p = 1 OR u = 1")
    rows = rows.groupBy(F.xxhash64(text).alias("h")).agg(F.first(text).alias("t"), F.max(F.coalesce("p", F.lit(0))).alias("p"), F.max("u").alias("u"))
    sample = cut(rows.select("t", "p", "u"))
    P, U = max(1, sample.where("p = 1").count()), max(1, there)
    seen = mapped(sample.where("p = 1").select("t"), _count, "feature long, n long").groupBy("feature").agg(F.sum("n").alias("p")).where(F.col("p") >= SUPPORT).orderBy("feature").collect()
    chosen, p = np.array([r["feature"] for r in seen], np.int64).view(np.uint64), np.array([r["p"] for r in seen], np.int64)
    order = np.argsort(chosen)
    chosen, p = chosen[order], p[order]
    u = frequencies(docs.where(~held_out(key, 4, 2)).select(text), chosen) if len(chosen) else p
    rate_p, rate_u, pooled = p / P, u / U, (p + u) / (P + U)
    z = (rate_p - rate_u) / np.sqrt(np.maximum(pooled * (1 - pooled), 0) * (1 / P + 1 / U) + 1e-12)
    prior = (n_pos or 0) / max(1, n)
    model = PositiveUnlabelled(chosen[z >= lean(P)], prior)

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held, edges = [np.zeros(0, np.int64)], [np.zeros(1, np.int64)]
            for first, end, row, feature in occurrences(batch.column(0)):
                at, which = model.members(feature)
                pairs = np.unique(row[at] * (len(model.chosen) + 1) + which)
                held.append(pairs % (len(model.chosen) + 1))
                edges.append(edges[-1][-1] + np.searchsorted(pairs // (len(model.chosen) + 1), np.arange(1, end - first + 1)))
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate(edges).astype(np.int32)), pa.array(np.concatenate(held).astype(np.int32)))
            yield pa.RecordBatch.from_arrays([lists, batch.column(1), batch.column(2)], names=["x", "p", "u"])

    got = mapped(sample, pick, "x array<int>, p int, u int").toArrow()
    lists = [np.asarray(x.values, np.int64) for x in got.column("x")]
    p, u = (np.asarray(got.column(c), float) for c in ("p", "u"))
    order = sorted(range(len(lists)), key=lambda i: (lists[i].tobytes(), p[i], u[i]))  # the fit is the same in whatever order rows arrive
    size = [len(lists[i]) for i in order]
    x = Presence(np.repeat(np.arange(len(order)), size), np.concatenate([lists[i] for i in order] or [np.zeros(0, np.int64)]), len(order), len(model.chosen))
    return model.fit(x, p[order], u[order])


def score_documents(docs: DataFrame, model: PositiveUnlabelled, text: str = "text", name: str = "score") -> DataFrame:
    """Columns of docs and the probability that a text is toxic; a column of that name is replaced, any other names are kept.

    Null texts are scored as empty ones, very long texts by all of their words; repeated rows get the same score each,
    and a score of exactly TOXIC is toxic. An empty table gives an empty result.
    """
    docs = docs.drop(name) if name in docs.columns else docs

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = pa.array(model.score(batch.column(batch.schema.names.index(text))), pa.float64())
            yield pa.RecordBatch.from_arrays([*batch.columns, column], names=[*batch.schema.names, name])

    return mapped(docs, scored, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def op1_toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score_documents(docs.select("doc_id", "text"), train(docs, labels))
    return scored.select("doc_id", held_out("doc_id", 4, 2).alias("held_out"), "score", (F.col("score") >= TOXIC).cast("int").alias("predicted"))
