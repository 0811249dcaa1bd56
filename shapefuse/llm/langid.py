"""Language identification by prediction by partial matching over bytes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from shapefuse.llm.cluster import col, cut, fresh
from shapefuse.llm.labelled import held_out
from shapefuse.llm.textbytes import FOLD, blocks
from shapefuse.ship import mapped

#: Bytes of context that a tree looks at, at most.
DEPTH = 3
#: Rows of each language to learn from, at most (about: they are chosen by a hash of the id).
MAX_ROWS = 300
#: UTF-8 bytes of each language to learn from, at most; longer texts aren't learned from at all.
MAX_BYTES = 1 << 20
#: Bytes of a table of code lengths, about: languages are dealt to tables of this size, one language at least.
TABLE_BYTES = 96 << 20
#: Tables that one pass over the texts holds; with more languages than fit, the texts go through further passes.
TABLES = 4
#: Tables of languages up to so many rows are broadcast to choose the rows to learn from.
BROADCAST_LANGUAGES = 100_000
UNKNOWN = "und"


class ContextTrees:
    """One tree of byte contexts per language, with frozen counts, and the code length of every byte in every context.

    Bytes that no learned text has are one symbol class: all trees code them alike. In a context, a seen symbol gets
    its count and the escape as much as there are distinct symbols; after an escape the next shorter context is
    used without the symbols of the longer one; beyond the empty context all of the 256 bytes left are alike.
    Code lengths are in nats. Where a longer context was never seen by any tree, the longest one seen decides, so one
    table over (context, symbol) holds the exact code lengths of all trees.
    """

    def __init__(self, texts: dict[str, list[str]], depth: int = DEPTH) -> None:
        self.languages, self.depth = sorted(texts), depth
        raw = {k: [FOLD[np.frombuffer(t.encode(), np.uint8)] for t in v if t] for k, v in texts.items()}
        seen = np.zeros(256, bool)
        for v in raw.values():
            for t in v:
                seen[t] = True
        # class 0 is the start of a text, 1 any unseen byte
        self.symbol = np.ones(256, np.int64)
        self.symbol[np.flatnonzero(seen)] = 2 + np.arange(int(seen.sum()))
        self.width = 2 + int(seen.sum())
        codes = {k: np.concatenate([np.concatenate([np.zeros(depth, np.int64), self.symbol[t]]) for t in v]) if v else np.zeros(0, np.int64) for k, v in raw.items()}
        contexts: set[tuple[int, ...]] = {()}
        counts: dict[str, dict[tuple[int, ...], np.ndarray]] = {}
        for k, c in codes.items():
            counts[k] = {}
            for d in range(depth + 1):
                n = len(c) - depth
                if n <= 0:
                    continue
                key = np.zeros(n, np.int64)
                for j in range(d, 0, -1):
                    key = key * self.width + c[depth - j : len(c) - j]
                real = c[depth:] > 0
                both, often = np.unique(key[real] * self.width + c[depth:][real], return_counts=True)
                head, where = np.unique(both // self.width, return_index=True)
                for h, a, b in zip(head.tolist(), where, [*where[1:], len(both)]):
                    name = []
                    for _ in range(d):
                        name.append(h % self.width)
                        h //= self.width
                    row = np.zeros(self.width)
                    row[both[a:b] % self.width] = often[a:b]
                    counts[k][tuple(reversed(name))] = row
            contexts |= counts[k].keys()
        self.contexts = sorted(contexts, key=lambda c: (len(c), c))
        number = {c: i for i, c in enumerate(self.contexts)}
        self.cost = np.zeros((len(self.contexts), self.width, len(self.languages)), np.float32)
        for j, k in enumerate(self.languages):
            for c, i in number.items():
                self.cost[i, :, j] = self._lengths(counts[k], c)
        # the longest known context of every combination of the last symbols
        self.state = np.zeros(self.width**depth, np.int32)
        for d in range(1, depth + 1):
            step = self.width**d
            own = [c for c in self.contexts if len(c) == d]
            for c in own:
                at = 0
                for s in c:
                    at = at * self.width + s
                self.state.reshape(-1, step)[:, at] = number[c]

    def _lengths(self, counts: dict[tuple[int, ...], np.ndarray], context: tuple[int, ...]) -> np.ndarray:
        out, spent, left = np.full(self.width, np.inf), 0.0, np.ones(self.width, bool)
        while context and context not in counts:
            context = context[1:]
        while True:
            row = counts.get(context)
            if row is not None:
                row = np.where(left, row, 0.0)
                total, kinds = row.sum(), np.count_nonzero(row)
                if kinds:
                    hit = row > 0
                    out[hit] = spent - np.log(row[hit] / (total + kinds))
                    spent -= np.log(kinds / (total + kinds))
                    left = left & ~hit
            if not context:
                break
            context = context[1:]
        unseen = 256 - (self.width - 2) + int(left[2:].sum())  # bytes that no context had
        out[left] = spent + np.log(max(1, unseen))
        return out

    def code_lengths(self, column: pa.Array) -> np.ndarray:
        """Nats that each tree takes for each whole text."""
        out = np.zeros((len(column), len(self.languages)))
        for first, end, raw, at in blocks(column):
            size = np.diff(at)
            some = np.flatnonzero(size)
            if not len(some):
                continue
            now = self.symbol[FOLD[raw]]
            key = np.zeros(len(now), np.int64)
            place = np.arange(len(now)) - np.repeat(at[:-1], size)
            for j in range(self.depth, 0, -1):
                before = np.zeros(len(now), np.int64)
                before[j:] = now[:-j] if j < len(now) else 0
                before[place < j] = 0
                key = key * self.width + before
            flat = self.state[key].astype(np.int64) * self.width + now
            table = self.cost.reshape(-1, len(self.languages))
            out[first + some] = np.add.reduceat(table[flat], at[:-1][some], axis=0, dtype=np.float64)
        return out


def deal(texts: dict[str, list[str]], depth: int = DEPTH, table_bytes: int = TABLE_BYTES) -> list[ContextTrees]:
    """Trees of all languages, in tables of about ``table_bytes``. A text's code length under a language doesn't depend on
    the languages that share its table."""
    out, held, size = [], {}, 0
    for k in sorted(texts):
        own = sum(len(t.encode()) for t in texts[k])
        # a context a byte at most and depth, and hardly more than 100 symbols
        need = 400 * min(own * depth, 40_000)
        if held and (size + need) * (len(held) + 1) > table_bytes:
            out.append(ContextTrees(held, depth))
            held, size = {}, 0
        held[k], size = texts[k], size + need
    return [*out, ContextTrees(held, depth)] if held else out


class Judge:
    """The language whose tree codes a text shortest, and its share when all are taken as equally likely before."""

    def __init__(self, tables: list[ContextTrees]) -> None:
        self.tables = tables

    def languages(self) -> list[str]:
        return sorted(k for t in self.tables for k in t.languages)

    def judge(self, column: pa.Array, best: list[str | None], least: np.ndarray, others: np.ndarray) -> tuple[list, np.ndarray, np.ndarray]:
        """Adds these tables' languages to what earlier ones gave: best language, its nats, and the sum of all
        exp(its nats - nats)."""
        best, least, others = list(best), least.copy(), others.copy()
        for t in self.tables:
            spent = t.code_lengths(column)
            for j, name in enumerate(t.languages):
                now = spent[:, j]
                better = now < least
                with np.errstate(invalid="ignore"):
                    others = np.where(better, others * np.exp(np.maximum(now - least, -700)) + 1, others + np.exp(np.maximum(least - now, -700)))
                least = np.where(better, now, least)
                for i in np.flatnonzero(better).tolist():
                    best[i] = name
        return best, least, others


def train(docs: DataFrame, key: str = "doc_id", text: str = "text", label: str = "lang") -> Judge:
    """Trees from whole texts of about MAX_ROWS rows and MAX_BYTES of each language, however many languages there are,
    outside the held-out third. Rows that repeat are learned from as often as they are chosen."""
    rows = docs.select(col(key).alias("k"), col(text).alias("t"), col(label).alias("lang"))
    rows = rows.where(F.col("lang").isNotNull() & (F.length(F.trim("t")) > 0) & (F.octet_length("t") <= MAX_BYTES) & ~held_out("k", 3, 1))
    often = cut(rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")))
    # about MAX_ROWS of each language, by a hash of the id
    most = F.when(F.col("n") > MAX_ROWS, F.floor(MAX_ROWS / F.col("n") * (1 << 30))).otherwise(1 << 30)
    some = rows.join(F.broadcast(often) if often.count() <= BROADCAST_LANGUAGES else often, "lang")
    some = some.where(F.pmod(F.xxhash64(F.coalesce(F.col("k").cast("string"), F.lit("")), F.lit(3)), F.lit(1 << 30)) < most)
    order = Window.partitionBy("lang").orderBy("k", "t").rowsBetween(Window.unboundedPreceding, 0)
    some = some.withColumn("upto", F.sum(F.octet_length("t").cast("long")).over(order)).where(F.col("upto") <= MAX_BYTES)
    texts: dict[str, list[str]] = {}
    for r in some.select("lang", "t").orderBy("lang", "k", "t").toLocalIterator():
        texts.setdefault(r["lang"], []).append(r["t"])
    return Judge(deal(texts))


def _pass(judge: Judge, text: str, names: tuple[str, str, str]):
    def judged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = {n: batch.column(n) for n in batch.schema.names if n in names}
            best = at[names[0]].to_pylist() if at else [None] * batch.num_rows
            least, others = (np.asarray(at[n]) for n in names[1:]) if at else (np.full(batch.num_rows, np.inf), np.zeros(batch.num_rows))
            best, least, others = judge.judge(batch.column(batch.schema.names.index(text)), best, least, others)
            kept = [(n, c) for n, c in zip(batch.schema.names, batch.columns) if n not in names]
            made = [pa.array(best, pa.string()), pa.array(least, pa.float64()), pa.array(others, pa.float64())]
            yield pa.RecordBatch.from_arrays([*(c for _, c in kept), *made], names=[*(n for n, _ in kept), *names])

    return judged


def identify(docs: DataFrame, judge: "Judge | ContextTrees", text: str = "text", made: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """Columns of docs, lang_pred and score; columns of these names are replaced, any other names are kept.

    Texts that are null or hold no letter get ``und`` and score 0, and so does every text where no language was
    learned. Ties go to the first language by name. Repeated rows get the same result each; very long texts are coded
    whole, in one piece; an empty table gives an empty result.
    """
    tables = judge.tables if isinstance(judge, Judge) else [judge]
    docs = docs.drop(*[c for c in made if c in docs.columns])
    names = tuple(fresh(docs, "best", "least", "others"))
    schema = T.StructType([*docs.schema.fields, T.StructField(names[0], T.StringType()), T.StructField(names[1], T.DoubleType()), T.StructField(names[2], T.DoubleType())])
    out = docs
    for k in range(0, max(1, len(tables)), TABLES):
        out = mapped(out, _pass(Judge(tables[k : k + TABLES]), text, names), schema)
    letters = F.coalesce(col(text).rlike(r"\p{L}"), F.lit(False)) & F.col(names[0]).isNotNull()
    return out.select(*[col(c) for c in docs.columns], F.when(letters, F.col(names[0])).otherwise(UNKNOWN).alias(made[0]), F.when(letters, 1 / F.col(names[2])).otherwise(0.0).alias(made[1]))


def op2_langid(docs: DataFrame) -> DataFrame:
    found = identify(docs.select("doc_id", "text"), train(docs))
    return found.select("doc_id", held_out("doc_id", 3, 1).alias("held_out"), "lang_pred", "score")
