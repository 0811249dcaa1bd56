"""Benchmark decontamination: a set join whose prefixes hold each window's rarest shingle."""

from __future__ import annotations

import hashlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from shapefuse.llm.cluster import col, cut, flag_likely, fresh, salted_join
from shapefuse.llm.textbytes import ALNUM, Words, blocks, mix, spaced, words
from shapefuse.ship import mapped

#: Words of a window; shorter items are one window.
WINDOW = 10
#: Words of the shingles whose rarity orders a window (fewer where the window is shorter).
SHINGLE = 3
#: Bits of the filters of tokens that go to every task: at least and at most, and for each token.
LEAST_BITS, MOST_BITS, BITS_PER_TOKEN = 1 << 20, 1 << 27, 64
#: Contaminated texts whose digests are broadcast; more are joined by shuffle.
BROADCAST_DIGESTS = 100_000
#: Rows that a task hands out at once.
ROWS = 8192


def shingles(found: Words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all ``size``-word shingles by first word, and whether each lies in one row."""
    n = len(found.hash) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, bool)
    out = np.full(n, np.uint64(size), np.uint64)
    for k in range(size):
        out = mix(out + found.hash[k : k + n]) if k else found.hash[:n] * np.uint64(0xA24BAED4963EE407) + out
    row = found.row_of()
    return mix(out), row[:n] == row[size - 1 :]


def _windows(window: int, shingle: int):
    """(item, text) rows to (item, w, n, tokens, bytes): each window's words with a space before, between and after them,
    and the hash of each of its shingles and the byte it begins at."""

    def cut_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds, names = [pa.string(), pa.binary(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int32())], ["item", "w", "n", "tokens", "bytes"]
        for batch in batches:
            for first, end, raw, at in blocks(batch.column(1)):
                found = words(raw, at, ALNUM)
                made = {k: shingles(found, k)[0].view(np.int64) for k in range(1, shingle + 1)}
                rows: list[tuple] = []
                for r in range(end - first):
                    lo, hi = int(found.rows[r]), int(found.rows[r + 1])
                    n = min(window, hi - lo)
                    if not n:
                        continue
                    plain, item, k = spaced(raw[at[r] : at[r + 1]], ALNUM), batch.column(0)[first + r].as_py(), min(shingle, n)
                    edge = [0, *np.cumsum(found.end[lo:hi] - found.start[lo:hi] + 1).tolist()]
                    for s in range(hi - lo - n + 1):
                        rows.append((item, plain[edge[s] : edge[s + n] + 1], n, made[k][lo + s : lo + s + n - k + 1], [x - edge[s] for x in edge[s : s + n - k + 1]]))
                        if len(rows) == ROWS:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)
                            rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)

    return cut_up


class TokenFilter:
    """A bitmap in which every token of a table is set: few other hashes pass while there are fewer tokens than bits.
    It has MOST_BITS bits at most, whatever the number of tokens; the joins that follow decide."""

    def __init__(self, tokens: DataFrame, name: str) -> None:
        many = tokens.select(F.approx_count_distinct(name)).first()[0] if not tokens.isEmpty() else 0
        self.bits = min(MOST_BITS, max(LEAST_BITS, 1 << (BITS_PER_TOKEN * many).bit_length()))
        # bitmap_bucket_number and bitmap_bit_position count from 1
        marks = tokens.select((F.col(name).bitwiseAND(F.lit(self.bits - 1)) + 1).alias("p")).groupBy(F.bitmap_bucket_number("p").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("m"))
        self.map = np.zeros(self.bits // 8, np.uint8)
        for r in marks.toLocalIterator():  # MOST_BITS / 8 bytes in all, at most
            at = (r["b"] - 1) * 4096
            self.map[at : at + 4096] = np.frombuffer(r["m"], np.uint8)

    def passes(self, hashes: np.ndarray, inside: np.ndarray) -> np.ndarray:
        """Where a hash may be a token."""
        spot = (hashes & np.uint64(self.bits - 1)).astype(np.int64)
        return np.flatnonzero(((self.map[spot >> 3] >> (spot & 7).astype(np.uint8)) & 1).astype(bool) & inside)


def _count(known: TokenFilter, sizes: list[int]):
    """Texts to (token, n): how often each token that passes occurs, added up for a batch at a time."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            some = [np.zeros(0, np.uint64)]
            for _, _, raw, at in blocks(batch.column(0)):
                found = words(raw, at, ALNUM)
                for k in sizes:
                    hashes, inside = shingles(found, k)
                    some.append(hashes[known.passes(hashes, inside)])
            token, n = np.unique(np.concatenate(some), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(token.view(np.int64)), pa.array(n.astype(np.int64))], names=["token", "n"])

    return count


def _candidates(known: TokenFilter, sizes: list[int], window: int):
    """(digest, text) rows to (digest, token, place, text_at, near): for each token that passes, the number of its first
    word, and the words around it, as far as a window with the token can reach; the token begins at byte text_at."""

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.string(), pa.int64(), pa.int64(), pa.int32(), pa.binary()]
        names = ["digest", "token", "place", "text_at", "near"]
        for batch in batches:
            for first, end, raw, at in blocks(batch.column(1)):
                found = words(raw, at, ALNUM)
                row, rows = found.row_of(), []
                hits = []
                for k in sizes:
                    hashes, inside = shingles(found, k)
                    some = known.passes(hashes, inside)
                    hits += zip(some.tolist(), hashes[some].view(np.int64).tolist())
                held = -1
                for word, token in sorted(hits):
                    r = int(row[word])
                    if r != held:
                        held, lo, hi = r, int(found.rows[r]), int(found.rows[r + 1])
                        plain, digest = spaced(raw[at[r] : at[r + 1]], ALNUM), batch.column(0)[first + r].as_py()
                        edge = np.concatenate([[0], np.cumsum(found.end[lo:hi] - found.start[lo:hi] + 1)])
                    place = word - lo
                    head = int(edge[max(0, place - window + 1)])
                    rows.append((digest, token, place, int(edge[place]) - head, plain[head : int(edge[min(hi - lo, place + window)]) + 1]))
                    if len(rows) == ROWS:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)
                        rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)

    return find


def prefixes(texts: DataFrame, benchmark: DataFrame, window: int, shingle: int) -> DataFrame:
    """(token, o, w, n, items): each distinct window of the benchmark under its prefix, the rarest of its shingles.

    All words of a window must occur together, so one token is prefix enough. How often tokens occur is counted over
    all texts, in one pass; windows with a token that no text has are left out. ``o`` is the token's place in words.
    """
    rows = mapped(benchmark, _windows(window, shingle), "item string, w binary, n int, tokens array<long>, bytes array<int>")
    made = cut(rows.groupBy("w").agg(F.first("n").alias("n"), F.first("tokens").alias("tokens"), F.first("bytes").alias("bytes"), F.array_sort(F.collect_set("item")).alias("items")))
    tokens = made.select(F.explode("tokens").alias("token"))
    often = mapped(texts, _count(TokenFilter(tokens, "token"), _sizes(made, shingle)), "token long, n long").groupBy("token").agg(F.sum("n").alias("often"))
    each = made.select("w", F.posexplode("tokens").alias("o", "token")).join(often, "token")
    rarest = each.groupBy("w").agg(F.min(F.struct("often", "o", "token")).alias("least"), F.count(F.lit(1)).alias("there"))
    chosen = made.join(rarest, "w").where(F.col("there") == F.size("tokens"))
    return cut(chosen.select(F.col("least.token").alias("token"), F.col("least.o").alias("o"), F.get("bytes", F.col("least.o")).alias("o_at"), "w", "n", "items"))


def _sizes(windows: DataFrame, shingle: int) -> list[int]:
    """Words that the shingles of these windows have: one to three numbers."""
    return sorted(r["k"] for r in windows.select(F.least(F.lit(shingle), "n").alias("k")).distinct().collect())


def contaminated(texts: DataFrame, benchmark: DataFrame, window: int = WINDOW, shingle: int = SHINGLE) -> DataFrame:
    """(digest, n_hit, spans, items) of those (digest, text) rows that hold a window of (item, text) rows.

    Tokens of the texts meet the windows under their prefix in a shuffle join, in which a token that very many texts
    have is dealt to many tasks. The token's place in the window then says where the window would begin (the bound on
    positions) and end (the bound on lengths), and all of its bytes are compared there.
    """
    windows = prefixes(texts.select("text"), benchmark, window, shingle)
    places = mapped(texts.select("digest", "text"), _candidates(TokenFilter(windows, "token"), _sizes(windows, shingle), window), "digest string, token long, place long, text_at int, near binary")
    both = salted_join(cut(places), windows, "token")
    same = (F.col("text_at") >= F.col("o_at")) & (F.substring("near", F.col("text_at") - F.col("o_at") + 1, F.octet_length("w")) == F.col("w"))
    hits = both.where(same).groupBy("digest", (F.col("place") - F.col("o")).alias("first"), "n").agg(F.first("items").alias("items"))
    hits = hits.select("digest", "first", (F.col("first") + F.col("n")).alias("end"), "items")
    order = Window.partitionBy("digest").orderBy("first", "end")
    apart = F.coalesce(F.col("first") > F.max("end").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(True))
    runs = hits.withColumn("new", apart.cast("long")).withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    spans = runs.groupBy("digest", "run").agg(F.min("first").alias("first"), F.max("end").alias("end"), F.collect_set("items").alias("items"))
    return spans.groupBy("digest").agg(
        F.sum(F.col("end") - F.col("first")).alias("n_hit"),
        F.array_sort(F.collect_list(F.struct("first", "end"))).alias("spans"),
        F.array_sort(F.array_distinct(F.flatten(F.flatten(F.collect_list("items"))))).alias("items"),
    )


def _digest(text: str) -> "F.Column":
    return F.sha2(F.coalesce(col(text), F.lit("")), 256)


def _found(docs: DataFrame, benchmark: DataFrame, text: str, item: str, bench_text: str) -> DataFrame:
    bench = benchmark.select(F.coalesce(col(item).cast("string"), F.lit("null")).alias("item"), col(bench_text).alias("text"))
    return cut(contaminated(docs.select(_digest(text).alias("digest"), col(text).alias("text")), bench))


def find_windows(docs: DataFrame, benchmark: DataFrame, text: str = "text", item: str = "item_id", name: str = "found", bench_text: str = "text") -> DataFrame:
    """Columns of docs and a struct ``found``: n_words, n_hit, spans (word ranges) and items (ids as sorted strings).

    ``found`` replaces a column of that name. Null and empty texts have no words and no hits; items without words
    match nothing; items whose texts are equal are all reported, those without an id as ``null``; repeated rows get the
    same result each; very long texts are read whole; an empty benchmark or table is no error. The documents are read
    three times, however large the benchmark is, and what goes to every task is a filter of MOST_BITS bits at most.
    """
    docs = docs.drop(name) if name in docs.columns else docs
    found = _found(docs, benchmark, text, item, bench_text)
    digest, flag, many = fresh(docs, "digest", "flag", "many")
    counted = mapped(docs.withColumn(digest, _digest(text)), _word_counts(text, many), T.StructType([*docs.schema.fields, T.StructField(digest, T.StringType()), T.StructField(many, T.LongType())]))
    rows = flag_likely(counted, digest, found, "digest", flag)
    hit = salted_join(rows.where(F.col(flag)).drop(flag), found.select(F.col("digest").alias(digest), F.struct("n_hit", "spans", "items").alias(name)), digest, "left")
    rest = rows.where(~F.col(flag)).drop(flag).withColumn(name, F.lit(None).cast(hit.schema[name].dataType))
    every = hit.select(*[col(c) for c in rest.columns]).unionByName(rest)
    made = F.struct(F.col(many).alias("n_words"), F.coalesce(F.col(name)["n_hit"], F.lit(0)).alias("n_hit"), F.coalesce(F.col(name)["spans"], F.array().cast("array<struct<first: bigint, end: bigint>>")).alias("spans"), F.coalesce(F.col(name)["items"], F.array().cast("array<string>")).alias("items"))
    return every.withColumn(name, made).drop(digest, many)


def _word_counts(text: str, name: str):
    """Adds the number of words of a text."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [np.diff(words(raw, at, ALNUM).rows) for _, _, raw, at in blocks(batch.column(batch.schema.names.index(text)))]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.concatenate([np.zeros(0, np.int64), *made]), pa.int64())], names=[*batch.schema.names, name])

    return count


def decontaminate(docs: DataFrame, benchmark: DataFrame, text: str = "text", item: str = "item_id", bench_text: str = "text") -> DataFrame:
    """The documents without those that hold a window of the benchmark, with their own columns, whatever these are called."""
    digest, flag, gone = fresh(docs, "digest", "flag", "gone")
    found = _found(docs, benchmark, text, item, bench_text).select(F.col("digest").alias(digest))
    rows = docs.withColumn(digest, _digest(text))
    if found.count() <= BROADCAST_DIGESTS:
        return rows.join(F.broadcast(found), digest, "left_anti").select(*[col(c) for c in docs.columns])
    rows = flag_likely(rows, digest, found, digest, flag)
    hit = salted_join(rows.where(F.col(flag)), found.withColumn(gone, F.lit(True)), digest, "left").where(F.col(gone).isNull())
    return hit.select(*[col(c) for c in docs.columns]).unionByName(rows.where(~F.col(flag)).select(*[col(c) for c in docs.columns]))


def op8_decontamination(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    found = find_windows(docs.select("doc_id", "text"), benchmark)
    return found.select(
        "doc_id",
        F.col("found.n_words").alias("n_words"),
        F.col("found.n_hit").alias("n_hit"),
        F.size("found.items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", "found.items"), 256).alias("items_sha256"),
        (F.col("found.n_hit") > 0).alias("contaminated"),
    )


_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
OP8_SQL = f"""
WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
  b AS (SELECT item_id, w, least({WINDOW}, len(w)) AS n FROM (SELECT item_id, {_WORDS} AS w FROM benchmark) x WHERE len(w) > 0),
  win AS (SELECT DISTINCT item_id, n, array_to_string(list_slice(w, i, i + n - 1), ' ') AS k FROM (SELECT *, unnest(range(1, len(w) - n + 2)) AS i FROM b) x),
  own AS (SELECT doc_id, n, i, array_to_string(list_slice(w, i, i + n - 1), ' ') AS k FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, (SELECT DISTINCT n FROM win) s) x),
  hit AS (SELECT own.doc_id, own.i, own.n, win.item_id FROM own JOIN win ON own.n = win.n AND own.k = win.k),
  items AS (SELECT doc_id, count(*) AS n_items, string_agg(t, ',' ORDER BY t) AS listed FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS t FROM hit) x GROUP BY doc_id),
  spots AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM hit) x GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(listed, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN items ON d.doc_id = items.doc_id LEFT JOIN spots ON d.doc_id = spots.doc_id
"""


def brute_force(docs: list[tuple], bench: list[tuple]) -> list[tuple]:
    """The contract's rows by plain Python, for tests."""
    import re

    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = defaultdict(set)
    for i, t in bench:
        w = split(t)
        for k in range(max(1, len(w) - WINDOW + 1) if w else 0):
            windows[tuple(w[k : k + WINDOW])].add(str(i))
    out = []
    for i, t in docs:
        w, got, hit = split(t), set(), set()
        for n in {len(x) for x in windows}:
            for k in range(len(w) - n + 1):
                if own := windows.get(tuple(w[k : k + n])):
                    got |= own
                    hit.update(range(k, k + n))
        out.append((i, len(w), len(hit), len(got), hashlib.sha256(",".join(sorted(got)).encode()).hexdigest(), bool(hit)))
    return out
