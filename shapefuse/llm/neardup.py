"""Near duplicates: b-bit minwise signatures, bands for candidates, exact sets for links, and their components."""

from __future__ import annotations

import functools
import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from shapefuse.llm.cluster import attach_groups, col, components, cut, fresh, hot_keys, likely, salted_join
from shapefuse.llm.textbytes import NOT_SPACE, blocks, gathered, mix, spaced, words
from shapefuse.ship import mapped

#: Bands, and minima in each: a pair at a similarity of 0.8 shares no band once in 3 million cases.
BANDS, ROWS = 38, 5
MINIMA = BANDS * ROWS
#: Low bits kept of each minimum.
BITS = 2
#: Links need 100 * intersection >= LINK * union.
LINK = 80
#: How often a pair at the similarity of a link may fall below the least number of equal b-bit values: as often as such a
#: pair shares no band.
LOST = 3e-7
#: Members of a bucket whose signatures one task compares with each other.
LEFT_BLOCK, RIGHT_BLOCK = 1024, 1024
#: Members whose full sets one task holds, and candidates that it compares with them.
VERIFY_BLOCK, ASKED_BLOCK = 512, 64
#: Shingles of these members in all, about.
VERIFY_SHINGLES = 500_000

_rng = np.random.default_rng(20)
_factor = _rng.integers(0, 1 << 32, MINIMA, np.uint32) | np.uint32(1)
_shift = _rng.integers(0, 1 << 32, MINIMA, np.uint32)
_PER_LONG = 64 // BITS
_LONGS = -(-MINIMA // _PER_LONG)
_LOW = 0x5555555555555555

SIGNED = "doc_id long, n long, key string, bands array<long>, sig array<long>"


@functools.cache
def least_equal(link: int = LINK) -> int:
    """Equal b-bit values that a candidate must have. Of a pair of similarity s, s + (1-s) / 2**BITS are equal; the
    binomial tail below the bound is at most LOST."""
    p, tail = link / 100 + (1 - link / 100) / (1 << BITS), 0.0
    for k in range(MINIMA + 1):
        tail += math.comb(MINIMA, k) * p**k * (1 - p) ** (MINIMA - k)
        if tail > LOST:
            return k
    return MINIMA


def signatures(width: int):
    """(doc_id, text) batches to SIGNED rows. ``key`` identifies the shingle set: SHA-256 of its shingles' own bytes, in
    the order of their 64-bit hashes. ``n`` counts distinct hashes."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, end, raw, at in blocks(batch.column(1)):
                found = words(raw, at, NOT_SPACE)
                many = np.diff(found.rows)
                sets, keys = [], []
                whole = len(found.hash)
                run = np.zeros(max(0, whole - width + 1), np.uint64)
                for k in range(width if len(run) else 0):
                    run = mix(run + found.hash[k : k + len(run)] * np.uint64(0xA24BAED4963EE407))
                size = found.end - found.start + 1
                for r in range(end - first):
                    a, b = found.rows[r], found.rows[r + 1]
                    if not many[r]:
                        sets.append(np.zeros(0, np.uint64))
                        keys.append(None)
                        continue
                    plain = spaced(raw[at[r] : at[r + 1]], NOT_SPACE)
                    if many[r] >= width:
                        kinds, places = np.unique(run[a : b - width + 1], return_index=True)
                        sets.append(kinds)
                        keys.append(_digest(plain, size[a:b], places, width))
                    else:
                        one = np.full(1, many[r], np.uint64)
                        for k in range(a, b):
                            one = mix(one + found.hash[k : k + 1] * np.uint64(0xA24BAED4963EE407))
                        sets.append(one)
                        keys.append(hashlib.sha256(plain).hexdigest())
                yield _signed(batch.column(0).slice(first, end - first), sets, keys)

    return sign


def _digest(plain: bytes, size: np.ndarray, places: np.ndarray, width: int) -> str:
    """SHA-256 of the shingles that begin at some words of a text; ``size`` counts a word's bytes and a space."""
    edge = np.concatenate([[0], np.cumsum(size)])
    out, data = hashlib.sha256(), np.frombuffer(plain, np.uint8)
    for k in range(0, len(places), 1 << 15):
        some = places[k : k + (1 << 15)]
        out.update(gathered(data, edge[some], edge[some + width] + 1).tobytes())
    return out.hexdigest()


def _signed(ids: pa.Array, sets: list[np.ndarray], keys: list[str | None]) -> pa.RecordBatch:
    sizes = np.array([len(s) for s in sets], np.int64)
    full = np.flatnonzero(sizes)
    joined = np.concatenate(sets) if len(full) else np.zeros(0, np.uint64)
    starts = np.cumsum(sizes[full]) - sizes[full]
    minima = np.zeros((MINIMA, len(full)), np.uint32)
    if len(full):
        low = (joined >> np.uint64(32)).astype(np.uint32) ^ joined.astype(np.uint32)
        for i in range(MINIMA):
            minima[i] = np.minimum.reduceat(low * _factor[i] + _shift[i], starts)
    band = np.zeros((BANDS, len(full)), np.uint64)
    for k in range(BANDS):
        band[k] = np.uint64(k + 1)
        for j in range(ROWS):
            band[k] = mix(band[k] * np.uint64(0xA24BAED4963EE407) + minima[k * ROWS + j])
    kept = ((minima ^ (minima >> np.uint32(15))) & np.uint32((1 << BITS) - 1)).astype(np.uint64)
    packed = np.zeros((_LONGS, len(full)), np.uint64)
    for i in range(MINIMA):
        packed[i // _PER_LONG] |= kept[i] << np.uint64(BITS * (i % _PER_LONG))
    lists = lambda m, w: pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(np.where(sizes > 0, w, 0))]).astype(np.int32)), pa.array(m.T.ravel().view(np.int64)))
    return pa.RecordBatch.from_arrays([ids.cast(pa.int64()), pa.array(sizes), pa.array(keys, pa.string()), lists(band, BANDS), lists(packed, _LONGS)], names=["doc_id", "n", "key", "bands", "sig"])


def equal_values(x: "F.Column", y: "F.Column") -> "F.Column":
    """How many of the packed b-bit values of two signatures are equal, by bit counts."""
    differ = F.lit(0)
    for i in range(_LONGS):
        d = x[i].bitwiseXOR(y[i])
        differ = differ + F.bit_count((d.bitwiseOR(F.shiftrightunsigned(d, 1))).bitwiseAND(F.lit(_LOW)))
    return F.lit(MINIMA) - differ


def similarity_estimate(equal: "F.Column") -> "F.Column":
    """The Jaccard estimate, corrected for values that are equal by chance."""
    chance = 1 / (1 << BITS)
    return (equal / MINIMA - chance) / (1 - chance)


def shingle_set(text: str | None, width: int) -> set:
    w = (text or "").encode().lower().split()
    return set(zip(*(w[k:] for k in range(width)))) if len(w) >= width else {tuple(w)} if w else set()


def _verify(width: int, link: int):
    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = None, set()
        for batch in batches:
            out = []
            for first in range(0, batch.num_rows, 256):
                for a, b, x, y in zip(*(c.to_pylist() for c in batch.slice(first, 256).columns)):
                    if last != x:
                        last, held = x, shingle_set(x, width)
                    other = shingle_set(y, width)
                    both = len(held & other)
                    if both and 100 * both >= link * (len(held) + len(other) - both):
                        out.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    return check


def confirm(pairs: DataFrame, classes: DataFrame, texts: DataFrame, width: int, link: int) -> DataFrame:
    """Those (a, b) whose full shingle sets are similar enough. Sizes and the b-bit estimate go first.

    Very many pairs can have the same ``a``, the first member of a large band; its rows are dealt to many tasks.
    """
    side = lambda n: classes.select(F.col("rep").alias(n), F.col("n").alias(f"n{n}"), F.col("sig").alias(f"s{n}"))
    pairs = cut(pairs)
    hot = hot_keys(pairs, "a")
    join_a = lambda rows, table: salted_join(rows, table, "a", hot=hot) if hot else rows.join(table.hint("merge"), "a")
    near = join_a(pairs, side("a")).join(side("b").hint("merge"), "b")
    near = near.where((100 * F.least("na", "nb") >= link * F.greatest("na", "nb")) & (equal_values(F.col("sa"), F.col("sb")) >= least_equal(link))).select("a", "b")
    near = cut(near)
    ids = near.select(F.explode(F.array("a", "b")).alias("id"))
    some = likely(texts, "doc_id", ids, "id")
    full = join_a(near, some.select(F.col("doc_id").alias("a"), F.col("text").alias("ta"))).join(some.select(F.col("doc_id").alias("b"), F.col("text").alias("tb")).hint("merge"), "b")
    return mapped(full.select("a", "b", "ta", "tb"), _verify(width, link), "a long, b long").distinct()


def _with_comp(buckets: DataFrame, comps: DataFrame) -> DataFrame:
    return buckets.join(comps.hint("merge"), buckets["rep"] == comps["node"], "left").select("band", "rep", "n", F.coalesce("comp", "rep").alias("comp"))


def _mixed(members: DataFrame, turn: int) -> DataFrame:
    """Bands with more than one component: a member of the first one, by a hash that differs from band to band."""
    order = F.struct("comp", F.xxhash64("rep", "band", F.lit(turn)).alias("h"), "rep")
    return members.groupBy("band").agg(F.min(order).alias("least"), F.max("comp").alias("most"), F.count(F.lit(1)).alias("m")).where("least.comp != most").select("band", F.col("least.rep").alias("a"), F.col("least.comp").alias("main"), "m")


def _groups(batches: Iterator[pa.RecordBatch], keys: tuple[str, ...], rows: int = 4096) -> Iterator[pa.Table]:
    """Batches in the order of the keys, as tables that hold whole groups; a batch's last group waits for the next."""
    held: list[pa.RecordBatch] = []

    def edge(table: pa.Table) -> int:
        same = np.ones(table.num_rows, bool)
        for k in keys:
            column = np.asarray(table.column(k))
            same &= column == column[-1]
        return int(np.flatnonzero(~same)[-1]) + 1 if not same.all() else 0

    for batch in batches:
        if batch.num_rows:
            held.append(batch)
        if sum(b.num_rows for b in held) >= rows:
            table = pa.Table.from_batches(held)
            stop = edge(table)
            if stop:
                yield table.slice(0, stop)
                held = table.slice(stop).to_batches()
    if held:
        yield pa.Table.from_batches(held)


def _cuts(table: pa.Table, keys: tuple[str, ...]) -> list[tuple[int, int]]:
    new = np.zeros(table.num_rows, bool)
    new[0] = True
    for k in keys:
        column = np.asarray(table.column(k))
        new[1:] |= column[1:] != column[:-1]
    first = np.flatnonzero(new).tolist()
    return list(zip(first, [*first[1:], table.num_rows]))


_FOUND = pa.schema([("main", pa.int64()), ("part", pa.int32()), ("b", pa.int64()), ("comp", pa.int64()), ("others", pa.list_(pa.int64()))])


def _search(link: int):
    """Rows of members in blocks of a band (left: side 0, right: side 1) to candidates (main, part, b, comp, others):
    ``others`` lie in one part of the members of a component, in which they are verified."""
    least = least_equal(link)

    def pairs_of(g: dict[str, np.ndarray]) -> Iterator[tuple]:
        left, right = (np.flatnonzero(g["side"] == k) for k in (0, 1))
        if not len(left) or not len(right):
            return
        slot = int(np.flatnonzero(g["bands"][left[0]] == g["band"][left[0]])[0])
        for x in left:
            d = g["sig"][right] ^ g["sig"][x]
            equal = MINIMA - np.bitwise_count((d | (d >> np.uint64(1))) & np.uint64(_LOW)).astype(np.int64).sum(1)
            n, m = g["n"][x], g["n"][right]
            good = (equal >= least) & (100 * np.minimum(n, m) >= link * np.maximum(n, m)) & (g["comp"][right] != g["comp"][x])
            good &= (g["comp"][right] == g["main"][right]) | (g["rep"][right] > g["rep"][x])
            hit = right[good]
            if slot and len(hit):  # a pair counts in the first band that it shares
                hit = hit[~(g["bands"][hit, :slot] == g["bands"][x, :slot]).any(1)]
            for part in np.unique(g["part"][hit]):
                yield int(g["main"][x]), int(part), int(g["rep"][x]), int(g["comp"][x]), g["rep"][hit[g["part"][hit] == part]].tolist()

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = ("band", "i", "j")
        for table in _groups(batches, keys):
            table = table.combine_chunks()
            columns = {c: np.asarray(table.column(c)) for c in ("band", "i", "j", "side", "rep", "comp", "main", "part", "n")}
            for c, w in (("sig", _LONGS), ("bands", BANDS)):
                columns[c] = np.asarray(table.column(c).combine_chunks().flatten()).reshape(-1, w)
            columns["sig"] = columns["sig"].view(np.uint64)
            out = [p for a, b in _cuts(table, keys) for p in pairs_of({c: v[a:b] for c, v in columns.items()})]
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], f.type) for k, f in enumerate(_FOUND)], schema=_FOUND)

    return search


def _verify_blocks(width: int, link: int):
    """Rows (main, part, i, side, id, comp, others, text), members (side 0) before candidates (side 1), to links (a, b).

    Within a block, components that a link joins are one from then on, and pairs inside one aren't compared: a link
    more or less there changes no component.
    """

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = ("main", "part", "i")
        for table in _groups(batches, keys, 256):
            out = []
            for first, end in _cuts(table, keys):
                number: dict[tuple, int] = {}
                sets: dict[int, tuple[np.ndarray, int]] = {}
                joined: dict[int, int] = {}

                def find(x: int) -> int:
                    while (up := joined.get(x, x)) != x:
                        joined[x] = x = joined.get(up, up)
                    return x

                for at in range(first, end, 256):
                    part = table.slice(at, min(256, end - at))
                    for side, i, comp, others, text in zip(*(part.column(c).to_pylist() for c in ("side", "id", "comp", "others", "text"))):
                        own = shingle_set(text, width)
                        if side == 0:
                            sets[i] = np.fromiter((number.setdefault(x, len(number)) for x in own), np.int64, len(own)), comp
                            continue
                        mark = np.zeros(len(number), bool)
                        mark[[number[x] for x in own if x in number]] = True
                        mine = find(comp)
                        for o in others:
                            if o in sets and find(sets[o][1]) != mine:
                                ids = sets[o][0]
                                both = int(np.count_nonzero(mark[ids]))
                                if both and 100 * both >= link * (len(own) + len(ids) - both):
                                    out.append((o, i))
                                    joined[mine] = mine = find(sets[o][1])
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    return check


def _rest(members: DataFrame, classes: DataFrame, texts: DataFrame, width: int, link: int) -> DataFrame:
    """Links (a, b) among all candidates of different components that share a band, by blocks: of the members outside a
    band's first component, and of all its members. Each text goes to a block once, not to each of its pairs, and
    candidates travel as lists. Bands of two members were settled before."""
    rows = attach_groups(members, cut(_mixed(members, 0).where("m > 2").select("band", "main", "m")), "band", "m").where("main IS NOT NULL").drop("m")
    outside = F.when(F.col("comp") != F.col("main"), F.col("rep"))
    parts = cut(rows.groupBy("main").agg(F.count(F.lit(1)).alias("all"), F.approx_count_distinct("rep").alias("m"), F.approx_count_distinct(outside).alias("s"), F.avg("n").alias("mean")))
    parts = parts.select("main", "all", F.greatest(F.lit(1), F.ceil(F.col("m") / VERIFY_BLOCK), F.ceil(F.col("m") * F.col("mean") / VERIFY_SHINGLES)).cast("int").alias("parts"), F.greatest(F.lit(1), F.ceil(F.col("s") / ASKED_BLOCK)).cast("int").alias("turns"))
    rows = cut(attach_groups(rows, parts, "main", "all").drop("all"))
    sizes = rows.groupBy("band").agg(F.ceil(F.count(outside) / LEFT_BLOCK).cast("int").alias("ni"), F.ceil(F.count(F.lit(1)) / RIGHT_BLOCK).cast("int").alias("nj"), F.count(F.lit(1)).alias("m"))
    full = attach_groups(rows, cut(sizes), "band", "m").drop("m").join(classes.select("rep", "sig", "bands").hint("merge"), "rep")
    own = lambda n: F.pmod(F.xxhash64("rep"), F.col(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    keep = ["rep", "comp", "main", own("parts").alias("part"), "n", "sig", "bands"]
    left = full.where("comp != main").select("band", own("ni").alias("i"), every("nj").alias("j"), F.lit(0).alias("side"), *keep)
    right = full.select("band", every("ni").alias("i"), own("nj").alias("j"), F.lit(1).alias("side"), *keep)
    dealt = left.unionByName(right).repartition("band", "i", "j").sortWithinPartitions("band", "i", "j")
    found = cut(mapped(dealt, _search(link), "main long, part int, b long, comp long, others array<long>"))
    wanted = found.select("main", "part").distinct()
    held = rows.select("main", "rep", "comp", "parts", "turns").distinct().withColumn("part", own("parts")).join(wanted.hint("merge"), ["main", "part"], "left_semi")
    held = held.select("main", "part", every("turns").alias("i"), F.lit(0).alias("side"), F.col("rep").alias("id"), "comp", F.array().cast("array<long>").alias("others"))
    turns = parts.select("main", "all", "turns")
    asked = attach_groups(found, turns, "main", "all").select("main", "part", F.pmod(F.xxhash64("b"), F.col("turns")).cast("int").alias("i"), F.lit(1).alias("side"), F.col("b").alias("id"), "comp", "others")
    both = cut(held.unionByName(asked))
    some = likely(texts, "doc_id", both, "id").select(F.col("doc_id").alias("id"), "text")
    dealt = both.join(some.hint("merge"), "id").select("main", "part", "i", "side", "id", "comp", "others", "text")
    dealt = dealt.repartition("main", "part", "i").sortWithinPartitions("main", "part", "i", "side")
    return mapped(dealt, _verify_blocks(width, link), "a long, b long").distinct()


def near_duplicates(docs: DataFrame, width: int = 5, link: int = LINK, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for each row of docs.

    Words are runs of other than ASCII white space, A-Z in lower case; a document's set holds its distinct
    ``width``-word shingles, or all its words as one where there are fewer. Null, empty and blank texts have no set
    and link with nothing. Documents of equal sets form a class, and one of each is signed into bands. Each member of
    a band is compared with the band's first one; then members that are still apart with many others of the first
    component; then, block by block, all that share a band and are still apart: the signatures of a band's members
    outside its first component are compared with those of all its members, so a band of very many texts that don't
    belong together costs the square of their number in bit counts; rows are made for those pairs alone whose estimate
    reaches a link. So no link between two candidates is lost. Links are confirmed on the words of the full sets, equal
    sets by SHA-256 of their words. A set's size counts distinct 64-bit hashes of shingles, which for texts of a
    thousand words is wrong once in 10**13 texts. A group's smallest id is kept.
    Rows that repeat an id count as one document; rows without an id link with nothing and are kept. Very long texts
    are read whole, one at a time. An empty table gives an empty result.
    """
    texts = docs.select(col(key).cast("long").alias("doc_id"), col(text).alias("text"))
    signed = cut(mapped(texts, signatures(width), SIGNED))
    classes = cut(signed.where("n > 0 AND doc_id IS NOT NULL").groupBy("key").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies"), F.first("n").alias("n"), F.first("bands").alias("bands"), F.first("sig").alias("sig")))
    bands = classes.select("rep", "n", F.explode("bands").alias("band"))
    shared = bands.groupBy("band").agg(F.min("rep").alias("first"), F.max("rep").alias("last"), F.count(F.lit(1)).alias("m")).where("first != last").select("band", "first", "m")
    buckets = cut(attach_groups(bands, cut(shared), "band", "m").where("first IS NOT NULL").drop("m"))
    first = buckets.where("rep != first").groupBy("rep").agg(F.min("first").alias("a")).select("a", F.col("rep").alias("b"))
    links = cut(confirm(first, classes, texts, width, link))
    comps = components(links)
    for turn in (1, 2):
        members = _with_comp(buckets, comps)
        other = attach_groups(members, cut(_mixed(members, turn).select("band", "a", "main", "m")), "band", "m").where("comp != main").select("a", F.col("rep").alias("b")).distinct()
        more = cut(confirm(other, classes, texts, width, link))
        if more.isEmpty():
            break
        links = links.unionByName(more)
        comps = components(links)
    rest = cut(_rest(_with_comp(buckets, comps), classes, texts, width, link))
    if not rest.isEmpty():
        comps = components(links.unionByName(rest))
    groups = classes.select(F.col("key").alias("set_key"), "rep", "copies").join(comps, F.col("rep") == F.col("node"), "left")
    groups = cut(groups.where("copies > 1 OR comp IS NOT NULL").select("set_key", F.coalesce("comp", "rep").alias("component"), "copies"))
    rows = signed.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.col("key")).alias("set_key"))
    out = attach_groups(rows, groups, "set_key", "copies")
    out = out.select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"))
    return out.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def keep_one(docs: DataFrame, width: int = 5, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents with one of each near-duplicate group, with their own columns, whatever these are called."""
    (id_,) = fresh(docs, "gone")
    gone = near_duplicates(docs, width, key=key, text=text).where("NOT kept").select(F.col("doc_id").alias(id_)).distinct()
    return docs.join(gone, col(key).cast("long") == F.col(id_), "left_anti")


def op3_near_dedup(docs: DataFrame) -> DataFrame:
    return near_duplicates(docs.select("doc_id", "text"), width=2)


#: All pairs that share a shingle: for small tables.
OP3_SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
  s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) > 1 THEN list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) ELSE w END) AS g FROM d),
  n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
  p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id),
  l AS (SELECT x, y FROM p JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * c >= 80 * (nx.n + ny.n - c)),
  e AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
  r AS (SELECT doc_id, doc_id AS root FROM d UNION SELECT e.y, r.root FROM r JOIN e ON r.doc_id = e.x)
SELECT d.doc_id, coalesce(max(n.n), 0) AS n_shingles, min(r.root) AS component_id, d.doc_id = min(r.root) AS kept
FROM d LEFT JOIN n ON d.doc_id = n.doc_id JOIN r ON r.doc_id = d.doc_id GROUP BY d.doc_id
"""


def brute_force(docs: list[tuple], width: int, link: int = LINK) -> list[tuple]:
    """The same rows by comparing all pairs, for tests."""
    sets = [shingle_set(t, width) for _, t in docs]
    root = list(range(len(docs)))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for i in range(len(docs)):
        for j in range(i):
            if both := len(sets[i] & sets[j]):
                if 100 * both >= link * (len(sets[i]) + len(sets[j]) - both):
                    root[find(i)] = find(j)
    least: dict[int, int] = {}
    for i, (d, _) in enumerate(docs):
        least[find(i)] = min(d, least.get(find(i), d))
    return [(d, len(sets[i]), least[find(i)], d == least[find(i)]) for i, (d, _) in enumerate(docs)]
