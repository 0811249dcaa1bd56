"""Exact duplicates: compressed radix tries own the texts of a (content hash, length) partition."""

from __future__ import annotations

import struct
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from shapefuse.llm.cluster import attach_groups, col, cut
from shapefuse.ship import mapped

#: Bytes of keys a trie holds before it spills subtrees.
TRIE_BYTES = 24 << 20
#: What a node takes beside its label.
NODE_BYTES = 400
#: Rows a task turns into Python objects at once.
SLICE = 128

LOCAL = "hash long, length long, sha string, body binary, owner long, copies long"
OWNERS = "hash long, length long, sha string, owner long, copies long"


class RadixTrie:
    """Byte strings to (smallest identifier, number of copies, digest).

    Keys begin with the content hash and the length, so none is a prefix of another and every terminal is a leaf.
    A node is [label, children by first byte or None, terminal or None].
    """

    def __init__(self) -> None:
        self.children: dict[int, list] = {}
        self.bytes: dict[int, int] = {}

    def insert(self, key: bytes, owner: int | None, copies: int, digest: str) -> None:
        siblings, at, top = self.children, 0, key[0]
        while True:
            node = siblings.get(key[at])
            if node is None:
                siblings[key[at]] = [key[at:], None, [owner, copies, digest]]
                self.bytes[top] = self.bytes.get(top, 0) + len(key) - at + NODE_BYTES
                return
            label = node[0]
            if key.startswith(label, at):
                at += len(label)
                if at == len(key):
                    kept = node[2]
                    if owner is not None and (kept[0] is None or owner < kept[0]):
                        kept[0] = owner
                    kept[1] += copies
                    return
                siblings = node[1]
                continue
            low, high = 0, min(len(label), len(key) - at)
            while low < high:
                middle = (low + high + 1) // 2
                low, high = (middle, high) if key.startswith(label[:middle], at) else (low, middle - 1)
            below = [label[low:], node[1], node[2]]
            node[0], node[1], node[2] = label[:low], {label[low]: below}, None
            self.bytes[top] += NODE_BYTES
            siblings, at = node[1], at + low

    def size(self) -> int:
        return sum(self.bytes.values())

    def take(self, top: int) -> Iterator[tuple[bytes, list]]:
        """All keys and terminals under a first byte, whose subtree goes."""
        self.bytes.pop(top)
        stack = [(b"", self.children.pop(top))]
        while stack:
            head, (label, below, terminal) = stack.pop()
            if terminal is not None:
                yield head + label, terminal
            else:
                stack += [(head + label, x) for x in below.values()]

    def largest(self) -> int:
        return max(self.bytes, key=self.bytes.get)


def _emit(found: Iterator[tuple[bytes, list]], bodies: bool) -> Iterator[pa.RecordBatch]:
    """Rows of LOCAL, whose bodies travel compressed, or of OWNERS."""
    import zstandard

    zip_, rows, held = zstandard.ZstdCompressor(level=1), [], 0
    kinds = [("hash", pa.int64()), ("length", pa.int64()), ("sha", pa.string()), ("body", pa.binary()), ("owner", pa.int64()), ("copies", pa.int64())]
    kinds = [k for k in kinds if bodies or k[0] != "body"]

    def batch() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(zip(*rows), kinds)], names=[n for n, _ in kinds])

    for key, (owner, copies, digest) in found:
        hashed, length = struct.unpack_from(">qq", key)
        body = (zip_.compress(key[16:]),) if bodies else ()
        rows.append((hashed, length, digest, *body, owner, copies))
        held += len(body[0]) if bodies else 0
        if held > 2 << 20 or len(rows) >= 4096:
            yield batch()
            rows, held = [], 0
    if rows:
        yield batch()


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
    for batch in batches:
        for first in range(0, batch.num_rows, SLICE):
            yield from zip(*(c.to_pylist() for c in batch.slice(first, SLICE).columns))


def local_owners(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One task's texts: an owner row per text. The largest subtrees go out when the trie is full; a text that comes
    again later gets a second row, which the next step joins with the first."""
    trie = RadixTrie()
    for n, (hashed, length, digest, body, owner, copies) in enumerate(_rows(batches)):
        trie.insert(struct.pack(">qq", hashed, length) + body, owner, copies, digest)
        if n % 64 == 0 and trie.size() > TRIE_BYTES:
            while trie.size() > TRIE_BYTES // 2:
                yield from _emit(trie.take(trie.largest()), True)
    for top in list(trie.children):
        yield from _emit(trie.take(top), True)


def partition_owners(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A (hash, length) partition in the order of hash and length: when the trie is full, every subtree of earlier
    hashes is complete and goes out, so a text gets exactly one row."""
    import zstandard

    trie, last, unzip = RadixTrie(), None, zstandard.ZstdDecompressor()
    for hashed, length, digest, body, owner, copies in _rows(batches):
        if last != (hashed, length) and trie.size() > TRIE_BYTES:
            for top in list(trie.children):
                yield from _emit(trie.take(top), False)
        last = (hashed, length)
        trie.insert(struct.pack(">qq", hashed, length) + unzip.decompress(body), owner, copies, digest)
    for top in list(trie.children):
        yield from _emit(trie.take(top), False)


def normalised(text: str = "text") -> "F.Column":
    return F.regexp_replace(F.coalesce(col(text), F.lit("")), r"[\x20\x09-\x0D]+", " ")


def find_owners(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per distinct normalised text: hash, length, sha, owner (smallest id), copies.

    Each task first merges its own copies, so a text that a third of all rows share reaches its partition once per
    task. Then (hash, length) partitions compare full byte strings in their tries; a collision of hashes can't merge
    two texts. A trie holds TRIE_BYTES at most.
    """
    body = normalised(text)
    rows = docs.select(body.alias("t"), col(key).cast("long").alias("owner")).select(
        F.xxhash64("t").alias("hash"), F.octet_length("t").cast("long").alias("length"), F.sha2("t", 256).alias("sha"), F.col("t").cast("binary").alias("body"), "owner", F.lit(1).cast("long").alias("copies")
    )
    local = mapped(rows, local_owners, LOCAL)
    return mapped(local.repartition("hash", "length").sortWithinPartitions("hash", "length"), partition_owners, OWNERS)


def dedupe(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Columns of docs, and keep_id, group_size, kept, text_sha256 (columns of these names are replaced).

    Texts are equal when they are after every run of ASCII white space becomes one space; null counts as empty. The
    smallest id of equal texts stays. Null ids never own a text that another row holds; where all ids of a group are
    null, keep_id is null and all are kept. Rows that repeat an owner's id and text are all marked kept. Texts of any
    length are compared whole, byte by byte. Other columns keep their names. An empty table gives an empty result.
    """
    made = ("keep_id", "group_size", "kept", "text_sha256")
    docs = docs.drop(*[c for c in made if c in docs.columns])
    groups = cut(find_owners(docs, key, text).where("copies > 1").select("sha", "owner", "copies"))
    # a row's own columns are one struct, so their names clash with none of those beside it
    rows = docs.select(F.struct(*[col(c) for c in docs.columns]).alias("row"), col(key).alias("id"), F.sha2(normalised(text), 256).alias("sha"))
    out = attach_groups(rows, groups, "sha", "copies")
    keep = F.when(F.col("copies").isNull(), F.col("id")).otherwise(F.col("owner"))
    return out.select("row.*", keep.alias("keep_id"), F.coalesce("copies", F.lit(1)).cast("long").alias("group_size"), F.col("id").eqNullSafe(keep).alias("kept"), F.col("sha").alias("text_sha256"))


def op4_exact_dedup(docs: DataFrame) -> DataFrame:
    return dedupe(docs.select("doc_id", "text")).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


OP4_SQL = r"""
SELECT doc_id, min(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size,
       doc_id = min(doc_id) OVER (PARTITION BY t) AS kept, sha256(t) AS text_sha256
FROM (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS t FROM documents)
"""
