"""Zstandard WARC archives: a dictionary in a leading skippable frame, then one frame per record."""

from __future__ import annotations

import base64
import hashlib
import struct
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shapefuse.llm.cluster import attach_groups, col, cut
from shapefuse.ship import mapped, scratch

# Fixed values of the formats
SKIPPABLE = range(0x184D2A50, 0x184D2A60)
DICTIONARY_MAGIC = 0x184D2A5D
FRAME_MAGIC = 0xFD2FB528
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"

#: Compressed bytes after which an archive ends and the next begins.
ARCHIVE_BYTES = 8 << 20
#: Payload bytes, from the first records of a task, that its dictionaries are trained on.
TRAIN_BYTES = 1 << 20
DICTIONARY_BYTES = 16 << 10
DATE = "2024-01-01T00:00:00Z"

ARCHIVES = "archive string, content binary"
RECORDS = "archive string, record long, record_type string, record_id string, target_uri string, refers_to string, payload_digest string, payload_bytes long, payload binary, error string"


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _clean(value: str | None) -> str:
    return "".join(c if c >= " " and c != "\x7f" else "%%%02X" % ord(c) for c in value or "")


def build_record(record_id: str, url: str | None, payload: bytes, refers_to: str | None = None) -> bytes:
    """A response, or a revisit that keeps the HTTP head of what it refers to and no payload."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to else http + payload
    head = ["WARC/1.1", "WARC-Type: " + ("revisit" if refers_to else "response"), f"WARC-Record-ID: <{record_id}>", f"WARC-Date: {DATE}", f"WARC-Target-URI: {_clean(url)}", f"WARC-Payload-Digest: sha1:{digest(payload)}", f"WARC-Block-Digest: sha1:{digest(block)}"]
    if refers_to:
        head += [f"WARC-Refers-To: <{refers_to}>", f"WARC-Profile: {REVISIT_PROFILE}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


class ArchiveWriter:
    """Appends records to one archive in memory."""

    def __init__(self, dictionary: bytes | None) -> None:
        import zstandard

        self.parts, self.size, self.records = [], 0, 0
        kept = None
        if dictionary:
            kept = zstandard.ZstdCompressionDict(dictionary)
            self._put(struct.pack("<II", DICTIONARY_MAGIC, len(dictionary)) + dictionary)
        self.zip = zstandard.ZstdCompressor(level=3, dict_data=kept, write_content_size=True, write_checksum=True)

    def _put(self, data: bytes) -> None:
        self.parts.append(data)
        self.size += len(data)

    def add(self, record: bytes) -> None:
        self._put(self.zip.compress(record))
        self.records += 1

    def close(self) -> bytes:
        return b"".join(self.parts)


def train_dictionary(samples: list[bytes]) -> bytes | None:
    """A Zstandard dictionary, or none where the samples are too few or too small to train on."""
    import zstandard

    samples = [s for s in samples if len(s) >= 8]
    if len(samples) < 16 or sum(map(len, samples)) < 4 * DICTIONARY_BYTES:
        return None
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples, k=256, d=8).as_bytes()
    except zstandard.ZstdError:
        return None


def frames(content: bytes) -> Iterator[tuple[bytes | None, str | None]]:
    """Each record's bytes, or none and why its frame can't be read. The dictionary comes from the leading frame."""
    import zstandard

    at, kept, view = 0, None, memoryview(content)
    if len(content) >= 8 and struct.unpack_from("<I", content)[0] in SKIPPABLE:
        magic, n = struct.unpack_from("<II", content)
        if 8 + n > len(content):
            yield None, "leading frame is cut short"
            return
        if magic == DICTIONARY_MAGIC:
            raw = bytes(view[8 : 8 + n])
            if n >= 4 and struct.unpack_from("<I", raw)[0] == FRAME_MAGIC:  # the dictionary may be compressed itself
                raw = zstandard.ZstdDecompressor().decompressobj().decompress(raw)
            kept = zstandard.ZstdCompressionDict(raw)
        at = 8 + n
    unzip = zstandard.ZstdDecompressor(dict_data=kept)
    step = 1 << 16

    def frame_at(at: int) -> tuple[bytes | None, int, str | None]:
        frame, out, fed = unzip.decompressobj(), [], at
        try:
            while not frame.eof and fed < len(content):
                out.append(frame.decompress(view[fed : fed + step]))
                fed = min(len(content), fed + step)
        except zstandard.ZstdError as e:
            return None, at, f"bad frame: {e}"
        if not frame.eof:
            return None, at, "last frame is cut short"
        return b"".join(out), fed - len(frame.unused_data), None

    magic = struct.pack("<I", FRAME_MAGIC)
    while at < len(content):
        if len(content) - at >= 8 and struct.unpack_from("<I", content, at)[0] in SKIPPABLE:
            at += 8 + struct.unpack_from("<I", content, at + 4)[0]
            continue
        data, then, wrong = frame_at(at)
        yield data, wrong
        while data is None:  # on with the next frame that holds a record, if there is one
            at = content.find(magic, at + 1)
            if at < 0:
                return
            data, then, _ = frame_at(at)
            if data is not None and data.startswith(b"WARC/1."):
                yield data, None
            else:
                data = None
        at = then


def parse_record(data: bytes) -> dict:
    """Headers and payload of a record, with ``error`` where a header or a length doesn't hold."""
    out = {"error": None}
    end = data.find(b"\r\n\r\n")
    if end < 0 or not data.startswith(b"WARC/1."):
        return out | {"error": "no WARC head"}
    head = {}
    for line in data[:end].split(b"\r\n")[1:]:
        name, colon, value = line.partition(b":")
        if not colon:
            return out | {"error": "header without a colon"}
        head[name.strip().lower().decode("ascii", "replace")] = value.strip().decode("utf-8", "replace")
    strip = lambda x: x[1:-1] if x and x[0] == "<" and x[-1] == ">" else x
    out |= {"record_type": head.get("warc-type"), "record_id": strip(head.get("warc-record-id")), "target_uri": head.get("warc-target-uri"), "refers_to": strip(head.get("warc-refers-to"))}
    if missing := [x for x in ("warc-type", "warc-record-id", "warc-date", "content-length") if x not in head]:
        return out | {"error": "missing " + ", ".join(missing)}
    if not head["content-length"].isdigit():
        return out | {"error": "Content-Length is no number"}
    size = int(head["content-length"])
    block, tail = data[end + 4 : end + 4 + size], data[end + 4 + size :]
    if len(block) != size or tail != b"\r\n\r\n":
        return out | {"error": "Content-Length doesn't fit the record"}
    if (want := head.get("warc-block-digest", "")).startswith("sha1:") and want[5:] != digest(block):
        return out | {"error": "block digest differs"}
    cut_at = block.find(b"\r\n\r\n")
    http, payload = (block[:cut_at], block[cut_at + 4 :]) if cut_at >= 0 else (b"", block)
    told = next((v for k, _, v in (x.partition(b":") for x in http.split(b"\r\n")) if k.strip().lower() == b"content-length"), b"").strip()
    out["payload_digest"] = head.get("warc-payload-digest", "").removeprefix("sha1:") or None
    if out["record_type"] == "revisit":
        return out | {"payload": None, "payload_bytes": int(told) if told.isdigit() else None}
    if told.isdigit() and int(told) != len(payload):
        return out | {"error": "HTTP Content-Length doesn't fit the payload"}
    if out["payload_digest"] and out["payload_digest"] != digest(payload):
        return out | {"error": "payload digest differs"}
    return out | {"payload": payload, "payload_bytes": len(payload)}


def _write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(record id, url, payload, refers_to) rows to archives of about ARCHIVE_BYTES."""
    from pyspark import TaskContext

    part, n, waiting, held, dictionary, writer = TaskContext.get().partitionId(), 0, [], 0, None, None

    def flush() -> pa.RecordBatch:
        nonlocal n, writer
        name, content, writer = f"part-{part:05d}-{n:04d}.warc.zst", writer.close(), None
        n += 1
        return pa.RecordBatch.from_pydict({"archive": [name], "content": pa.array([content], pa.binary())})

    def put(rows: list) -> Iterator[pa.RecordBatch]:
        nonlocal writer
        for row in rows:
            writer = writer or ArchiveWriter(dictionary)
            writer.add(build_record(*row))
            if writer.size >= ARCHIVE_BYTES:
                yield flush()

    trained = False
    for batch in batches:
        for first in range(0, batch.num_rows, 256):
            rows = list(zip(*(c.to_pylist() for c in batch.slice(first, 256).columns)))
            if not trained:
                waiting += rows
                held += sum(len(r[2]) for r in rows)
                if held < TRAIN_BYTES:
                    continue
                rows, waiting, trained = waiting, [], True
                dictionary = train_dictionary([r[2][:4096] for r in rows])
            yield from put(rows)
    if waiting:
        dictionary = train_dictionary([r[2][:4096] for r in waiting])
        yield from put(waiting)
    if writer:
        yield flush()


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = {"archive": pa.string(), "record": pa.int64(), "record_type": pa.string(), "record_id": pa.string(), "target_uri": pa.string(), "refers_to": pa.string(), "payload_digest": pa.string(), "payload_bytes": pa.int64(), "payload": pa.binary(), "error": pa.string()}

    def made(rows: list[dict]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([r.get(k) for r in rows], t) for k, t in kinds.items()], names=list(kinds))

    for batch in batches:
        for i in range(batch.num_rows):
            name, content = batch.column(0)[i].as_py(), batch.column(1)[i].as_py()
            rows, held = [], 0
            for n, (data, wrong) in enumerate(frames(content or b"")):
                rows.append({"archive": name, "record": n} | ({"error": wrong} if data is None else parse_record(data)))
                held += len(data or b"")
                if held > 4 << 20:
                    yield made(rows)
                    rows, held = [], 0
            if rows:
                yield made(rows)


def write_archives(pages: DataFrame, page_id: str = "page_id", url: str = "url", html: str = "html", min_bytes: int = 0) -> DataFrame:
    """Archives (name, bytes) with one record per page. Null html is an empty payload, null urls are empty.

    Of equal payloads of at least ``min_bytes``, the smallest page_id is the response; pages with another id revisit
    it. Rows that repeat the owner's id are responses too; null ids never own a payload that a page with an id has.
    Payloads of any length are written whole; the dictionary of an archive is trained on the first 4096 bytes of the
    first payloads of its task, which bears on compression alone. Other columns are left out. No pages, no archives.
    """
    rows = pages.select(col(page_id).cast("long").alias("id"), col(url).cast("string").alias("url"), F.coalesce(col(html), F.lit("")).cast("binary").alias("payload"))
    rows = rows.withColumn("key", F.concat_ws(":", F.sha1("payload"), F.octet_length("payload")))
    groups = rows.where(F.octet_length("payload") >= min_bytes).groupBy("key").agg(F.min("id").alias("owner"), F.count(F.lit(1)).alias("copies")).where("copies > 1 AND owner IS NOT NULL")
    rows = attach_groups(rows, cut(groups), "key", "copies")
    urn = lambda c: F.concat(F.lit("urn:page:"), F.coalesce(c.cast("string"), F.lit("null")))
    refers = F.when(F.col("owner").isNotNull() & ~F.col("id").eqNullSafe(F.col("owner")), urn(F.col("owner")))
    return mapped(rows.select(urn(F.col("id")).alias("record_id"), "url", "payload", refers.alias("refers_to")), _write, ARCHIVES)


def read_archives(archives: DataFrame) -> DataFrame:
    """One row per record of (archive, content) rows. A record that breaks the format has its reason in ``error``; a frame
    that can't be decoded gets one row that says so, and reading goes on at the next frame that holds a record. No
    archives, or empty ones, give no rows."""
    return mapped(archives.select("archive", "content"), _read, RECORDS)


def write_files(archives: DataFrame, path: str) -> None:
    """Writes each archive as a file of its own under a path in any store that Spark writes to.

    Spark has no sink for raw bytes, so the text sink takes them: it puts one row's bytes and a line end into a file. A
    skippable frame of one byte is opened at the end of each archive, and that line end is the byte, so every file is a
    whole sequence of Zstandard frames. A task that runs again replaces its files, as in any Spark write.
    """
    tail = F.lit(struct.pack("<II", SKIPPABLE.start, 1)).cast("binary")
    rows = archives.select(F.concat("content", tail).cast("string").alias("value"))
    rows.write.option("lineSep", "\n").option("maxRecordsPerFile", 1).option("compression", "none").text(path)


def read_files(spark: SparkSession, path: str) -> DataFrame:
    """Archives that lie as files in any store Spark reads."""
    return read_archives(spark.read.format("binaryFile").load(path).select(F.col("path").alias("archive"), "content"))


def op6_warc(pages: DataFrame) -> DataFrame:
    """Writes the pages to archive files in the shared folder, and reads these files."""
    path = scratch(pages.sparkSession, "archives")
    write_files(write_archives(pages), path)
    records = read_files(pages.sparkSession, path)
    number = lambda c: F.regexp_extract(c, r"^urn:page:(-?\d+)$", 1).try_cast("long")
    return records.select(number(F.col("record_id")).alias("page_id"), "payload_bytes", "payload_digest", "record_type", number(F.col("refers_to")).alias("refers_to"), "error")


OP6_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS t, sha1(coalesce(html, '')) AS h FROM pages),
  o AS (SELECT *, min(page_id) OVER (PARTITION BY t) AS owner FROM p)
SELECT page_id, CAST(strlen(t) AS BIGINT) AS payload_bytes,
  array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(1 + ((CAST('0x' || substr(h, 5 * (i // 4) + 1, 5) AS BIGINT) >> CAST(15 - 5 * (i % 4) AS INT)) & 31) AS INT), 1)), '') AS payload_digest,
  CASE WHEN page_id = owner THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> owner THEN owner END AS refers_to, CAST(NULL AS VARCHAR) AS error
FROM o
"""
