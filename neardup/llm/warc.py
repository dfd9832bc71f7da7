"""Dictionary-compressed WARC archives (.warc.zst): writer and reader.

Each archive starts with one skippable frame that holds the Zstandard dictionary;
every record follows as a frame of its own, compressed with that dictionary, so a
record can be read from its offset alone. The dictionary is trained on a bounded
sample of the records. Payloads met before are stored as revisit records that refer
to the response record with the same payload.

Tasks write under names of their own attempt and report what they wrote; readers
follow that report only, so files of lost or repeated attempts are never read.

Defined results: a null payload counts as empty; null URLs give records without a
target; null ids give records without an id; of rows that repeat an id and a payload
each is written.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyarrow import fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F

from neardup.operators.scratch import Scratch

# Fixed values of the format.
SKIPPABLE_MAGIC = 0x184D2A5D
WARC_VERSION = b"WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
ID_PREFIX = "urn:uuid:6e656172-6475-8000-"
DATE = "2024-01-01T00:00:00Z"

#: Bounds of the dictionary's training sample and of the dictionary itself.
SAMPLE_RECORDS, SAMPLE_BYTES, DICT_BYTES = 2_000, 16 << 20, 64 << 10
#: A task starts another archive beyond this many compressed bytes.
ARCHIVE_BYTES = 256 << 20


def record_id(page_id: int | None) -> str | None:
    """A URN whose last 64 bits are the id."""
    if page_id is None:
        return None
    hexed = f"{page_id & (1 << 64) - 1:016x}"
    return f"<{ID_PREFIX}{hexed[:4]}-{hexed[4:]}>"


def id_of(urn: str | None) -> int | None:
    if not urn:
        return None
    raw = int(urn.strip("<>")[len(ID_PREFIX) :].replace("-", ""), 16)
    return raw - (1 << 64) if raw >> 63 else raw


def payload_digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _clean(value: str) -> str:
    return value.replace("\r", "%0D").replace("\n", "%0A")


def build_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One WARC record; a revisit (``refers_to`` given) leaves the payload out."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    head = [("WARC-Type", "response" if refers_to is None else "revisit"), ("WARC-Date", DATE)]
    if page_id is not None:
        head.append(("WARC-Record-ID", record_id(page_id)))
    if url is not None:
        head.append(("WARC-Target-URI", _clean(url)))
    head.append(("WARC-Payload-Digest", "sha1:" + payload_digest(payload)))
    if refers_to is not None:
        head += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", record_id(refers_to))]
    head += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    lines = b"".join(f"{k}: {v}\r\n".encode() for k, v in head)
    return WARC_VERSION + b"\r\n" + lines + b"\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> dict:
    """Headers and payload of one record; checks its lengths and digest."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if lines[0] != WARC_VERSION.decode():
        raise ValueError(f"not a WARC record: {lines[0][:40]!r}")
    named = dict(line.split(": ", 1) for line in lines[1:])
    size = int(named["Content-Length"])
    block, end = rest[:size], rest[size:]
    if end != b"\r\n\r\n":
        raise ValueError("record length and content disagree")
    http, _, payload = block.partition(b"\r\n\r\n")
    stated = int(dict(x.split(": ", 1) for x in http.decode().split("\r\n")[1:])["Content-Length"])
    digest = named["WARC-Payload-Digest"].removeprefix("sha1:")
    if named["WARC-Type"] == "response" and (len(payload) != stated or payload_digest(payload) != digest):
        raise ValueError("payload and digest disagree")
    return {
        "page_id": id_of(named.get("WARC-Record-ID")), "url": named.get("WARC-Target-URI"), "record_type": named["WARC-Type"],
        "payload_bytes": stated, "payload_digest": digest, "refers_to": id_of(named.get("WARC-Refers-To")),
        "payload": payload if named["WARC-Type"] == "response" else None,
    }


def train_dictionary(samples: list[bytes], size: int = DICT_BYTES) -> bytes:
    """Dictionary bytes from sample records; empty when there is too little to learn from."""
    total = sum(map(len, samples))
    if len(samples) < 8 or total < 4_096:
        return b""
    try:
        return zstandard.train_dictionary(min(size, max(1_024, total // 10)), samples).as_bytes()
    except zstandard.ZstdError:  # samples too alike or too small for the trainer
        return b""


def dictionary_frame(raw: bytes) -> bytes:
    packed = zstandard.ZstdCompressor(level=19).compress(raw)
    return SKIPPABLE_MAGIC.to_bytes(4, "little") + len(packed).to_bytes(4, "little") + packed


class ArchiveWriter:
    """Writes one archive to a binary stream; ``add`` returns the record's offset and length."""

    def __init__(self, out, dictionary: bytes, level: int = 3):
        self.out, self.at = out, 0
        frame = dictionary_frame(dictionary)
        self._put(frame)
        packed = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
        self._zip = zstandard.ZstdCompressor(level=level, dict_data=packed, write_content_size=True)

    def _put(self, data: bytes) -> None:
        self.out.write(data)
        self.at += len(data)

    def add(self, record: bytes) -> tuple[int, int]:
        start, frame = self.at, self._zip.compress(record)
        self._put(frame)
        return start, len(frame)


def read_archive(stream) -> Iterator[bytes]:
    """Records of an archive in order, one in memory at a time; the first frame gives the dictionary."""
    head = stream.read(8)
    if len(head) < 8 or int.from_bytes(head[:4], "little") != SKIPPABLE_MAGIC:
        raise ValueError("archive has no leading dictionary frame")
    raw = zstandard.ZstdDecompressor().decompress(stream.read(int.from_bytes(head[4:8], "little")))
    unzip = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(raw) if raw else None)
    ahead, ended = b"", False
    while True:
        frame, out = unzip.decompressobj(), []
        while True:
            if not ahead:
                ahead = stream.read(1 << 15)
                if not ahead:
                    ended = True
                    break
            out.append(frame.decompress(ahead))
            ahead = frame.unused_data if frame.eof else b""
            if frame.eof:
                break
        if ended:
            if out:
                raise ValueError("archive ends inside a record")
            return
        yield b"".join(out)


def _open_store(uri: str) -> tuple[pafs.FileSystem, str]:
    if "://" in uri or uri.startswith("file:"):
        return pafs.FileSystem.from_uri("file://" + uri[5:] if uri.startswith("file:/") and not uri.startswith("file://") else uri)
    return pafs.LocalFileSystem(), uri


MANIFEST = "path string, records long, bytes long"


def write_archives(records: DataFrame, folder: str, dictionary: bytes, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Archive (page_id, url, html, refers_to) rows below ``folder``; lazily returns the manifest."""
    shared = records.sparkSession.sparkContext.broadcast(dictionary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = _open_store(folder)
        ctx = TaskContext.get()
        name = f"{base}/part-{ctx.partitionId():06d}-{ctx.taskAttemptId()}-{uuid.uuid4().hex[:8]}"
        out = writer = None
        done, n, path = [], 0, ""
        for batch in batches:
            for k in range(batch.num_rows):
                page_id, url, html, refers = (batch.column(c)[k].as_py() for c in range(4))
                if out is None:
                    store.create_dir(base, recursive=True)
                    path = f"{name}-{len(done):04d}.warc.zst"
                    out = store.open_output_stream(path, compression=None)
                    writer, n = ArchiveWriter(out, shared.value), 0
                writer.add(build_record(page_id, url, (html or "").encode(), refers))
                n += 1
                if writer.at >= archive_bytes:
                    out.close()
                    done.append((path, n, writer.at))
                    out = None
        if out is not None:
            out.close()
            done.append((path, n, writer.at))
        columns = list(zip(*done, strict=True)) if done else [(), (), ()]
        yield pa.RecordBatch.from_arrays(
            [pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.int64(), pa.int64()), strict=True)], ["path", "records", "bytes"]
        )

    return records.select("page_id", "url", "html", "refers_to").mapInArrow(run, MANIFEST)


RECORD = "page_id long, url string, record_type string, payload_bytes long, payload_digest string, refers_to long, payload binary"


def read_archives(manifest: DataFrame, folder: str, with_payload: bool = True) -> DataFrame:
    """Every record of the manifest's archives; ``payload`` is null for revisits or when not asked for."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, _ = _open_store(folder)
        kinds = (pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.binary())
        names = [x.split()[0] for x in RECORD.split(", ")]

        def pack(rows: list[dict]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([r[n] for r in rows], t) for n, t in zip(names, kinds, strict=True)], names)

        for batch in batches:
            for path in batch.column(0).to_pylist():
                rows, held = [], 0
                with store.open_input_stream(path, compression=None, buffer_size=1 << 18) as stream:
                    for record in read_archive(stream):
                        row = parse_record(record)
                        if not with_payload:
                            row["payload"] = None
                        held += len(row["payload"] or b"")
                        rows.append(row)
                        if held > 4 << 20 or len(rows) >= 2_000:
                            yield pack(rows)
                            rows, held = [], 0
                if rows:
                    yield pack(rows)

    return manifest.select("path").mapInArrow(run, RECORD)


def mark_revisits(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """page_id, url, html, refers_to: the largest page_id keeps an equal payload, the others refer to it.

    Keepers come from a map-side combined maximum per payload digest; only payloads
    met more than once are joined back. Pages are dealt by payload, an adaptive skew
    join splits a payload that many pages share.
    """
    body = F.coalesce(F.col("html"), F.lit(""))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), body.alias("html"))
    keyed = rows.withColumn("payload_key", F.sha2("html", 256))
    keep = (
        keyed.select("page_id", "payload_key", F.octet_length("html").alias("size"))
        .groupBy("payload_key")
        .agg(F.max("page_id").alias("keeper"), F.count("*").alias("n"), F.first("size").alias("size"))
        .where((F.col("n") > 1) & (F.col("size") >= min_bytes))
        .select("payload_key", "keeper")
    )
    return keyed.join(keep, "payload_key", "left").select(
        "page_id", "url", "html", F.when(~F.col("page_id").eqNullSafe(F.col("keeper")), F.col("keeper")).alias("refers_to")
    )


def sample_pages(pages: DataFrame) -> list:
    """About SAMPLE_RECORDS pages at most, by hash over the whole table, each cut to its share of SAMPLE_BYTES; in a fixed order."""
    each, parts, total = SAMPLE_BYTES // SAMPLE_RECORDS, 1 << 30, pages.count()
    cut = pages.select("page_id", F.substring("url", 1, 2_000).alias("url"), F.substring("html", 1, each).alias("html"))
    keep = parts if total <= SAMPLE_RECORDS else int(0.95 * SAMPLE_RECORDS / total * parts)
    hashed = F.pmod(F.xxhash64("page_id", "url"), F.lit(parts))
    # Where many rows share an id and a URL the hash may pick none of them.
    rows = cut.where(hashed < keep).limit(SAMPLE_RECORDS).collect() or cut.limit(SAMPLE_RECORDS).collect()
    return sorted(rows, key=lambda r: (r["page_id"] or 0, r["url"] or "", r["html"] or ""))


def archive_pages(pages: DataFrame, folder: str | None = None, min_bytes: int = 0) -> tuple[DataFrame, str]:
    """Train, mark revisits, write; returns the written manifest and the folder."""
    spark = pages.sparkSession
    scratch = Scratch(spark, "warc")
    folder = folder or scratch.path("archives")
    sample = sample_pages(pages)
    dictionary = train_dictionary([build_record(r["page_id"], r["url"], (r["html"] or "").encode(), None) for r in sample])
    manifest = scratch.cut(write_archives(mark_revisits(pages, min_bytes), folder, dictionary), "manifest")
    return manifest, folder
