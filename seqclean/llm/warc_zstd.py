"""WARC archives compressed record by record with a dictionary that leads the file.

A file starts with a Zstandard skippable frame that carries a dictionary built from
the file's own first records; each record then is a frame of its own compressed with it, so
a reader can start at any record's offset. Records with equal payloads are stored
once: the one with the largest page id is the response, the others are revisits of it.

Pages are written where they lie. Only (page id, digest) is shuffled to find the digests that several pages
share; these, or beyond BROADCAST_DIGESTS the light rows of their pages, are brought to the pages, never
pages to their digest: a payload that a third of all pages have makes no task or file larger than others.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import gone_at_end, map_arrow, shared_dir, stored

# Magic number of the leading frame in the public WARC-Zstandard format (fixed value).
DICTIONARY_FRAME = 0x184D2A5D
#: Bytes of the dictionary; records and bytes of a file it may be built from.
DICTIONARY_BYTES, SAMPLE_RECORDS, SAMPLE_BYTES = 32_768, 256, 1 << 20
#: Compressed bytes after which a task starts a new file.
FILE_BYTES = 1 << 28
#: Digests that several pages share, up to this many (some 100 bytes each), are broadcast to the pages.
BROADCAST_DIGESTS = 500_000
LEVEL = 3
DATE = "2024-01-01T00:00:00Z"
_SPACE = uuid.uuid5(uuid.NAMESPACE_URL, "urn:page")


def file_system(folder: str) -> tuple[pyarrow.fs.FileSystem, str]:
    """The file system of a URI and the path in it. Hadoop's names of stores are told as pyarrow's; a scheme that neither knows is refused."""
    scheme, _, rest = folder.partition("://")
    known = {"s3a": "s3", "s3n": "s3", "abfss": "abfss", "gs": "gs"}.get(scheme, scheme)
    return pyarrow.fs.FileSystem.from_uri(f"{known}://{rest}" if rest else folder)


def _record_id(page_id: int | None) -> str:
    return f"<urn:uuid:{uuid.uuid5(_SPACE, str(page_id))}>"


def make_record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One record: a response with its payload, or a revisit of ``refers_to`` with the HTTP head only."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    uri = "".join(c for c in (url or f"urn:page:{page_id}") if c not in "\r\n")
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: {_record_id(page_id)}",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {uri}",
        f"WARC-Payload-Digest: sha1:{digest}",
        "Content-Type: application/http;msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    if page_id is not None:
        head.append(f"X-Page-ID: {page_id}")
    if refers_to is not None:
        head += [
            "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest",
            f"WARC-Refers-To: {_record_id(refers_to)}",
            f"X-Refers-To-Page-ID: {refers_to}",
        ]
    return "\r\n".join(head).encode("utf-8", "surrogatepass") + b"\r\n\r\n" + block + b"\r\n\r\n"


def build_dictionary(samples: list[bytes]) -> zstandard.ZstdCompressionDict | None:
    """A trained dictionary; too few samples to train give their plain bytes, none give no dictionary."""
    if not samples:
        return None
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples)
    except zstandard.ZstdError:
        return zstandard.ZstdCompressionDict(b"".join(samples)[-DICTIONARY_BYTES:], dict_type=zstandard.DICT_TYPE_RAWCONTENT)


class ArchiveWriter:
    """Writes one task's records; a file appears under its name only when it is whole."""

    def __init__(self, folder: str, task: int):
        self.fs, self.folder = file_system(folder)
        self.task, self.waiting, self.held, self.out = task, [], 0, None

    def _open(self) -> None:
        dictionary = build_dictionary(self.waiting)
        self.name = f"{self.task:06d}-{uuid.uuid4().hex}.warc.zst"
        self.out = self.fs.open_output_stream(f"{self.folder}/_part-{self.name}", compression=None)
        raw = dictionary.as_bytes() if dictionary is not None else b""
        self.out.write(struct.pack("<II", DICTIONARY_FRAME, len(raw)) + raw)
        self.press = zstandard.ZstdCompressor(level=LEVEL, dict_data=dictionary) if dictionary is not None else zstandard.ZstdCompressor(level=LEVEL)
        self.records, self.size = 0, 8 + len(raw)
        waiting, self.waiting, self.held = self.waiting, [], 0
        for record in waiting:
            self._put(record)

    def _put(self, record: bytes) -> None:
        frame = self.press.compress(record)
        self.out.write(frame)
        self.records += 1
        self.size += len(frame)

    def add(self, record: bytes) -> Iterator[tuple[str, int, int]]:
        if self.out is None:
            self.waiting.append(record)
            self.held += len(record)
            if len(self.waiting) >= SAMPLE_RECORDS or self.held >= SAMPLE_BYTES:
                self._open()
        else:
            self._put(record)
            if self.size >= FILE_BYTES:
                yield self._close()

    def _close(self) -> tuple[str, int, int]:
        self.out.close()
        self.out = None
        self.fs.move(f"{self.folder}/_part-{self.name}", f"{self.folder}/{self.name}")
        return self.name, self.records, self.size

    def end(self) -> Iterator[tuple[str, int, int]]:
        if self.waiting:
            self._open()
        if self.out is not None:
            yield self._close()


def write_archives(pages: DataFrame, folder: str, least_bytes: int = 0) -> DataFrame:
    """Archive page_id, url, html into ``folder`` (a URI all executors share).

    Returns the table of whole files: name, records, bytes. Payloads are the html in
    UTF-8, a null one empty. Of records with equal payloads of at least ``least_bytes``
    the largest page_id is the response and the others revisit it. Repeated rows of that page are all
    responses; a record without page_id revisits, if there is one to revisit. A task that runs twice
    leaves a file that the table does not name.
    """
    fs, path = file_system(folder)
    fs.create_dir(path, recursive=True)
    rows = pages.select(
        F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"),
        F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"),
    ).withColumn("sha1", F.unhex(F.sha1(F.col("html").cast("binary"))))
    light = rows.where(F.octet_length("html") >= least_bytes).select("page_id", "sha1")
    shared = light.groupBy("sha1").agg(F.max("page_id").alias("response"), F.count("*").alias("n")).where("n > 1 and response is not null").drop("n")
    shared = stored(shared, "shared-digests")
    other = ~F.col("page_id").eqNullSafe(F.col("response"))
    if shared.count() <= BROADCAST_DIGESTS:
        records = rows.join(F.broadcast(shared), "sha1", "left").withColumn("refers_to", F.when(other & (F.octet_length("html") >= least_bytes), F.col("response")))
    else:
        # stored, so that the join below can split the rows of a digest that very many pages share
        light = stored(light, "page-digests")
        visits = light.join(shared.hint("shuffle_hash"), "sha1").where(other).select(F.col("page_id").alias("id"), F.col("sha1").alias("digest"), F.col("response").alias("refers_to")).distinct()
        records = rows.join(visits.hint("shuffle_hash"), F.col("page_id").eqNullSafe(F.col("id")) & (F.col("sha1") == F.col("digest")), "left")
    records = records.select("page_id", "url", "html", "sha1", "refers_to")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer = ArchiveWriter(folder, TaskContext.get().partitionId())
        done: list[tuple[str, int, int]] = []
        for batch in batches:
            for page_id, url, html, sha1, refers_to in zip(*batch.columns):
                digest = base64.b32encode(sha1.as_py()).decode()
                payload = html.as_py().encode("utf-8", "surrogatepass")
                done += writer.add(make_record(page_id.as_py(), url.as_py(), payload, digest, refers_to.as_py()))
        done += writer.end()
        names, records, sizes = zip(*done) if done else ((), (), ())
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(records, pa.int64()), pa.array(sizes, pa.int64())], names=["name", "records", "bytes"])

    return stored(map_arrow(records, write, "name string, records long, bytes long"), "warc-files")


def read_records(fs: pyarrow.fs.FileSystem, path: str) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers and block of each record of a file, one record in memory at a time."""
    with fs.open_input_stream(path, compression=None) as raw:
        magic, size = struct.unpack("<II", raw.read(8))
        if magic != DICTIONARY_FRAME:
            raise ValueError(f"{path} has no leading dictionary frame")
        content = raw.read(size)
        dictionary = zstandard.ZstdCompressionDict(content) if size else None
        press = zstandard.ZstdDecompressor(dict_data=dictionary) if size else zstandard.ZstdDecompressor()
        source = press.stream_reader(raw, read_across_frames=True, read_size=1 << 18)
        held = b""

        def more(at_least: int) -> bool:
            nonlocal held
            got = [held]
            have = len(held)
            while have < at_least:
                piece = source.read(max(1 << 16, at_least - have))
                if not piece:
                    break
                got.append(piece)
                have += len(piece)
            held = b"".join(got)
            return have >= at_least

        while more(1):
            end = held.find(b"\r\n\r\n")
            while end < 0:
                if not more(len(held) + 1):
                    raise ValueError(f"{path} ends within a record")
                end = held.find(b"\r\n\r\n")
            lines = held[:end].decode("utf-8", "surrogatepass").split("\r\n")
            if not lines[0].startswith("WARC/"):
                raise ValueError(f"{path} holds what is no record")
            head = dict(x.split(": ", 1) for x in lines[1:])
            length = int(head["Content-Length"])
            if not more(end + 4 + length + 4):
                raise ValueError(f"{path} ends within a record")
            block = held[end + 4 : end + 4 + length]
            held = held[end + 4 + length + 4 :]
            yield head, block


def read_archives(files: DataFrame, folder: str) -> DataFrame:
    """Read the named files back: page_id, url, payload_bytes, payload_digest, record_type, refers_to.

    A response's digest is computed from the payload that was read and must agree with its
    header; a revisit's length and digest are those of the full payload in its heads.
    """

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, path = file_system(folder)
        names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to"]
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64()]

        def batch_of(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)

        for batch in batches:
            for name in batch.column(0).to_pylist():
                rows = []
                for head, block in read_records(fs, f"{path}/{name}"):
                    http, _, payload = block.partition(b"\r\n\r\n")
                    kind, digest = head["WARC-Type"], head["WARC-Payload-Digest"].removeprefix("sha1:")
                    length = int(http.rsplit(b"Content-Length: ", 1)[1])
                    if kind == "response":
                        own = base64.b32encode(hashlib.sha1(payload).digest()).decode()
                        if own != digest or length != len(payload):
                            raise ValueError(f"record {head['WARC-Record-ID']} of {name} does not hold its payload")
                    page, refers = head.get("X-Page-ID"), head.get("X-Refers-To-Page-ID")
                    rows.append((None if page is None else int(page), head["WARC-Target-URI"], length, digest, kind, None if refers is None else int(refers)))
                    if len(rows) == 4096:
                        yield batch_of(rows)
                        rows = []
                if rows:
                    yield batch_of(rows)

    return map_arrow(files.select("name"), read, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long")


def archive_round_trip(pages: DataFrame, least_bytes: int = 0, folder: str | None = None) -> DataFrame:
    """Write all pages, then read the archives back; one row per page, an empty table gives none."""
    spark = pages.sparkSession
    if folder is None:
        folder = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
        gone_at_end(spark, folder)
    files = write_archives(pages, folder, least_bytes)
    files = files.repartition(max(1, files.count()), "name")
    return read_archives(files, folder).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
