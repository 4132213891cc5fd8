"""WARC 1.1 archives compressed with Zstandard and a dictionary: writer and reader.

A file starts with a skippable frame (magic 0x184D2A5D) that holds its dictionary; then every record is one frame of its
own, so a reader can start at any record. Writer tasks train the dictionary on their first records (a bounded number) and
begin a new file after `roll` bytes of payload, so archives keep a bounded size however large a partition is.

Payloads of `least` bytes or more that are equal are stored once: the record with the smallest page_id is a response, the
others are revisits that name it. Equal payloads are found on (SHA-256, length) of all rows with partial aggregation; what a
writer needs, the revisits, comes to it as mapped sorted arrays, so no payload is shuffled.

The reader decodes frame by frame with a bounded buffer and raises on anything malformed: a missing or wrong leading frame,
a cut frame, a wrong version line, missing or repeated headers, a Content-Length that differs from the block, a block or payload
digest that differs, anything after the record. Records of an archive go on as rows with their payload.

Defined results: null html is an empty payload; a null url is written as urn:none; a null page_id is larger than any
other; of repeated rows with the smallest page_id the first in the table is the response; an empty table gives no archives and no
records; other columns are ignored. Row numbers come from the scan: pages must give the same rows in the same order
when read again, as tables do.
"""

from __future__ import annotations

import hashlib
import json
import uuid
from collections.abc import Iterator
from urllib.parse import quote

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubefind.llm.shared import SortedArrays, as_bytes, file_system, new_folder, put_file, small_batches, stored

# fixed values of the formats
VERSION = b"WARC/1.1"
DICTIONARY_MAGIC = 0x184D2A5D
FRAME_MAGIC = b"\x28\xb5\x2f\xfd"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
HTTP_HEAD = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
REQUIRED = ("WARC-Type", "WARC-Record-ID", "WARC-Date", "Content-Length", "WARC-Target-URI", "WARC-Payload-Digest", "WARC-Block-Digest")

TRAIN_RECORDS, TRAIN_BYTES, DICTIONARY_BYTES = 400, 2 << 20, 32 << 10


class WarcError(ValueError):
    pass


def record(kind: str, number: str, url: str | None, page: object, payload: bytes, original: str | None = None, date: str = "2026-01-01T00:00:00Z") -> bytes:
    """One record. number and original name this row's and the original's record."""
    block = HTTP_HEAD + payload if kind == "response" else HTTP_HEAD
    head = {
        "WARC-Type": kind,
        "WARC-Record-ID": f"<urn:record:{number}>",
        "WARC-Date": date,
        "WARC-Target-URI": quote(url, safe="!#$%&'()*+,/:;=?@[]~") if url else "urn:none",
        "WARC-Payload-Digest": "sha256:" + hashlib.sha256(payload).hexdigest(),
        "WARC-Block-Digest": "sha256:" + hashlib.sha256(block).hexdigest(),
        "WARC-Payload-Length": str(len(payload)),
        "WARC-Page-Key": json.dumps(page),
        "Content-Type": "application/http;msgtype=response",
        "Content-Length": str(len(block)),
    }
    if original is not None:
        head["WARC-Refers-To"] = f"<urn:record:{original}>"
        head["WARC-Profile"] = REVISIT_PROFILE
    lines = "".join(f"{k}: {v}\r\n" for k, v in head.items())
    return VERSION + b"\r\n" + lines.encode() + b"\r\n" + block + b"\r\n\r\n"


def parse(data: bytes) -> dict:
    """Headers and payload of one record, validated."""
    head, gap, rest = data.partition(b"\r\n\r\n")
    lines = head.split(b"\r\n")
    if not gap or lines[0] != VERSION:
        raise WarcError(f"no {VERSION.decode()} record: {lines[0][:40]!r}")
    fields: dict[str, str] = {}
    for line in lines[1:]:
        name, colon, value = line.decode().partition(":")
        if not colon or not name or name.strip() != name or name in fields:
            raise WarcError(f"malformed or repeated header {line[:80]!r}")
        fields[name] = value.strip()
    if missing := [k for k in REQUIRED if k not in fields]:
        raise WarcError(f"missing headers {missing}")
    if not fields["Content-Length"].isdigit() or int(fields["Content-Length"]) != len(rest) - 4 or rest[-4:] != b"\r\n\r\n":
        raise WarcError(f"Content-Length {fields['Content-Length']} but {len(rest) - 4} bytes before the end mark")
    block = rest[:-4]
    if fields["WARC-Block-Digest"] != "sha256:" + hashlib.sha256(block).hexdigest():
        raise WarcError("block digest differs")
    kind = fields["WARC-Type"]
    payload = block.partition(b"\r\n\r\n")[2]
    if kind == "response":
        if fields["WARC-Payload-Digest"] != "sha256:" + hashlib.sha256(payload).hexdigest():
            raise WarcError("payload digest differs")
        if int(fields.get("WARC-Payload-Length", len(payload))) != len(payload):
            raise WarcError("payload length differs")
    elif kind == "revisit":
        if "WARC-Refers-To" not in fields or payload or fields.get("WARC-Profile") != REVISIT_PROFILE:
            raise WarcError("a revisit names its original and carries no payload")
    else:
        raise WarcError(f"unknown record type {kind}")
    return fields | {"payload": payload}


class ArchiveWriter:
    """Collects records and writes files name-0, name-1, ... into a folder."""

    def __init__(self, folder: str, roll: int):
        self.folder, self.roll, self.name = folder, roll, uuid.uuid4().hex
        self.waiting: list[bytes] = []
        self.parts: list[bytes] = []
        self.packer = None
        self.size = self.held = self.count = 0
        self.files: list[tuple[str, int]] = []

    def add(self, data: bytes) -> None:
        self.count += 1
        self.size += len(data)
        if self.packer is None:
            self.waiting.append(data)
            self.held += len(data)
            if len(self.waiting) >= TRAIN_RECORDS or self.held >= TRAIN_BYTES:
                self.start()
        else:
            self.parts.append(self.packer.compress(data))
        if self.size >= self.roll:
            self.finish()

    def start(self) -> None:
        try:
            words = zstandard.train_dictionary(DICTIONARY_BYTES, [x[:20_000] for x in self.waiting]).as_bytes()
        except zstandard.ZstdError:  # too few or too short samples: their own start serves as raw content
            words = self.waiting[0][:1024].ljust(8, b" ")
        dictionary = zstandard.ZstdCompressionDict(words)
        self.packer = zstandard.ZstdCompressor(level=3, dict_data=dictionary, write_checksum=True, write_content_size=True)
        self.parts = [DICTIONARY_MAGIC.to_bytes(4, "little") + len(words).to_bytes(4, "little") + words]
        self.parts += [self.packer.compress(x) for x in self.waiting]
        self.waiting = []

    def finish(self) -> None:
        if self.count:
            if self.packer is None:
                self.start()
            name = f"{self.name}-{len(self.files)}.warc.zst"
            put_file(self.folder, name, *self.parts)
            self.files.append((name, self.count))
        self.packer, self.parts, self.waiting = None, [], []
        self.size = self.held = self.count = 0


def read_archive(stream, chunk: int = 1 << 16) -> Iterator[dict]:
    """Records of an open archive, each with its offset in the file. Holds one record and one chunk at a time."""
    head = stream.read(8)
    if len(head) < 8 or int.from_bytes(head[:4], "little") != DICTIONARY_MAGIC:
        raise WarcError("no leading dictionary frame")
    n = int.from_bytes(head[4:], "little")
    words = stream.read(n)
    if len(words) != n:
        raise WarcError("the dictionary frame is cut")
    if words[:4] == FRAME_MAGIC:  # the dictionary may itself be compressed
        words = zstandard.ZstdDecompressor().decompress(words)
    reader = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(words))
    at, rest = 8 + n, b""
    while rest := rest or stream.read(chunk):
        frame, out, used = reader.decompressobj(), [], 0
        while True:
            used += len(rest)
            try:
                out.append(frame.decompress(rest))
            except zstandard.ZstdError as e:
                raise WarcError(f"bad frame at {at}: {e}") from e
            if frame.eof:
                rest = frame.unused_data
                used -= len(rest)
                break
            rest = stream.read(chunk)
            if not rest:
                raise WarcError(f"the frame at {at} is cut")
        try:
            yield parse(b"".join(out)) | {"offset": at}
        except WarcError as e:
            raise WarcError(f"record at {at}: {e}") from e
        at += used


def _write(folder: str, revisits: SortedArrays, roll: int):
    import numpy as np

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer = ArchiveWriter(folder, roll)
        for batch in small_batches(batches, "html"):
            hit, first = revisits.find(batch.column("key").to_numpy().view(np.uint64))
            columns = (batch.column(c).to_pylist() for c in ("row_id", "page_id", "url", "html"))
            for k, (row, page, url, html) in enumerate(zip(*columns)):
                original = str(first[k, 0]) if hit[k] else None
                writer.add(record("revisit" if original else "response", str(row), url, page, html, original))
        writer.finish()
        if writer.files:
            yield pa.RecordBatch.from_arrays([pa.array([n for n, _ in writer.files]), pa.array([c for _, c in writer.files], pa.int64())], names=["name", "records"])

    return run


def write_archives(pages: DataFrame, least: int = 100, roll: int = 64 << 20) -> tuple[str, DataFrame]:
    """Writes page_id, url, html rows; returns (folder, table of its files: name, records)."""
    folder = new_folder(pages.sparkSession, "warc")
    rows = pages.select("page_id", "url", F.monotonically_increasing_id().alias("row_id"), as_bytes("html").alias("html"))
    rows = rows.withColumn("key", F.xxhash64("row_id"))
    facts = rows.where(F.octet_length("html") >= least).select("page_id", "row_id", "key", F.unhex(F.sha2("html", 256)).alias("digest"), F.octet_length("html").alias("n"))
    first = F.min(F.struct(F.col("page_id").isNull().alias("none"), "page_id", "row_id")).alias("first")
    again = facts.groupBy("digest", "n").agg(first, F.count("*").alias("times")).where("times > 1").select("digest", "n", F.col("first.row_id").alias("original"))
    others = facts.join(again, ["digest", "n"]).where("row_id <> original").select("key", "original")
    revisits = SortedArrays.write(others, "key", "original")
    files = rows.mapInArrow(_write(folder, revisits, roll), "name string, records long")
    return folder, stored(files, "warc-files")


RECORD = "file string, offset long, record_id string, record_type string, page_key string, url string, payload_digest string, payload_bytes long, original string, payload binary"


def _read(folder: str):
    def row(name: str, r: dict) -> tuple:
        return name, r["offset"], r["WARC-Record-ID"], r["WARC-Type"], r.get("WARC-Page-Key"), r["WARC-Target-URI"], r["WARC-Payload-Digest"].removeprefix("sha256:"), int(r.get("WARC-Payload-Length", len(r["payload"]))), r.get("WARC-Refers-To"), r["payload"]

    kinds = [pa.string(), pa.int64(), *[pa.string()] * 5, pa.int64(), pa.string(), pa.binary()]
    names = [x.split()[0] for x in RECORD.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, base = file_system(folder)
        for batch in batches:
            for name, records in zip(batch.column("name").to_pylist(), batch.column("records").to_pylist()):
                rows, held, count = [], 0, 0
                with files.open_input_stream(f"{base}/{name}", compression=None) as stream:
                    for r in read_archive(stream):
                        rows.append(row(name, r))
                        count += 1
                        held += len(r["payload"])
                        if held > 4 << 20 or len(rows) >= 2000:
                            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)
                            rows, held = [], 0
                if count != records:
                    raise WarcError(f"{name} has {count} records, {records} were written")
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)

    return run


def read_archives(folder: str, files: DataFrame) -> DataFrame:
    """All records of the folder's files, one row each, payload included (empty for revisits). Archives are dealt in turn, so
    that as many tasks read as there are archives."""
    return files.repartition(max(1, files.count())).mapInArrow(_read(folder), RECORD)


def round_trip(pages: DataFrame, least: int = 100) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of every record read back."""
    folder, files = write_archives(pages, least)
    kind = pages.schema["page_id"].dataType.simpleString()
    page = F.from_json(F.concat(F.lit('{"v":'), F.col("page_key"), F.lit("}")), f"v {kind}")["v"].alias("page_id")
    read = read_archives(folder, files).select("record_id", "original", page, "payload_bytes", "payload_digest", "record_type")
    read = stored(read, "warc-records")
    origin = read.where("record_type = 'response'").select(F.col("record_id").alias("original"), F.col("page_id").alias("refers_to"), F.col("payload_digest").alias("digest"), F.col("payload_bytes").alias("n"))
    seen = read.where("record_type = 'revisit'").join(origin, "original", "left")
    wrong = (F.col("digest").isNull()) | (F.col("digest") != F.col("payload_digest")) | (F.col("n") != F.col("payload_bytes"))
    seen = seen.withColumn("refers_to", F.when(wrong, F.raise_error(F.concat(F.lit("revisit without its original: "), "record_id"))).otherwise(F.col("refers_to")))
    columns = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    plain = read.where("record_type = 'response'").withColumn("refers_to", F.lit(None).cast(kind))
    return plain.select(columns).unionByName(seen.select(columns))
