"""Line dedup by content-defined chunks of lines.

A line of at least 16 bytes between its outer white space is a chunk of its own, so a repeated passage of such lines
goes whatever stands round it. Runs of shorter lines, which mean little alone, are cut after about every third line, by
the hash of the line itself, once a chunk has two. A chunk of one such line or of several lines with words in them that
occurs again anywhere (same document included) is removed but for its first occurrence, by doc_id, then position.
Occurrences are counted on 64-bit hashes with partial aggregation; the bytes of repeated chunks are then sent once a
task and compared, and a hash under which bytes differ removes nothing. The text itself is never shuffled.

Only whole lines go: a passage inside a longer line stays, as does a single short line, and of repeated runs of short
lines the two ends may stay.

Row numbers come from the scan: docs must give the same rows in the same order when read again, as tables do.

Defined results: null text stays null (no lines); empty text stays; a document whose chunks are all repeated keeps its
row with what is left; of repeated rows the first in the table keeps its lines; a null doc_id comes after all others; an
empty table gives no rows; other columns are passed on as they are.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from cubefind.llm.shared import SortedArrays, as_bytes, small_batches, stored

LEAST_LINES, EVERY, LONGEST, ALONE = 2, 3, 200, 16


def chunk_ends(lines: list[bytes]) -> list[int]:
    """Line numbers past each chunk's last line."""
    out, start = [], 0
    for at, line in enumerate(lines):
        if len(line) >= ALONE and len(line.strip()) >= ALONE:
            if at > start:
                out.append(at)
            out.append(at + 1)
            start = at + 1
        elif (n := at + 1 - start) >= LONGEST or n >= LEAST_LINES and xxh64_intdigest(line, 3) % EVERY == 0:
            out.append(at + 1)
            start = at + 1
    if start < len(lines):
        out.append(len(lines))
    return out


def line_chunks(text: bytes) -> list[tuple[int, int, int, bytes]]:
    """(hash, first line, line past the last, bytes) of each chunk; hash 0: one short line, or no words."""
    lines = text.split(b"\n")
    out, start = [], 0
    for end in chunk_ends(lines):
        part = lines[start] if end - start == 1 else b"\n".join(lines[start:end])
        counts = len(part.strip()) >= ALONE if end - start < LEAST_LINES else not part.isspace() and part
        out.append((xxh64_intdigest(part, 11) or 1 if counts else 0, start, end, part))
        start = end
    return out


def _references(id_type: pa.DataType):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, "text"):
            rows = [(d, r, c[1], c[0]) for d, r, t in zip(*(batch.column(k).to_pylist() for k in ("doc_id", "row_id", "text"))) for c in line_chunks(t) if c[0]]
            if rows:
                doc, row, line, key = zip(*rows)
                yield pa.RecordBatch.from_arrays([pa.array(doc, id_type), pa.array(row, pa.int64()), pa.array(line, pa.int64()), pa.array(np.array(key, np.uint64).view(np.int64))], names=["doc_id", "row_id", "line", "key"])

    return run


def _bytes_of(repeated: SortedArrays):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sent: dict[int, bytes] = {}
        held = 0
        for batch in small_batches(batches, "text"):
            found = [c for t in batch.column("text").to_pylist() for c in line_chunks(t) if c[0]]
            if not found:
                continue
            hit, _ = repeated.find(np.array([c[0] for c in found], np.uint64))
            out = []
            for i in np.flatnonzero(hit):
                key, part = found[i][0], found[i][3]
                if sent.get(key) != part:
                    out.append((key, part))
                    if held < 32 << 20:  # what is forgotten is sent again, which changes no result
                        sent[key] = part
                        held += len(part)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.array([k for k, _ in out], np.uint64).view(np.int64)), pa.array([p for _, p in out], pa.binary())], names=["key", "part"])

    return run


def _remove(verified: SortedArrays):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, "text_bytes"):
            texts = [line_chunks(t) for t in batch.column("text_bytes").to_pylist()]
            keys = np.array([c[0] for t in texts for c in t], np.uint64)
            hit, first = verified.find(keys)
            hit &= keys != 0
            at, kept, lines, gone = 0, [], [], []
            for row, null, parts in zip(batch.column("row_id").to_pylist(), batch.column("was_null").to_pylist(), texts):
                stay, n = [], 0
                for k, (_, start, end, part) in enumerate(parts, at):
                    if hit[k] and (first[k, 0], first[k, 1]) != (row, start):
                        n += end - start
                    else:
                        stay.append(part)
                at += len(parts)
                kept.append(None if null else b"\n".join(stay).decode())
                lines.append(0 if null else parts[-1][2])
                gone.append(n)
            rest = {c: batch.column(c) for c in batch.schema.names if c not in ("row_id", "was_null", "text_bytes")}
            new = {"text_kept": pa.array(kept, pa.string()), "lines_seen": pa.array(lines, pa.int64()), "lines_removed": pa.array(gone, pa.int64())}
            yield pa.RecordBatch.from_arrays([*rest.values(), *new.values()], names=[*rest, *new])

    return run


def remove_repeated_lines(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """The columns of docs, text without repeated chunks, then lines_seen and lines_removed."""
    from pyspark.sql.pandas.types import to_arrow_type

    columns = [f"c{i}" for i in range(len(docs.columns))]
    plain = docs.toDF(*columns)
    at = {name: columns[i] for i, name in reversed(list(enumerate(docs.columns)))}
    text, doc_id = at[text_column], at[id_column]
    plain = plain.withColumn("row_id", F.monotonically_increasing_id())
    kind = plain.schema[doc_id].dataType
    rows = plain.select(F.col(doc_id).alias("doc_id"), "row_id", as_bytes(text).alias("text"))
    refs = rows.mapInArrow(_references(to_arrow_type(kind)), f"doc_id {kind.simpleString()}, row_id long, line long, key long")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row_id", "line")).alias("first")
    again = stored(refs.groupBy("key").agg(first, F.count("*").alias("n")).where("n > 1").select("key", "first.row_id", "first.line"), "line-chunks")
    repeated = SortedArrays.write(again, "key", "row_id", "line")
    sent = rows.select("text").mapInArrow(_bytes_of(repeated), "key long, part binary")
    same = sent.groupBy("key").agg(F.min("part").alias("a"), F.max("part").alias("b")).where("a = b").select("key")
    verified = SortedArrays.write(again.join(same, "key"), "key", "row_id", "line")

    rest = [c for c in columns if c != text]
    whole = plain.select(*rest, "row_id", F.col(text).isNull().alias("was_null"), as_bytes(text).alias("text_bytes"))
    schema = whole.select(*rest).schema.add("text_kept", "string").add("lines_seen", "long").add("lines_removed", "long")
    out = whole.mapInArrow(_remove(verified), schema)
    return out.select(*(F.col("text_kept" if c == text else c).alias(name) for c, name in zip(columns, docs.columns)), "lines_seen", "lines_removed")
