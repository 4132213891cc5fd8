"""Exact dedup of texts (white space aside) by content-defined chunk recipes.

A text without white space is cut where a hash of the last eight bytes is zero in its top bits (chunks of 2 KB on
average, 64 KB at most), so an edit moves the cuts near it alone. Its recipe is the ordered list of its chunks'
64-bit hashes and lengths. Chunks that occur once are identified by that; the bytes of those that occur again are sent
once a task and compared, which verifies the identifier (chunks whose bytes differ under one hash are marked, and only
the digest of the whole text tells their documents apart). Documents are equal when their ordered identifier lists are,
with the digest as last word. Recipes are grouped with partial aggregation, so a group of copies of any size costs a
row a task; long texts are never moved, and a repeated chunk once.

Row numbers come from the scan: docs must give the same rows in the same order when read again, as tables do.

Defined results: null text is empty; all texts without other characters than white space are equal; of repeated rows
the first in the table stays; a null doc_id comes after all others; an empty table gives no rows; other columns are
ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from cubefind.llm.shared import WHITE, SortedArrays, as_bytes, raw_bytes, small_batches, stored

MEAN_BITS, LONGEST = 11, 1 << 16
_MULTIPLIER = np.uint64(0x9FB21C651E98DF25)


def cut_points(data: bytes) -> list[int]:
    """Ends of the chunks."""
    n = len(data)
    if not n:
        return []
    ends = [n]
    if n > 8:
        words = np.ndarray(n - 7, "<u8", data, strides=(1,))
        ends = (np.flatnonzero((words * _MULTIPLIER) >> np.uint64(64 - MEAN_BITS) == 0) + 8).tolist()
        if not ends or ends[-1] != n:
            ends.append(n)
    out, start = [], 0
    for end in ends:
        while end - start > LONGEST:
            start += LONGEST
            out.append(start)
        out.append(end)
        start = end
    return out


def chunks(data: bytes) -> Iterator[tuple[int, bytes]]:
    start = 0
    for end in cut_points(data):
        part = data[start:end]
        yield xxh64_intdigest(part, len(part)), part
        start = end


def _recipes(id_type: pa.DataType):
    names = ["doc_id", "row_id", "n_chars", "digest", "recipe"]
    kinds = [id_type, pa.int64(), pa.int64(), pa.binary(), pa.binary()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, "text"):
            data, at = raw_bytes(batch.column("text"))
            points = np.concatenate(([0], np.cumsum(data & 0xC0 != 0x80)))[at]
            digests, recipes = [], []
            for text in batch.column("text").to_pylist():
                text = text.translate(None, WHITE)
                digests.append(hashlib.sha256(text).digest())
                parts = [(h, len(p)) for h, p in chunks(text)]
                recipes.append(np.array(parts, np.uint64).tobytes())
            columns = [batch.column("doc_id").cast(id_type), batch.column("row_id"), np.diff(points), digests, recipes]
            yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, k) for c, k in zip(columns, kinds)], names=names)

    return run


def _recipe_chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        keys = [np.frombuffer(r, np.uint64).reshape(-1, 2)[:, 0] for r in batch.column("recipe").to_pylist()]
        keys, n = np.unique(np.concatenate(keys), return_counts=True) if keys else (np.empty(0, np.uint64), np.empty(0, np.int64))
        yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n)], names=["key", "n"])


def _repeated_bytes(repeated: SortedArrays):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sent: dict[int, bytes] = {}
        held = 0
        for batch in small_batches(batches, "text"):
            found = [c for text in batch.column("text").to_pylist() for c in chunks(text.translate(None, WHITE))]
            if not found:
                continue
            hit, _ = repeated.find(np.array([h for h, _ in found], np.uint64))
            out = []
            for i in np.flatnonzero(hit):
                key, part = found[i]
                if sent.get(key) != part:
                    out.append((key, part))
                    if held < 32 << 20:  # what is forgotten is sent again, which changes no result
                        sent[key] = part
                        held += len(part)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.array([k for k, _ in out], np.uint64).view(np.int64)), pa.array([p for _, p in out], pa.binary())], names=["key", "part"])

    return run


def _marked(differ: SortedArrays):
    """Whether a recipe names a chunk hash under which bytes differ."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            flags = [bool(differ.find(np.frombuffer(r, np.uint64).reshape(-1, 2)[:, 0])[0].any()) if len(r) else False for r in batch.column("recipe").to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(flags, pa.bool_())], names=[*batch.schema.names, "unverified"])

    return run


def equal_texts(docs: DataFrame) -> DataFrame:
    """doc_id, row_id, keep_id, keep_row, group_size, kept, n_chunks, text_sha256 for every row."""
    from pyspark.sql.pandas.types import to_arrow_type

    kind = docs.schema["doc_id"].dataType
    rows = docs.select("doc_id", F.monotonically_increasing_id().alias("row_id"), as_bytes().alias("text"))
    schema = f"doc_id {kind.simpleString()}, row_id long, n_chars long, digest binary, recipe binary"
    recipes = stored(rows.mapInArrow(_recipes(to_arrow_type(kind)), schema), "recipes")
    again = recipes.select("recipe").mapInArrow(_recipe_chunks, "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).where("n > 1")
    repeated = SortedArrays.write(again, "key", "n")
    sent = rows.select("text").mapInArrow(_repeated_bytes(repeated), "key long, part binary")
    differ = sent.groupBy("key").agg(F.min("part").alias("a"), F.max("part").alias("b")).where("a <> b")
    clash = SortedArrays.write(differ.select("key"), "key")
    if clash.present:
        recipes = recipes.mapInArrow(_marked(clash), schema + ", unverified boolean")
        listed = F.struct("recipe", F.when(F.col("unverified"), F.col("digest")).alias("tie"))
    else:
        listed = F.struct("recipe", F.lit(None).cast("binary").alias("tie"))
    recipes = recipes.withColumn("list", listed)
    best = F.min(F.struct((-F.col("n_chars")).alias("n"), F.col("doc_id").isNull().alias("none"), "doc_id", "row_id")).alias("best")
    groups = recipes.groupBy("list").agg(best, F.count("*").alias("group_size"))
    groups = groups.select("list", F.col("best.doc_id").alias("keep_id"), F.col("best.row_id").alias("keep_row"), "group_size")
    groups = stored(groups, "recipe-groups")  # so that the join below is one that Spark may split where a list is hot
    return recipes.join(groups, "list").select(
        "doc_id", "row_id", "keep_id", "keep_row", "group_size", (F.col("row_id") == F.col("keep_row")).alias("kept"),
        (F.octet_length("recipe") / 16).cast("long").alias("n_chunks"), F.lower(F.hex("digest")).alias("text_sha256"),
    )
