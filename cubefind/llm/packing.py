"""Harmonic packing of tokenised documents into fixed-capacity sequences.

Lengths fall into reciprocal-capacity classes: class k holds pieces of floor(capacity / k) tokens, and a bin of that
class always takes the same number of them. A document is cut into full sequences, and its rest greedily into the
longest class lengths that fit, so that pieces meet their class's length exactly and a full bin wastes fewer tokens
than it holds pieces. Bins are numbered independently in each (class, salt) group and shifted by that group's
offset; only pieces of the last, unfilled bin of each class remain. There are at most sum(count - 1) of those over
about 2 * sqrt(capacity) classes whatever the input (under 10,000 at 2048), and one task packs them first-fit
decreasing.

Tokenisation: a token of this kind of tokenizer never spans white space, so a first scan gathers the distinct stretches
without it, each is encoded once, and a second scan looks the ids up by 64-bit hash in sorted arrays that workers map
(two stretches share a hash with a chance of 1e-5 at 2e7 distinct ones).

Defined results: null text is empty and gives one piece with the end id alone; repeated rows and repeated ids are
packed once each; a null doc_id is kept; an empty table gives no pieces; other columns are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cubefind.llm.shared import PrefixHash, as_bytes, map_array, new_folder, put_file, raw_bytes, shard_of, small_batches, stored, word_spans

PIECES = "doc_id {id}, row_id long, start long, length long, ids_crc32 long, doc_tokens long, ids binary"
KEPT = 300_000


def cut(n: int, capacity: int) -> list[int]:
    """Piece lengths of a document of n tokens."""
    lengths = [capacity] * (n // capacity)
    rest = n % capacity
    while rest:
        lengths.append(capacity // (capacity // (rest + 1) + 1))
        rest -= lengths[-1]
    return lengths


def pack_ids(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


def _distinct_words(shards: int):
    def flush(found: dict[int, bytes]) -> pa.RecordBatch:
        keys = np.fromiter(found, np.uint64, len(found))
        order = np.argsort(keys)
        words = list(found.values())
        cuts = np.searchsorted(shard_of(keys[order], shards), np.arange(shards + 1))
        rows = [(s, keys[order[i:j]].tobytes(), b" ".join([words[k] for k in order[i:j].tolist()])) for s, (i, j) in enumerate(zip(cuts, cuts[1:])) if j > i]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), (pa.int32(), pa.binary(), pa.binary()))], names=["shard", "keys", "words"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[int, bytes] = {}
        for batch in small_batches(batches, "text"):
            data, at = raw_bytes(batch.column("text"))
            starts, ends, _ = word_spans(data, at)
            back, keys = pd.factorize(PrefixHash(data).of(starts, ends))
            first = np.empty(len(keys), np.int64)
            first[back[::-1]] = np.arange(len(back))[::-1]
            text = data.tobytes()
            for key, i, j in zip(keys.tolist(), starts[first].tolist(), ends[first].tolist()):
                if key not in found:
                    found[key] = text[i:j]
            if len(found) > KEPT:
                yield flush(found)
                found = {}
        if found:
            yield flush(found)

    return run


@lru_cache(maxsize=1)
def _tokenizer(path: str):
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


def _encode_words(folder: str, path: str):
    """Encodes a shard's words, each once, and writes sorted hashes, where each word's ids start, and all ids."""

    def run(table: pa.Table) -> pa.Table:
        shard = table.column("shard")[0].as_py()
        keys = np.concatenate([np.frombuffer(x, np.uint64) for x in table.column("keys").to_pylist()])
        words = [w for x in table.column("words").to_pylist() for w in x.split(b" ")]
        keys, first = np.unique(keys, return_index=True)
        words = [words[i] for i in first.tolist()]
        tokenizer = _tokenizer(path)
        apart = parted if splits_marks(tokenizer) else lambda w: (w, b"")
        marks = {m: pack_ids(tokenizer.encode(m.decode(), add_special_tokens=False).ids) for m in (b".", b",")} | {b"": b""}
        parts = [apart(w) for w in words]
        cores = list({core for core, _ in parts})
        known = {}
        for at in range(0, len(cores), 5_000):
            some = cores[at : at + 5_000]
            known.update(zip(some, [pack_ids(e.ids) for e in tokenizer.encode_batch_fast([w.decode() for w in some], add_special_tokens=False)]))
        ids = [known[core] + marks[mark] for core, mark in parts]
        put_file(folder, f"{shard}.key", keys)
        put_file(folder, f"{shard}.at", np.concatenate(([0], np.cumsum([len(x) // 4 for x in ids]))))
        put_file(folder, f"{shard}.ids", b"".join(ids))
        return pa.table({"shard": pa.array([shard], pa.int32())})

    return run


def parted(w: bytes) -> tuple[bytes, bytes]:
    """(what to encode, a closing mark): ASCII case never matters, and a comma or full stop after a letter is a token
    of its own."""
    if b"<|" in w:
        return w, b""
    w = w.lower()
    return (w[:-1], w[-1:]) if w[-1:] in (b".", b",") and w[-2:-1].isalpha() else (w, b"")


def splits_marks(tokenizer) -> bool:
    """Whether `parted` holds for a tokenizer, tried on words of every letter: if not, stretches are encoded whole."""
    ids = lambda s: tokenizer.encode(s, add_special_tokens=False).ids
    tried = [a + b for a in "abcdefghijklmnopqrstuvwxyz" for b in ("", "e", "nt", "tion", "7x")]
    return all(ids(w.upper()) == ids(w) == ids(w.title()) and all(ids(w + m) == ids(w) + ids(m) for m in ".," if w[-1].isalpha()) for w in tried)


class Vocabulary:
    """The ids of every stretch without white space, mapped from the shared folder."""

    def __init__(self, folder: str, shards: int, present: list[int]):
        self.folder, self.shards, self.present = folder, shards, present
        self.files: dict[int, tuple[np.ndarray, ...]] = {}

    def __reduce__(self):
        return Vocabulary, (self.folder, self.shards, self.present)

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(how many ids each key has, all of them in order). The keys are sorted and all present."""
        cuts = np.searchsorted(shard_of(keys, self.shards), np.arange(self.shards + 1))
        count, flat = np.empty(len(keys), np.int64), []
        for s in np.flatnonzero(np.diff(cuts)).tolist():
            if s not in self.files:
                self.files[s] = map_array(self.folder, f"{s}.key", np.uint64), map_array(self.folder, f"{s}.at", np.int64), map_array(self.folder, f"{s}.ids", np.uint32)
            have, at, ids = self.files[s]
            place = np.searchsorted(have, keys[cuts[s] : cuts[s + 1]])
            start, n = at[place], at[place + 1] - at[place]
            count[cuts[s] : cuts[s + 1]] = n
            flat.append(ids[np.repeat(start - (np.cumsum(n) - n), n) + np.arange(n.sum())])
        return count, np.concatenate(flat) if flat else np.empty(0, np.uint32)


def vocabulary(texts: DataFrame, path: str) -> Vocabulary:
    """Tokens never span white space, so each distinct stretch without it is encoded once in the whole job."""
    spark = texts.sparkSession
    shards = int(spark.conf.get("spark.sql.shuffle.partitions"))
    folder = new_folder(spark, "tokens")
    words = texts.mapInArrow(_distinct_words(shards), "shard int, keys binary, words binary")
    made = words.groupBy("shard").applyInArrow(_encode_words(folder, path), "shard int").collect()  # one number a shard
    return Vocabulary(folder, shards, sorted(r.shard for r in made))


def encode(texts: pa.Array, vocab: Vocabulary, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """(all ids, where each row's ids start, with the end); each row ends with end_id."""
    data, at = raw_bytes(texts)
    starts, ends, row = word_spans(data, at)
    back, keys = pd.factorize(PrefixHash(data).of(starts, ends))
    order = np.argsort(keys)
    count, flat = vocab.find(keys[order])
    where = np.empty(len(keys), np.int64)
    where[order] = np.cumsum(count) - count
    sizes = np.empty(len(keys), np.int64)
    sizes[order] = count
    n = sizes[back]
    source = np.repeat(where[back] - (np.cumsum(n) - n), n)
    out = np.full(int(n.sum()) + len(texts), end_id, "<u4")
    within = np.arange(len(source))
    out[within + np.repeat(row, n)] = flat[source + within]
    sizes = np.bincount(row, weights=n, minlength=len(texts)).astype(np.int64) + 1
    return out, np.concatenate(([0], np.cumsum(sizes)))


def _tokenise(vocab: Vocabulary, capacity: int, end_id: int, id_type: pa.DataType):
    kinds = [id_type, *[pa.int64()] * 5, pa.binary()]
    names = ["doc_id", "row_id", "start", "length", "ids_crc32", "doc_tokens", "ids"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, "text"):
            rows = []
            ids, at = encode(batch.column("text"), vocab, end_id)
            raw = ids.tobytes()
            for doc, row, low, high in zip(batch.column("doc_id").to_pylist(), batch.column("row_id").to_pylist(), at.tolist(), at[1:].tolist()):
                start = 0
                for length in cut(high - low, capacity):
                    part = raw[4 * (low + start) : 4 * (low + start + length)]
                    rows.append((doc, row, start, length, zlib.crc32(part), high - low, part))
                    start += length
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)

    return run


def first_fit_decreasing(pieces: pa.Table, capacity: int) -> pa.Table:
    """Adds sequence_id and offset. The number of pieces is bounded by the capacity alone (see above)."""
    pieces = pieces.sort_by([("length", "descending"), ("row_id", "ascending"), ("start", "ascending")])
    room: list[int] = []
    bins, offsets = [], []
    first = pieces["after"][0].as_py()
    for length in pieces["length"].to_pylist():
        b = next((i for i, r in enumerate(room) if r >= length), len(room))
        if b == len(room):
            room.append(capacity)
        bins.append(first + b)
        offsets.append(capacity - room[b])
        room[b] -= length
    pieces = pieces.append_column("sequence_id", pa.array(bins, pa.int64()))
    return pieces.append_column("offset", pa.array(offsets, pa.int64())).drop_columns(["after"])


@dataclass
class Packed:
    """assignment: one row per piece with its sequence and offset; pieces: the same pieces with their ids."""

    assignment: DataFrame
    pieces: DataFrame
    capacity: int

    def sequences(self, pad_id: int = 0) -> DataFrame:
        """sequence_id, ids (array of capacity ids, padded)."""
        ids = F.udf(lambda b: [int.from_bytes(b[i : i + 4], "little") for i in range(0, len(b), 4)], "array<int>")
        joined = self.assignment.join(self.pieces.select("row_id", "start", "ids"), ["row_id", "start"])
        rows = joined.groupBy("sequence_id").agg(F.array_sort(F.collect_list(F.struct("offset", "ids"))).alias("p"))
        flat = ids(F.aggregate("p", F.lit(b"").cast("binary"), lambda a, x: F.concat(a, x["ids"])))
        return rows.select("sequence_id", F.concat(flat, F.array_repeat(F.lit(pad_id), F.lit(self.capacity) - F.size(flat))).alias("ids"))


def pack(docs: DataFrame, tokenizer_path: str, capacity: int = 2048, end_id: int = 1, salts: int | None = None) -> Packed:
    """salts: groups a class is numbered in, by default one for every 2**20 pieces, from 64 to 4,096."""
    id_type = docs.schema["doc_id"].dataType.simpleString()
    rows = docs.select("doc_id", F.monotonically_increasing_id().alias("row_id"), as_bytes().alias("text"))
    from pyspark.sql.pandas.types import to_arrow_type

    run = _tokenise(vocabulary(rows.select("text"), tokenizer_path), capacity, end_id, to_arrow_type(docs.schema["doc_id"].dataType))
    pieces = stored(rows.mapInArrow(run, PIECES.format(id=id_type)), "pack-pieces")
    salts = salts or min(4096, max(64, pieces.count() >> 20))
    narrow = pieces.drop("ids").withColumn("salt", F.pmod(F.xxhash64("row_id", "start"), F.lit(salts)))
    count = F.floor(F.lit(capacity) / F.col("length"))

    # at most classes * salts rows
    groups = narrow.groupBy("length", "salt").agg(F.count("*").alias("n"))
    before = W.partitionBy("length").orderBy("salt").rowsBetween(W.unboundedPreceding, -1)
    groups = groups.withColumn("shift", F.coalesce(F.sum("n").over(before), F.lit(0))).withColumn("total", F.sum("n").over(W.partitionBy("length")))
    classes = groups.groupBy("length").agg(F.max("total").alias("total")).withColumn("full", F.floor(F.col("total") / count))
    below = W.orderBy(F.desc("length")).rowsBetween(W.unboundedPreceding, -1)
    classes = classes.withColumn("first_bin", F.coalesce(F.sum("full").over(below), F.lit(0)))
    classes = classes.withColumn("after", F.sum("full").over(W.partitionBy()))
    groups = groups.drop("total").join(F.broadcast(classes.drop("total")), "length")

    local = F.row_number().over(W.partitionBy("length", "salt").orderBy("row_id", "start"))
    ranked = narrow.withColumn("local", local).join(F.broadcast(groups.drop("n")), ["length", "salt"])
    ranked = ranked.withColumn("rank", F.col("local") - 1 + F.col("shift")).withColumn("bin", F.floor(F.col("rank") / count))
    names = ["doc_id", "row_id", "start", "length", "ids_crc32", "doc_tokens"]
    full = ranked.where("bin < full").select(*names, (F.col("first_bin") + F.col("bin")).alias("sequence_id"), ((F.col("rank") % count) * F.col("length")).alias("offset"))
    schema = f"doc_id {id_type}, row_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    rest = ranked.where("bin >= full").select(*names, "after")
    rest = rest.groupBy("after").applyInArrow(lambda t: first_fit_decreasing(t, capacity), schema)
    out = full.unionByName(rest).select(*names, F.col("sequence_id").cast("long"), F.col("offset").cast("long"))
    return Packed(out, pieces, capacity)
