"""Shared-folder tables, and byte-level access to Arrow text columns, for the operators of this folder.

Whatever must outlive a stage goes to the folder that ``spark.checkpoint.dir`` names, which the driver and all
executors see. It is written by Spark (tables) or by a worker under an attempt-unique name that is renamed when
complete (files), so a lost executor or a second attempt leaves no half-written data behind.
"""

from __future__ import annotations

import ctypes
import mmap
import os
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

WHITE = b" \t\n\x0b\x0c\r"


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; where that is unset a new temporary one, on a local master alone."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        found = spark.sparkContext.getCheckpointDir()
        if not found:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            found = "file://" + tempfile.mkdtemp(prefix="cubefind-")
            spark.sparkContext.setCheckpointDir(found)
    return found if "://" in found or found.startswith("file:") else "file://" + os.path.abspath(found)


_MADE: list[str] = []


def new_folder(spark: SparkSession, what: str) -> str:
    _MADE.append(f"{shared_dir(spark).rstrip('/')}/{what}-{uuid.uuid4().hex}")
    return _MADE[-1]


def drop_intermediate(spark: SparkSession) -> int:
    """Deletes what this driver's operators have put into the shared folder: for use once their results are written
    elsewhere. Returns the number of folders."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    n = 0
    while _MADE:
        path = jvm.org.apache.hadoop.fs.Path(_MADE.pop())
        n += path.getFileSystem(conf).delete(path, True)
    return n


def stored(df: DataFrame, what: str) -> DataFrame:
    """The rows of df from a Parquet table in the shared folder: cuts lineage, survives lost executors, prunes columns."""
    path = new_folder(df.sparkSession, what)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def file_system(folder: str):
    """(pyarrow file system, path in it) of a shared folder, for workers that write or map files themselves."""
    from pyarrow import fs

    if folder.startswith("file:"):
        return fs.LocalFileSystem(), "/" + folder[5:].lstrip("/")
    return fs.FileSystem.from_uri(folder)


def put_file(folder: str, name: str, *parts) -> None:
    """Writes the buffers as one file, complete or not at all."""
    files, base = file_system(folder)
    files.create_dir(base, recursive=True)
    draft = f"{base}/.{name}.{uuid.uuid4().hex}"
    with files.open_output_stream(draft, compression=None) as out:
        for part in parts:
            out.write(part)
    files.move(draft, f"{base}/{name}")


def map_array(folder: str, name: str, dtype) -> np.ndarray:
    """A numpy array over a file of the shared folder: memory-mapped where the folder is mounted, else read."""
    files, path = file_system(f"{folder}/{name}")
    if files.type_name == "local":
        with open(path, "rb") as src:  # no file handle stays open: a worker may map many thousand shards
            return np.frombuffer(mmap.mmap(src.fileno(), 0, access=mmap.ACCESS_READ, trackfd=False), dtype) if os.fstat(src.fileno()).st_size else np.empty(0, dtype)
    with files.open_input_file(path) as src:
        return np.frombuffer(src.read(), dtype=dtype)


def as_bytes(column: str = "text"):
    """UTF-8 bytes of a text column, null as empty."""
    return F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")


def give_back() -> None:
    """Returns freed memory to the system: workers are reused, and what one stage needed would count in the next."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # not a GNU C library
        pass


def small_batches(batches, column: str, most: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts Arrow batches so that one holds `most` bytes of the column, or one row if that is longer."""
    try:
        yield from _slices(batches, column, most)
    finally:
        give_back()


def _slices(batches, column: str, most: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        ends = offsets_of(batch.column(column))[1:]
        at, n = 0, batch.num_rows
        while at < n:
            base = ends[at - 1] if at else offsets_of(batch.column(column))[0]
            to = max(at + 1, int(np.searchsorted(ends, base + most, "right")))
            yield batch.slice(at, to - at)
            at = to


def offsets_of(array: pa.Array) -> np.ndarray:
    wide = pa.types.is_large_binary(array.type) or pa.types.is_large_string(array.type)
    raw = np.frombuffer(array.buffers()[1], np.int64 if wide else np.int32)
    return raw[array.offset : array.offset + len(array) + 1].astype(np.int64)


def raw_bytes(array: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(all bytes of a binary array as uint8, where each row starts, with the end): no copies."""
    at = offsets_of(array)
    data = array.buffers()[2]
    data = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    return data[at[0] : at[-1]], at - at[0]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words with good avalanche (two multiply-xorshift rounds)."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


class PrefixHash:
    """Polynomial hash of any byte range of a buffer in constant time: sum of b[i] * base**i modulo 2**64, shifted
    to a common origin by the inverse power. Bytes are first sent through a random table so that runs differ."""

    BASE = 0x9E3779B97F4A7C15 | 1

    def __init__(self, data: np.ndarray, seed: int = 1):
        n = len(data)
        table = np.random.default_rng(seed).integers(1, 2**63, 256, dtype=np.uint64)
        self.up = self.powers(self.BASE, n + 1)
        self.down = self.powers(pow(self.BASE, -1, 2**64), n + 1)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(table[data] * self.up[:n], out=self.sums[1:])

    @staticmethod
    def powers(base: int, n: int) -> np.ndarray:
        kept = PrefixHash.known.get(base)
        if kept is None or len(kept) < n:
            size = 1 << max(16, (n - 1).bit_length())
            kept = np.empty(size, np.uint64)
            kept[0], have, step = 1, 1, base
            while have < size:
                kept[have : 2 * have] = kept[:have] * np.uint64(step)
                have, step = 2 * have, step * step % 2**64
            if size <= PrefixHash.KEPT:  # those of a very long text go with it
                PrefixHash.known[base] = kept
        return kept[:n]

    KEPT = 1 << 21

    known: dict[int, np.ndarray] = {}

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.down[start] + (end - start).astype(np.uint64))


def shard_of(keys: np.ndarray, shards: int) -> np.ndarray:
    """Hash ranges: shard s holds the s-th of `shards` equal parts of the 64-bit keys."""
    return ((keys >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32)).astype(np.int64)


class SortedArrays:
    """A key table as sorted arrays in the shared folder, one file a shard, mapped by workers on first use."""

    def __init__(self, folder: str, shards: int, present: list[int], values: int):
        self.folder, self.shards, self.present, self.values = folder, shards, set(present), values
        self.files: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    def __reduce__(self):
        return SortedArrays, (self.folder, self.shards, sorted(self.present), self.values)

    @staticmethod
    def write(df: DataFrame, key: str, *values: str) -> SortedArrays:
        """df: distinct long keys with long values."""
        spark = df.sparkSession
        shards = int(spark.conf.get("spark.sql.shuffle.partitions"))
        folder = new_folder(spark, "arrays")

        def save(table: pa.Table) -> pa.Table:
            keys = table.column("key").to_numpy().view(np.uint64)
            order = np.argsort(keys)
            shard = int(shard_of(keys[:1], shards)[0])
            put_file(folder, f"{shard}.key", keys[order])
            put_file(folder, f"{shard}.value", np.stack([table.column(f"v{i}").to_numpy()[order] for i in range(len(values))] or [np.empty(0, np.int64)], axis=1))
            return pa.table({"shard": pa.array([shard], pa.int32())})

        # the same hash ranges as shard_of, from the upper half of the key
        upper = F.shiftrightunsigned(F.col(key), 32)
        part = F.shiftright(upper * shards, 32).alias("part")
        rows = df.select(F.col(key).alias("key"), *(F.col(v).cast("long").alias(f"v{i}") for i, v in enumerate(values)), part)
        made = rows.groupBy("part").applyInArrow(save, "shard int").collect()  # one number a shard
        return SortedArrays(folder, shards, [r.shard for r in made], len(values))

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(which keys are there, their values)."""
        shard = shard_of(keys, self.shards)
        order = np.lexsort((keys, shard))
        cuts = np.searchsorted(shard[order], np.arange(self.shards + 1))
        hit, out = np.zeros(len(keys), bool), np.zeros((len(keys), max(1, self.values)), np.int64)
        for s in np.flatnonzero(np.diff(cuts)):
            if s in self.present:
                if s not in self.files:
                    values = map_array(self.folder, f"{s}.value", np.int64).reshape(-1, self.values) if self.values else None
                    self.files[s] = map_array(self.folder, f"{s}.key", np.uint64), values
                have, values = self.files[s]
                asked = order[cuts[s] : cuts[s + 1]]
                at = np.minimum(np.searchsorted(have, keys[asked]), len(have) - 1)
                same = have[at] == keys[asked]
                hit[asked] = same
                if self.values:
                    out[asked[same]] = values[at[same]]
        return hit, out


_SPACE = np.zeros(256, bool)
_SPACE[list(WHITE)] = True


def word_spans(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, row) of every stretch without white space in a buffer whose rows start at `at`."""
    word = ~_SPACE[data]
    edge = np.ones(len(data) + 1, bool)
    edge[1:-1] = ~word[:-1]
    edge[at] = True
    starts = np.flatnonzero(word & edge[:-1])
    edge = np.ones(len(data) + 1, bool)
    edge[:-1] = ~word
    edge[at] = True
    ends = np.flatnonzero(word & edge[1:]) + 1
    return starts, ends, np.searchsorted(at, starts, "right") - 1
