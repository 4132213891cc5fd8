"""Removes every byte covered by a string of `span` bytes that starts anywhere else in the table as well.

A suffix array over sampled suffixes. In every window of `span` bytes the position whose `gram` leading bytes have the
least hash is its anchor, so equal windows have anchors at the same place, and only suffixes that start at an anchor
(about one byte in 85) take part. Their leading bytes are the tokens of the sort:

1. Splitters sampled from the suffixes of a bounded number of documents deal the anchor suffixes to buckets by leading
   bytes, ties by the hash of the anchor's surroundings (from its first to past its last window), so that one common
   passage spreads over many buckets. Tasks first merge equal (bytes, surroundings). A bucket sorts by eight bytes at a
   time, going on only inside ties (multikey quicksort on words), and sees which surroundings occur more than once
   (all their windows repeat) and which leading bytes have several surroundings (some windows may repeat). The first and
   last leading bytes of neighbouring buckets are compared across the boundary.
2. For anchors of the second kind alone, all their window starts are suffixes to compare: their `span` leading bytes
   go to buckets as 64-bit hashes, merged per task, since shipping the bytes would be 200 times the text.
3. A last scan maps the sorted arrays of 1 and 2 and marks the covered bytes.

Text is never shuffled; the three scans ship anchors and hashes only, both merged before they leave a task, so a group
of copies of any size costs one entry a task. Hash errors: two different surroundings pass for equal if 128 bits agree,
two windows if 64 bits agree (1e-5 in all at 1e7 compared windows).

Defined results: null text is empty; texts under `span` bytes stay whole; repeated rows repeat each other and lose all
covered bytes, like any copies; an empty table gives no rows; a null doc_id is kept; other columns are ignored.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubefind.llm.shared import PrefixHash, as_bytes, map_array, mix, new_folder, put_file, raw_bytes, small_batches

GRAM, SAMPLE_DOCS, BATCH = 32, 500, 2 << 20
_SLOT = np.uint64((1 << 31) - 1)


class Anchors:
    """The anchors of all rows of a buffer: at (position), low..high (their window starts), gram and surroundings hashes."""

    def __init__(self, texts: pa.Array, span: int):
        self.span = span
        self.data, self.rows = raw_bytes(texts)
        n = len(self.data)
        self.hash = PrefixHash(self.data, seed=7)
        if n < span:
            self.at = self.low = self.high = np.empty(0, np.int64)
        else:
            place = np.arange(n - GRAM + 1)
            key = self.hash.of(place, place + GRAM) & ~_SLOT | place.astype(np.uint64)
            width, have = span - GRAM + 1, 1
            while have * 2 <= width:
                key = np.minimum(key[:-have], key[have:])
                have *= 2
            if have < width:
                key = np.minimum(key[: len(key) - (width - have)], key[width - have :])
            least = (key & _SLOT).astype(np.int64)  # of each window start
            size = np.diff(self.rows)
            inside = np.zeros(n + 1, np.int32)
            long = size >= span
            np.add.at(inside, self.rows[:-1][long], 1)
            np.add.at(inside, self.rows[1:][long] - span + 1, -1)
            starts = np.flatnonzero(np.cumsum(inside)[: len(least)] > 0)
            least = least[starts]
            new = np.concatenate(([True], least[1:] != least[:-1])) if len(least) else np.empty(0, bool)
            first = np.flatnonzero(new)
            self.at, self.low = least[first], starts[first]
            self.high = starts[np.append(first[1:], len(starts)) - 1] if len(first) else first
        self.gram = self.hash.of(self.at, self.at + GRAM)
        end = self.high + span
        self.around = mix(self.hash.of(self.low, end) + mix(self.gram) + ((self.at - self.low) * 1_000_003 + end - self.at).astype(np.uint64))

    def leading(self) -> np.ndarray:
        """The leading bytes of each anchor's suffix, then its surroundings' hash, as comparable byte strings."""
        out = np.empty((len(self.at), GRAM + 8), np.uint8)
        if len(self.at):
            out[:, :GRAM] = np.lib.stride_tricks.sliding_window_view(self.data, GRAM)[self.at]
        out[:, GRAM:] = self.around.astype(">u8").view(np.uint8).reshape(-1, 8)
        return out

    def windows(self, chosen: np.ndarray) -> np.ndarray:
        """Window starts of the chosen anchors."""
        low, count = self.low[chosen], self.high[chosen] - self.low[chosen] + 1
        ends = np.cumsum(count)
        return np.repeat(low - (ends - count), count) + np.arange(ends[-1] if len(ends) else 0)

    def window_hash(self, starts: np.ndarray) -> np.ndarray:
        return self.hash.of(starts, starts + self.span)


def words_of(leading: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(leading).view(">u8").astype(np.uint64)


def multikey_order(words: np.ndarray) -> np.ndarray:
    """Sorts rows of words lexicographically: by the first word, then ever on by the next one inside ties alone."""
    order = np.argsort(words[:, 0])
    tied = np.arange(len(order))
    run = np.zeros(len(order), np.int64)
    for depth in range(1, words.shape[1]):
        value = words[order[tied], depth - 1]
        same = (value[1:] == value[:-1]) & (run[1:] == run[:-1]) if len(tied) else np.empty(0, bool)
        edge = np.concatenate(([True], ~same)) if len(tied) else np.empty(0, bool)
        number = np.cumsum(edge)
        alone = np.bincount(number, minlength=1)[number] == 1 if len(tied) else np.empty(0, bool)
        tied, run = tied[~alone], number[~alone]
        if not len(tied):
            break
        part = order[tied]
        order[tied] = part[np.lexsort((words[part, depth], run))]
    return order


def bucket_of(leading: np.ndarray, splitters: np.ndarray) -> np.ndarray:
    width = leading.shape[1]
    rows = np.ascontiguousarray(leading).view(f"V{width}").ravel()
    if not len(splitters):
        return np.zeros(len(rows), np.int64)
    # compare word by word: first word by search, ties by the next words
    words, cuts = words_of(leading), words_of(splitters.reshape(-1, width))
    low, high = np.searchsorted(cuts[:, 0], words[:, 0], "left"), np.searchsorted(cuts[:, 0], words[:, 0], "right")
    for i in np.flatnonzero(low < high):
        row = tuple(words[i])
        while low[i] < high[i] and tuple(cuts[low[i]]) <= row:
            low[i] += 1
    return low


def _emit(rows: list[tuple]) -> pa.RecordBatch:
    kinds, names = [pa.int32(), pa.binary(), pa.binary()], ["bucket", "keys", "counts"]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)] if rows else [pa.array([], k) for k in kinds], names=names)


ROUTED = "bucket int, keys binary, counts binary"


def _sample(span: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, "text", BATCH):
            found = Anchors(batch.column("text"), span).leading()
            picked = found[:: max(1, len(found) // 2000)]
            yield _emit([(0, picked.tobytes(), b"")])

    return run


def _route_anchors(span: int, splitters: np.ndarray):
    buckets = len(splitters) + 1

    def flush(held: list[np.ndarray]) -> pa.RecordBatch:
        leading = np.concatenate(held)
        order = multikey_order(words_of(leading))
        leading = leading[order]
        new = np.concatenate(([True], (leading[1:] != leading[:-1]).any(axis=1)))
        first = np.flatnonzero(new)
        count = np.minimum(np.diff(np.append(first, len(leading))), 2).astype(np.uint8)
        leading = leading[first]
        cuts = np.searchsorted(bucket_of(leading, splitters), np.arange(buckets + 1))
        return _emit([(b, leading[i:j].tobytes(), count[i:j].tobytes()) for b, (i, j) in enumerate(zip(cuts, cuts[1:])) if j > i])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in small_batches(batches, "text", BATCH):
            found = Anchors(batch.column("text"), span).leading()
            if len(found):
                held.append(found)
                n += len(found)
            if n > 600_000:
                yield flush(held)
                held, n = [], 0
        if held:
            yield flush(held)

    return run


def _sort_bucket(folder: str):
    def run(table: pa.Table) -> pa.Table:
        bucket = table.column("bucket")[0].as_py()
        leading = np.concatenate([np.frombuffer(x, np.uint8) for x in table.column("keys").to_pylist()]).reshape(-1, GRAM + 8)
        count = np.concatenate([np.frombuffer(x, np.uint8) for x in table.column("counts").to_pylist()]).astype(np.int64)
        words = words_of(leading)
        order = multikey_order(words)
        words, count = words[order], count[order]
        head = (words[1:, :-1] != words[:-1, :-1]).any(axis=1)  # leading bytes change
        whole = np.flatnonzero(np.concatenate(([True], head | (words[1:, -1] != words[:-1, -1]))))
        total = np.add.reduceat(count, whole)
        words = words[whole]
        group = np.flatnonzero(np.concatenate(([True], (words[1:, :-1] != words[:-1, :-1]).any(axis=1))))
        several = np.diff(np.append(group, len(words))) > 1
        grams = np.ascontiguousarray(words[:, :-1].astype(">u8")).view(np.uint8).reshape(-1, GRAM)
        put_file(folder, f"twice-{bucket}", np.sort(words[total > 1, -1]))
        put_file(folder, f"mixed-{bucket}", np.sort(gram_hash(grams[group[several]])))
        edges = grams[[0, -1]].tobytes()
        return pa.Table.from_batches([_emit([(bucket, edges, b"")])])

    return run


def gram_hash(grams: np.ndarray) -> np.ndarray:
    """The hash that Anchors.gram has for these bytes."""
    flat = np.ascontiguousarray(grams).ravel()
    place = np.arange(len(grams)) * GRAM
    return PrefixHash(flat, seed=7).of(place, place + GRAM)


class Found:
    """The sorted arrays of steps 1 and 2, mapped."""

    def __init__(self, folder: str, facts: str, span: int):
        facts = json.loads(facts)
        self.folder, self.span = folder, span
        self.splitters = np.frombuffer(bytes.fromhex(facts["splitters"]), np.uint8).reshape(-1, GRAM + 8)
        self.present = {k: set(v) for k, v in facts["present"].items()}
        self.edges = np.array(facts["edges"], np.uint64)
        self.shards = facts["shards"]
        self.files: dict[str, np.ndarray] = {}

    def holds(self, family: str, part: np.ndarray, keys: np.ndarray) -> np.ndarray:
        out = np.zeros(len(keys), bool)
        order = np.lexsort((keys, part))
        cuts = np.searchsorted(part[order], np.arange(part.max() + 2 if len(part) else 1))
        for b in np.flatnonzero(np.diff(cuts)):
            if b in self.present[family]:
                name = f"{family}-{b}"
                if name not in self.files:
                    self.files[name] = map_array(self.folder, name, np.uint64)
                have, asked = self.files[name], order[cuts[b] : cuts[b + 1]]
                if len(have):
                    out[asked] = have[np.minimum(np.searchsorted(have, keys[asked]), len(have) - 1)] == keys[asked]
        return out

    def kinds(self, anchors: Anchors) -> tuple[np.ndarray, np.ndarray]:
        """(all windows of this anchor repeat; its leading bytes have other surroundings too)."""
        bucket = bucket_of(anchors.leading(), self.splitters)
        mixed = self.holds("mixed", bucket, anchors.gram)
        if len(self.edges):
            at = np.minimum(np.searchsorted(self.edges, anchors.gram), len(self.edges) - 1)
            mixed |= self.edges[at] == anchors.gram
        return self.holds("twice", bucket, anchors.around), mixed


def _shard(keys: np.ndarray, shards: int) -> np.ndarray:
    return ((keys >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32)).astype(np.int64)


def _route_windows(folder: str, facts: str, span: int):
    def flush(held: list[np.ndarray], shards: int) -> pa.RecordBatch:
        keys, count = np.unique(np.concatenate(held), return_counts=True)
        count = np.minimum(count, 2).astype(np.uint8)
        cuts = np.searchsorted(_shard(keys, shards), np.arange(shards + 1))
        return _emit([(b, keys[i:j].tobytes(), count[i:j].tobytes()) for b, (i, j) in enumerate(zip(cuts, cuts[1:])) if j > i])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = Found(folder, facts, span)
        held, n = [], 0
        for batch in small_batches(batches, "text", BATCH):
            anchors = Anchors(batch.column("text"), span)
            keys = anchors.window_hash(anchors.windows(found.kinds(anchors)[1]))
            if len(keys):
                held.append(keys)
                n += len(keys)
            if n > 2_500_000:
                yield flush(held, found.shards)
                held, n = [], 0
        if held:
            yield flush(held, found.shards)

    return run


def _repeated_windows(folder: str):
    def run(table: pa.Table) -> pa.Table:
        bucket = table.column("bucket")[0].as_py()
        keys = np.concatenate([np.frombuffer(x, np.uint64) for x in table.column("keys").to_pylist()])
        count = np.concatenate([np.frombuffer(x, np.uint8) for x in table.column("counts").to_pylist()]).astype(np.int64)
        order = np.argsort(keys)
        keys = keys[order]
        first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
        put_file(folder, f"window-{bucket}", keys[first][np.add.reduceat(count[order], first) > 1])
        return pa.Table.from_batches([_emit([(bucket, b"", b"")])])

    return run


SPAN_TYPE = pa.list_(pa.struct([pa.field("start", pa.int64()), pa.field("end", pa.int64())]))


def _cover(folder: str, facts: str, span: int, id_type: pa.DataType):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = Found(folder, facts, span)
        for batch in small_batches(batches, "text", BATCH):
            anchors = Anchors(batch.column("text"), span)
            whole, mixed = found.kinds(anchors)
            starts = anchors.windows(mixed & ~whole)
            keys = anchors.window_hash(starts)
            starts = starts[found.holds("window", _shard(keys, found.shards), keys)]
            rows, n = anchors.rows, len(anchors.data)
            step = np.zeros(n + 1, np.int32)
            np.add.at(step, anchors.low[whole], 1)
            np.add.at(step, anchors.high[whole] + span, -1)
            np.add.at(step, starts, 1)
            np.add.at(step, starts + span, -1)
            gone = np.zeros(n + 2, bool)
            gone[1:-1] = np.cumsum(step[:n]) > 0
            cut = np.zeros(n + 2, bool)
            cut[rows + 1] = True  # runs end at row ends
            opens = np.flatnonzero(gone[1:-1] & (~gone[:-2] | cut[1:-1]))
            closes = np.flatnonzero(gone[1:-1] & (~gone[2:] | cut[2:])) + 1
            at = np.searchsorted(opens, rows)
            base = np.repeat(rows[:-1], np.diff(at))
            pairs = pa.StructArray.from_arrays([pa.array(opens - base), pa.array(closes - base)], names=["start", "end"])
            kept = anchors.data[~gone[1:-1]]
            ends = np.concatenate(([0], np.cumsum(~gone[1:-1])))[rows]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id").cast(id_type),
                    pa.array(np.diff(rows)),
                    pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pairs).cast(SPAN_TYPE),
                    pa.Array.from_buffers(pa.binary(), len(rows) - 1, [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(kept)]),
                ],
                names=["doc_id", "n_bytes", "spans", "kept"],
            )

    return run


def remove_repeats(docs: DataFrame, span: int = 200) -> DataFrame:
    """doc_id, n_bytes, spans (maximal removed byte runs), kept (the other bytes)."""
    from pyspark.sql.pandas.types import to_arrow_type

    spark = docs.sparkSession
    shards = int(spark.conf.get("spark.sql.shuffle.partitions"))
    folder = new_folder(spark, "suffixes")
    texts = docs.select(as_bytes().alias("text"))

    # splitters only balance the buckets: a bounded sample of documents will do
    numbered = texts.withColumn("row_id", F.monotonically_increasing_id())
    chosen = [r["row_id"] for r in numbered.select("row_id", F.xxhash64("text").alias("h")).orderBy("h", "row_id").limit(SAMPLE_DOCS).collect()]
    sample = numbered.where(F.col("row_id").isin(chosen)).select("text").mapInArrow(_sample(span), ROUTED).select("keys").collect()
    seen = np.concatenate([np.frombuffer(r["keys"], np.uint8) for r in sample] or [np.empty(0, np.uint8)]).reshape(-1, GRAM + 8)
    seen = seen[multikey_order(words_of(seen))] if len(seen) else seen
    picked = seen[np.linspace(0, len(seen) - 1, shards + 1).astype(int)[1:-1]] if len(seen) else seen
    splitters = picked[np.concatenate(([True], (picked[1:] != picked[:-1]).any(axis=1)))] if len(picked) else picked

    ends = texts.mapInArrow(_route_anchors(span, splitters), ROUTED).groupBy("bucket").applyInArrow(_sort_bucket(folder), ROUTED).collect()
    ends.sort(key=lambda r: r["bucket"])
    edges = [a["keys"][GRAM:] for a, b in zip(ends, ends[1:]) if a["keys"][GRAM:] == b["keys"][:GRAM]]
    edges = np.unique(gram_hash(np.frombuffer(b"".join(edges), np.uint8).reshape(-1, GRAM))) if edges else np.empty(0, np.uint64)
    buckets = [r["bucket"] for r in ends]
    facts = {"splitters": splitters.tobytes().hex(), "edges": [int(x) for x in edges], "shards": shards, "present": {"twice": buckets, "mixed": buckets, "window": []}}
    done = texts.mapInArrow(_route_windows(folder, json.dumps(facts), span), ROUTED).groupBy("bucket").applyInArrow(_repeated_windows(folder), ROUTED).collect()
    facts["present"]["window"] = [r["bucket"] for r in done]

    kind = docs.schema["doc_id"].dataType
    schema = f"doc_id {kind.simpleString()}, n_bytes long, spans array<struct<start:long,end:long>>, kept binary"
    return docs.select("doc_id", as_bytes().alias("text")).mapInArrow(_cover(folder, json.dumps(facts), span, to_arrow_type(kind)), schema)
