"""Interpolated modified Kneser-Ney bigram model: counted in Spark, kept as sorted hash arrays, memory-mapped by workers.

Words are 64-bit hashes computed over whole Arrow buffers. Every task counts its own rows and sends, to each hash
shard, one sorted block (words, counts) instead of one row per token; a shard merges its blocks with numpy and writes
sorted key and value arrays to the shared folder. Shards follow spark.sql.shuffle.partitions, so their size stays
the same as the corpus grows. A bigram lies in the shard of its first word, which makes that word's totals local;
first words so common that one shard could not hold them (found from the unigram counts, at most a few per shard)
are dealt by the whole bigram instead and their totals are added up from partial ones. Two different words or
bigrams share a 64-bit key with a chance below 1e-5 at 1e7 keys; nothing is pruned.

Unigram level: continuation counts, discounted, interpolated with the uniform distribution over the vocabulary and
one unknown word. An unseen first word leaves the unigram level alone.

Defined results: null text is empty (one end token); a null doc_id counts as the empty string for the split; repeated
rows are scored, and learnt from, each; an empty table or no training rows give the uniform model; other columns are
ignored.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubefind.llm.shared import PrefixHash, as_bytes, map_array, mix, new_folder, put_file, raw_bytes, small_batches, stored

START, END = np.uint64(0x5851F42D4C957F2D), np.uint64(0x14057B7EF767814F)
FLUSH = 4_000_000
BLOCK = "kind int, shard int, a binary, b binary, c binary, d binary"
FIELDS = ["kind", "shard", "a", "b", "c", "d"]
TYPES = [pa.int32(), pa.int32(), *[pa.binary()] * 4]
COUNTS, HOT, WORDS = 0, 1, 2

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def token_stream(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(token hashes of all rows, each row followed by its end token; the token before each; each token's row)."""
    data, at = raw_bytes(texts)
    n = len(at) - 1
    word = ~_SPACE[data]
    edge = np.ones(len(data) + 1, bool)
    edge[1:-1] = ~word[:-1]
    edge[at] = True
    starts = np.flatnonzero(word & edge[:-1])
    edge = np.ones(len(data) + 1, bool)
    edge[:-1] = ~word
    edge[at] = True
    ends = np.flatnonzero(word & edge[1:]) + 1
    row = np.searchsorted(at, starts, "right") - 1
    tokens = np.full(len(starts) + n, END)
    rows = np.empty(len(tokens), np.int64)
    where = np.arange(len(starts)) + row
    tokens[where] = PrefixHash(_LOWER[data]).of(starts, ends)
    rows[where] = row
    last = np.cumsum(np.bincount(row, minlength=n) + 1) - 1
    rows[last] = np.arange(n)
    before = np.empty_like(tokens)
    before[1:] = tokens[:-1]
    before[0] = START
    before[last[:-1] + 1] = START
    return tokens, before, rows


def pair_key(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    return mix(first * np.uint64(0xA24BAED4963EE407) + second)


def shard_of(key: np.ndarray, shards: int) -> np.ndarray:
    return ((key >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32)).astype(np.int64)


def pair_shard(first: np.ndarray, key: np.ndarray, hot: np.ndarray, shards: int) -> np.ndarray:
    at = np.minimum(np.searchsorted(hot, first), max(0, len(hot) - 1))
    return shard_of(np.where(hot[at] == first, key, first) if len(hot) else first, shards)


def summed(keys: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, ...]:
    """Distinct keys in order, and each value added up over a key."""
    order = np.argsort(keys)
    keys = keys[order]
    at = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1]))) if len(keys) else np.empty(0, np.int64)
    return keys[at], *(np.add.reduceat(v[order].astype(np.int64), at) if len(at) else v.astype(np.int64) for v in values)


def _blocks(rows: list[tuple]) -> pa.RecordBatch:
    rows = [r + (b"",) * (6 - len(r)) for r in rows]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), TYPES)] if rows else [pa.array([], k) for k in TYPES], names=FIELDS)


def _dealt(kind: int, shard: np.ndarray, shards: int, *columns: np.ndarray) -> list[tuple]:
    order = np.argsort(shard, kind="stable")
    cuts = np.searchsorted(shard[order], np.arange(shards + 1))
    columns = tuple(c[order] for c in columns)
    return [(kind, s, *(c[a:b].tobytes() for c in columns)) for s, (a, b) in enumerate(zip(cuts, cuts[1:])) if b > a]


def _count_words(shards: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in small_batches(batches, "text", 4 << 20):
            held.append(token_stream(batch.column("text"))[0])
            n += len(held[-1])
            if n >= FLUSH:
                yield flush(held)
                held, n = [], 0
        if held:
            yield flush(held)

    def flush(held: list[np.ndarray]) -> pa.RecordBatch:
        keys = np.concatenate(held)
        keys, count = summed(keys, np.ones(len(keys), np.int64))
        return _blocks(_dealt(WORDS, shard_of(keys, shards), shards, keys, count.astype(np.uint32)))

    return run


def _count_pairs(shards: int, hot: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in small_batches(batches, "text", 4 << 20):
            held.append(token_stream(batch.column("text"))[:2])
            n += len(held[-1][0])
            if n >= FLUSH:
                yield flush(held)
                held, n = [], 0
        if held:
            yield flush(held)

    def flush(held: list[tuple]) -> pa.RecordBatch:
        second, first = (np.concatenate(x) for x in zip(*held))
        key = pair_key(first, second)
        order = np.argsort(key)
        key = key[order]
        at = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        count = np.diff(np.append(at, len(key)))
        first, second, key = first[order[at]], second[order[at]], key[at]
        by_first = np.argsort(first, kind="stable")
        first, second, count, key = first[by_first], second[by_first], count[by_first].astype(np.uint32), key[by_first]
        shard = pair_shard(first, key, hot, shards)
        order = np.argsort(shard, kind="stable")
        first, second, count = first[order], second[order], count[order]
        cuts = np.searchsorted(shard[order], np.arange(shards + 1))
        rows = []
        for s, (a, b) in enumerate(zip(cuts, cuts[1:])):
            if b > a:  # each first word once, with how many second words follow
                f = first[a:b]
                new = np.flatnonzero(np.concatenate(([True], f[1:] != f[:-1])))
                rows.append((COUNTS, s, f[new].tobytes(), np.diff(np.append(new, b - a)).astype(np.uint32).tobytes(), second[a:b].tobytes(), count[a:b].tobytes()))
        return _blocks(rows)

    return run


def _column(table: pa.Table, name: str, dtype) -> np.ndarray:
    parts = [np.frombuffer(x, dtype) for x in table.column(name).to_pylist()]
    return np.concatenate(parts) if parts else np.empty(0, dtype)


def _tally(counts: np.ndarray) -> np.ndarray:
    """How many are 1, 2, 3 and 4, and 3 or more."""
    few = np.bincount(np.minimum(counts, 5), minlength=6)
    return np.array([few[1], few[2], few[3], few[4], few[3] + few[4] + few[5]], np.int64)


def _merge_words(folder: str):
    def run(table: pa.Table) -> pa.Table:
        shard = table.column("shard")[0].as_py()
        keys, count = summed(_column(table, "a", np.uint64), _column(table, "b", np.uint32))
        put_file(folder, f"count-{shard}.key", keys)
        put_file(folder, f"count-{shard}.n", count)
        top = np.argsort(-count)[:64]
        return pa.Table.from_batches([_blocks([(WORDS, shard, np.array([count.sum(), len(keys)]).tobytes(), keys[top].tobytes(), count[top].tobytes())])])

    return run


def _merge_pairs(folder: str, shards: int, hot: np.ndarray):
    def run(table: pa.Table) -> pa.Table:
        shard = table.column("shard")[0].as_py()
        first = np.repeat(_column(table, "a", np.uint64), _column(table, "b", np.uint32))
        second, count = _column(table, "c", np.uint64), _column(table, "d", np.uint32)
        key = pair_key(first, second)
        order = np.argsort(key)
        key = key[order]
        at = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        count = np.add.reduceat(count[order].astype(np.int64), at)
        first, second = first[order[at]], second[order[at]]
        put_file(folder, f"pair-{shard}.key", key[at])
        put_file(folder, f"pair-{shard}.n", count.astype(np.uint32))
        rows = [(COUNTS, -1, _tally(count).tobytes())]
        context, total, one, two, more = summed(first, count, count == 1, count == 2, count > 2)
        stats = np.stack([total, one, two, more], axis=1)
        local = ~np.isin(context, hot)
        put_file(folder, f"context-{shard}.key", context[local])
        put_file(folder, f"context-{shard}.n", stats[local])
        if not local.all():
            rows.append((HOT, -1, context[~local].tobytes(), stats[~local].tobytes()))
        word, n = summed(second, np.ones(len(second), np.int64))
        rows += _dealt(WORDS, shard_of(word, shards), shards, word, n.astype(np.uint32))
        return pa.Table.from_batches([_blocks(rows)])

    return run


def _merge_continuations(folder: str):
    def run(table: pa.Table) -> pa.Table:
        shard = table.column("shard")[0].as_py()
        word, n = summed(_column(table, "a", np.uint64), _column(table, "b", np.uint32))
        put_file(folder, f"follow-{shard}.key", word)
        put_file(folder, f"follow-{shard}.n", n)
        return pa.Table.from_batches([_blocks([(WORDS, shard, np.append(_tally(n), n.sum()).tobytes())])])

    return run


def discounts(tally: np.ndarray) -> list[float]:
    """Of counts 1, 2 and 3 or more, from how many keys are counted 1, 2, 3 and 4 times."""
    n = [float(x) for x in tally[:4]]
    if min(n) <= 0:
        return [0.5, 1.0, 1.5]
    y = n[0] / (n[0] + 2 * n[1])
    return [min(max(k - (k + 1) * y * n[k] / n[k - 1], 0.0), float(k)) for k in (1, 2, 3)]


class Model:
    """What a worker maps: five families of sorted arrays, one file a shard, and a few global figures."""

    def __init__(self, folder: str, facts: str):
        self.folder, self.facts = folder, json.loads(facts)
        self.shards = self.facts["shards"]
        self.hot = np.array(self.facts["hot"], np.uint64)
        self.hot_stats = np.array(self.facts["hot_stats"], np.int64).reshape(-1, 4)
        self.files: dict[str, np.ndarray] = {}

    def file(self, family: str, shard: int, part: str, dtype) -> np.ndarray:
        name = f"{family}-{shard}.{part}"
        if name not in self.files:
            self.files[name] = map_array(self.folder, name, dtype) if shard in self.present[family] else np.empty(0, dtype)
        return self.files[name]

    @property
    def present(self) -> dict[str, set]:
        if not hasattr(self, "_present"):
            self._present = {k: set(v) for k, v in self.facts["present"].items()}
        return self._present

    def look_up(self, family: str, keys: np.ndarray, shard: np.ndarray, dtype, width: int = 1) -> np.ndarray:
        order = np.lexsort((keys, shard))
        cuts = np.searchsorted(shard[order], np.arange(self.shards + 1))
        out = np.zeros((len(keys), width), np.int64)
        for s in np.flatnonzero(np.diff(cuts)):
            asked = order[cuts[s] : cuts[s + 1]]
            have = self.file(family, int(s), "key", np.uint64)
            if len(have):
                at = np.minimum(np.searchsorted(have, keys[asked]), len(have) - 1)
                hit = have[at] == keys[asked]
                out[asked[hit]] = self.file(family, int(s), "n", dtype).reshape(-1, width)[at[hit]]
        return out[:, 0] if width == 1 else out

    def score(self, tokens: np.ndarray, before: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(log10 probability of each token after the one before, its count in training)."""
        f = self.facts
        words, back = np.unique(tokens, return_inverse=True)
        shard = shard_of(words, self.shards)
        known = self.look_up("count", words, shard, np.int64)
        follow = self.look_up("follow", words, shard, np.int64)
        spread = 1.0 / (f["V"] + 1)
        if f["pairs"]:
            d = np.array([0.0, *f["d1"]])
            low = np.maximum(follow - d[np.minimum(follow, 3)], 0) / f["pairs"] + f["left1"] * spread
        else:
            low = np.full(len(words), spread)
        firsts, back1 = np.unique(before, return_inverse=True)
        stats = self.look_up("context", firsts, shard_of(firsts, self.shards), np.int64, 4)
        if len(self.hot):
            at = np.minimum(np.searchsorted(self.hot, firsts), len(self.hot) - 1)
            hit = self.hot[at] == firsts
            stats[hit] = self.hot_stats[at[hit]]
        total = stats[:, 0]
        left = np.where(total > 0, stats[:, 1:] @ np.array(f["d2"]) / np.maximum(total, 1), 1.0)
        key = pair_key(before, tokens)
        count = self.look_up("pair", key, pair_shard(before, key, self.hot, self.shards), np.uint32)
        d = np.array([0.0, *f["d2"]])
        high = np.maximum(count - d[np.minimum(count, 3)], 0) / np.maximum(total[back1], 1)
        return np.log10(high + left[back1] * low[back]), known[back]


@lru_cache(maxsize=1)
def _opened(folder: str, facts: str) -> Model:
    return Model(folder, facts)


def train(docs: DataFrame) -> tuple[str, str]:
    """Counts the rows' texts; returns (folder of the arrays, facts as JSON)."""
    spark = docs.sparkSession
    shards = int(spark.conf.get("spark.sql.shuffle.partitions"))
    folder = new_folder(spark, "ngram-model")
    texts = docs.select(as_bytes().alias("text"))
    merged = texts.mapInArrow(_count_words(shards), BLOCK).groupBy("shard").applyInArrow(_merge_words(folder), BLOCK)
    rows = merged.collect()  # one row a shard, 64 words each
    n, v = (int(x) for x in np.sum([np.frombuffer(r.a, np.int64) for r in rows], axis=0)) if rows else (0, 0)
    words, counts = (np.concatenate([np.frombuffer(r[k], np.dtype(t)) for r in rows] or [np.empty(0, t)]) for k, t in (("b", "u8"), ("c", "i8")))
    hot = np.append(words[counts > max(50_000, n // (4 * shards))], START)
    hot = np.unique(hot[hot != END])
    present = {"count": [r.shard for r in rows], "follow": [], "pair": [], "context": []}

    pairs = texts.mapInArrow(_count_pairs(shards, hot), BLOCK).groupBy("shard").applyInArrow(_merge_pairs(folder, shards, hot), BLOCK)
    pairs = stored(pairs, "ngram-follow")
    few = pairs.where(f"kind in ({COUNTS}, {HOT})").collect()  # a few rows a shard
    tally = np.sum([np.frombuffer(r.a, np.int64) for r in few if r.kind == COUNTS] or [np.zeros(5, np.int64)], axis=0)
    hot_stats = np.zeros((len(hot), 4), np.int64)
    for r in few:
        if r.kind == HOT:
            np.add.at(hot_stats, np.searchsorted(hot, np.frombuffer(r.a, np.uint64)), np.frombuffer(r.b, np.int64).reshape(-1, 4))
    follow = pairs.where(f"kind = {WORDS}").groupBy("shard").applyInArrow(_merge_continuations(folder), BLOCK).collect()
    present["follow"] = [r.shard for r in follow]
    made = _listed(folder)
    present["pair"] = present["context"] = sorted(int(x[5:-4]) for x in made if x.startswith("pair-") and x.endswith(".key"))
    low = np.sum([np.frombuffer(r.a, np.int64) for r in follow] or [np.zeros(6, np.int64)], axis=0)
    d1, d2 = discounts(low), discounts(tally)
    pairs_n = int(low[5])
    left1 = float(d1[0] * low[0] + d1[1] * low[1] + d1[2] * low[4]) / pairs_n if pairs_n else 1.0
    facts = {"shards": shards, "N": n, "V": v, "hot": [int(x) for x in hot], "hot_stats": hot_stats.tolist(), "present": present, "d1": d1, "d2": d2, "pairs": pairs_n, "left1": left1}
    return folder, json.dumps(facts)


def _listed(folder: str) -> list[str]:
    from pyarrow import fs

    from cubefind.llm.shared import file_system

    files, base = file_system(folder)
    return [x.base_name for x in files.get_file_info(fs.FileSelector(base, allow_not_found=True))]


def _score(folder: str, facts: str, id_type: pa.DataType):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = _opened(folder, facts)
        n, v = model.facts["N"], model.facts["V"]
        for batch in small_batches(batches, "text", 4 << 20):
            tokens, before, rows = token_stream(batch.column("text"))
            logs, known = model.score(tokens, before)
            at = lambda x: np.bincount(rows, weights=x, minlength=batch.num_rows)
            base = np.log10((known + 1) / (n + v + 1))
            size = np.bincount(rows, minlength=batch.num_rows)
            ok = np.bincount(rows, weights=known > 0, minlength=batch.num_rows).astype(np.int64)
            score = at(logs)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id").cast(id_type), batch.column("held_out"), pa.array(size), pa.array(ok), pa.array(np.full(len(size), n)), pa.array(at(base)), pa.array(score), pa.array(10 ** (-score / size))],
                names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity"],
            )

    return run


def score(docs: DataFrame, held_out, model: tuple[str, str]) -> DataFrame:
    from pyspark.sql.pandas.types import to_arrow_type

    kind = docs.schema["doc_id"].dataType
    rows = docs.select("doc_id", held_out.alias("held_out"), as_bytes().alias("text"))
    schema = f"doc_id {kind.simpleString()}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, perplexity double"
    return rows.mapInArrow(_score(*model, to_arrow_type(kind)), schema)


def fold(modulus: int, remainder: int):
    """Whether crc32 of the document id as text leaves the remainder; a null id counts as the empty string."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % modulus == remainder


def train_and_score(docs: DataFrame, held_out) -> DataFrame:
    return score(docs, held_out, train(docs.where(~held_out)))
