"""SimHash near-duplicates by anchor-point covering, and connected components of what they link.

Two blocks of 23 bits of a 64-bit fingerprint are each covered by the perfect binary Golay code (covering radius 3), and some
of the other 18 bits by every word (covering radius 0): as many as keep about one fingerprint an anchor, so that the
comparisons of a fingerprint do not grow with their number. A fingerprint has one home anchor (the nearest code word in both
blocks, and its own bits). It is replicated to every anchor within covering radius plus threshold, the excess over the
radii shared between the blocks: if x and y differ in at most `most` bits, y is therefore replicated to x's home whatever the
number of bits that are covered. Per anchor, homes are compared with replicas. Only distinct fingerprints take part, so a
group of copies counts once, and a fingerprint has at most 2,080 others within two bits, so links stay linear in distinct
fingerprints.

Components are found by alternating large-star and small-star steps over the links of distinct fingerprints, as
DataFrames, checkpointed as tables; nothing but a count reaches the driver: joins are merges, as tables that look small enough to
broadcast would be built in its memory.

Defined results: null text is empty and has fingerprint zero, linked like any other; texts with fewer words than a
shingle are one shingle; repeated rows are linked; a null doc_id is kept and never the least of a component that has
other ids; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubefind.llm.shared import as_bytes, mix, small_batches, stored

BLOCK, RADIUS = 23, 3
GENERATOR = 0b101011100011  # fixed value: generator polynomial of the binary Golay code, x^11+x^9+x^7+x^6+x^5+x+1


def shingle_hashes(text: bytes, size: int) -> np.ndarray:
    """XXH64 (seed 42) of each shingle of a lower-cased text, repeats included."""
    from xxhash import xxh64_digest

    words = text.lower().split()
    if not words:
        return np.empty(0, np.uint64)
    line = b" ".join(words)
    if len(words) <= size:
        return np.frombuffer(xxh64_digest(line, 42), ">u8")
    ends = np.cumsum([len(w) + 1 for w in words])
    starts = [0, *ends[: len(words) - size].tolist()]
    stops = (ends[size - 1 :] - 1).tolist()
    return np.frombuffer(b"".join([xxh64_digest(line[a:b], 42) for a, b in zip(starts, stops)]), ">u8")


def fingerprint(hashes: np.ndarray) -> int:
    """Signed 64-bit value: a bit is set if it is set in over half of the hashes."""
    if not len(hashes):
        return 0
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 15):
        part = hashes[at : at + (1 << 15)]
        bits = np.unpackbits(np.frombuffer(part.tobytes(), np.uint8).reshape(-1, 8), axis=1)
        counts += bits.sum(axis=0, dtype=np.uint16)
    return int(np.packbits(counts * 2 > len(hashes)).view(">i8")[0])


def _fingerprints(size: int, id_type: pa.DataType):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, "text"):
            made = [fingerprint(shingle_hashes(t, size)) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(id_type), batch.column("row_id"), pa.array(made, pa.int64())], names=["doc_id", "row_id", "fp"])

    return run


def fingerprints(docs: DataFrame, size: int = 3) -> DataFrame:
    """doc_id, row_id (unique), fp (signed 64 bits)."""
    from pyspark.sql.pandas.types import to_arrow_type

    kind = docs.schema["doc_id"].dataType
    rows = docs.select("doc_id", F.monotonically_increasing_id().alias("row_id"), as_bytes().alias("text"))
    return rows.mapInArrow(_fingerprints(size, to_arrow_type(kind)), f"doc_id {kind.simpleString()}, row_id long, fp long")


def _syndrome(words: np.ndarray) -> np.ndarray:
    rest = words.astype(np.int64)
    for bit in range(BLOCK - 1, 10, -1):
        rest = np.where(rest >> bit & 1, rest ^ (GENERATOR << (bit - 11)), rest)
    return rest


@lru_cache(maxsize=4)
def coset_table(most: int) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
    """For each syndrome, the error patterns up to weight RADIUS + most: (patterns sorted by syndrome, their excess
    over the radius, where each syndrome starts)."""
    patterns = [sum(1 << b for b in c) for w in range(RADIUS + most + 1) for c in combinations(range(BLOCK), w)]
    excess = np.maximum(np.array([p.bit_count() for p in patterns]) - RADIUS, 0)
    patterns = np.array(patterns)
    s = _syndrome(patterns)
    order = np.lexsort((excess, s))
    return patterns[order], excess[order], np.searchsorted(s[order], np.arange(2049))


def anchors_of(fps: np.ndarray, most: int, extra: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(index of the fingerprint, anchor, whether it is its home) of all replicas. extra: further bits that anchors have."""
    patterns, excess, at = coset_table(most)
    blocks = [(fps >> np.uint64(k * BLOCK) & np.uint64((1 << BLOCK) - 1)).astype(np.int64) for k in (0, 1)]
    third = (fps >> np.uint64(2 * BLOCK) & np.uint64((1 << extra) - 1)).astype(np.int64)
    sides = []
    for b in blocks:
        s = _syndrome(b)
        n = at[s + 1] - at[s]
        who = np.repeat(np.arange(len(fps)), n)
        place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(at[s], n)
        sides.append((who, b[who] ^ patterns[place], excess[place]))
    first = {e: tuple(x[sides[0][2] == e] for x in sides[0]) for e in range(most + 1)}
    out = []
    for e, (who, word, _) in first.items():
        for f in range(most + 1 - e):
            chosen = sides[1][2] == f
            who2, word2 = sides[1][0][chosen], sides[1][1][chosen]
            low, high = np.searchsorted(who2, who, "left"), np.searchsorted(who2, who, "right")
            n = high - low
            index = np.repeat(np.arange(len(who)), n)
            place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(low, n)
            pair = word[index] | word2[place] << BLOCK
            for g in range(most + 1 - e - f):
                for flip in (sum(1 << b for b in c) for c in combinations(range(extra), g)):
                    out.append((who[index], pair | (third[who[index]] ^ flip) << (2 * BLOCK), np.full(len(index), e + f + g == 0)))
    return tuple(np.concatenate(x) for x in zip(*out))


def _replicate(most: int, extra: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = batch.column("fp").to_numpy(zero_copy_only=False).view(np.uint64)
            kind = batch.column("k").to_numpy(zero_copy_only=False)
            for at in range(0, len(fps), 5_000):
                part = fps[at : at + 5_000]
                who, anchor, home = anchors_of(part, most, extra)
                yield pa.RecordBatch.from_arrays([pa.array(kind[at + who]), pa.array(anchor), pa.array(part[who].view(np.int64)), pa.array(home)], names=["k", "anchor", "fp", "home"])

    return run


def links(fps: DataFrame, most: int, extra: int | None = None, tables: int = 1) -> DataFrame:
    """Links k, a, b (a < b) between distinct fingerprints (k, fp) of one k that differ in at most `most` bits. extra: see
    anchors_of; by default the bits by which the number of fingerprints of a table exceeds that of the anchors, 2**24."""
    if extra is None:
        extra = min(64 - 2 * BLOCK, max(0, (max(1, fps.count() // tables) - 1).bit_length() - 24))
    tasks = int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    replicas = fps.repartition(tasks, "k", "fp").mapInArrow(_replicate(most, extra), "k int, anchor long, fp long, home boolean")
    home = replicas.where("home").select("k", "anchor", F.col("fp").alias("x"))
    near = (F.col("x") != F.col("fp")) & (F.bit_count(F.col("x").bitwiseXOR(F.col("fp"))) <= most)
    pairs = home.join(replicas.select("k", "anchor", "fp").hint("merge"), ["k", "anchor"]).where(near)
    return pairs.select("k", F.least("x", "fp").alias("a"), F.greatest("x", "fp").alias("b")).distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """node, root: the least node of each linked node's component (the root itself included). Edges: a < b, distinct.

    Alternates two steps until nothing changes. Large star: every greater neighbour of a node is hung on the node's
    least neighbour. Small star: every smaller neighbour, and the node, on the least one. Both keep connectivity and
    end in stars round the least nodes, in a number of rounds that grows with the logarithm of the component's size.
    """
    edges = stored(edges, "links")
    signature = None
    for _ in range(rounds):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        hung = both.join(least.hint("merge"), "a").where("b > a").select(F.col("m").alias("a"), F.col("b"))
        hung = hung.where("a < b").distinct()
        low = hung.groupBy("b").agg(F.min("a").alias("m"))
        small = hung.join(low.hint("merge"), "b")
        moved = small.where("a <> m").select(F.col("m").alias("a"), F.col("a").alias("b"))
        edges = stored(moved.unionByName(low.select(F.col("m").alias("a"), "b")).distinct(), "links")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == signature:
            break
        signature = now
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    return edges.select(F.col("b").alias("node"), F.col("a").alias("root"))


def near_duplicates(docs: DataFrame, size: int = 3, most: int = 2) -> DataFrame:
    """doc_id, row_id, fingerprint (16 hexadecimal digits), component_id (the least doc_id reachable)."""
    marked = stored(fingerprints(docs, size), "fingerprints")
    classes = stored(marked.groupBy("fp").agg(F.min("doc_id").alias("least_id")), "fingerprint-classes")
    found = components(links(classes.select(F.lit(0).alias("k"), "fp"), most).drop("k"))
    # components of several fingerprints; any other fingerprint is its own
    rooted = classes.join(found.withColumnRenamed("node", "fp").hint("merge"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = rooted.groupBy("root").agg(F.min("least_id").alias("component_id"))
    by_fp = rooted.select("fp", "root").join(least.hint("merge"), "root").select("fp", "component_id")
    digits = F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint")
    return marked.join(by_fp.hint("merge"), "fp").select("doc_id", "row_id", digits, "component_id")


def _more_fingerprints(size: int, tables: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, "text"):
            made = []
            for text in batch.column("text").to_pylist():
                hashes = shingle_hashes(text, size)
                own = hashes.astype(np.uint64)
                made.append((fingerprint(hashes), *(fingerprint(mix(own + np.uint64(k))) for k in range(1, tables))))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("row_id"), *(pa.array(c, pa.int64()) for c in zip(*made))], names=["doc_id", "row_id", *(f"fp{k}" for k in range(tables))])

    return run


def keep_one(docs: DataFrame, size: int = 3, most: int = 2, tables: int = 4, also: DataFrame | None = None) -> DataFrame:
    """The rows of docs but for all rows of a group save one: the least doc_id stays (ids before null), of repeated
    rows the first in the table. docs must give the same rows in the same order when read again, as tables do.

    Table 0 is the fingerprint of near_duplicates. One fingerprint within two bits misses about half of the copies in
    which one word of some hundred is changed (three bits differ on average); the further tables are fingerprints of the
    same shingles under other hash functions, each covered and compared in the same way, and a link in any table counts. `also`: further links a, b between row numbers."""
    rows = docs.select("doc_id", F.monotonically_increasing_id().alias("row_id"), as_bytes().alias("text"))
    names = [f"fp{k}" for k in range(tables)]
    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, row_id long, " + ", ".join(f"{n} long" for n in names)
    marked = stored(rows.mapInArrow(_more_fingerprints(size, tables), schema), "fingerprints")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row_id")).alias("first")
    classes = stored(marked.groupBy(*names).agg(first, F.min("row_id").alias("class")), "fingerprint-classes")
    each = F.explode(F.array(*(F.struct(F.lit(k).alias("k"), F.col(n).alias("fp")) for k, n in enumerate(names)))).alias("e")
    each = classes.select("class", each).select("class", "e.k", "e.fp")
    own = stored(each.groupBy("k", "fp").agg(F.min("class").alias("head")), "fingerprint-tables")
    same = each.join(own, ["k", "fp"]).where("class <> head").select(F.col("head").alias("a"), F.col("class").alias("b"))
    near = links(own.select("k", "fp"), most, tables=tables)
    near = near.join(own.toDF("k", "a", "x"), ["k", "a"]).join(own.toDF("k", "b", "y"), ["k", "b"])
    edges = same.unionByName(near.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")))
    if also is not None:
        of_row = marked.join(classes, names).select("row_id", "class")
        ends = also.join(of_row.toDF("a", "x"), "a").join(of_row.toDF("b", "y"), "b").where("x <> y")
        edges = edges.unionByName(ends.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")))
    found = components(edges.distinct())
    rooted = classes.join(found.withColumnRenamed("node", "class"), "class", "left").withColumn("root", F.coalesce("root", "class"))
    stay = rooted.groupBy("root").agg(F.min("first").alias("first")).select(F.col("first.row_id").alias("stay"))
    columns = [f"c{i}" for i in range(len(docs.columns))]
    rows = docs.toDF(*columns).withColumn("row_id", F.monotonically_increasing_id())
    kept = rows.join(stay, rows["row_id"] == stay["stay"], "left_semi")
    return kept.select(*(F.col(c).alias(n) for c, n in zip(columns, docs.columns)))
