"""Links between texts whose sets of word shingles have a Jaccard similarity of `least` or more.

Candidates share one of 20 bands of 5 minimum hashes: a pair at similarity 0.8 is missed with a chance of 0.04 %, one at
0.9 practically never. Every candidate is then decided by its exact similarity, of sets of 64-bit shingle hashes (two
shingles of one text pair collide with a chance of about n**2 / 2**64); equal sets are one, by 128 bits.

Pairs are checked in two rounds, so that a large group of near copies costs no square. First each member of a band is
compared with the band's leader, the member whose bands are the fullest, which is the one nearest to whatever the group
are copies of. Then, in bands whose members are still in several components, the strays (members outside the band's largest
component) are joined exactly with all members of such bands by their rare shingles: with shingles ordered by how many of
these texts hold them, two texts at the wanted similarity share one among the first of each, at places that leave room
for the overlap they need (prefix, length and position bounds). What sets a stray apart is rare, so texts that are not alike
hardly meet. Whatever is not compared is linked already or cannot be alike, so components are those of all candidate pairs.

Row numbers come from the scan: docs must give the same rows in the same order when read again, as tables do. Null text
is empty; a text with fewer words than a shingle is one shingle; an empty table gives no links.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from xxhash import xxh3_128_digest

from cubefind.llm.shared import SortedArrays, as_bytes, mix, small_batches, stored
from cubefind.llm.simhash import components, shingle_hashes

BANDS, DEEP, SPLIT = 20, 5, 500
_TIMES, _PLUS, _JOIN = (np.random.default_rng(k).integers(1, 2**63, BANDS * DEEP, dtype=np.uint64) * np.uint64(2) + np.uint64(1) for k in (11, 12, 13))


def shingle_set(text: bytes, size: int) -> np.ndarray:
    return np.unique(shingle_hashes(text, size).astype(np.uint64))


def digest(hashes: np.ndarray) -> np.ndarray:
    return np.frombuffer(xxh3_128_digest(hashes.tobytes()), np.int64)


def bands_of(hashes: np.ndarray) -> np.ndarray:
    """One 64-bit key a band; none for an empty set."""
    if not len(hashes):
        return np.empty(0, np.int64)
    least = np.full(BANDS * DEEP, 2**64 - 1, np.uint64)
    for at in range(0, len(hashes), 4096):
        least = np.minimum(least, (_TIMES[:, None] * hashes[None, at : at + 4096] + _PLUS[:, None]).min(axis=1))
    joined = (mix(least) * _JOIN).reshape(BANDS, DEEP).sum(axis=1, dtype=np.uint64)
    return mix(joined + np.arange(BANDS, dtype=np.uint64)).view(np.int64)


def _signatures(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, "text"):
            sets = [shingle_set(t, size) for t in batch.column("text").to_pylist()]
            d = np.stack([digest(s) for s in sets])
            yield pa.RecordBatch.from_arrays([batch.column("row_id"), pa.array(d[:, 0]), pa.array(d[:, 1]), pa.array([bands_of(s) for s in sets], pa.list_(pa.int64()))], names=["row_id", "d0", "d1", "bands"])

    return run


def _sets(size: int, wanted: SortedArrays):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, "text"):
            sets = [shingle_set(t, size) for t in batch.column("text").to_pylist()]
            # a d0 shared by chance only makes a set too many, which the join below drops
            hit, _ = wanted.find(np.array([digest(s)[0] for s in sets], np.int64).view(np.uint64))
            at = np.flatnonzero(hit)
            if len(at):
                ends = np.cumsum([0, *(len(sets[i]) for i in at)]).astype(np.int32)
                hashes = np.concatenate([sets[i] for i in at]).view(np.int64)
                yield pa.RecordBatch.from_arrays([batch.column("row_id").take(pa.array(at)), pa.ListArray.from_arrays(pa.array(ends), pa.array(hashes))], names=["row_id", "hashes"])

    return run


def _checked(pairs: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """Those of the distinct pairs a, b that are alike. A row with many pairs is dealt over several tasks."""
    pairs = stored(pairs, "pairs")
    often = pairs.select(F.explode(F.array("a", "b")).alias("row")).groupBy("row").agg(F.count("*").alias("n")).where(F.col("n") > SPLIT).select("row", F.lit(True).alias("hot"))
    # the end with many pairs goes to the left; a pair of two such ends stays as it is
    turned = pairs.join(often.toDF("a", "hot_a"), "a", "left").join(often.toDF("b", "hot_b"), "b", "left")
    turn = F.col("hot_a").isNull() & F.col("hot_b").isNotNull()
    pairs = turned.select(F.when(turn, F.col("b")).otherwise(F.col("a")).alias("a"), F.when(turn, F.col("a")).otherwise(F.col("b")).alias("b"))
    parts = pairs.groupBy("a").agg(F.ceil(F.count("*") / SPLIT).cast("long").alias("parts"))
    left = sets.join(parts, sets["row_id"] == parts["a"]).select("a", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"), F.col("hashes").alias("x"))
    right = pairs.join(parts, "a").select("a", "b", F.pmod(F.xxhash64("b"), "parts").alias("part"))
    right = right.join(sets.select(F.col("row_id").alias("b"), F.col("hashes").alias("y")), "b")
    n, m = F.size("x"), F.size("y")
    near = right.join(left, ["a", "part"]).where(F.least(n, m) >= F.greatest(n, m) * least - 1e-6)
    both = F.size(F.array_intersect("x", "y"))  # sets without repeats
    alike = near.where(both >= (n + m - both) * least - 1e-9)
    return alike.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))


STEP = 1.02  # lengths are matched by classes, each longer than the one before by this factor


def _rare_pairs(rows: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """rows: row, root, stray. Pairs a < b of different roots, one a stray, that may be alike: none that are alike is missing."""
    known = rows.join(sets.withColumnRenamed("row_id", "row"), "row").select("row", "root", "stray", "hashes")
    each = stored(known.select("row", "root", "stray", F.size("hashes").alias("n"), F.explode("hashes").alias("shingle")), "rare-shingles")
    counts = each.groupBy("shingle").agg(F.count("*").alias("held"))
    place = F.row_number().over(W.partitionBy("row").orderBy("held", "shingle"))
    placed = each.join(counts, "shingle").withColumn("at", place)
    n, at, tiny = F.col("n"), F.col("at"), 1e-6
    placed = stored(placed.where(at <= n - F.ceil(n * least - tiny) + 1).drop("held"), "rare-prefixes")

    def length_class(e):
        return F.floor(F.log(F.greatest(e, F.lit(1.0))) / float(np.log(STEP))).cast("int")

    # of a pair the longer text asks (ties: both), the shorter one is found
    found = placed.where(at <= n - F.ceil(n * (2 * least / (1 + least)) - tiny) + 1).withColumn("size", length_class(n))
    room = F.least(n, F.floor((n - at + 1) * ((1 + least) / least) - n + tiny))
    asking = placed.withColumn("room", room).where(F.col("room") >= n * least - tiny)
    asking = asking.withColumn("size", F.explode(F.sequence(length_class(F.ceil(n * least - tiny)), length_class(F.col("room")))))
    names = ["row", "root", "n", "at"]
    out = None
    for x, y in ((asking.where("stray"), found), (asking.where("not stray"), found.where("stray"))):
        x = x.select("shingle", "size", *(F.col(c).alias(f"x_{c}") for c in names))
        y = y.select("shingle", "size", *(F.col(c).alias(f"y_{c}") for c in names))
        both = x.join(y, ["shingle", "size"]).where("x_root <> y_root and y_n <= x_n")
        fits = F.least(F.col("x_n") - F.col("x_at"), F.col("y_n") - F.col("y_at")) + 1 >= (F.col("x_n") + F.col("y_n")) * (least / (1 + least)) - tiny
        pairs = both.where(fits).select(F.least("x_row", "y_row").alias("a"), F.greatest("x_row", "y_row").alias("b"))
        out = pairs if out is None else out.unionByName(pairs)
    return out.distinct()


def similar_rows(docs: DataFrame, size: int = 5, least: float = 0.8) -> DataFrame:
    """Links a, b (a < b) between row numbers of docs, as of monotonically_increasing_id."""
    rows = docs.select(F.monotonically_increasing_id().alias("row_id"), as_bytes().alias("text"))
    marked = stored(rows.mapInArrow(_signatures(size), "row_id long, d0 long, d1 long, bands array<long>"), "signatures")
    heads = stored(marked.groupBy("d0", "d1").agg(F.min("row_id").alias("head"), F.first("bands").alias("bands")), "shingle-classes")
    same = marked.select("row_id", "d0", "d1").join(heads.select("d0", "d1", "head"), ["d0", "d1"]).where("row_id <> head")

    each = heads.select("d0", F.col("head").alias("row"), F.explode("bands").alias("band"))
    full = each.groupBy("band").agg(F.count("*").alias("n")).where("n > 1")
    members = stored(each.join(full, "band"), "bands")
    weight = members.groupBy("row").agg(F.sum("n").alias("weight"))
    leaders = members.join(weight, "row").groupBy("band").agg(F.min(F.struct((-F.col("weight")).alias("w"), "row"))["row"].alias("leader"))
    members = stored(members.select("d0", "row", "band").join(leaders, "band"), "bands")
    wanted = SortedArrays.write(members.select("d0").distinct(), "d0")
    made = rows.mapInArrow(_sets(size, wanted), "row_id long, hashes array<long>")
    sets = stored(made.join(members.select(F.col("row").alias("row_id")).distinct(), "row_id", "left_semi"), "shingle-sets")

    pairs = members.where("row <> leader").select(F.least("leader", "row").alias("a"), F.greatest("leader", "row").alias("b")).distinct()
    edges = stored(_checked(pairs, sets, least), "similar")
    found = components(edges)
    placed = stored(members.join(found.withColumnRenamed("node", "row"), "row", "left").select("band", "row", F.coalesce("root", "row").alias("root")), "bands")
    sizes = placed.groupBy("band", "root").agg(F.count("*").alias("n")).groupBy("band")
    mixed = sizes.agg(F.max(F.struct("n", "root")).alias("top"), F.count("*").alias("roots")).where("roots > 1").select("band", F.col("top.root").alias("main"))
    rows = placed.join(mixed, "band").groupBy("row", "root").agg(F.max(F.col("root") != F.col("main")).alias("stray"))
    more = _rare_pairs(stored(rows, "strays"), sets, least).join(pairs, ["a", "b"], "left_anti")
    return same.select(F.col("head").alias("a"), F.col("row_id").alias("b")).unionByName(edges).unionByName(_checked(more, sets, least))
