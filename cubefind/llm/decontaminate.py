"""Benchmark decontamination with DataFrame functions alone: a hash set of benchmark word windows, broadcast.

A window is `size` consecutive words of an item; an item with fewer words is one window. The longest word of each window
(ties: the least) is its anchor. One scan splits the texts into words, keeps the positions whose word is in the set of
anchors together with the words around them, and joins those with the broadcast windows of that anchor, comparing the
words of the whole window; a hit marks its words. Only positions and item ids are shuffled, by row.

The windows come to the driver and the workers in blocks of at most `block` windows (a proven bound); a larger benchmark
is matched block after block and the hits are united.

Defined results: null text has no words; items without words or with null text have no windows; a null item_id is not
listed, though its windows count as hits; repeated items and rows are kept; an empty table gives no rows; an empty benchmark hits nothing; other
columns are ignored.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubefind.llm.shared import stored

SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words_of(text: str) -> Column:
    """Words of a text column, A-Z lower-cased."""
    lower = F.translate(F.coalesce(F.col(text).cast("string"), F.lit("")), string.ascii_uppercase, string.ascii_lowercase)
    return F.array_remove(F.split(lower, SEPARATORS), "")


def benchmark_windows(benchmark: DataFrame, size: int) -> DataFrame:
    """anchor, before (words of the window before the anchor), words, items: distinct windows."""
    items = benchmark.select(F.col("item_id").cast("string").alias("item"), words_of("text").alias("w")).where("size(w) > 0")
    starts = F.sequence(F.lit(1), F.greatest(F.size("w") - size + 1, F.lit(1)))
    each = items.select("item", F.explode(F.transform(starts, lambda s: F.slice("w", s, size))).alias("words"))
    distinct = each.groupBy("words").agg(F.sort_array(F.collect_set("item")).alias("items"))
    best = F.array_min(F.transform("words", lambda w, i: F.struct((-F.length(w)).alias("n"), w.alias("w"), i.alias("i"))))
    return distinct.withColumn("best", best).select(F.col("best.w").alias("anchor"), F.col("best.i").alias("before"), "words", "items")


def _block_hits(rows: DataFrame, windows: DataFrame, anchors: list[str], size: int) -> DataFrame:
    """rows (row_id, words) with n_words, start (from 1), length, items: a row per hit, at least one per input row."""
    reach = 2 * size - 1
    found = F.filter(F.transform("words", lambda w, i: F.when(w.isin(anchors), i)), lambda i: i.isNotNull())

    def around(i):
        first = F.greatest(i - (size - 2), F.lit(1))
        return F.struct(i.alias("at"), first.alias("first"), F.element_at("words", i + 1).alias("anchor"), F.slice("words", first, reach).alias("near"))

    spots = rows.select("row_id", F.size("words").alias("n_words"), F.explode_outer(F.transform(found, around)).alias("spot"))
    spots = spots.select("row_id", "n_words", "spot.*")
    start = F.col("at") - F.col("before") + 1
    w = windows.select(F.col("anchor").alias("key"), "before", F.col("words").alias("window"), "items")
    same = (F.col("anchor") == F.col("key")) & (start >= F.col("first")) & (F.slice("near", F.greatest(start - F.col("first") + 1, F.lit(1)), F.size("window")) == F.col("window"))
    hits = spots.join(F.broadcast(w), same, "left")
    return hits.select("row_id", "n_words", F.when(F.col("window").isNotNull(), F.struct(start.alias("start"), F.size("window").alias("length"))).alias("hit"), "items")


def contamination(docs: DataFrame, benchmark: DataFrame, size: int = 10, block: int = 50_000) -> DataFrame:
    """row_id, doc_id, n_words, hits (array of start from 1, length), n_hit, items (array of ids), for every row."""
    windows = stored(benchmark_windows(benchmark, size).withColumn("block", F.lit(0)), "windows")
    total = windows.count()
    blocks = max(1, -(-total // block))
    part = F.pmod(F.xxhash64("words"), F.lit(blocks))
    rows = docs.select("doc_id", F.monotonically_increasing_id().alias("row_id"), words_of("text").alias("words"))
    hits = None
    for b in range(blocks):
        own = windows.where(part == b)
        anchors = [r.anchor for r in own.select("anchor").distinct().collect()]  # about `block` of them at most
        found = _block_hits(rows.select("row_id", "words"), own, anchors, size)
        hits = found if hits is None else hits.unionByName(found)
    grouped = hits.groupBy("row_id").agg(
        F.max("n_words").cast("long").alias("n_words"),
        F.sort_array(F.collect_set("hit")).alias("hits"),
        F.array_distinct(F.flatten(F.collect_set("items"))).alias("items"),
    )
    covered = F.array_distinct(F.flatten(F.transform("hits", lambda h: F.sequence(h["start"], h["start"] + h["length"] - 1))))
    ids = docs.select("doc_id", F.monotonically_increasing_id().alias("row_id"))
    return ids.join(grouped, "row_id").select("row_id", "doc_id", "n_words", "hits", F.size(covered).cast("long").alias("n_hit"), F.array_sort("items").alias("items"))


def clean_documents(docs: DataFrame, benchmark: DataFrame, size: int = 10) -> DataFrame:
    """The rows of docs that hold no benchmark window."""
    columns = [f"c{i}" for i in range(len(docs.columns))]
    marked = docs.toDF(*columns).withColumn("row_id", F.monotonically_increasing_id())
    bad = contamination(docs, benchmark, size).where("n_hit > 0").select("row_id")
    return marked.join(bad, "row_id", "left_anti").select(*(F.col(c).alias(n) for c, n in zip(columns, docs.columns)))
