"""Analysis steps: window expressions over the peers of a cell along one dimension.

A step gets the value column, the window over all peers, and the same window ordered by position, and returns a Column.
Null values (a predecessor that is not there) stay null and do not take part. `yields` says what the result is (see
cubefind.plans.chains) and `accepts` which kinds it may follow.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cubefind.sources.io import stored


@dataclass(frozen=True)
class Step:
    name: str
    make: Callable[[Column, Column, list[Column | str]], Column]  # value, position, peer key
    ordinal: bool = False
    yields: str = "value"
    accepts: frozenset[str] | None = None  # None: any
    sql: Callable[[str, str, str], str] | None = None


def _rank(v: Column, pos: Column, peers: list) -> Column:
    return F.when(v.isNotNull(), F.rank().over(W.partitionBy(*peers).orderBy(v.desc_nulls_last())).cast("double"))


def _share(v: Column, pos: Column, peers: list) -> Column:
    whole = F.sum(v).over(W.partitionBy(*peers))
    return F.when(whole != 0, v / whole)


def _dev(v: Column, pos: Column, peers: list) -> Column:
    return v - F.avg(v).over(W.partitionBy(*peers))


def _prev(v: Column, pos: Column, peers: list) -> Column:
    w = W.partitionBy(*peers).orderBy(pos)
    return F.when(F.lag(pos).over(w) == pos - 1, v - F.lag(v).over(w))


def _prev_present(v: Column, pos: Column, peers: list) -> Column:
    return v - F.lag(v).over(W.partitionBy(*peers).orderBy(pos))


def _gap_top(v: Column, pos: Column, peers: list) -> Column:
    return v - F.max(v).over(W.partitionBy(*peers))


STEPS: dict[str, Step] = {}


def register_step(name: str, make, ordinal: bool = False, accepts=None, yields: str = "value", sql=None) -> Step:
    """Makes a step known by name; an analyst's own steps are registered the same way as the built-in ones."""
    STEPS[name] = Step(name, make, ordinal, yields, None if accepts is None else frozenset(accepts), sql)
    return STEPS[name]


register_step("rank", _rank, yields="rank", accepts={"additive", "plain", "share", "dev", "prev", "value"}, sql=lambda v, pos, k: f"CASE WHEN {v} IS NOT NULL THEN CAST(rank() OVER (PARTITION BY {k} ORDER BY {v} DESC NULLS LAST) AS DOUBLE) END")
register_step("share", _share, yields="share", accepts={"additive", "share"}, sql=lambda v, pos, k: f"CASE WHEN sum({v}) OVER (PARTITION BY {k}) <> 0 THEN {v} / sum({v}) OVER (PARTITION BY {k}) END")
register_step("dev", _dev, yields="dev", accepts={"additive", "plain", "share", "dev", "prev", "value"}, sql=lambda v, pos, k: f"{v} - avg({v}) OVER (PARTITION BY {k})")
register_step("prev", _prev, ordinal=True, yields="prev", sql=lambda v, pos, k: f"CASE WHEN lag({pos}) OVER (PARTITION BY {k} ORDER BY {pos}) = {pos} - 1 THEN {v} - lag({v}) OVER (PARTITION BY {k} ORDER BY {pos}) END")
register_step("prev_present", _prev_present, ordinal=True, yields="prev", sql=lambda v, pos, k: f"{v} - lag({v}) OVER (PARTITION BY {k} ORDER BY {pos})")
register_step("gap_top", _gap_top, yields="value", accepts={"additive", "plain", "share", "dev", "prev", "value"}, sql=lambda v, pos, k: f"{v} - max({v}) OVER (PARTITION BY {k})")

DEFAULT_STEPS = ("rank", "share", "dev", "prev")


def apply_step(cells: DataFrame, codes: list[str], dim: int, value: str, name: str, out: str) -> DataFrame:
    """cells (gid, codes, value) that fix the dimension, with the step's result as a new column."""
    peers = ["gid", *(c for i, c in enumerate(codes) if i != dim)]
    return cells.where(F.col(codes[dim]) != 0).withColumn(out, STEPS[name].make(F.col(value), F.col(codes[dim]), peers))


def rank_in_ranges(rows: DataFrame, key: list[str], out: str, ties: bool) -> DataFrame:
    """Places (1 = largest value) within keys whose rows are too many for one task: range partitions over (key, value), local
    places, and the key's rows in the partitions before (one row per key and partition). ties: equal values share the
    least place, else the position decides. Nulls come last."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    order = [F.desc_nulls_last("value"), *([] if ties else ["position"])]
    ranged = stored(rows.repartitionByRange(parts, *key, *order).withColumn("part", F.spark_partition_id()), "ranges")
    counts = ranged.groupBy(*key, "part").agg(F.count("*").alias("n"))
    before = W.partitionBy(*key).orderBy("part").rowsBetween(W.unboundedPreceding, -1)
    before = counts.select(*key, "part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("shift"))
    local = (F.rank() if ties else F.row_number()).over(W.partitionBy(*key, "part").orderBy(*order))
    placed = ranged.withColumn("local", local).join(F.broadcast(before), [*key, "part"])  # equal keys and values fall in one part
    return placed.withColumn(out, F.col("local") + F.col("shift")).drop("part", "local", "shift")


def apply_split(rows: DataFrame, key: list[str], steps: list[str]) -> DataFrame:
    """The steps as columns w_<step>, for peer sets too large for one task. rows: key, position, value and others.

    Sums, means and maxima are aggregated by part and broadcast (one row a peer set); the predecessor is found by an equi-join
    on the position; ranks by ranges. Steps of the user's own have no such form and run as windows."""
    for s in steps:
        out = f"w_{s}"
        if s in ("share", "dev", "gap_top"):
            whole = rows.groupBy(*key).agg({"share": F.sum("value"), "dev": F.avg("value"), "gap_top": F.max("value")}[s].alias("whole"))
            v = F.col("value")
            e = F.when(F.col("whole") != 0, v / F.col("whole")) if s == "share" else v - F.col("whole")
            rows = rows.join(F.broadcast(whole), key).withColumn(out, e).drop("whole")
        elif s == "prev":
            before = rows.select(*key, (F.col("position") + 1).alias("position"), F.col("value").alias("before"))
            rows = rows.join(before, [*key, "position"], "left").withColumn(out, F.col("value") - F.col("before")).drop("before")
        elif s == "rank":
            rows = rank_in_ranges(rows, key, out, True).withColumn(out, F.when(F.col("value").isNotNull(), F.col(out).cast("double")))
        else:
            rows = rows.withColumn(out, STEPS[s].make(F.col("value"), F.col("position"), key))
    return rows
