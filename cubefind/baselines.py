"""Comparators: other ways to rank what is in a cube."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cubefind.operators.cube import bit


def top_cells(cube: DataFrame, codes: list[str], k: int) -> DataFrame:
    """The k cells of most measure (the grand total left out)."""
    return cube.where("gid <> 0").orderBy(F.desc("m"), "gid", *codes).limit(k)


def surprise_cells(cube: DataFrame, codes: list[str], i: int, j: int) -> DataFrame:
    """Of the two-dimensional cuboid of dimensions i and j: measure, expectation (row total * column total / total), and
    the standardised residual."""
    d = len(codes)
    two = cube.where(F.col("gid") == bit(d, i) + bit(d, j)).select(F.col(codes[i]).alias("a"), F.col(codes[j]).alias("b"), F.col("m").cast("double").alias("m"))
    row, column, whole = F.sum("m").over(W.partitionBy("a")), F.sum("m").over(W.partitionBy("b")), None
    total = cube.where("gid = 0").select(F.col("m").cast("double").alias("total"))  # one row
    out = two.withColumn("row_total", row).withColumn("column_total", column).join(F.broadcast(total))
    expected = F.col("row_total") * F.col("column_total") / F.col("total")
    return out.select("a", "b", "m", expected.alias("expected"), ((F.col("m") - expected) / F.sqrt(expected)).alias("residual"))


def promotion_score(rows: DataFrame, groups: list[str], value: str, query: float) -> DataFrame:
    """For a query value: per group, rows times the inverse percentile rank of the query among the group's values (share
    of values at least as large)."""
    out = rows.groupBy(*groups).agg(F.count("*").alias("objects"), F.sum(F.when(F.col(value) >= query, 1).otherwise(0)).alias("above"))
    rank = F.greatest(F.col("above"), F.lit(1)) / F.col("objects")
    return out.select(*groups, "objects", rank.alias("percentile_rank"), (F.col("objects") / rank).alias("score"))


def view_deviation(facts: DataFrame, target: Column, dims: list[str], measure: Column) -> DataFrame:
    """Per dimension: how far the distribution of the target rows' measure lies from that of all other rows. L1 distance and
    Kullback-Leibler divergence (with a small floor), one scan for all dimensions."""
    each = facts.select(target.alias("target"), measure.alias("x"), F.explode(F.array(*(F.struct(F.lit(d).alias("dim"), F.col(d).cast("string").alias("value")) for d in dims))).alias("p"))
    cells = each.groupBy("p.dim", "p.value").agg(F.sum(F.when(F.col("target"), F.col("x")).otherwise(0)).cast("double").alias("t"), F.sum(F.when(F.col("target"), 0).otherwise(F.col("x"))).cast("double").alias("r"))
    w = W.partitionBy("dim")
    share = cells.select("dim", (F.col("t") / F.sum("t").over(w)).alias("p"), (F.col("r") / F.sum("r").over(w)).alias("q"))
    floor = F.lit(1e-9)
    kl = F.when(F.col("p") > 0, F.col("p") * F.log(F.col("p") / F.greatest(F.col("q"), floor))).otherwise(0.0)
    return share.groupBy("dim").agg(F.sum(F.abs(F.col("p") - F.col("q"))).alias("l1"), F.sum(kl).alias("kl"))


def raw_series(cube: DataFrame, codes: list[str], axis: int) -> DataFrame:
    """What a pivot over one dimension shows: the plain aggregate of the peers below the grand total."""
    return cube.where(F.col("gid") == bit(len(codes), axis)).select(F.col(codes[axis]).alias("member"), "v")
