"""Peer sets: cells that differ in one dimension, the axis, alone.

Long form: one row per (peer set, member): axis, gid and codes of the parent cell (axis code 0), the member's code.
The peer cube is the long form sorted inside each peer set by descending measure, clustered by its key.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubefind.operators.cube import bit, fixed_axes


def members(cells: DataFrame, codes: list[str], axes: list[int] | None = None) -> DataFrame:
    """cells with axis and member; gid and codes become the parent's, other columns stay."""
    d = len(codes)
    axis = fixed_axes(d) if axes is None else F.array_intersect(fixed_axes(d), F.array(*map(F.lit, axes)))
    rest = [c for c in cells.columns if c not in ("gid", *codes)]
    wide = cells.select("*", F.explode(axis).alias("axis"))
    power = F.element_at(F.array(*(F.lit(bit(d, i)) for i in range(d))), F.col("axis") + 1)
    member = F.element_at(F.array(*codes), F.col("axis") + 1)
    parent = [F.when(F.col("axis") == i, F.lit(0)).otherwise(F.col(c)).alias(c) for i, c in enumerate(codes)]
    return wide.select("axis", (F.col("gid") - power).cast("int").alias("gid"), *parent, member.alias("member"), *rest)


def build_peer_cube(cube: DataFrame, codes: list[str]) -> DataFrame:
    """The long form, clustered by peer set and sorted by descending measure (ties: ascending member)."""
    key = ["axis", "gid", *codes]
    return members(cube, codes).repartition(*key).sortWithinPartitions(*key, F.desc("m"), "member")


def peer_lists(peer_cube: DataFrame, codes: list[str], max_list: int = 10_000) -> DataFrame:
    """One array of (m, member) per peer set, in the peer cube's order. For domains up to max_list: longer ones raise."""
    key = ["axis", "gid", *codes]
    entry = F.struct("m", (-F.col("member")).alias("back"))
    rows = peer_cube.groupBy(*key).agg(F.sort_array(F.collect_list(entry), False).alias("list"))
    fit = F.when(F.size("list") > max_list, F.raise_error(F.lit(f"a peer set has over {max_list} members: use the long form"))).otherwise(F.col("list"))
    return rows.select(*key, F.transform(fit, lambda e: F.struct(e["m"].alias("m"), (-e["back"]).alias("member"))).alias("list"))


def peers_of(peer_cube: DataFrame, codes: list[str], axis: int, cell: list[int]) -> DataFrame:
    """One peer set by its parent cell: reads one cluster."""
    found = peer_cube.where(F.col("axis") == axis)
    for c, code in zip(codes, cell):
        found = found.where(F.col(c) == code)
    gid = sum(bit(len(codes), i) for i, code in enumerate(cell) if code)
    return found.where(F.col("gid") == gid)
