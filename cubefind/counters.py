"""Counts and times of a search."""

from __future__ import annotations

import math
import time
from collections import defaultdict
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubefind.operators.cube import bit
from cubefind.plans.chains import Chain, is_valid


@dataclass
class Counters:
    """seconds by stage; per wave: its bounds, the cut-off after it, and (if detailed) peer sets evaluated."""

    detailed: bool = False
    seconds: dict[str, float] = field(default_factory=lambda: defaultdict(float))
    waves: list[dict] = field(default_factory=list)
    jobs: int = 0

    @contextmanager
    def timed(self, what: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[what] += time.perf_counter() - began


def exact_space(cube: DataFrame, chains: list[Chain], d: int, types: int = 1) -> dict[str, int]:
    """Peer sets and valid (peer set, chain) pairs that occur in a cube. One row per grouping comes to the driver."""
    parents = {r["gid"]: r["n"] for r in peer_set_counts(cube, d).collect()}
    peer_sets = pairs = 0
    for key, n in parents.items():
        gid, axis = divmod(key, 64)
        peer_sets += n
        pairs += n * sum(is_valid(gid, axis, c, d) for c in chains)
    return {"peer_sets": peer_sets, "pairs": pairs, "triples": pairs * types}


def peer_set_counts(cube: DataFrame, d: int) -> DataFrame:
    """gid * 64 + axis, number of peer sets: every cell is the parent of one along each dimension that it leaves open."""
    open_axes = F.filter(F.array(*(F.when(F.col("gid").bitwiseAND(bit(d, i)) == 0, F.lit(i)) for i in range(d))), lambda x: x.isNotNull())
    each = cube.select("gid", F.explode(open_axes).alias("axis"))
    return each.groupBy((F.col("gid") * 64 + F.col("axis")).alias("gid")).agg(F.count("*").alias("n"))


def probe_counts(cube: DataFrame, d: int) -> dict[str, int]:
    """Lookups to fetch every peer set: one a member from a plain cube, one a set from the peer cube."""
    members = sum(r["gid"].bit_count() * r["n"] for r in cube.groupBy("gid").agg(F.count("*").alias("n")).collect())
    sets = sum(r["n"] for r in peer_set_counts(cube, d).collect())
    return {"cell_cube": members, "peer_cube": sets}


def reuse_counts(cube: DataFrame, chains: list[Chain], d: int) -> dict[str, int]:
    """Uses of derived (cell, chain) values over all axes, distinct values, and how many uses are served by reuse."""
    uses = distinct = 0
    for r in cube.groupBy("gid").agg(F.count("*").alias("n")).collect():
        valid = sum(all(r["gid"] & bit(d, x) for x in c.dims) for c in chains)
        distinct += valid * r["n"]
        uses += valid * r["n"] * r["gid"].bit_count()
    return {"uses": uses, "distinct": distinct, "reused": uses - distinct}


def extraction_calls(sizes: list[int], chain: Chain) -> int:
    """Calls of a recursion that extracts one member's value: every step fetches all values of its dimension."""
    calls, width = 1, 1
    for _, x in reversed(chain.steps):
        width *= sizes[x]
        calls += width
    return calls


def growth(points: list[tuple[float, float]]) -> float:
    """Slope of a log-log fit: under 1 is sub-linear."""
    xs, ys = [math.log(x) for x, _ in points], [math.log(max(y, 1e-9)) for _, y in points]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys)) / sum((x - mx) ** 2 for x in xs)
