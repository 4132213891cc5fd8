"""The cells that searches read for heavy peer sets, without a pass over the base cuboid for every level or grouping.

A cell is big if it has the stated share of the total. Searches of depth t read, for a big parent P and an axis a, cells of the
grouping fixed(P) + a that become big once a and at most t - 1 other dimensions are opened. So a base row decides by itself
which groupings need it: by the groupings in which its own cell is big, which are few. These are bits of a number; a needed
grouping is a mask over them. Base rows are first summed into few wider groupings, and these into the needed ones.
"""

from __future__ import annotations

from itertools import combinations
from math import prod

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cubefind.model import Encoded

#: Big cells and needed groupings that a plan may name; beyond, the levels are joined.
MOST_BIG, MOST_GROUPINGS = 5_000, 4_000
WORD = 62  # bits of a number
USED = {"sum": ["_s"], "count": ["_n"], "abs": ["_a"], "avg": ["_s", "_n"], "max": ["_hi"], "min": ["_lo"]}


class Packing:
    """Codes as few bigints, each a mixed radix of some dimensions."""

    def __init__(self, sizes: list[int]):
        self.sizes, self.place, room = sizes, [], 2**63
        key = -1
        for n in sizes:
            if room * (n + 1) >= 2**63:
                key, room = key + 1, 1
            self.place.append((key, room))
            room *= n + 1
        self.keys = [f"_k{k}" for k in range(key + 1)]

    def pack(self, names: list[str], mask: str) -> list[Column]:
        """Of the dimensions whose bit is in the mask, an expression of int type."""
        out: list[list[str]] = [["0L"] for _ in self.keys]
        for i, (c, (k, t)) in enumerate(zip(names, self.place)):
            out[k].append(f"CASE WHEN {mask} & {1 << i} <> 0 THEN cast({c} as bigint) * {t}L ELSE 0L END")
        return [F.expr(f"{' + '.join(terms)} AS {k}") for terms, k in zip(out, self.keys)]

    def code(self, i: int) -> Column:
        k, t = self.place[i]
        return F.expr(f"cast((_k{k} div {t}L) % {self.sizes[i] + 1}L as int)")


def roll_ups(wanted: list[int], sizes: list[int], rows: int) -> list[tuple[int, list[int]]]:
    """(wider grouping, needed groupings summed from it): every needed one once, at the least rows that are summed in all.
    Groupings are masks, dimension i the bit 1 << i."""
    room = lambda g: prod(n for i, n in enumerate(sizes) if g >> i & 1)
    order = sorted(wanted, key=lambda g: (-room(g), g))
    best: tuple[float, list] = (float("inf"), [])
    for limit in (0, *(rows / 2**k for k in range(7))):
        groups: list[list] = []
        for g in order:
            fits = [(room(u[0] | g), n) for n, u in enumerate(groups) if limit and (u[0] | g == u[0] or room(u[0] | g) <= limit)]
            if fits:
                into = groups[min(fits)[1]]
                into[0] |= g
                into[1].append(g)
            else:
                groups.append([g, [g]])
        cost = sum(rows + min(room(u), rows) * len(parts) for u, parts in groups)
        if cost < best[0]:
            best = cost, [(u, parts) for u, parts in groups]
    return best[1]


def _values(enc: Encoded, total_abs: float):
    """The partials that weight and value need: as bigints of hundredths where their sums fit, and back."""
    used = list(dict.fromkeys([*USED[enc.measure.weight], *USED[enc.measure.agg]]))
    small = total_abs * 100 < 2**62
    sums = [c for c in used if c in ("_s", "_a") and small]
    big = T.DecimalType(38, 2)
    into = [(F.col(c) * F.lit(100)).cast("long").alias(c) if c in sums else F.col(c) for c in used]
    merge = {"_hi": F.max, "_lo": F.min}
    agg = [merge.get(c, F.sum)(c).cast(big).alias(c) if c in ("_s", "_a") and not small else merge.get(c, F.sum)(c).alias(c) for c in used]
    back = [(F.col(c).cast("decimal(20,0)") / F.lit(100)).cast(big).alias(c) if c in sums else F.col(c) for c in used]
    return used, into, agg, back


def _big_cells(rows: DataFrame, enc: Encoded, bound: float, agg: list[Column], back: list[Column]) -> dict[int, list[tuple[int, ...]]] | None:
    """Grouping (mask) -> codes of its big cells; None if they are too many. A cell is big only if those above it are: so rows
    are first reduced to the dimensions and values that are big alone, then groupings are tried by size."""
    d, names = len(enc.dims), enc.codes
    heavy = enc.weight_of() >= F.lit(bound)
    each = F.explode(F.array(*(F.struct(F.lit(i).alias("i"), F.col(c).alias("code")) for i, c in enumerate(names)))).alias("e")
    used = [c for c in rows.columns if c not in names]
    alone = rows.select(each, *used).groupBy("e.i", "e.code").agg(*agg).select("i", "code", *back).where(heavy).limit(MOST_BIG + 1).collect()
    found: dict[int, list[tuple[int, ...]]] = {0: [()]}
    for r in alone:
        found.setdefault(1 << r["i"], []).append((r["code"],))
    if len(alone) > MOST_BIG:
        return None
    values = {i: sorted(x for (x,) in found[1 << i]) for i in range(d) if 1 << i in found}
    if len(values) < 2:
        return found
    kept = [names[i] for i in values]
    reduced = rows.select(*(F.when(F.col(names[i]).isin(v), F.col(names[i])).otherwise(F.lit(0)).alias(names[i]) for i, v in values.items()), *used)
    reduced = reduced.groupBy(*kept).agg(*agg).persist(StorageLevel.MEMORY_AND_DISK)
    packing = Packing([enc.sizes[i] if i in values else 0 for i in range(d)])
    whole = reduced.select(*(F.col(c) if c in kept else F.lit(0).alias(c) for c in names), *used)
    fixed = sum((F.when(F.col(names[i]) > 0, 1 << i).otherwise(0) for i in values), F.lit(0))
    try:
        for size in range(2, len(values) + 1):
            tried = [g for g in (sum(1 << i for i in c) for c in combinations(values, size)) if all(g & ~(1 << i) in found for i in values if g >> i & 1)]
            if not tried or len(tried) > MOST_GROUPINGS:
                break
            cells = whole.select("*", F.expr(f"explode(array({', '.join(map(str, tried))})) AS g")).where(fixed.bitwiseAND(F.col("g")) == F.col("g"))
            cells = cells.select("g", *packing.pack(names, "g"), *used).groupBy("g", *packing.keys).agg(*agg).select("g", *packing.keys, *back)
            got = cells.where(heavy).select("g", *(packing.code(i).alias(names[i]) for i in range(d))).limit(MOST_BIG + 1).collect()
            for r in got:
                found.setdefault(r["g"], []).append(tuple(r[names[i]] for i in range(d) if r["g"] >> i & 1))
            if sum(map(len, found.values())) > MOST_BIG:
                return None
        return None if tried and len(tried) > MOST_GROUPINGS else found
    finally:
        reduced.unpersist()


def needed_groupings(big: list[int], d: int, depth: int) -> dict[int, list[int]]:
    """Needed grouping -> positions of those in `big` by whose cells it is needed: it adds at most `depth` dimensions to one,
    an axis among them that leaves a grouping with big cells."""
    have = set(big)
    out = {}
    for g in sorted({b | a for b in big for a in (0, *(1 << i for i in range(d)))}):
        axes = sum(1 << i for i in range(d) if g >> i & 1 and g & ~(1 << i) in have)
        by = [n for n, b in enumerate(big) if b == g or (b & g == b and (g & ~b).bit_count() <= depth and g & ~b & axes)]
        out[g] = by
    return out


def thin_cells(enc: Encoded, min_share: float, depth: int) -> DataFrame | None:
    """gid, codes and the partials in use of every needed cell; None where big cells or groupings are too many to name."""
    d, names = len(enc.dims), enc.codes
    weight = enc.weight_of()
    whole = enc.base.agg(F.sum(weight).alias("t"), F.sum("_a").cast("double").alias("a"), F.count("*").alias("n")).first()
    if not d or d > 30 or not whole["t"] or whole["t"] <= 0:
        return None
    used, into, agg, back = _values(enc, whole["a"])
    rows = enc.base.select(*names, *into)
    big = _big_cells(rows, enc, float(whole["t"]) * min_share, agg, back)
    if big is None:
        return None
    groupings = sorted(big)
    needed = needed_groupings(groupings, d, depth)
    if len(needed) > MOST_GROUPINGS:
        return None
    words = range(len(groupings) // WORD + 1)

    def marked(frame: DataFrame, *key: str) -> DataFrame:
        """With the groupings in which the row's own cell is big, as bits."""
        bits: list[list[str]] = [["0L"] for _ in words]
        for n, g in enumerate(groupings):
            at = [i for i in range(d) if g >> i & 1]
            packing = Packing([enc.sizes[i] for i in at])
            if len(packing.keys) == 1:
                keys = [sum(code * t for code, (_, t) in zip(cell, packing.place)) for cell in big[g]]
                number = " + ".join(f"cast({names[i]} as bigint) * {t}L" for i, (_, t) in zip(at, packing.place))
                holds = f"{number} IN ({', '.join(f'{k}L' for k in keys)})"
            else:
                holds = " OR ".join(["false" if at else "true", *("(" + " AND ".join(f"{names[i]} = {code}" for i, code in zip(at, cell)) + ")" for cell in big[g] if at)])
            bits[n // WORD].append(f"CASE WHEN {holds} THEN {1 << n % WORD}L ELSE 0L END")
        return frame.select(*key, *names, *used, *(F.expr(f"{' + '.join(b)} AS _w{k}") for k, b in enumerate(bits)))

    def entry(g: int, by: set[int], u: int) -> str:
        masks = [sum(1 << n % WORD for n in by if n // WORD == k) for k in words]
        return f"named_struct('u', {u}, 'g', {g}, {', '.join(f"'m{k}', {m}L" for k, m in enumerate(masks))})"

    def listed(parts: list[str]) -> str:
        return f"array({', '.join(parts)})"

    packing = Packing(enc.sizes)

    def summed(frame: DataFrame, entries: str, *key: str) -> DataFrame:
        hit = " | ".join(f"(_w{k} & e.m{k})" for k in words)
        rows = frame.select("*", F.expr(f"explode({entries}) AS e")).where(f"({hit}) <> 0")
        rows = rows.select(*(F.col(f"e.{c}").alias(c) for c in key), *packing.pack(names, "e.g"), *used)
        made = rows.groupBy(*key, *packing.keys).agg(*agg)
        return made.select(*key, *(packing.code(i).alias(c) for i, c in enumerate(names)), *used)

    groups = roll_ups(list(needed), enc.sizes, whole["n"])
    wide = listed([entry(u, set().union(*(needed[g] for g in parts)), n) for n, (u, parts) in enumerate(groups)])
    cells = summed(marked(rows), wide, "u")
    if any(parts != [u] for u, parts in groups):
        parts = listed([listed([entry(g, set(needed[g]), n) for g in parts]) for n, (_, parts) in enumerate(groups)])
        cells = summed(marked(cells, "u"), f"element_at({parts}, u + 1)")
    gid = sum((F.when(F.col(c) > 0, 1 << (d - 1 - i)).otherwise(0) for i, c in enumerate(names)), F.lit(0))
    return cells.select(gid.cast("int").alias("gid"), *names, *back)
