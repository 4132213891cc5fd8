"""The cell cube: every cell of every grouping, keyed by (gid, c1..cd).

gid is the mask of fixed dimensions (first dimension the highest bit), 0 in a code column means "all". Columns: m the
additive weight measure (decimal, exact), v the level-1 value (double).
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubefind.model import PARTIALS, Encoded, merged
from cubefind.operators.thin import thin_cells
from cubefind.sources.io import stored

MAX_DIMS = 12


def bit(d: int, i: int) -> int:
    return 1 << (d - 1 - i)


def _finish(enc: Encoded, cells: DataFrame) -> DataFrame:
    return cells.select("gid", *enc.codes, enc.weight_of().alias("m"), enc.value_of().alias("v"))


def build_cube(enc: Encoded, strategy: str = "cube", max_fixed: int | None = None, min_share: float | None = None, depth: int = 2) -> DataFrame:
    """strategy: 'cube' groups once through Spark's CUBE over the base cuboid; 'sets' through the grouping sets with at
    most max_fixed fixed dimensions; 'lattice' rolls every cuboid up from its smallest parent; 'levels' goes from the total
    down one dimension at a time and keeps just the cells that searches of the given depth read for peer sets of
    min_share of the total or more (for non-negative measures; exact above that weight)."""
    d = len(enc.dims)
    if d > MAX_DIMS and strategy != "levels" and not (strategy == "sets" or max_fixed is not None):
        raise ValueError(f"{d} dimensions make {2**d} groupings; at most {MAX_DIMS} are allowed: use the levels, or max_fixed")
    if strategy == "cube" and max_fixed is None:
        gid = F.lit(2**d - 1) - F.grouping_id(*(F.col(c) for c in enc.codes))
        grouped = enc.base.cube(*enc.codes).agg(gid.cast("int").alias("gid"), *merged())
        return _finish(enc, grouped.fillna(0, enc.codes))
    if strategy in ("cube", "sets"):
        fixed = range(0, (d if max_fixed is None else max_fixed) + 1)
        wanted = [sum(bit(d, i) for i in c) for g in fixed for c in combinations(range(d), g)]
        sets = [[F.col(enc.codes[i]) for i in range(d) if w & bit(d, i)] for w in wanted]
        gid = F.lit(2**d - 1) - F.grouping_id(*(F.col(c) for c in enc.codes))
        grouped = enc.base.groupingSets(sets, *(F.col(c) for c in enc.codes)).agg(*(F.coalesce(F.col(c), F.lit(0)).alias(f"k{c}") for c in enc.codes), gid.cast("int").alias("gid"), *merged())
        keep = grouped.select("gid", *(F.col(f"k{c}").alias(c) for c in enc.codes), *PARTIALS)
        return _finish(enc, keep)
    if strategy == "lattice":
        full = 2**d - 1
        made: dict[int, DataFrame] = {full: enc.base.select(F.lit(full).alias("gid"), *enc.codes, *PARTIALS)}
        for g in sorted(range(full), key=lambda x: -x.bit_count()):
            # the parent whose extra dimension has the smallest domain
            extra = min((i for i in range(d) if not g & bit(d, i)), key=lambda i: enc.sizes[i])
            up = made[g | bit(d, extra)]
            fixed = [enc.codes[i] for i in range(d) if g & bit(d, i)]
            agg = up.groupBy(*fixed).agg(*merged()) if fixed else up.agg(*merged()).where("_n is not null")
            made[g] = agg.select(F.lit(g).alias("gid"), *(F.col(c) if c in fixed else F.lit(0).alias(c) for c in enc.codes), *PARTIALS)
        out = None
        for frame in made.values():
            out = frame if out is None else out.unionByName(frame)
        return _finish(enc, out)
    if strategy == "levels":
        thin = thin_cells(enc, min_share, depth) if min_share else None
        return _finish(enc, _levels(enc, min_share or 0.0, depth) if thin is None else thin)
    raise ValueError(f"unknown strategy {strategy}")


def _levels(enc: Encoded, min_share: float, depth: int) -> DataFrame:
    """All cells that lead, when at most `depth` of their dimensions are opened, to a cell of min_share of the total.

    Those are the cells that chains of that depth read for peer sets of such weight. If a cell has the property, so has the
    cell without its last fixed dimension; hence one pass per level over the rows of cells that have it, each cell
    reached by one order of dimensions, is enough."""
    d = len(enc.dims)
    names = enc.codes
    base = enc.base.select(*(F.col(c).alias(f"b{i}") for i, c in enumerate(names)), *PARTIALS)
    rows = base.select(F.lit(0).alias("gid"), F.lit(-1).alias("last"), *(F.lit(0).alias(c) for c in names), *base.columns)
    total = float(enc.base.agg(F.sum(enc.weight_of()).alias("t")).first()["t"] or 0)
    key = ["gid", "last", *names]
    weight = enc.weight_of()
    out = rows.groupBy(*key).agg(*merged())
    if min_share > 0:
        out = stored(out, "level")
    big = out.where(weight >= F.lit(total * min_share)).select("gid", *names)
    for level in range(1, d + 1):
        # children of a cell fix one later dimension
        nxt = F.explode(F.expr(f"filter(array({', '.join(map(str, range(d)))}), j -> j > last)")).alias("j")
        wide = rows.select(*rows.columns, nxt)
        fixed = [F.when(F.col("j") == i, F.col(f"b{i}")).otherwise(F.col(c)).alias(c) for i, c in enumerate(names)]
        power = F.element_at(F.array(*(F.lit(bit(d, i)) for i in range(d))), F.col("j") + 1)
        rows = wide.select((F.col("gid") + power).cast("int").alias("gid"), F.col("j").alias("last"), *fixed, *base.columns)
        cells = rows.groupBy(*key).agg(*merged())
        if min_share > 0:  # each level as tables: the next one starts from a short plan
            cells = stored(cells, "level")
            big = stored(big.unionByName(cells.where(weight >= F.lit(total * min_share)).select("gid", *names)), "big")
            near = stored(_opened(cells.select(*key), big, names, min(depth, level)).select(*key), "near")
            cells = cells.join(near, key, "left_semi")
            rows = stored(rows.join(near, key, "left_semi"), "rows")
        out = out.unionByName(cells)
    return out.drop("last")


def _opened(cells: DataFrame, big: DataFrame, names: list[str], depth: int) -> DataFrame:
    """Cells that are big once at most `depth` of their fixed dimensions are opened."""
    d = len(names)
    removals = [sum(bit(d, i) for i in t) for k in range(depth + 1) for t in combinations(range(d), k)]
    masks = F.explode(F.filter(F.array(*map(F.lit, removals)), lambda t: t.bitwiseAND(F.col("gid")) == t)).alias("t")
    each = cells.select("*", masks)
    up = [F.when(F.col("t").bitwiseAND(bit(d, i)) != 0, F.lit(0)).otherwise(F.col(c)).alias(f"u{c}") for i, c in enumerate(names)]
    each = each.select(*cells.columns, (F.col("gid") - F.col("t")).alias("ugid"), *up)
    on = big.select(F.col("gid").alias("ugid"), *(F.col(c).alias(f"u{c}") for c in names))
    return each.join(on, ["ugid", *(f"u{c}" for c in names)], "left_semi").select(*cells.columns).distinct()


def total_of(cube: DataFrame) -> float:
    """Grand total of the weight measure (0 for an empty cube)."""
    row = cube.where("gid = 0").agg(F.sum("m").alias("m")).first()
    return float(row["m"] or 0)


def lookup(cube: DataFrame, enc: Encoded, fixed: dict[str, int]) -> DataFrame:
    """The row of one cell, by codes: prunes partitions of a stored cube by gid."""
    d = len(enc.dims)
    index = {x.name: i for i, x in enumerate(enc.dims)}
    found = cube.where(F.col("gid") == sum(bit(d, index[n]) for n in fixed))
    for n, code in fixed.items():
        found = found.where(F.col(enc.codes[index[n]]) == code)
    return found


def iceberg(cube: DataFrame, percent: float, codes: list[str], mode: str = "entry") -> DataFrame:
    """'entry' keeps cells of at least percent of the total (which shrinks sums over peers: approximate); 'peer' keeps
    every cell that belongs to a peer set of that weight, so whatever scores above it stays exact."""
    total = total_of(cube)
    bound = F.lit(total * percent / 100)
    if mode == "entry":
        return cube.where(F.col("m") >= bound)
    d = len(codes)
    parents = cube.where(F.col("m") >= bound).select("gid", *codes)
    keys = None
    for i, c in enumerate(codes):
        members = cube.where(F.col(c) != 0)
        p = parents.where(F.col(c) == 0).select(F.col("gid").alias("pg"), *(F.col(x).alias(f"p{x}") for x in codes))
        on = [F.col("gid") - bit(d, i) == F.col("pg"), *(F.col(x) == F.col(f"p{x}") for x in codes if x != c)]
        part = members.join(p, on, "left_semi")
        keys = part if keys is None else keys.unionByName(part)
    return keys.unionByName(cube.where("gid = 0")).distinct()


def fixed_axes(d: int) -> Column:
    """Array of the dimensions (0-based) that a cell fixes."""
    return F.filter(F.array(*(F.when(F.col("gid").bitwiseAND(bit(d, i)) != 0, F.lit(i)) for i in range(d))), lambda x: x.isNotNull())
