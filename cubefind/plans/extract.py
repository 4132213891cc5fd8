"""Series of derived values: chain prefixes are numbers in a column, so one plan serves all chains at once.

Two ways, with equal results:

by_windows: a chain's value at a cell is a column that windows compute once for all members, peer sets and axes: one
window stage a level, whatever the number of chains and dimensions.
by_asking: every member of every peer set fetches the peers its chain's last step ranges over, and these ask in turn for
the prefix. Peers come from the peer cube (one entry a peer set) or from the plain cube (one probe a value of the
dimension). With `within`, members of a peer set along the chain's last dimension ask once together.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubefind.operators.steps import STEPS, apply_split
from cubefind.plans.chains import Chain
from cubefind.plans.grid import Grid

SET = ["axis", "parent"]


class Trie:
    """Prefixes of chains as numbers: the empty one is 0, a longer one is its prefix times a base plus its last step."""

    def __init__(self, chains: list[Chain], d: int, order: tuple[str, ...] = ()):
        used = dict.fromkeys(s for c in chains for s, _ in c.steps)
        self.steps = [s for s in dict.fromkeys((*order, *used)) if s in used]
        self.d, self.base = d, len(self.steps) * d + 1
        self.ends: dict[int, int] = {}
        self.levels: list[dict[int, set[int]]] = []  # a level: prefix -> steps (as digits) that follow it
        for i, c in enumerate(chains):
            node = 0
            for level, (s, x) in enumerate(c.steps):
                if level == len(self.levels):
                    self.levels.append({})
                self.levels[level].setdefault(node, set()).add(self.digit(s, x))
                node = node * self.base + self.digit(s, x)
            self.ends[node] = i
        if self.base ** len(self.levels) >= 2**63:
            raise ValueError("chains too deep")

    def digit(self, step: str, x: int) -> int:
        return self.steps.index(step) * self.d + x + 1

    def dims_of(self, node: int) -> set[int]:
        out = set()
        while node:
            node, digit = divmod(node, self.base)
            out.add((digit - 1) % self.d)
        return out

    def named(self, frame: DataFrame) -> DataFrame:
        """node replaced by the chain's index: a table of the chains' size is broadcast."""
        if list(self.ends) == [0]:
            return frame.withColumn("chain", F.lit(self.ends[0])).drop("node")
        table = frame.sparkSession.createDataFrame(list(self.ends.items()), "node long, chain int")
        return frame.join(F.broadcast(table), "node").drop("node")


def large_sets(peers: DataFrame, grid: Grid, most: int) -> DataFrame | None:
    """Peer sets with over `most` members: none where no domain is so large, else at most rows / most of them."""
    axes = [i for i, n in enumerate(grid.sizes) if n > most]
    if not axes:
        return None
    return peers.where(F.col("axis").isin(axes)).groupBy(*SET).agg(F.count("*").alias("n")).where(F.col("n") > most).select(*SET)


def by_windows(cells: DataFrame, peers: DataFrame, grid: Grid, trie: Trie, wanted: DataFrame | None = None, large: DataFrame | None = None, sized=lambda frame: frame) -> DataFrame:
    """cell, node, value of every chain at every cell that it is valid at, or at the wanted ones (cell) and their peers.

    cells: cell, v. peers: the peer cube (axis, parent, position, cell, v). sized: applied to the sets that are read before
    they are joined, for a caller who counts and broadcasts them."""
    asked: list[DataFrame | None] = [None] * len(trie.levels)
    if wanted is not None:  # from the last step to the first: the peer sets that are read
        for level in reversed(range(len(trie.levels))):
            asked[level] = sized(grid.opened(wanted.select("cell")).select(*SET).distinct())
            if level:
                wanted = peers.join(asked[level], SET, "left_semi").select("cell").distinct()
    out = []
    rows = cells.select("cell", F.lit(0).cast("long").alias("node"), F.col("v").alias("value"))
    if 0 in trie.ends:
        out.append(rows)
    for level, after in enumerate(trie.levels):
        if level == 0:
            wide = peers.select("cell", F.lit(0).cast("long").alias("node"), F.col("v").alias("value"), "axis", "position", "parent")
        else:
            wide = grid.opened(rows)
        axes = {(node, (digit - 1) % trie.d) for node, digits in after.items() for digit in digits}
        if len(axes) < len(after) * trie.d:
            wide = wide.where((F.col("node") * trie.d + F.col("axis")).isin([node * trie.d + x for node, x in sorted(axes)]))
        if asked[level] is not None:
            wide = wide.join(asked[level], SET, "left_semi")
        steps = [s for s in trie.steps if any(digit in range(trie.digit(s, 0), trie.digit(s, 0) + trie.d) for digits in after.values() for digit in digits)]
        made = _steps_of(wide, steps, large if level == 0 or large is None else large)
        children = sorted(node * trie.base + digit for node, digits in after.items() for digit in digits)
        child = lambda s: F.col("node") * trie.base + F.lit(trie.digit(s, 0)) + F.col("axis")
        pairs = F.array(*(F.struct(child(s).alias("node"), F.col(f"w_{s}").alias("value")) for s in steps))
        if len(children) < len(axes) * len(steps):
            pairs = F.filter(pairs, lambda p: p["node"].isin(children))
        rows = made.select("cell", F.explode(pairs).alias("p")).select("cell", "p.node", "p.value")
        ends = [n for n in children if n in trie.ends]
        if ends:
            out.append(rows if len(ends) == len(children) else rows.where(F.col("node").isin(ends)))
    whole = out[0]
    for part in out[1:]:
        whole = whole.unionByName(part)
    return whole


def _steps_of(wide: DataFrame, steps: list[str], large: DataFrame | None) -> DataFrame:
    """cell, node, axis and a column w_<step> for each step, over the peers of (node, axis, parent)."""
    key = ["node", *SET]

    def windows(frame: DataFrame) -> DataFrame:
        for s in steps:
            frame = frame.withColumn(f"w_{s}", STEPS[s].make(F.col("value"), F.col("position"), key))
        return frame.select("cell", "node", "axis", *(f"w_{s}" for s in steps))

    if large is None:
        return windows(wide)
    split = apply_split(wide.join(F.broadcast(large), SET, "left_semi"), key, steps)
    return windows(wide.join(F.broadcast(large), SET, "left_anti")).unionByName(split.select("cell", "node", "axis", *(f"w_{s}" for s in steps)))


# ---- asking -------------------------------------------------------------------------------------------------------


def _peers_of(asked: DataFrame, grid: Grid, source: DataFrame, peer_cube: bool) -> DataFrame:
    """asked with (x, up) -> a row per existing peer: q (its position) and v."""
    if peer_cube:  # one entry a peer set, holding its list
        lists = source.withColumnsRenamed({"axis": "x", "parent": "up"})
        return asked.join(lists, ["x", "up"]).select(*asked.columns, F.explode("list").alias("e")).select(*asked.columns, F.col("e.position").alias("q"), F.col("e.v").alias("v"))
    size = F.element_at(F.array(*map(F.lit, grid.sizes)), F.col("x") + 1)
    probes = asked.select("*", F.explode(F.sequence(F.lit(1), size)).alias("q"))
    probes = probes.withColumn("cell", grid.member(F.col("x"), F.col("up"), F.col("q")))
    return probes.join(source, "cell").drop("cell")


def _values_of_sets(asked: DataFrame, path: list[str], grid: Grid, trie: Trie, source: DataFrame, peer_cube: bool, depth: int) -> DataFrame:
    """asked: path (the key of an ask), x, up, step, prefix, with other columns. Returns path, others, q, value: the step's
    value of each peer."""
    keep = [c for c in asked.columns if c not in ("x", "up", "step", "prefix")]
    rows = _peers_of(asked, grid, source, peer_cube)
    if depth == 1:
        rows = rows.withColumnRenamed("v", "value")
    else:
        below = f"q{depth}"
        inner = rows.withColumn("cell", grid.member(F.col("x"), F.col("up"), F.col("q"))).withColumnRenamed("q", below)
        inner = inner.withColumnsRenamed({"step": f"step{depth}", "prefix": "node"}).drop("x", "up", "v")
        rows = _values_of_cells(inner, [*path, below], grid, trie, source, peer_cube, depth - 1)
        rows = rows.withColumnsRenamed({below: "q", f"step{depth}": "step"})
    value = None
    for i, s in enumerate(trie.steps):
        e = STEPS[s].make(F.col("value"), F.col("q"), path)
        value = F.when(F.col("step") == i, e) if value is None else value.when(F.col("step") == i, e)
    return rows.withColumn("value", value).select(*keep, "q", "value")


def _last_step(frame: DataFrame, trie: Trie) -> DataFrame:
    digit = (F.col("node") % trie.base - 1).cast("int")
    return frame.withColumns({"x": digit % trie.d, "step": F.floor(digit / trie.d).cast("int"), "prefix": F.expr(f"node div {trie.base}L")})


def _values_of_cells(asked: DataFrame, path: list[str], grid: Grid, trie: Trie, source: DataFrame, peer_cube: bool, depth: int) -> DataFrame:
    """asked: path, cell, node, others -> path, others, value: the chain's value of that cell."""
    own = f"own{depth}"
    rows = _last_step(asked, trie)
    rows = rows.withColumn(own, F.element_at(F.expr(f"array({', '.join(map(grid.code_sql, range(grid.d)))})"), F.col("x") + 1))
    place = F.element_at(grid.places(), F.col("x") + 1)
    rows = rows.withColumn("up", (F.col("cell") - F.col(own).cast(grid.kind) * place).cast(grid.kind)).drop("cell", "node")
    made = _values_of_sets(rows, path, grid, trie, source, peer_cube, depth)
    return made.where(F.col("q") == F.col(own)).drop("q", own)


def by_asking(sets: DataFrame, peers: DataFrame, cells: DataFrame, grid: Grid, trie: Trie, peer_cube: bool, within: bool) -> DataFrame:
    """axis, parent, weight, chain as node, member, value of the members of the sets (axis, parent, weight), for chains of
    one depth. cells: cell, v."""
    depth = len(trie.levels)
    valid = [(node, sum(1 << x for x in trie.dims_of(node))) for node in sorted(trie.ends)]
    lists = peers.groupBy(*SET).agg(F.collect_list(F.struct("position", "v")).alias("list")) if peer_cube else None
    have = sets.withColumn("mask", grid.mask([1 << i for i in range(grid.d)], "parent").bitwiseOR(F.expr("shiftleft(1, axis)")))
    pairs = ", ".join(f"named_struct('node', {n}L, 'need', {m})" for n, m in valid)
    each = F.expr(f"explode(filter(array({pairs}), c -> c.need & mask = c.need))")
    asks = have.select(*SET, "weight", each.alias("c")).select(*SET, "weight", "c.node")
    path = [*SET, "weight", "chain"]
    source = lists if peer_cube else cells
    if depth == 0:
        return _members(sets, peers, lists, cells, grid, peer_cube).withColumn("node", F.lit(0).cast("long")).withColumnRenamed("v", "value").select(*SET, "weight", "node", "member", "value")
    asks = asks.withColumn("chain", F.col("node"))
    parts = []
    if within:
        together = _last_step(asks, trie).where("x = axis").withColumn("up", F.col("parent")).drop("node")
        made = _values_of_sets(together, path, grid, trie, source, peer_cube, depth)
        parts.append(made.withColumnRenamed("q", "member"))
        asks = _last_step(asks, trie).where("x <> axis").drop("x", "step", "prefix")
    alone = _members(asks, peers, lists, cells, grid, peer_cube).drop("v")
    alone = alone.withColumn("cell", grid.member(F.col("axis"), F.col("parent"), F.col("member")))
    parts.append(_values_of_cells(alone, [*path, "member"], grid, trie, source, peer_cube, depth))
    out = None
    for p in parts:
        p = p.select(*SET, "weight", F.col("chain").alias("node"), "member", "value")
        out = p if out is None else out.unionByName(p)
    return out


def _members(sets: DataFrame, peers: DataFrame, lists: DataFrame | None, cells: DataFrame, grid: Grid, peer_cube: bool) -> DataFrame:
    asked = sets.withColumns({"x": F.col("axis"), "up": F.col("parent")})
    return _peers_of(asked, grid, lists if peer_cube else cells, peer_cube).drop("x", "up").withColumnRenamed("q", "member")
