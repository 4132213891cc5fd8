"""The three searches. All return the same findings.

exhaustive: every chain on every peer set, each member fetching the peers it needs anew with one probe a value (see
cubefind.plans.extract), nothing pruned, nothing reused.
bounded: the same asking, but peers come from the peer cube, one entry a peer set, and only peer sets whose weight can
still reach the cut-off are evaluated. A peer set's weight bounds the score of all its findings, and it is known from the
cube before any series is computed; so peer sets are taken in waves of descending weight (a half and more, an eighth and
more, ...), inside a wave axes with few values first, and the search ends when the cut-off exceeds every weight that is
left.
shared: waves and peer cube as in bounded, but a chain's value at a cell is a column that windows compute once for all
members, peer sets and axes: one window stage a level, over just the cells that the wave's peer sets need.

A wave is one job; only its best k rows and the cut-off pass through the driver.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property

from pyspark import StorageLevel
from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from cubefind.counters import Counters
from cubefind.model import Dataset, Encoded, encode
from cubefind.operators.cube import build_cube, total_of
from cubefind.operators.significance import TYPES, findings_of, findings_of_type, series_sums
from cubefind.operators.steps import DEFAULT_STEPS
from cubefind.plans.chains import Chain, enumerate_chains
from cubefind.plans.extract import SET, Trie, by_asking, by_windows, large_sets
from cubefind.plans.grid import Grid
from cubefind.sources.io import stored

#: Lower ends of the waves' weights; the last wave goes down to the floor.
EDGES = (1 / 2, 1 / 8, 1 / 32, 1 / 128, 1 / 1024, 1 / 8192)
#: A wave's parents are broadcast only if their proven bound, 2^d / weight, is at most this.
BROADCAST_PARENTS = 200_000
#: The peer sets that a wave reads are broadcast only if they were counted and are at most this many.
BROADCAST_SETS = 200_000
#: Members of a peer set along a larger domain ask once together where the chain ends in it: asks of each would be its square.
ASK_TOGETHER = 2_500
SCORE_DIGITS = 9


@dataclass(frozen=True)
class Options:
    tau: int = 2
    k: int = 10
    method: str = "shared"
    rules: str = "typed"
    steps: tuple[str, ...] = DEFAULT_STEPS
    types: tuple[str, ...] = TYPES
    extra_types: tuple[str, ...] = ()
    only: dict = field(default_factory=dict)  # dimension name -> value: peer sets must fix it so
    beta: float = 0.7
    tail: str = "normal"
    slope_scale: str = "raw"
    min_fit: float | None = None
    bound: bool = True
    outer_order: bool = True
    inner_order: bool = True
    peer_cube: bool | None = None  # the techniques of a method one by one; None: as the method has them
    share_within: bool | None = None
    share_across: bool | None = None
    min_percent: float | None = None
    strategy: str = "cube"
    max_window: int = 1_000_000  # members of a peer set that one task may hold

    def __post_init__(self):
        if self.method not in ("exhaustive", "bounded", "shared"):
            raise ValueError(f"unknown method {self.method}")

    @property
    def lists(self) -> bool:
        return self.method != "exhaustive" if self.peer_cube is None else self.peer_cube

    @property
    def within(self) -> bool:
        return self.method == "shared" if self.share_within is None else self.share_within

    @property
    def across(self) -> bool:
        return self.method == "shared" if self.share_across is None else self.share_across


def derive(cube: DataFrame, enc: Encoded, chains: list[Chain]) -> DataFrame:
    """gid, codes, chain (index), value: each chain's value of every cell that is valid for it."""
    grid = Grid(enc.codes, enc.sizes)
    trie = Trie(chains, grid.d)
    cells = cube.select(grid.cell().alias("cell"), "v")
    made = trie.named(by_windows(cells, grid.opened(cells), grid, trie))
    return made.select(grid.gid().alias("gid"), *grid.all_codes(), "chain", "value")


# ---- search ------------------------------------------------------------------------------------------------------


@dataclass
class Search:
    """One cube, prepared once: find() may be called with any options."""

    enc: Encoded
    cube: DataFrame
    total: float

    @property
    def codes(self) -> list[str]:
        return self.enc.codes

    @property
    def ordinal_axes(self) -> list[int]:
        return [i for i, d in enumerate(self.enc.dims) if d.ordinal]

    @cached_property
    def cells(self) -> int:
        return self.cube.count()

    @cached_property
    def grid(self) -> Grid:
        return Grid(self.enc.codes, self.enc.sizes)

    @cached_property
    def packed(self) -> DataFrame:
        return self.cube.select(self.grid.cell().alias("cell"), "v")

    @cached_property
    def peers(self) -> DataFrame:
        """The peer cube in long form, dealt by peer set and ordered by measure: what the first step of a chain ranges over is
        there without a shuffle."""
        weighed = self.cube.select(self.grid.cell().alias("cell"), "m", "v")
        rows = self.grid.opened(weighed).repartition(*SET).sortWithinPartitions(*SET, F.desc("m"), "position")
        return rows.select(*SET, "position", "cell", "v").persist(StorageLevel.MEMORY_AND_DISK)

    @staticmethod
    def prepare(ds: Dataset, strategy: str = "cube", min_percent: float | None = None, counters: Counters | None = None, depth: int = 2) -> Search:
        """With min_percent, the cube holds what searches up to that depth need for peer sets of that share of the total:
        pass the same min_percent in the options."""
        counters = counters or Counters()
        with counters.timed("encode"):
            enc = encode(ds)
        with counters.timed("cube"):
            if min_percent is not None:
                cube = build_cube(enc, "levels", min_share=min_percent / 100, depth=depth)
            else:
                cube = build_cube(enc, strategy)
            cube = stored(cube, "cube")  # every wave's plan starts from a scan, not from the plan of the cube
            total = total_of(cube)
        return Search(enc, cube, total)

    def release(self) -> None:
        if "peers" in self.__dict__:
            self.peers.unpersist()
            del self.__dict__["peers"]
        self.enc.release()

    def chains(self, o: Options) -> list[Chain]:
        return enumerate_chains(self.enc.dims, self.enc.measure, o.tau, o.rules, o.steps)

    def trie(self, o: Options) -> Trie:
        return Trie(self.chains(o), len(self.enc.dims), o.steps)

    # -- parts

    def parents(self, low: float, high: float | None, allowed: dict[str, list[int]]) -> DataFrame:
        """parent, weight of the cells whose weight lies in [low, high): the parents of the wave's peer sets."""
        found = self.cube.where(F.col("m") >= F.lit(low * self.total)) if low > 0 else self.cube
        if high is not None:
            found = found.where(F.col("m") < F.lit(high * self.total))
        for c, codes in allowed.items():  # the dimension must be fixed at the value
            found = found.where(F.col(c).isin(codes))
        found = found.select(self.grid.cell().alias("parent"), (F.col("m").cast("double") / F.lit(self.total or 1.0)).alias("weight"))
        return F.broadcast(found) if low > 0 and 2 ** len(self.enc.dims) / low <= BROADCAST_PARENTS else found

    def rows(self, o: Options, parents: DataFrame, axes: list[int], whole: bool = False, held: list[DataFrame] | None = None) -> DataFrame:
        """axis, parent, weight, node (chain), member, value of the parents' peer sets. whole: they are all there are.
        held: given by a caller who unpersists what is put into it once the rows are used."""
        trie = self.trie(o)
        if o.across:
            wanted = None if whole else self.peers.where(F.col("axis").isin(axes)).join(parents, "parent", "left_semi").select("cell").distinct()

            def sized(sets: DataFrame) -> DataFrame:
                if held is None:
                    return sets
                held.append(sets.persist(StorageLevel.MEMORY_AND_DISK))
                return F.broadcast(sets) if sets.count() <= BROADCAST_SETS else sets

            made = by_windows(self.packed, self.peers, self.grid, trie, wanted, self.large(o), sized)
            return self.grid.opened(made, axes).join(parents, "parent").select(*SET, "weight", "node", F.col("position").alias("member"), "value")
        open_axes = ", ".join(f"CASE WHEN {self.grid.code_sql(a, 'parent')} = 0 THEN {a} END" for a in axes)
        each = F.expr(f"explode(filter(array({open_axes}), a -> a IS NOT NULL)) AS axis")
        within = o.within or (o.share_within is None and o.method == "bounded" and any(self.enc.sizes[a] > ASK_TOGETHER for a in axes))
        return by_asking(parents.select(each, "parent", "weight"), self.peers, self.packed, self.grid, trie, o.lists, within)

    def large(self, o: Options) -> DataFrame | None:
        return large_sets(self.peers, self.grid, o.max_window)

    def score(self, rows: DataFrame, o: Options) -> DataFrame:
        """axis, gid and codes of the parent, node (chain), type, direction, subject, weight, significance, score."""
        key = [*SET, "weight", "node"]
        parts = []
        built_in = tuple(t for t in o.types if t in TYPES)
        if built_in:
            large = self.large(o)
            if large is None:
                sums = series_sums(rows, key, o.beta)
            else:
                sums = series_sums(rows.join(F.broadcast(large), SET, "left_anti"), key, o.beta)
                sums = sums.unionByName(series_sums(rows.join(F.broadcast(large), SET, "left_semi"), key, o.beta, split=True))
            parts.append(findings_of(sums, key, self.ordinal_axes, built_in, o.tail, o.slope_scale, o.min_fit))
        for t in o.extra_types:
            parts.append(findings_of_type(rows, key, t, self.ordinal_axes))
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        score = (F.col("weight") * F.col("significance")).alias("score")
        return out.select("axis", self.grid.gid("parent").alias("gid"), *self.grid.all_codes("parent"), "node", "type", "direction", "subject", "weight", "significance", score)

    def order(self):
        return [F.desc(F.round("score", SCORE_DIGITS)), "axis", "gid", *self.codes, "node", "type"]

    def best(self, rows: DataFrame, o: Options, cut: float = 0.0) -> list[Row]:
        """The best k rows of a wave: TakeOrderedAndProject, k rows to the driver. Ties with the cut-off stay in."""
        scored = self.score(rows, o).where("significance > 0").where(F.col("score") >= F.lit(cut * (1 - 1e-8)))
        ends = self.trie(o).ends
        found = scored.orderBy(*self.order()).limit(o.k).collect()
        return [Row(**{("chain" if k == "node" else k): (ends[v] if k == "node" else v) for k, v in r.asDict().items()}) for r in found]

    # -- the loop

    def find_rows(self, o: Options, counters: Counters | None = None) -> list:
        counters = counters or Counters()
        d = len(self.enc.dims)
        if d == 0 or self.total <= 0 or not self.chains(o):
            return []
        allowed = self.allowed_codes(o)
        floor = (o.min_percent or 0) / 100
        pruned = o.method != "exhaustive" and o.bound
        bands: list[tuple[float, float | None]] = [(floor, None)]
        if pruned and o.outer_order:
            edges = [*(e for e in EDGES if e > floor), floor]
            bands = list(zip(edges, [None, *edges[:-1]]))
        groups = [list(range(d))]
        if pruned and o.inner_order and d > 2:
            ranked = sorted(range(d), key=lambda i: (self.enc.sizes[i], i))
            small = [i for i in ranked if self.enc.sizes[i] <= 64]
            groups = [g for g in (small, [i for i in ranked if i not in small]) if g]
        if not pruned and not o.across:  # all members of all peer sets ask at once: an axis at a time bounds what tasks sort
            groups = [[i] for i in range(d)]
        board: list = []
        cut = 0.0
        rank = lambda r: (-round(r["score"], SCORE_DIGITS), r["axis"], r["gid"], *(r[c] for c in self.codes), r["chain"], r["type"])
        if "peers" not in self.__dict__:
            with counters.timed("peer cube"):
                self.peers.count()
        for low, high in bands:
            if high is not None and cut > high:
                break
            for axes in groups:
                least = max(low, cut * (1 - 1e-8)) if pruned else low
                if high is not None and least > high:
                    break
                with counters.timed("waves"):
                    parents = self.parents(least, high, allowed)
                    whole = least <= 0 and high is None and not allowed
                    held: list[DataFrame] = []
                    board += self.best(self.rows(o, parents, axes, whole, held), o, cut if pruned else 0.0)
                    for frame in held:
                        frame.unpersist()
                    board = sorted(board, key=rank)[: o.k]
                    cut = board[-1]["score"] if len(board) == o.k else 0.0
                wave = {"low": least, "high": high, "axes": axes, "cut_off": cut}
                if counters.detailed:
                    wave["parents"] = parents.count()
                    wave["peer_sets"] = self.peers.where(F.col("axis").isin(axes)).join(parents, "parent", "left_semi").select(*SET).distinct().count()
                counters.waves.append(wave)
        return board

    def allowed_codes(self, o: Options) -> dict[str, list[int]]:
        out = {}
        for name, value in o.only.items():
            i = next((i for i, d in enumerate(self.enc.dims) if d.name == name), None)
            if i is None:
                raise ValueError(f"no dimension {name}")
            out[self.codes[i]] = [r["code"] for r in self.enc.domains[i].where(F.col("value").eqNullSafe(F.lit(value))).collect()]
        return out

    def all_findings(self, o: Options) -> DataFrame:
        """Every finding, unpruned, in codes: for whoever wants the full ranking."""
        axes = list(range(len(self.enc.dims)))
        found = self.trie(o).named(self.score(self.rows(o, self.parents(0.0, None, {}), axes, whole=True), o))
        return found.select("axis", "gid", *self.codes, "chain", "type", "direction", "subject", "weight", "significance", "score")

    def series(self, chain: Chain, axis: int, o: Options = Options()) -> DataFrame:
        """axis, gid and codes of the parent, member, value of one chain over all peer sets of an axis, by asking or by windows."""
        trie = Trie([chain], len(self.enc.dims))
        parents = self.parents(0.0, None, {})
        if o.across:
            made = by_windows(self.packed, self.peers, self.grid, trie)
            made = self.grid.opened(made, [axis]).withColumnRenamed("position", "member")
        else:
            sets = parents.where(self.grid.code(axis, "parent") == 0).select(F.lit(axis).alias("axis"), "parent", "weight")
            made = by_asking(sets, self.peers, self.packed, self.grid, trie, o.lists, o.within)
        return made.select("axis", self.grid.gid("parent").alias("gid"), *self.grid.all_codes("parent"), "member", "value")

    def decode(self, rows: list, o: Options, spark) -> DataFrame:
        """k rows with names and values in place of codes."""
        d = len(self.enc.dims)
        asked: dict[int, set[int]] = {i: set() for i in range(d)}
        for r in rows:
            for i, c in enumerate(self.codes):
                if r[c]:
                    asked[i].add(r[c])
            if r["subject"]:
                asked[r["axis"]].add(r["subject"])
        names: dict[tuple[int, int], str] = {}
        parts = [self.enc.domains[i].where(F.col("code").isin(sorted(s))).select(F.lit(i).alias("i"), "code", F.col("value").cast("string").alias("value")) for i, s in asked.items() if s]
        if parts:
            every = parts[0]
            for p in parts[1:]:
                every = every.unionByName(p)
            names = {(r["i"], r["code"]): r["value"] if r["value"] is not None else "null" for r in every.collect()}
        chains = self.chains(o)
        out = []
        for place, r in enumerate(rows, 1):
            cell = {self.enc.dims[i].name: names[i, r[c]] for i, c in enumerate(self.codes) if r[c]}
            subject = names[r["axis"], r["subject"]] if r["subject"] else None
            out.append((place, r["score"], r["weight"], r["significance"], cell, self.enc.dims[r["axis"]].name, chains[r["chain"]].name(self.enc.dims), r["type"], r["direction"], subject))
        return spark.createDataFrame(out, FINDING)

    def find(self, o: Options = Options(), counters: Counters | None = None) -> DataFrame:
        rows = self.find_rows(o, counters)
        return self.decode(rows, o, self.cube.sparkSession)


FINDING = "place int, score double, weight double, significance double, cell map<string,string>, axis string, chain string, type string, direction string, subject string"


def find(ds: Dataset, counters: Counters | None = None, **options) -> DataFrame:
    """The k best findings of a dataset: place, score, weight, significance, cell, axis, chain, type, direction, subject."""
    o = Options(**options)
    return Search.prepare(ds, o.strategy, o.min_percent, counters, o.tau).find(o, counters)
