"""The experiment inputs on the given tables, as datasets, and the same facts as SQL for checking."""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubefind.counters import Counters, growth
from cubefind.model import Dataset, Dim, Measure
from cubefind.plans.search import Options, Search
from cubefind.sources.io import load

# name, expression (Spark SQL that DuckDB reads alike), ordinal
SHIP_YEAR = ("ship_year", "year(l_shipdate)", True)
SHIP_MONTH = ("ship_month", "year(l_shipdate) * 12 + month(l_shipdate)", True)
SHIP_DAY = ("ship_day", "year(l_shipdate) * 372 + month(l_shipdate) * 31 + day(l_shipdate)", True)
DISCOUNT = ("discount", "CAST(round(l_discount * 100) AS INT)", True)
FLAG = ("returnflag", "l_returnflag", False)
TYPE = ("part_type", "p_type", False)
PRIORITY = ("priority", "o_orderpriority", False)
STATUS = ("linestatus", "l_linestatus", False)
TAX = ("tax", "CAST(round(l_tax * 100) AS INT)", True)
LINE = ("line", "l_linenumber", True)
QUANTITY = ("quantity", "CAST(l_quantity AS INT)", True)
SUPPLIER = ("supplier", "l_suppkey", False)

GRAINS = {"year": SHIP_YEAR, "month": SHIP_MONTH, "day": SHIP_DAY}

LINES = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey"
STAR = LINES + " JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


@dataclass(frozen=True)
class Input:
    """Facts as a FROM clause over the given tables, dimensions, and the measure's expression and aggregate."""

    source: str
    dims: tuple[tuple[str, str, bool], ...]
    measure: str = "l_extendedprice"
    agg: str = "sum"
    where: str = ""

    def with_agg(self, agg: str) -> Input:
        return Input(self.source, self.dims, self.measure, agg, self.where)

    def facts_sql(self) -> str:
        columns = ", ".join(f"{e} AS {n}" for n, e, _ in self.dims)  # the source's own names may be among them
        return f"SELECT {columns}, CAST({self.measure} AS DECIMAL(18, 2)) AS x FROM {self.source}" + (f" WHERE {self.where}" if self.where else "")


def lines(grain: str = "year", d: int = 6) -> Input:
    """The lineitem setting: 6 dimensions by default, up to 10."""
    dims = (GRAINS[grain], DISCOUNT, FLAG, TYPE, PRIORITY, STATUS, SUPPLIER, TAX, LINE, QUANTITY)
    return Input(LINES, dims[:d])


ORDER_YEAR = ("order_year", "year(o_orderdate)", True)
BRAND = ("brand", "p_brand", False)
CAR = Input(LINES, (ORDER_YEAR, BRAND, TYPE, ("size", "p_size", True)))
TABLET = Input(
    STAR,
    (
        ("quarter", "year(o_orderdate) * 4 + quarter(o_orderdate)", True), ("region", "r_name", False), ("nation", "n_name", False), ("segment", "c_mktsegment", False), BRAND, TYPE,
        ("size_band", "CAST(floor((p_size - 1) / 10) AS INT)", True), DISCOUNT, ("quantity_band", "CAST(floor((l_quantity - 1) / 10) AS INT)", True), FLAG, ("orderstatus", "o_orderstatus", False),
    ),
)
INTERN = Input(
    "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
    (("customer", "c_name", False), ("nation", "n_name", False), ("region", "r_name", False), ("segment", "c_mktsegment", False), PRIORITY, ("orderstatus", "o_orderstatus", False), ORDER_YEAR),
    "1",
    "count",
)
DOCUMENTS = Input(
    "documents LEFT JOIN labels ON documents.doc_id = labels.doc_id",
    (("lang", "lang", False), ("source", "source", False), ("length", "CAST(least(floor(n_chars / 500), 9) AS INT)", True), ("quality", "quality", False), ("toxic", "toxic", False)),
    "1",
    "count",
)
EVENT_DIMS = (("day", "day(ts)", True), ("hour", "hour(ts)", True), ("event_type", "event_type", False))
EVENTS = Input("events", EVENT_DIMS, "value")
EVENT_PROPS = Input("events", (*EVENT_DIMS, ("prop", "CAST(regexp_extract(props, '[0-9]+', 0) AS INT)", True)), "value")
#: Five years of four brands: small enough to follow a search by hand.
SMALL_SALES = {"F": (13, 10, 14, 23, 27), "B": (20, 18, 20, 17, 19), "H": (40, 35, 36, 43, 58), "T": (38, 34, 34, 29, 36)}
SMALL = Input(
    "(VALUES " + ", ".join(f"({2010 + i}, '{b}', {x})" for b, xs in SMALL_SALES.items() for i, x in enumerate(xs)) + ") AS t(year, brand, sales)",
    (("year", "year", True), ("brand", "brand", False)),
    "sales",
)
CONVERSATIONS = Input("conversations", (("role", "role", False), ("turn", "turn", True)), "1", "count")

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "conversations")


def dataset(spark: SparkSession, folder: str, given: Input) -> Dataset:
    """Only the columns that the dimensions and the measure name are read."""
    names = [t for t in TABLES if t in given.source.replace("(", " ").split() or f" {t}." in given.source]
    sql = given.facts_sql()
    for n in names:
        view = f"cubefind_{n}"
        load(spark, folder, n).createOrReplaceTempView(view)
        sql = sql.replace(f" {n} ", f" {view} AS {n} ") if f" {n} " in sql else sql.replace(f" {n}", f" {view} AS {n}", 1)
    facts = spark.sql(sql)
    dims = [Dim(n, F.col(n), o) for n, _, o in given.dims]
    return Dataset(facts, dims, Measure(F.col("x"), given.agg))


# ---- experiments: each returns a table of measurements ----------------------------------------------------------------


ROW = "experiment string, method string, value double, findings long, best double, last double, seconds double, waves int"
METHODS = ("shared", "bounded", "exhaustive")
#: From so many dimensions on, sweeps build the cube level by level, for peer sets of MIN_PERCENT of the total or more.
LEVELS_FROM, MIN_PERCENT = 7, 30.0


def _row(name: str, value: float, search: Search, o: Options, method: str | None = None, ks: tuple[int, ...] = ()):
    """One row; with ks, one for each of them."""
    c = Counters()
    began = time.perf_counter()
    found = search.find_rows(o, c)
    seconds = time.perf_counter() - began
    scores = [round(r["score"], 6) for r in found]
    if ks:
        return [(name, o.method, float(k), len(scores[:k]), *(scores[i] if scores else None for i in (0, min(k, len(scores)) - 1)), seconds, len(c.waves)) for k in ks]
    return name, method or o.method, float(value), len(found), scores[0] if scores else None, scores[-1] if scores else None, seconds, len(c.waves)


def vary_k(spark: SparkSession, folder: str, given: Input, ks=(1, 10, 20, 50, 100), methods=METHODS, min_percent: float | None = None) -> DataFrame:
    search = Search.prepare(dataset(spark, folder, given), min_percent=min_percent)
    rows = [_row("k", k, search, Options(k=k, method=m, min_percent=min_percent)) for m in methods if m != "exhaustive" for k in ks]
    if "exhaustive" in methods:  # nothing is pruned, so one run is the work of every k, and its first k findings are theirs
        rows += _row("k", max(ks), search, Options(k=max(ks), method="exhaustive", min_percent=min_percent), ks=ks)
    search.release()
    return spark.createDataFrame(rows, ROW)


def sampled(given: Input, share: float) -> Input:
    """A deterministic sample of the order keys."""
    return Input(given.source, given.dims, given.measure, given.agg, f"(l_orderkey * 7919) % 1000 < {int(share * 1000)}")


def vary_rows(spark: SparkSession, folder: str, given: Input, shares=(0.25, 0.5, 1.0), methods=METHODS) -> DataFrame:
    """The number of rows, as a share of all."""
    rows = []
    for share in shares:
        search = Search.prepare(dataset(spark, folder, sampled(given, share)))
        rows += [_row("N", share, search, Options(method=m)) for m in methods]
        search.release()
    return spark.createDataFrame(rows, ROW)


def vary_dims(spark: SparkSession, folder: str, grain: str = "year", ds=(2, 4, 6, 8, 10), methods=METHODS, most_exhaustive: int = 6) -> DataFrame:
    """most_exhaustive: the exhaustive search is left out beyond so many dimensions."""
    rows = []
    for d in ds:
        percent = MIN_PERCENT if d >= LEVELS_FROM else None
        search = Search.prepare(dataset(spark, folder, lines(grain, d)), min_percent=percent)
        rows += [_row("d", d, search, Options(method=m, min_percent=percent)) for m in methods if m != "exhaustive" or d <= most_exhaustive]
        search.release()
    return spark.createDataFrame(rows, ROW)


def vary_depth(spark: SparkSession, folder: str, given: Input, taus=(2, 3, 4), methods=("shared", "bounded")) -> DataFrame:
    search = Search.prepare(dataset(spark, folder, given))
    rows = [_row("tau", t, search, Options(tau=t, method=m)) for m in methods for t in taus]
    search.release()
    return spark.createDataFrame(rows, ROW)


def vary_domain(spark: SparkSession, folder: str, grains=("year", "month", "day"), methods=("shared", "bounded")) -> DataFrame:
    rows = []
    for i, g in enumerate(grains):
        search = Search.prepare(dataset(spark, folder, lines(g)))
        rows += [_row("domain", i, search, Options(method=m)) for m in methods]
        search.release()
    return spark.createDataFrame(rows, ROW)


#: What the ablation switches off; the last is the method without any technique.
FLAGS = {
    "all": {},
    "no bound": {"bound": False},
    "no outer order": {"outer_order": False},
    "no inner order": {"inner_order": False},
    "no sharing across": {"share_across": False},
    "no sharing": {"share_across": False, "share_within": False},
    "no sharing, no peer cube": {"share_across": False, "share_within": False, "peer_cube": False},
    "none": {"method": "exhaustive"},
}


def ablation(spark: SparkSession, folder: str, given: Input, flags=tuple(FLAGS)) -> DataFrame:
    search = Search.prepare(dataset(spark, folder, given))
    rows = [_row("ablation", i, search, Options(**FLAGS[f]), f) for i, f in enumerate(flags)]
    search.release()
    return spark.createDataFrame(rows, ROW)


def breakdown(spark: SparkSession, folder: str, grain: str = "year", ds=(2, 4, 6, 8, 10)) -> DataFrame:
    """Seconds of each stage by number of dimensions."""
    rows = []
    for d in ds:
        c = Counters()
        percent = MIN_PERCENT if d >= LEVELS_FROM else None
        search = Search.prepare(dataset(spark, folder, lines(grain, d)), min_percent=percent, counters=c)
        search.find_rows(Options(min_percent=percent), c)
        search.release()
        rows += [(d, stage, s) for stage, s in c.seconds.items()]
    return spark.createDataFrame(rows, "dims int, stage string, seconds double")


def speed_ups(measured: DataFrame) -> DataFrame:
    """value, method, seconds, times faster than the slowest method at the same value."""
    slowest = measured.groupBy("value").agg(F.max("seconds").alias("slowest"))
    return measured.join(slowest, "value").select("value", "method", "seconds", (F.col("slowest") / F.col("seconds")).alias("speed_up"))


def growth_of(measured: DataFrame) -> dict[str, float]:
    """Each method's time as a power of the parameter: under 1 is sub-linear."""
    points: dict[str, list] = {}
    for r in measured.collect():
        points.setdefault(r.method, []).append((r.value, r.seconds))
    return {m: growth(p) for m, p in points.items()}
