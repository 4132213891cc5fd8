"""One query per method, variant, comparator, measure and workload, with SQL for each that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cubefind import baselines, workloads
from cubefind.functions.stats import logistic_tail_sql, normal_cdf_sql
from cubefind.counters import exact_space, extraction_calls, probe_counts, reuse_counts
from cubefind.model import Dim, encode
from cubefind.operators.cube import build_cube, iceberg, total_of
from cubefind.operators.peers import build_peer_cube, members
from cubefind.operators.significance import series_sums, sig_correlation, sig_point, sig_season, sig_shape
from cubefind.operators.steps import STEPS
from cubefind.oracle import Sql, all_chains, sweep_sql, top_sql
from cubefind.plans.chains import Chain, search_space
from cubefind.plans.search import Options, Search, derive
from cubefind.sources.io import stored
from cubefind.workloads import CAR, CONVERSATIONS, DOCUMENTS, EVENTS, INTERN, TABLET, Input, dataset, lines

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

D6 = lines("year", 6)
D3 = Input(D6.source, (workloads.SHIP_YEAR, workloads.FLAG, workloads.STATUS))
D4 = Input(D6.source, (workloads.SHIP_YEAR, workloads.DISCOUNT, workloads.FLAG, workloads.STATUS))


def six(*names: str) -> list[Column]:
    return [F.round(n, 6).alias(n) for n in names]


#: What the running queries have persisted, to be released with their results.
_OPEN: list[list] = []


def query(name: str, sql: str | None = None):
    """Registers a query. Where it persisted tables its result is stored and they are released."""

    def add(f: Query) -> Query:
        def run(spark: SparkSession, folder: str) -> DataFrame:
            _OPEN.append([])
            try:
                out = f(spark, folder)
                return stored(out, "result") if _OPEN[-1] else out
            finally:
                for x in _OPEN.pop():
                    x.release()

        QUERIES[name] = run
        if sql is not None:
            SQL[name] = sql
        return run

    return add


def cube_of(spark: SparkSession, folder: str, given: Input, **kw):
    enc = encode(dataset(spark, folder, given))
    _OPEN[-1].append(enc)
    return enc, build_cube(enc, **kw)


def prepared(spark: SparkSession, folder: str, given: Input, o: Options = Options()) -> Search:
    search = Search.prepare(dataset(spark, folder, given), min_percent=o.min_percent, depth=o.tau)
    _OPEN[-1].append(search)
    return search


def codes(d: int) -> list[str]:
    return [f"c{i + 1}" for i in range(d)]


# ---- cubes and peer sets ------------------------------------------------------------------------------------------

CELLS = Sql(D6).cells()


def _cells(frame: DataFrame, d: int) -> DataFrame:
    return frame.select("gid", *codes(d), F.col("m").cast("double").alias("m"), "v")


for _strategy in ("cube", "lattice", "levels"):
    query(f"q_cube_{_strategy}", CELLS.sql("SELECT gid, c1, c2, c3, c4, c5, c6, CAST(m AS DOUBLE) AS m, v FROM cells"))(lambda spark, folder, s=_strategy: _cells(cube_of(spark, folder, D6, strategy=s)[1], 6))

query("q_cube_sets", CELLS.sql("SELECT gid, c1, c2, c3, c4, c5, c6, CAST(m AS DOUBLE) AS m, v FROM cells WHERE bit_count(gid) <= 2"))(lambda spark, folder: _cells(cube_of(spark, folder, D6, max_fixed=2)[1], 6))


@query("q_cell_lookup", CELLS.sql("SELECT gid, c1, c2, c3, c4, c5, c6, CAST(m AS DOUBLE) AS m, v FROM cells WHERE gid = 40 AND c1 = 3 AND c3 = 2"))
def q_cell_lookup(spark, folder):
    from cubefind.operators.cube import lookup

    enc, cube = cube_of(spark, folder, D6)
    return _cells(lookup(cube, enc, {"ship_year": 3, "returnflag": 2}), 6)


@query("q_iceberg_entry", CELLS.sql("SELECT gid, c1, c2, c3, c4, c5, c6, CAST(m AS DOUBLE) AS m, v FROM cells WHERE CAST(m AS DOUBLE) >= 0.001 * (SELECT CAST(m AS DOUBLE) FROM cells WHERE gid = 0)"))
def q_iceberg_entry(spark, folder):
    enc, cube = cube_of(spark, folder, D6)
    return _cells(iceberg(cube, 0.1, enc.codes), 6)


def _iceberg_peer_sql() -> str:
    s = Sql(D4).cells()
    parts = ["gid = 0"]
    for i in range(4):
        on = " AND ".join(f"p.{c} = {'0' if j == i else 'x.' + c}" for j, c in enumerate(s.codes))
        parts.append(f"(x.{s.codes[i]} <> 0 AND EXISTS (SELECT 1 FROM cells p WHERE p.gid = x.gid - {1 << (3 - i)} AND {on} AND CAST(p.m AS DOUBLE) >= 0.02 * (SELECT CAST(m AS DOUBLE) FROM cells WHERE gid = 0)))")
    return s.sql(f"SELECT gid, c1, c2, c3, c4, CAST(m AS DOUBLE) AS m, v FROM cells x WHERE {' OR '.join(parts)}")


@query("q_iceberg_peer", _iceberg_peer_sql())
def q_iceberg_peer(spark, folder):
    enc, cube = cube_of(spark, folder, D4)
    return _cells(iceberg(cube, 2, enc.codes, "peer"), 4)


@query("q_weights", Sql(D4).cells().members(source="cells", more="m").sql("SELECT axis, gid, c1, c2, c3, c4, count(*) AS members, round(CAST(sum(m) AS DOUBLE) / (SELECT CAST(m AS DOUBLE) FROM cells WHERE gid = 0), 9) AS weight FROM members GROUP BY axis, gid, c1, c2, c3, c4"))
def q_weights(spark, folder):
    enc, cube = cube_of(spark, folder, D4)
    total = total_of(cube)
    return members(cube, enc.codes).groupBy("axis", "gid", *enc.codes).agg(F.count("*").alias("members"), F.round(F.sum("m").cast("double") / F.lit(total), 9).alias("weight"))


@query("q_peer_lists", Sql(D4).cells().members(source="cells", more="m").sql("SELECT axis, gid, c1, c2, c3, c4, member, CAST(m AS DOUBLE) AS m, CAST(row_number() OVER (PARTITION BY axis, gid, c1, c2, c3, c4 ORDER BY m DESC, member) AS INT) AS place FROM members"))
def q_peer_lists(spark, folder):
    enc, cube = cube_of(spark, folder, D4)
    key = ["axis", "gid", *enc.codes]
    place = F.row_number().over(W.partitionBy(*key).orderBy(F.desc("m"), "member"))
    return build_peer_cube(cube, enc.codes).select(*key, "member", F.col("m").cast("double").alias("m"), place.alias("place"))


# ---- steps, chains, series ----------------------------------------------------------------------------------------


def _derived(given: Input, chain: Chain) -> tuple[Query, str]:
    d = len(given.dims)

    def run(spark, folder):
        enc, cube = cube_of(spark, folder, given)
        return derive(cube, enc, [chain]).select("gid", *enc.codes, *six("value"))

    return run, Sql(given).cells().derived([chain]).sql(f"SELECT gid, {', '.join(codes(d))}, round(value, 6) AS value FROM derived")


for _step, _dim in (("rank", 1), ("share", 2), ("dev", 2), ("prev", 0), ("prev_present", 0), ("gap_top", 1)):
    _run, _sql = _derived(D4, Chain("sum", ((_step, _dim),)))
    query(f"q_step_{_step}", _sql)(_run)
for _name, _steps in (("prev_rank", (("prev", 0), ("rank", 1))), ("share_dev", (("share", 0), ("dev", 2))), ("prev_prev_rank", (("prev", 0), ("prev", 0), ("rank", 3)))):
    _run, _sql = _derived(D4, Chain("sum", _steps))
    query(f"q_chain_{_name}", _sql)(_run)


def _series(chain: Chain, axis: int, method: str) -> tuple[Query, str]:
    def run(spark, folder):
        search = prepared(spark, folder, D4)
        return search.series(chain, axis, Options(method=method)).select("axis", "gid", *search.codes, "member", *six("value"))

    sql = Sql(D4).cells().derived([chain]).members([axis]).sql("SELECT axis, gid, c1, c2, c3, c4, member, round(value, 6) AS value FROM members")
    return run, sql


for _name, _chain, _axis in (("share", Chain("sum", (("share", 2),)), 0), ("prev_rank", Chain("sum", (("prev", 0), ("rank", 2))), 2)):
    for _method, _way in (("exhaustive", "by_probes"), ("bounded", "by_lists"), ("shared", "by_windows")):
        _run, _sql = _series(_chain, _axis, _method)
        query(f"q_series_{_way}_{_name}", _sql)(_run)


# ---- significance ---------------------------------------------------------------------------------------------------


def _significance(kind: str) -> tuple[Query, str]:
    chains = all_chains(D4, 2)
    key = ["axis", "gid", *codes(4), "chain"]

    def run(spark, folder):
        enc, cube = cube_of(spark, folder, D4)
        rows = members(derive(cube, enc, chains), enc.codes)
        sums = series_sums(rows, key)
        if kind == "trend":
            return sums.where("n >= 3 and axis in (0, 1)").select(*key, F.round(sig_shape(), 6).alias("significance"))
        return sums.where("n >= 4").select(*key, F.round(sig_point(kind), 6).alias("significance"))

    sql = Sql(D4).cells().derived(chains).members().findings((kind,)).sql(f"SELECT {', '.join(key)}, round(significance, 6) AS significance FROM findings")
    return run, sql


for _kind in ("first", "last", "trend"):
    _run, _sql = _significance(_kind)
    query({"first": "q_sig_point_first", "last": "q_sig_point_last", "trend": "q_sig_shape"}[_kind], _sql)(_run)


VARIED = [Chain("sum"), Chain("sum", (("share", 0),))]
VARIED_KEY = ["axis", "gid", *codes(4), "chain"]


def _point_sql(final: str) -> str:
    return Sql(D4).cells().derived(VARIED).members().findings(("first",)).sql(f"SELECT {', '.join(VARIED_KEY)}, round(CASE WHEN variance <= 1e-12 * sxx / k THEN CASE WHEN gap > 1e-12 * abs(top) THEN 1.0 ELSE 0.0 END {final} FROM first_c")


_STUDENT = "(CASE WHEN t < 0 THEN -1 ELSE 1 END * (8 * (k - 1) + 1) / (8 * (k - 1) + 3) * sqrt((k - 1) * ln(1 + t * t / (k - 1))))"
_PREDICTIVE = _point_sql(f"ELSE {normal_cdf_sql(_STUDENT)} END, 6) AS significance").replace("FROM first_c", "FROM (SELECT *, gap / sqrt(greatest(variance * (1 + 1 / zz), 1e-300)) AS t FROM first_c) AS s")
_GOOD_FIT = _point_sql(f"ELSE {normal_cdf_sql('(gap / sqrt(greatest(variance, 1e-300)))')} END * CASE WHEN 1 - squares / greatest(sxx - sx * sx / k, 1e-300) >= 0.5 THEN 1 ELSE 0 END, 6) AS significance")
_RELATIVE = Sql(D4).cells().derived(VARIED).members().sql(
    f"""SELECT {', '.join(VARIED_KEY)}, round(CASE WHEN yy > 1e-12 * squares THEN fit * (1 - {logistic_tail_sql('abs(slope / size)')}) ELSE 0.0 END, 6) AS significance FROM (
  SELECT {', '.join(VARIED_KEY)}, regr_slope(value, member) AS slope, regr_r2(value, member) AS fit, regr_syy(value, member) AS yy, sum(value * value) AS squares, avg(abs(value)) AS size
  FROM members WHERE value IS NOT NULL GROUP BY ALL HAVING count(*) >= 4) AS s"""
)
_LOGLOG = Sql(D4).cells().derived([Chain("sum")]).members().sql(
    f"""SELECT axis, gid, c1, c2, c3, c4, round(CASE WHEN sd <= 1e-9 * top THEN CASE WHEN gap > 1e-9 * top THEN 1.0 ELSE 0.0 END ELSE {normal_cdf_sql('((gap - mu) / sd)')} END, 6) AS significance FROM (
  SELECT axis, gid, c1, c2, c3, c4, max(CASE WHEN r = 1 THEN e END) AS gap, avg(CASE WHEN r > 1 THEN e END) AS mu, stddev_samp(CASE WHEN r > 1 THEN e END) AS sd, max(value) AS top FROM (
    SELECT *, value - exp(shift + power * ln(r)) AS e FROM ranked JOIN (
      SELECT axis, gid, c1, c2, c3, c4, regr_slope(ln(value), ln(r)) AS power, regr_intercept(ln(value), ln(r)) AS shift FROM ranked WHERE r > 1 GROUP BY ALL) AS f USING (axis, gid, c1, c2, c3, c4)) AS x
  GROUP BY ALL) AS y""".replace("FROM ranked", "FROM (SELECT * FROM (SELECT *, row_number() OVER p AS r, count(*) OVER q AS n, min(value) OVER q AS least FROM members WHERE value IS NOT NULL WINDOW p AS (PARTITION BY axis, gid, c1, c2, c3, c4 ORDER BY value DESC, member), q AS (PARTITION BY axis, gid, c1, c2, c3, c4)) AS w WHERE n >= 4 AND least > 0) AS ranked")
)


def _variant(name: str, column: Callable[[], Column], sql: str) -> None:
    @query(name, sql)
    def run(spark, folder):
        enc, cube = cube_of(spark, folder, D4)
        rows = members(derive(cube, enc, VARIED), enc.codes)
        return series_sums(rows, VARIED_KEY).where("n >= 4").select(*VARIED_KEY, F.round(column(), 6).alias("significance"))


_variant("q_sig_point_predictive", lambda: sig_point("first", "predictive"), _PREDICTIVE)
_variant("q_sig_point_good_fit", lambda: sig_point("first", min_fit=0.5), _GOOD_FIT)
_variant("q_sig_shape_relative", lambda: sig_shape(slope_scale="relative"), _RELATIVE)


@query("q_sig_point_loglog", _LOGLOG)
def q_sig_point_loglog(spark, folder):
    from cubefind.operators.significance import sig_point_loglog

    enc, cube = cube_of(spark, folder, D4)
    key = ["axis", "gid", *enc.codes]
    return sig_point_loglog(members(derive(cube, enc, [Chain("sum")]), enc.codes), key).select(*key, *six("significance"))


CORRELATION = (
    Sql(D4).cells().derived([Chain("sum")]).members([0]).sql(
        "SELECT x.c2 AS c2, x.c4 AS c4, x.c3 AS a, y.c3 AS b, count(*) AS n, round(corr(x.value, y.value), 6) AS r "
        "FROM members x JOIN members y ON x.gid = y.gid AND x.c2 = y.c2 AND x.c4 = y.c4 AND x.member = y.member AND x.c3 < y.c3 WHERE x.c3 <> 0 AND x.value IS NOT NULL AND y.value IS NOT NULL GROUP BY x.gid, x.c2, x.c4, x.c3, y.c3 HAVING count(*) >= 3"
    )
)


@query("q_correlation", CORRELATION)
def q_correlation(spark, folder):
    enc, cube = cube_of(spark, folder, D4)
    rows = members(derive(cube, enc, [Chain("sum")]), enc.codes, [0]).where("c3 <> 0")
    return sig_correlation(rows, ["gid", "c2", "c4"], "c3").select("c2", "c4", "a", "b", "n", *six("r"))


@query(
    "q_season",
    Sql(EVENTS).cells().derived([Chain("sum")]).members([0]).sql(
        "SELECT x.gid AS gid, x.c2 AS c2, x.c3 AS c3, count(*) AS n, round(corr(x.value, y.value), 6) AS r FROM members x JOIN members y ON x.gid = y.gid AND x.c2 = y.c2 AND x.c3 = y.c3 AND y.member = x.member + 7 GROUP BY x.gid, x.c2, x.c3 HAVING count(*) >= 3"
    ),
)
def q_season(spark, folder):
    enc, cube = cube_of(spark, folder, EVENTS)
    rows = members(derive(cube, enc, [Chain("sum")]), enc.codes, [0])
    return sig_season(rows, ["gid", "c2", "c3"], 7).select("gid", "c2", "c3", "n", *six("r"))


# ---- searches -------------------------------------------------------------------------------------------------------


def flat(found: DataFrame, given: Input) -> DataFrame:
    names = [n for n, _, _ in given.dims]
    cell = F.concat_ws(",", *(F.when(F.col("cell")[n].isNotNull(), F.concat(F.lit(n + "="), F.col("cell")[n])) for n in names))
    return found.select("place", *six("score", "weight", "significance"), cell.alias("cell"), "axis", "chain", "type", "direction", "subject")


def top(given: Input, **options) -> Query:
    def run(spark, folder):
        o = Options(**options)
        return flat(prepared(spark, folder, given, o).find(o), given)

    return run


def searched(name: str, given: Input, k: int = 10, tau: int = 2, where: str = "true", types=None, floor: float = 0.0, most: int | None = None, **options) -> None:
    kw = {} if types is None else {"types": types}
    query(name, top_sql(given, k, tau, where=where, floor=floor, most=most, **kw))(top(given, k=k, tau=tau, **kw, **options))


searched("q_topk_shared", D6)
searched("q_topk_bounded", D6, method="bounded")
searched("q_topk_exhaustive", D6, method="exhaustive")
searched("q_topk_point", D6, types=("first", "last"))
searched("q_topk_shape", D6, types=("trend",))
searched("q_topk_100", D6, k=100)
searched("q_topk_depth_1", D6, tau=1)
searched("q_topk_depth_3", D4, tau=3)
for _agg in ("count", "avg", "max", "min"):
    searched(f"q_topk_{_agg}", D6.with_agg(_agg))
searched("q_case_cars", CAR)
searched("q_topk_day", lines("day", 6), floor=0.3)
searched("q_topk_month", lines("month", 6))
searched("q_topk_depth_4", D3, tau=4)
searched("q_case_cars_depth_3", CAR, tau=3, floor=0.1, min_percent=10.0)
searched("q_case_tablet", TABLET, floor=0.15, most=3, min_percent=15.0)
searched("q_case_tablet_depth_3", Input(TABLET.source, TABLET.dims[:6]), tau=3, floor=0.15, most=4, min_percent=15.0)
searched("q_case_intern", INTERN, floor=0.2, min_percent=20.0)
searched("q_case_intern_depth_3", Input(INTERN.source, INTERN.dims[1:], "1", "count"), tau=3, floor=0.15, min_percent=15.0)
searched("q_worked_example", workloads.SMALL, k=20, tau=3)
searched("q_topk_documents", DOCUMENTS)
searched("q_events_daily", EVENTS)
searched("q_events_count", EVENTS.with_agg("count"))
searched("q_conversations", CONVERSATIONS)
searched("q_events_props", workloads.EVENT_PROPS, floor=0.1, min_percent=10.0)
searched("q_topk_levels", D4, where="CAST(m AS DOUBLE) >= 0.05 * (SELECT CAST(m AS DOUBLE) FROM cells WHERE gid = 0)", k=40, min_percent=5.0)
searched("q_topk_weighted", Input(D4.source, D4.dims, "0.7 * l_extendedprice + 0.3 * l_quantity"))

@query("q_topk_constraint", top_sql(D4, 10, where="c3 = 1"))
def q_topk_constraint(spark, folder):
    search = prepared(spark, folder, D4)
    return flat(search.find(Options(only={"returnflag": "A"})), D4)


@query("q_methods_agree", "SELECT 'bounded' AS method, 0::BIGINT AS differences UNION ALL SELECT 'exhaustive', 0::BIGINT")
def q_methods_agree(spark, folder):
    search = prepared(spark, folder, D6)
    base = search.find(Options()).drop("cell")
    out = None
    for m in ("bounded", "exhaustive"):
        other = search.find(Options(method=m)).drop("cell")
        exact = lambda df: df.withColumns({c: F.round(c, 9) for c in ("score", "weight", "significance")})
        diff = exact(base).exceptAll(exact(other)).agg(F.lit(m).alias("method"), F.count("*").alias("differences"))
        out = diff if out is None else out.unionByName(diff)
    return out


@query("q_findings_all", Sql(D4).cells().derived(all_chains(D4, 2)).members().findings().sql("SELECT axis, gid, c1, c2, c3, c4, chain, type, direction, subject, round(weight, 6) AS weight, round(significance, 6) AS significance FROM findings"))
def q_findings_all(spark, folder):
    search = prepared(spark, folder, D4)
    return search.all_findings(Options()).select("axis", "gid", *codes(4), "chain", "type", "direction", "subject", *six("weight", "significance"))


@query("q_iceberg_recall")
def q_iceberg_recall(spark, folder):
    """Share of the exact findings that searches over thinned cubes return."""
    search = prepared(spark, folder, D4)
    o = Options(k=20)
    exact = {tuple(r)[:-3] for r in search.find_rows(o)}
    rows = []
    for mode in ("entry", "peer"):
        for percent in (0.1, 0.5, 1.0):
            thin = Search(search.enc, iceberg(search.cube, percent, search.codes, mode).persist(), search.total)
            got = {tuple(r)[:-3] for r in thin.find_rows(o)}
            rows.append((mode, percent, len(exact & got) / max(1, len(exact))))
            thin.peers.unpersist()
            thin.cube.unpersist()
    return spark.createDataFrame(rows, "mode string, percent double, recall double")


# ---- comparators ----------------------------------------------------------------------------------------------------


@query("q_raw_vs_derived", Sql(D4).cells().derived([Chain("sum", (("prev", 0),))]).sql("SELECT d.c1 AS member, c.v AS raw, round(d.value, 6) AS derived FROM derived d JOIN cells c ON c.gid = d.gid AND c.c1 = d.c1 WHERE d.gid = 8"))
def q_raw_vs_derived(spark, folder):
    enc, cube = cube_of(spark, folder, D4)
    raw = baselines.raw_series(cube, enc.codes, 0).withColumnRenamed("v", "raw")
    own = derive(cube.where("gid = 8"), enc, [Chain("sum", (("prev", 0),))]).select(F.col("c1").alias("member"), F.round("value", 6).alias("derived"))
    return raw.join(own, "member")


@query("q_top_cells", CELLS.sql("SELECT gid, c1, c2, c3, c4, c5, c6, CAST(m AS DOUBLE) AS m, v FROM cells WHERE gid <> 0 ORDER BY cells.m DESC, gid, c1, c2, c3, c4, c5, c6 LIMIT 20"))
def q_top_cells(spark, folder):
    enc, cube = cube_of(spark, folder, D6)
    return _cells(baselines.top_cells(cube, enc.codes, 20), 6)


@query("q_surprise", Sql(D4).cells().sql("""SELECT a, b, m, round(expected, 4) AS expected, round((m - expected) / sqrt(expected), 4) AS residual FROM (
  SELECT c1 AS a, c2 AS b, CAST(m AS DOUBLE) AS m, sum(CAST(m AS DOUBLE)) OVER (PARTITION BY c1) * sum(CAST(m AS DOUBLE)) OVER (PARTITION BY c2) / (SELECT CAST(m AS DOUBLE) FROM cells WHERE gid = 0) AS expected FROM cells WHERE gid = 12)"""))
def q_surprise(spark, folder):
    enc, cube = cube_of(spark, folder, D4)
    return baselines.surprise_cells(cube, enc.codes, 0, 1).select("a", "b", "m", F.round("expected", 4).alias("expected"), F.round("residual", 4).alias("residual"))


@query("q_promotion", "SELECT l_returnflag, l_linestatus, count(*) AS objects, round(greatest(sum(CASE WHEN l_quantity >= 45 THEN 1 ELSE 0 END), 1) / count(*), 6) AS percentile_rank, round(count(*) / (greatest(sum(CASE WHEN l_quantity >= 45 THEN 1 ELSE 0 END), 1) / count(*)), 4) AS score FROM lineitem GROUP BY 1, 2")
def q_promotion(spark, folder):
    rows = workloads.load(spark, folder, "lineitem")
    return baselines.promotion_score(rows, ["l_returnflag", "l_linestatus"], "l_quantity", 45).select("l_returnflag", "l_linestatus", "objects", *six("percentile_rank"), F.round("score", 4).alias("score"))


@query("q_view_deviation", """WITH f AS (SELECT p_brand = 'Brand#11' AS target, CAST(l_extendedprice AS DECIMAL(18, 2)) AS x, l_returnflag, o_orderpriority, CAST(year(l_shipdate) AS VARCHAR) AS y FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey),
e AS (SELECT 'returnflag' AS dim, l_returnflag AS value, * FROM f UNION ALL SELECT 'priority', o_orderpriority, * FROM f UNION ALL SELECT 'ship_year', y, * FROM f),
c AS (SELECT dim, value, CAST(sum(CASE WHEN target THEN x ELSE 0 END) AS DOUBLE) AS t, CAST(sum(CASE WHEN target THEN 0 ELSE x END) AS DOUBLE) AS r FROM e GROUP BY 1, 2),
s AS (SELECT dim, t / sum(t) OVER (PARTITION BY dim) AS p, r / sum(r) OVER (PARTITION BY dim) AS q FROM c)
SELECT dim, round(sum(abs(p - q)), 6) AS l1, round(sum(CASE WHEN p > 0 THEN p * ln(p / greatest(q, 1e-9)) ELSE 0 END), 6) AS kl FROM s GROUP BY dim""")
def q_view_deviation(spark, folder):
    given = Input(D6.source, (workloads.FLAG, workloads.PRIORITY, workloads.SHIP_YEAR, workloads.BRAND))
    facts = dataset(spark, folder, given).facts
    return baselines.view_deviation(facts, F.col("brand") == "Brand#11", ["returnflag", "priority", "ship_year"], F.col("x")).select("dim", *six("l1", "kl"))


@query("q_slice_drill", "SELECT CAST(year(l_shipdate) AS INT) AS ship_year, l_returnflag AS returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18, 2))) AS DOUBLE) AS m FROM lineitem WHERE l_linestatus = 'O' GROUP BY ROLLUP (year(l_shipdate), l_returnflag)")
def q_slice_drill(spark, folder):
    rows = workloads.load(spark, folder, "lineitem").where("l_linestatus = 'O'")
    rows = rows.select(F.year("l_shipdate").alias("ship_year"), F.col("l_returnflag").alias("returnflag"), F.col("l_extendedprice").cast("decimal(18,2)").alias("x"))
    return rows.rollup("ship_year", "returnflag").agg(F.sum("x").cast("double").alias("m"))


# ---- measures -------------------------------------------------------------------------------------------------------


def _space_sql() -> str:
    s = Sql(D6).cells()
    chains = all_chains(D6, 2)
    sets, pairs = [], []
    for a in range(6):
        sets.append(f"(SELECT count(*) FROM cells WHERE c{a + 1} = 0)")
        for c in chains:
            fixed = " AND ".join(f"c{x + 1} <> 0" for x in c.dims if x != a) or "true"
            pairs.append(f"(SELECT count(*) FROM cells WHERE c{a + 1} = 0 AND {fixed})")
    return s.sql(f"SELECT {' + '.join(sets)} AS peer_sets, {' + '.join(pairs)} AS pairs")


@query("q_search_space", _space_sql())
def q_search_space(spark, folder):
    enc, cube = cube_of(spark, folder, D6)
    counted = exact_space(cube, all_chains(D6, 2), 6)
    assert counted["pairs"] <= search_space(1, 6, 4, 2, max(enc.sizes))
    return spark.createDataFrame([(counted["peer_sets"], counted["pairs"])], "peer_sets long, pairs long")


@query("q_probes", CELLS.sql("SELECT sum(bit_count(gid))::BIGINT AS cell_cube, (SELECT sum(6 - bit_count(gid))::BIGINT FROM cells) AS peer_cube FROM cells"))
def q_probes(spark, folder):
    _, cube = cube_of(spark, folder, D6)
    got = probe_counts(cube, 6)
    return spark.createDataFrame([(got["cell_cube"], got["peer_cube"])], "cell_cube long, peer_cube long")


def _reuse_sql() -> str:
    each = []
    for c in all_chains(D6, 2):
        fixed = " AND ".join(f"c{x + 1} <> 0" for x in c.dims) or "true"
        each.append(f"SELECT count(*) AS n, sum(bit_count(gid)) AS uses FROM cells WHERE {fixed}")
    return Sql(D6).cells().sql(f"SELECT CAST(sum(uses) AS BIGINT) AS uses, CAST(sum(n) AS BIGINT) AS distinct_values, CAST(sum(uses) - sum(n) AS BIGINT) AS reused FROM ({' UNION ALL '.join(each)}) AS t")


@query("q_reuse", _reuse_sql())
def q_reuse(spark, folder):
    _, cube = cube_of(spark, folder, D6)
    got = reuse_counts(cube, all_chains(D6, 2), 6)
    return spark.createDataFrame([(got["uses"], got["distinct"], got["reused"])], "uses long, distinct_values long, reused long")


@query("q_size_vs_minsup", CELLS.sql("SELECT percent, count(*) AS cells FROM cells, (VALUES (0.0::DOUBLE), (0.01), (0.05), (0.1), (0.5), (1.0)) AS p(percent) WHERE CAST(m AS DOUBLE) >= percent / 100 * (SELECT CAST(m AS DOUBLE) FROM cells WHERE gid = 0) GROUP BY percent"))
def q_size_vs_minsup(spark, folder):
    """Cells left at each threshold, counted in one pass."""
    _, cube = cube_of(spark, folder, D6)
    total = total_of(cube)
    levels = [0.0, 0.01, 0.05, 0.1, 0.5, 1.0]
    each = F.explode(F.filter(F.array(*(F.when(F.col("m").cast("double") >= F.lit(p / 100 * total), F.lit(p)) for p in levels)), lambda x: x.isNotNull())).alias("percent")
    return cube.select(each).groupBy("percent").agg(F.count("*").alias("cells"))


# ---- experiments ----------------------------------------------------------------------------------------------------

SWEEP = ("experiment", "method", "value", "findings", "best", "last")


def swept(name: str, run: Callable[..., DataFrame], points: list[tuple[float, tuple[str, ...], str]], what: str) -> None:
    """A sweep without its times (see bench.py for these): results do not depend on the method."""
    query(name, sweep_sql(what, points))(lambda spark, folder: run(spark, folder).select(*SWEEP))


KS, ALL, PRUNED = (1, 10, 20, 50, 100), workloads.METHODS, ("shared", "bounded")
DAY = lines("day", 6)
swept("q_vary_k", lambda s, f: workloads.vary_k(s, f, D6), [(k, ALL, top_sql(D6, k)) for k in KS], "k")
swept("q_vary_k_day", lambda s, f: workloads.vary_k(s, f, DAY, (1, 10, 100), ("shared",)), [(k, ("shared",), top_sql(DAY, k, floor=0.2)) for k in (1, 10, 100)], "k")
swept("q_vary_k_tablet", lambda s, f: workloads.vary_k(s, f, TABLET, KS, PRUNED, 15.0), [(k, PRUNED, top_sql(TABLET, k, floor=0.15, most=3)) for k in KS], "k")
swept("q_vary_rows", lambda s, f: workloads.vary_rows(s, f, D6), [(p, ALL, top_sql(workloads.sampled(D6, p), 10)) for p in (0.25, 0.5, 1.0)], "N")
swept(
    "q_vary_dims", lambda s, f: workloads.vary_dims(s, f),
    [(d, ALL if d <= 6 else PRUNED, top_sql(lines("year", d), 10, floor=0.3 if d > 6 else 0.0, most=3 if d > 6 else None)) for d in (2, 4, 6, 8, 10)], "d",
)
swept("q_vary_depth", lambda s, f: workloads.vary_depth(s, f, D3), [(t, PRUNED, top_sql(D3, 10, t)) for t in (2, 3, 4)], "tau")
swept("q_vary_domain", lambda s, f: workloads.vary_domain(s, f), [(i, PRUNED, top_sql(lines(g, 6), 10, floor=0.3)) for i, g in enumerate(("year", "month", "day"))], "domain")
swept("q_ablation", lambda s, f: workloads.ablation(s, f, D6), [(i, (name,), top_sql(D6, 10)) for i, name in enumerate(workloads.FLAGS)], "ablation")
query("q_breakdown")(lambda spark, folder: workloads.breakdown(spark, folder))
query("q_speed_ups")(lambda spark, folder: workloads.speed_ups(workloads.vary_k(spark, folder, D6, (1, 10, 100))))


@query("q_growth")
def q_growth(spark, folder):
    """Time as a power of k and of the number of rows, by method."""
    by_k = workloads.growth_of(workloads.vary_k(spark, folder, D6, methods=("shared",)))
    by_rows = workloads.growth_of(workloads.vary_rows(spark, folder, D6, methods=("shared", "bounded")))
    return spark.createDataFrame([("k", m, g) for m, g in by_k.items()] + [("N", m, g) for m, g in by_rows.items()], "parameter string, method string, power double")


def _pruned_sql() -> str:
    base = Sql(D6).cells().derived(all_chains(D6, 2)).members().findings()
    order = f"round(score, 9) DESC, axis, gid, {base.list()}, chain, type"
    base.add("cut", f"SELECT min(score) AS cut FROM (SELECT score FROM findings WHERE significance > 0 ORDER BY {order} LIMIT 10) AS t")
    base.add("sets", " UNION ALL ".join(f"SELECT CAST(m AS DOUBLE) / (SELECT CAST(m AS DOUBLE) FROM cells WHERE gid = 0) AS weight FROM cells WHERE c{a + 1} = 0" for a in range(6)))
    return base.sql("SELECT count(*) AS peer_sets, count(*) FILTER (WHERE weight >= (SELECT cut FROM cut) * (1 - 1e-8)) AS above_the_cut_off FROM sets")


@query("q_pruned", _pruned_sql())
def q_pruned(spark, folder):
    """All peer sets, and those that no bound can prune: whose weight reaches the 10th score."""
    search = prepared(spark, folder, D6)
    cut = search.find_rows(Options())[-1]["score"]
    sets = search.grid.opened(search.cube.select(search.grid.cell().alias("cell"))).select("axis", "parent").distinct()
    weighed = sets.join(search.parents(0.0, None, {}), "parent")
    return weighed.agg(F.count("*").alias("peer_sets"), F.count_if(F.col("weight") >= F.lit(cut * (1 - 1e-8))).alias("above_the_cut_off"))


def _calls_sql() -> str:
    sizes = [f"(SELECT count(DISTINCT {n}) FROM f)" for n, _, _ in D6.dims]
    rows = []
    for c in all_chains(D6, 3):
        widths = [sizes[x] for _, x in reversed(c.steps)]
        calls = " + ".join(["1", *(" * ".join(widths[: i + 1]) for i in range(len(widths)))])
        rows.append(f"SELECT '{c.name([Dim(n, None, o) for n, _, o in D6.dims])}' AS chain, CAST({calls} AS BIGINT) AS calls")
    return f"WITH f AS MATERIALIZED ({D6.facts_sql()}) " + " UNION ALL ".join(rows)


@query("q_extraction_calls", _calls_sql())
def q_extraction_calls(spark, folder):
    """Calls of a recursion that derives one member's value, by chain of depth 3."""
    search = prepared(spark, folder, D6)
    rows = [(c.name(search.enc.dims), extraction_calls(search.enc.sizes, c)) for c in search.chains(Options(tau=3))]
    return spark.createDataFrame(rows, "chain string, calls long")


MINSUPS = (0.0, 0.01, 0.05, 0.1, 0.5, 1.0)


@query("q_peer_cube_size", Sql(D6).cells().members(source="cells", more="m").sql(
    f"SELECT percent, count(*) AS entries, count(DISTINCT (axis, gid, c1, c2, c3, c4, c5, c6)) AS lists, count(*) * 12 + count(DISTINCT (axis, gid, c1, c2, c3, c4, c5, c6)) * 12 AS bytes FROM members, (VALUES {', '.join(f'({p}::DOUBLE)' for p in MINSUPS)}) AS p(percent) WHERE CAST(m AS DOUBLE) >= percent / 100 * (SELECT CAST(m AS DOUBLE) FROM cells WHERE gid = 0) GROUP BY percent"))
def q_peer_cube_size(spark, folder):
    """The peer cube's size at each threshold: an entry is a measure and a code (12 bytes), a list has a key of 12 bytes."""
    search = prepared(spark, folder, D6)
    cells = search.cube.select(search.grid.cell().alias("cell"), F.col("m").cast("double").alias("m"))
    levels = F.explode(F.filter(F.array(*(F.when(F.col("m") >= F.lit(p / 100 * search.total), F.lit(p)) for p in MINSUPS)), lambda x: x.isNotNull())).alias("percent")
    each = search.grid.opened(cells).select("axis", "parent", levels).groupBy("percent", "axis", "parent").agg(F.count("*").alias("n"))
    size = each.groupBy("percent").agg(F.sum("n").alias("entries"), F.count("*").alias("lists"))
    return size.select("percent", "entries", "lists", (F.col("entries") * 12 + F.col("lists") * 12).alias("bytes"))


_WORDS = "CASE split_part(s, '@', 1) WHEN 'dev' THEN 'deviation from the mean' WHEN 'prev' THEN 'change from the one before' ELSE split_part(s, '@', 1) END"
_RENDERED = f"""SELECT place, CASE WHEN cell <> '' THEN 'Where ' || array_to_string(list_transform(list_sort(string_split(cell, ',')), lambda c: replace(c, '=', ' is ')), ' and ') || ', ' ELSE '' END
  || CASE type WHEN 'trend' THEN 'there is a ' || direction || ' trend over ' || axis || ' in ' ELSE axis || ' ' || subject || ' stands out as the ' || CASE type WHEN 'first' THEN 'highest' ELSE 'lowest' END || ' by ' END
  || array_to_string(list_transform(list_reverse(string_split(chain, '>')), lambda s: CASE WHEN contains(s, '@') THEN {_WORDS} || ' across ' || split_part(s, '@', 2) ELSE s END), ' of the ')
  || printf(' (score %.2f = weight %.2f x significance %.2f).', score, weight, significance) AS text FROM ({top_sql(CAR, 5)}) AS t"""


@query("q_rendered", _RENDERED)
def q_rendered(spark, folder):
    from cubefind.render import render

    search = prepared(spark, folder, CAR)
    return render(search.find(Options(k=5))).select("place", "text")


@query("q_stream_equals_batch", Sql(EVENTS).cells().sql("SELECT CAST(c.day AS INT) AS day, CAST(c.hour AS INT) AS hour, c.event_type, CAST(sum(x) AS DOUBLE) AS s, count(*) AS n FROM facts c GROUP BY 1, 2, 3"))
def q_stream_equals_batch(spark, folder):
    from cubefind.streaming.maintain import maintain_from_parquet

    base = maintain_from_parquet(spark, f"{folder}/events.parquet")
    return base.select("day", "hour", "event_type", F.col("_s").cast("double").alias("s"), F.col("_n").alias("n"))
