"""The worked example: definitions, searches, and their agreement."""

import math

import pytest

from cubefind.counters import Counters, exact_space, extraction_calls, probe_counts, reuse_counts
from cubefind.functions import stats
from cubefind.model import Dataset, Dim, Measure, encode
from cubefind.operators.cube import build_cube, iceberg, lookup
from cubefind.operators.peers import build_peer_cube, members, peer_lists, peers_of
from cubefind.operators.steps import STEPS, register_step
from cubefind.plans.chains import Chain, chain_trie, compatible, enumerate_chains, enumeration_calls, is_valid, search_space, shares_within
from cubefind.plans.search import Options, Search, derive, find
from cubefind.reference import Plain
from cubefind.render import render, series_of
from pyspark.sql import functions as F

SALES = {"F": [13, 10, 14, 23, 27], "B": [20, 18, 20, 17, 19], "H": [40, 35, 36, 43, 58], "T": [38, 34, 34, 29, 36]}
YEARS = list(range(2010, 2015))


@pytest.fixture(scope="module")
def cars(spark):
    rows = [(y, b, s) for b, v in SALES.items() for y, s in zip(YEARS, v)]
    df = spark.createDataFrame(rows, "year int, brand string, sales int")
    return Dataset(df, [Dim("year", ordinal=True), Dim("brand")], Measure("sales"))


@pytest.fixture(scope="module")
def search(cars):
    return Search.prepare(cars)


def code(search, dim, value):
    i = [d.name for d in search.enc.dims].index(dim)
    return search.enc.domains[i].where(F.col("value") == value).first()["code"]


def series(search, cell, axis, steps):
    names = [d.name for d in search.enc.dims]
    chain = Chain("sum", tuple((s, names.index(x)) for s, x in steps))
    return {r["name"]: r["derived"] for r in series_of(search, {k: code(search, k, v) for k, v in cell.items()}, axis, chain).collect()}


def test_steps_of_one_brand(search):
    f = lambda step: list(series(search, {"brand": "F"}, "year", [(step, "year")]).values())
    assert f("rank") == [4, 5, 3, 2, 1]
    assert [round(x, 3) for x in f("share")] == [0.149, 0.115, 0.161, 0.264, 0.310]
    assert [round(x, 1) for x in f("dev")] == [-4.4, -7.4, -3.4, 5.6, 9.6]
    assert f("prev") == [None, -3, 4, 9, 4]
    assert f("gap_top") == [-14, -17, -13, -4, 0]


def test_change_then_rank(search):
    changes = {b: list(series(search, {"brand": b}, "year", [("prev", "year")]).values()) for b in "FBHT"}
    assert changes["B"] == [None, -2, 2, -3, 2] and changes["H"] == [None, -5, 1, 7, 15] and changes["T"] == [None, -4, 0, -5, 7]
    ranks = {b: list(series(search, {"brand": b}, "year", [("prev", "year"), ("rank", "brand")]).values())[1:] for b in "FBHT"}
    assert ranks == {"F": [2, 1, 1, 3], "B": [1, 2, 3, 4], "H": [4, 3, 2, 1], "T": [3, 4, 4, 2]}
    assert series(search, {"year": 2013}, "brand", [("prev", "year")]) == {"F": 9, "B": -3, "H": 7, "T": -5}


def test_weights(search):
    weights = {(r.axis, *(r[c] for c in search.codes)): float(r.m) / search.total for r in members(search.cube, search.codes).groupBy("axis", "gid", *search.codes).agg(F.sum("m").alias("m")).collect()}
    assert search.total == 564
    brand = {b: code(search, "brand", b) for b in "FBHT"}
    assert [round(weights[0, 0, brand[b]], 2) for b in "HTFB"] == [0.38, 0.30, 0.15, 0.17]
    assert [round(weights[1, y, 0], 2) for y in (5, 3, 4, 2)] == [0.25, 0.18, 0.20, 0.17]
    assert weights[0, 0, 0] == 1


def test_falling_rank_and_rising_change_are_found(cars, search):
    found = search.find(Options(tau=3, k=400, types=("trend",))).collect()
    falling = [r for r in found if r.cell == {"brand": "B"} and r.axis == "year" and r.chain == "sum>prev@year>rank@brand"]
    assert falling and falling[0].direction == "rising" and math.isclose(falling[0].significance, 1 * (1 - 1 / (1 + math.exp((1 - 0.463) / 0.266))))
    found = search.find(Options(tau=2, k=400, types=("trend",))).collect()
    rising = [r for r in found if r.cell == {"brand": "H"} and r.chain == "sum>prev@year" and r.axis == "year"]
    assert rising and rising[0].direction == "rising"


def test_logistic_of_given_slopes(spark):
    out = spark.range(1).select(*(F.round(stats.logistic_tail(F.lit(s)), 2) for s in (1.02, 0.11))).first()
    assert tuple(out) == (0.11, 0.79)
    sig = spark.range(1).select(F.round(0.99 * (1 - stats.logistic_tail(F.lit(1.02))), 2), F.round(0.92 * (1 - stats.logistic_tail(F.lit(0.11))), 2)).first()
    assert tuple(sig) == (0.88, 0.19)


def test_normal_cdf(spark):
    zs = [-6.0, -1.0, 0.0, 0.5, 2.0, 40.0]
    got = [r[0] for r in spark.createDataFrame([(z,) for z in zs], "z double").select(stats.normal_cdf(F.col("z"))).collect()]
    assert all(abs(g - 0.5 * (1 + math.erf(z / math.sqrt(2)))) < 2e-7 for g, z in zip(got, zs))


@pytest.mark.parametrize("tau", [1, 2, 3])
def test_searches_agree_with_the_definitions(search, tau):
    rows = [(y + 1, code(search, "brand", b), s) for b, v in SALES.items() for y, s in enumerate(v)]
    plain = Plain(rows, search.enc.sizes, [True, False])
    chains = search.chains(Options(tau=tau))
    for k in (1, 10, 1000) if tau == 2 else (10,):
        want = plain.find(chains, k)
        methods = ("shared", "bounded", "exhaustive") if k == 10 else ("shared",)
        for method in methods:
            got = search.find_rows(Options(tau=tau, k=k, method=method))
            assert [(r.axis, tuple(r[c] for c in search.codes), r.chain, r.type, r.direction, r.subject) for r in got] == [w[1:] for w in want], (method, k)
            assert all(math.isclose(r.score, w[0], abs_tol=1e-9) and r.score <= r.weight + 1e-12 for r, w in zip(got, want))


def test_ablation_flags_change_no_result(search):
    base = [tuple(r) for r in search.find_rows(Options(k=7))]
    for flags in ({"bound": False}, {"outer_order": False}, {"inner_order": False}, {"share_across": False}, {"share_across": False, "share_within": False}, {"share_across": False, "peer_cube": False}, {"method": "bounded", "bound": False}):
        assert [tuple(r) for r in search.find_rows(Options(k=7, **flags))] == base


def test_pruning_skips_waves(search):
    c = Counters(detailed=True)
    search.find_rows(Options(k=1), c)
    assert len(c.waves) == 1 and c.waves[0]["parents"] < search.cube.count()


def test_validity_and_compatibility(search):
    share_year = Chain("sum", (("share", 0),))
    assert not is_valid(0, 1, share_year, 2) and is_valid(2, 1, share_year, 2) and is_valid(0, 0, share_year, 2)
    assert shares_within(share_year, 0) and not shares_within(share_year, 1)
    assert compatible("share", 0, "dev", 0) and not compatible("share", 0, "share", 0) and compatible("share", 0, "share", 1)
    assert not compatible("rank", 0, "share", 1) and compatible("rank", 0, "prev", 0) and not compatible("plain", None, "share", 0)
    assert len(enumerate_chains(search.enc.dims, Measure(), 2, rules="all")) == 7
    assert chain_trie([Chain("sum", (("prev", 0), ("rank", 1))), Chain("sum", (("prev", 0), ("dev", 1)))])[(("prev", 0),)] == [("rank", 1), ("dev", 1)]


def test_members_of_one_axis_share_their_values(search):
    """Along the last step's own axis, the values one level down are the same set for all members."""
    rows = derive(search.cube, search.enc, [Chain("sum")]).where("gid = 3")
    by_member = {}
    for r in rows.collect():
        by_member.setdefault(r.c2, {})[r.c1] = r.value
    assert set(by_member) == {1, 2, 3, 4} and all(len(v) == 5 for v in by_member.values())


def test_spaces_and_counts(search):
    chains = search.chains(Options())
    counted = exact_space(search.cube, chains, 2, types=3)
    assert counted["peer_sets"] == 2 + 4 + 5
    assert counted["triples"] <= search_space(3, 2, 4, 2, 5)
    assert [enumeration_calls(g) for g in (0, 1, 2, 3)] == [1, 1, 2, 6]
    assert extraction_calls([5, 4], Chain("sum", (("prev", 0), ("rank", 1)))) == 1 + 4 + 20
    assert probe_counts(search.cube, 2) == {"cell_cube": 5 + 4 + 40, "peer_cube": 11}
    r = reuse_counts(search.cube, chains, 2)
    assert r["uses"] - r["distinct"] == r["reused"] > 0


def test_peer_lists(spark):
    m = {"a1": {"b1": 2, "b2": 3, "b3": 6}, "a2": {"b1": 7, "b2": 9, "b3": 5}, "a3": {"b1": 4, "b2": 8, "b3": 1}}
    df = spark.createDataFrame([(a, b, x) for a, v in m.items() for b, x in v.items()], "a string, b string, m int")
    enc = encode(Dataset(df, [Dim("a"), Dim("b")], Measure("m")))
    peers = build_peer_cube(build_cube(enc), enc.codes)
    lists = {r.c1: [(int(e.m), e.member) for e in r["list"]] for r in peer_lists(peers, enc.codes).where("axis = 1 and gid = 2").collect()}
    assert lists == {1: [(6, 3), (3, 2), (2, 1)], 2: [(9, 2), (7, 1), (5, 3)], 3: [(8, 2), (4, 1), (1, 3)]}
    assert [int(r.m) for r in peers_of(peers, enc.codes, 1, [1, 0]).collect()] == [6, 3, 2]


def rows_of(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.fixture(scope="module")
def three(spark):
    data = [(i % 7, "xyz"[i % 3], "pq"[i // 5 % 2], (i * 37 % 101) + (50 if i % 7 == 3 else 0)) for i in range(300)]
    return Dataset(spark.createDataFrame(data, "t int, a string, b string, m int"), [Dim("t", ordinal=True), Dim("a"), Dim("b")], Measure("m"))


def test_cube_strategies_agree(three):
    enc = encode(three)
    cube = rows_of(build_cube(enc))
    assert cube == rows_of(build_cube(enc, "lattice")) == rows_of(build_cube(enc, "levels")) == rows_of(build_cube(enc, "sets"))
    assert rows_of(build_cube(enc, max_fixed=1)) == [r for r in cube if r[0].bit_count() <= 1]
    some = rows_of(build_cube(enc, "levels", min_share=0.45, depth=1))
    big = {r[:4] for r in cube if float(r[4]) >= 0.45 * float(cube[0][4]) or r[0] == 0}
    up = lambda r: [r[:4]] + [(r[0] - (4 >> i), *(0 if j == i else c for j, c in enumerate(r[1:4]))) for i in range(3) if r[0] & (4 >> i)]
    assert some == [r for r in cube if big & set(up(r))] and len(some) < len(cube)
    assert lookup(build_cube(enc), enc, {"a": 1, "b": 2}).count() == 1


def test_three_dimensions_agree_with_the_definitions(three):
    s = Search.prepare(three)
    rows = [(*(r[c] for c in s.codes), float(r["_s"])) for r in s.enc.base.collect()]
    plain = Plain(rows, s.enc.sizes, [True, False, False])
    chains = s.chains(Options())
    want = plain.find(chains, 12)
    for method in ("shared", "bounded"):
        got = s.find_rows(Options(k=12, method=method))
        assert [(r.axis, tuple(r[c] for c in s.codes), r.chain, r.type, r.direction, r.subject) for r in got] == [w[1:] for w in want]
    assert plain.calls > len(s.chains(Options()))


def test_iceberg_by_peer_set_is_exact_above_the_bound(three):
    s = Search.prepare(three)
    whole = {tuple(r)[:-1]: r.score for r in s.all_findings(Options(k=1)).where("weight >= 0.2").collect()}
    cut = Search(s.enc, iceberg(s.cube, 20, s.codes, "peer").persist(), s.total)
    for r in cut.all_findings(Options()).where("weight >= 0.2").where(F.col("chain").isin([i for i, c in enumerate(s.chains(Options())) if c.steps[0][1] == 0])).collect():
        if r.axis == 0:
            assert whole[tuple(r)[:-1]] == r.score
    assert iceberg(s.cube, 20, s.codes, "entry").count() < iceberg(s.cube, 20, s.codes, "peer").count() <= s.cube.count()


def test_a_thinned_cube_is_exact_above_its_bound(three):
    s = Search.prepare(three)
    for tau in (1, 2):
        whole = [tuple(r) for r in s.find_rows(Options(tau=tau, k=2000)) if r.weight >= 0.4]
        thin = Search.prepare(three, min_percent=40, depth=tau)
        assert thin.cells < s.cells or tau == 2
        got = [tuple(r) for r in thin.find_rows(Options(tau=tau, k=2000, min_percent=40))]
        assert [r[:-3] for r in got] == [r[:-3] for r in whole]


def test_constraint(three):
    found = find(three, k=50, only={"b": "p"}).collect()
    assert found and all(r.cell.get("b") == "p" for r in found)
    full = [r for r in find(three, k=5000).collect() if r.cell.get("b") == "p"]
    assert [(r.score, r.chain, r.axis) for r in full[:20]] == [(r.score, r.chain, r.axis) for r in found[:20]]


def test_aggregates_weighted_measure_and_own_step(three):
    for agg in ("count", "avg", "max", "min"):
        got = find(Dataset(three.facts, three.dims, Measure("m", agg)), k=3).collect()
        assert len(got) == 3 and all(r.chain.startswith(agg) for r in got)
    a = find(Dataset(three.facts, three.dims, Measure("0.5*m + 0.5*m")), k=5).collect()
    assert [tuple(r)[1:4] for r in a] == [tuple(r)[1:4] for r in find(three, k=5).collect()]
    register_step("half", lambda v, pos, peers: v / 2)
    try:
        assert any(r.chain.startswith("sum>half") for r in find(three, k=5, steps=("half",)).collect())
    finally:
        del STEPS["half"]


def test_own_type(three):
    from cubefind.operators.significance import TESTS, register_type

    register_type("spread", lambda s: 1 - s["value"].min() / max(s["value"].max(), 1e-9))
    try:
        got = find(three, tau=1, k=3, types=(), extra_types=("spread",)).collect()
        assert len(got) == 3 and {r.type for r in got} == {"spread"} and all(0 <= r.significance <= 1 for r in got)
    finally:
        del TESTS["spread"]


def test_large_peer_sets_are_split(three):
    s = Search.prepare(three)
    for tau in (1, 3):
        want = s.find_rows(Options(tau=tau, k=10))
        got = s.find_rows(Options(tau=tau, k=10, max_window=2))
        same = lambda rows: [(round(r.score, 9), *tuple(r)[:-3]) for r in rows]
        assert same(got) == same(want)


def test_large_domains_are_numbered_by_ranges(three, monkeypatch):
    import cubefind.model as m

    rows = lambda e: [sorted(map(tuple, d.collect())) for d in e.domains]
    want = rows(encode(three))
    monkeypatch.setattr(m, "ONE_TASK", 1)
    monkeypatch.setattr(m, "BROADCAST_DOMAIN", 1)
    assert rows(encode(three)) == want
    assert find(three, k=5).collect()


def test_many_dimensions(spark):
    """Fifteen dimensions, one of them near-unique: more cells than a bigint numbers."""
    d = 15
    data = [(*((i * (k + 3) // 7) % (3 + k % 4) if k else i for k in range(d)), 10 + i % 3) for i in range(20_000)]
    names = [f"n{k}" for k in range(d)]
    ds = Dataset(spark.createDataFrame(data, [*names, "m"]), [Dim(n) for n in names], Measure("m", "count"))
    got = find(ds, k=5, min_percent=60).collect()
    assert len(got) == 5 and got[-1].score >= 0.6


def test_cells_beyond_a_bigint(three):
    from cubefind.plans.grid import Grid

    s = Search.prepare(three)
    want = [tuple(r) for r in s.find_rows(Options(k=10))]
    wide = Search(s.enc, s.cube, s.total)
    wide.__dict__["grid"] = Grid(s.codes, [10**9, 10**9, 10**9])
    assert wide.grid.kind.startswith("decimal")
    assert [tuple(r) for r in wide.find_rows(Options(k=10, max_window=10**10))] == want


def test_edge_rows(spark):
    schema = "x int, y string, m double"
    dims = [Dim("x", ordinal=True), Dim("y")]
    assert find(Dataset(spark.createDataFrame([], schema), dims, Measure("m"))).count() == 0
    rows = [(1, None, 5.0), (2, None, 5.0), (None, "a", 5.0), (2, "a", 5.0), (3, "a", 5.0), (3, "a", 5.0), (4, "b", None)]
    got = find(Dataset(spark.createDataFrame(rows, schema), dims, Measure("m", "count")), tau=1, k=100).collect()
    assert got and all(0 <= r.significance <= 1 for r in got)
    one = find(Dataset(spark.createDataFrame([(i, "same", 3.0) for i in range(5)], schema), dims, Measure("m")), tau=1).collect()
    assert all(r.axis == "x" for r in one) and not [r for r in one if r.type == "trend"]  # constant series, single-valued y dropped
    signed = spark.createDataFrame([(i, "ab"[i % 2], float(i - 6)) for i in range(12)], schema)
    assert all(r.weight <= 1 for r in find(Dataset(signed, dims, Measure("m", "sum", "abs")), k=50).collect())


def test_any_dimension_names(spark):
    names = ["c1", "s", "x", "m", "axis"]
    rows = [(*(i * k % 3 for k in (1, 2, 3, 5, 7)), float(i)) for i in range(60)]
    df = spark.createDataFrame(rows, ", ".join(f"{n} int" for n in names) + ", value double")
    a = find(Dataset(df, [Dim(n) for n in names[:3]], Measure("value")), tau=1, k=3).collect()
    other = df.withColumnsRenamed({"c1": "p", "s": "q", "x": "r"})
    b = find(Dataset(other, [Dim("p"), Dim("q"), Dim("r")], Measure("value")), tau=1, k=3).collect()
    assert [r.score for r in a] == [r.score for r in b]
    assert find(Dataset(df, [Dim(n) for n in names[3:]], Measure("value")), tau=1, k=3).count() >= 0
    with pytest.raises(ValueError):
        Dataset(df, [Dim("_x", "s")], Measure("value"))


def test_sentences(search):
    got = render(search.find(Options(k=3))).collect()
    assert all(r.text.endswith(").") and "score" in r.text for r in got)


def test_results_do_not_depend_on_partitions(spark, three):
    seen = set()
    for n in ("1", "8", "64"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        try:
            seen.add(tuple((round(r.score, 9), r.axis, r.chain, r.type, r.subject) for r in find(three, k=10).collect()))
        finally:
            spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert len(seen) == 1


def test_plans(three):
    from cubefind.sources.io import stored

    s = Search.prepare(three)
    s = Search(s.enc, stored(s.cube, "cube"), s.total)

    def text(o):
        plan = s.score(s.rows(o, s.parents(0.25, None, {}), [0, 1, 2]), o).orderBy(*s.order()).limit(10)
        return plan._jdf.queryExecution().executedPlan().toString()

    whole, few = text(Options(tau=3)), text(Options(tau=3, steps=("dev",)))
    assert "TakeOrderedAndProject" in whole and "Python" not in whole and "Cartesian" not in whole
    # shuffles grow with the depth alone, not with chains
    assert whole.count("Exchange hashpartitioning") == few.count("Exchange hashpartitioning") > text(Options(tau=2)).count("Exchange hashpartitioning")
